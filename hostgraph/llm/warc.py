"""Content-addressed web archive: each payload is stored once by its digest, record headers apart, records rebuilt by joins.

An archive is a folder of two Parquet tables. ``payloads`` has each distinct payload once under its SHA-256;
``headers`` has the exact WARC header of every record and the SHA-256 of its payload.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hostgraph.sources.tables import shared_folder

#: Payloads of fewer bytes are never replaced by a revisit record.
REVISIT_BYTES = 1000
VERSION = "WARC/1.1"
LINE = "\r\n"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"


#: What names a record whose row has no id.
NAMELESS = "<urn:no-page>"


def record_uri(page_id: Column) -> Column:
    return F.coalesce(F.concat(F.lit("<urn:page:"), page_id.cast("string"), F.lit(">")), F.lit(NAMELESS))


def id_of(uri: Column, kind) -> Column:
    """The id that a record URI names, null where it names none."""
    return F.when(uri.startswith("<urn:page:"), F.regexp_extract(uri, r"(?s)^<urn:page:(.*)>$", 1)).cast(kind)


def header(date: str) -> Column:
    """The exact header bytes of one record, as text; an absent URL leaves its line out."""
    revisit = F.col("record_type") == "revisit"
    line = lambda name, value: F.concat(F.lit(f"{name}: "), value, F.lit(LINE))
    return F.concat(
        F.lit(VERSION + LINE),
        line("WARC-Type", F.col("record_type")),
        line("WARC-Record-ID", record_uri(F.col("page_id"))),
        F.when(F.col("url").isNotNull(), line("WARC-Target-URI", F.regexp_replace("url", r"[\r\n]", "%0A"))).otherwise(F.lit("")),
        line("WARC-Date", F.lit(date)),
        line("WARC-Payload-Digest", F.concat(F.lit("sha1:"), F.col("sha1"))),
        F.when(revisit, F.concat(line("WARC-Refers-To", record_uri(F.col("refers_to"))), line("WARC-Profile", F.lit(REVISIT_PROFILE)))).otherwise(F.lit("")),
        line("Content-Type", F.lit("text/html; charset=utf-8")),
        line("Content-Length", F.when(revisit, F.lit(0)).otherwise(F.col("size")).cast("string")),
        F.lit(LINE),
    )


def write_archive(pages: DataFrame, path: str, *, id_column: str = "page_id", url_column: str = "url", payload_column: str = "html", revisit_bytes: int = REVISIT_BYTES, date: str = "1970-01-01T00:00:00Z") -> None:
    """Writes one record for each row; payloads are stored once.

    Of rows with equal payloads of at least ``revisit_bytes`` the one with the largest id is a response and the others
    revisit it; rows that repeat that id are responses, too. Smaller payloads are all responses. A null payload is empty;
    a null id is kept: it revisits the largest id, and rows without any id are all responses; an empty table gives an empty
    archive. Other columns are not read. Payloads are equal if their SHA-256, SHA-1 and size are. Which record is the
    response is found on digests alone; the bytes are shuffled once, after each task has kept one copy of each payload, so
    a payload shared by a third of all rows costs one row a task.
    """
    body = F.coalesce(F.col(payload_column), F.lit("")).cast("binary")
    rows = pages.select(F.col(id_column).alias("page_id"), F.col(url_column).alias("url"), body.alias("payload"))
    facts = rows.select("page_id", "url", F.sha2("payload", 256).alias("sha256"), F.sha1("payload").alias("sha1"), F.length("payload").cast("long").alias("size"))
    owners = facts.where(F.col("size") >= revisit_bytes).groupBy("sha256", "sha1", "size").agg(F.max("page_id").alias("owner"))
    joined = facts.join(owners, ["sha256", "sha1", "size"], "left")
    revisit = F.col("owner").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("owner"))
    typed = joined.withColumn("record_type", F.when(revisit, "revisit").otherwise("response")).withColumn("refers_to", F.when(revisit, F.col("owner")))
    typed.select("page_id", "sha256", header(date).alias("header")).write.parquet(f"{path}/headers")
    first = rows.withColumn("sha256", F.sha2("payload", 256)).groupBy("sha256").agg(F.first("payload").alias("payload"))
    first.write.parquet(f"{path}/payloads")


def field(name: str) -> Column:
    """A header field's value, '' where it is absent."""
    return F.regexp_extract("header", rf"(?m)^{name}: ([^\r\n]*)", 1)


def read_archive(spark: SparkSession, path: str) -> DataFrame:
    """Every original record: ``page_id, url, record_type, refers_to, payload_bytes, payload_digest, header, payload``.

    A revisit record gets the payload it refers to. Each stored payload is verified against the digest that it is stored
    under before it is joined, and the header's SHA-1 against the payload after; a mismatch raises an error.
    """
    headers, payloads = spark.read.parquet(f"{path}/headers"), spark.read.parquet(f"{path}/payloads")
    sound = payloads.select(
        "sha256",
        F.when(F.sha2("payload", 256) == F.col("sha256"), F.col("payload")).otherwise(F.raise_error(F.concat(F.lit("payload does not match its digest "), F.col("sha256")))).alias("payload"),
        F.sha1("payload").alias("held_sha1"),
        F.length("payload").cast("long").alias("payload_bytes"),
    )
    told = field("WARC-Payload-Digest")
    kind = headers.schema["page_id"].dataType
    return headers.join(sound, "sha256", "left").select(
        id_of(field("WARC-Record-ID"), kind).alias("page_id"),
        F.nullif(field("WARC-Target-URI"), F.lit("")).alias("url"),
        field("WARC-Type").alias("record_type"),
        id_of(field("WARC-Refers-To"), kind).alias("refers_to"),
        "payload_bytes",
        F.when(told == F.concat(F.lit("sha1:"), F.col("held_sha1")), F.col("held_sha1")).otherwise(F.raise_error(F.concat(F.lit("record and payload differ: "), F.col("sha256")))).alias("payload_digest"),
        "header",
        "payload",
    )


def round_trip(pages: DataFrame, **options) -> DataFrame:
    """Writes an archive to the shared folder and reads every record back."""
    path = f"{shared_folder(pages.sparkSession).rstrip('/')}/warc-{uuid.uuid4().hex}"
    write_archive(pages, path, **options)
    return read_archive(pages.sparkSession, path)
