"""Reading and writing: Parquet, CSV, JSON, ORC and text, bucketed tables, and schemas of the engine's own tables."""

from __future__ import annotations

import re
import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

#: Input, by Spark's estimate, from which shuffles keep their number of partitions, and input a partition then.
WIDE_BYTES, PART_BYTES = 64 << 20, 4 << 20

EDGES = T.StructType([T.StructField("src", T.LongType()), T.StructField("dst", T.LongType()), T.StructField("weight", T.LongType())])
LABELS = T.StructType([T.StructField("host_id", T.LongType()), T.StructField("is_spam", T.BooleanType())])
PREDICTIONS = T.StructType([T.StructField("host_id", T.LongType()), T.StructField("p", T.DoubleType()), T.StructField("fold", T.IntegerType())])


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(df: DataFrame) -> DataFrame:
    """The same rows, dealt over all cores if they come from fewer files than there are cores: a file may be one row group, which is one task. A large table has files enough and is left as it is."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if len(df.inputFiles()) < cores else df


def parts_of(df: DataFrame) -> int | None:
    """For an input of over WIDE_BYTES the partitions of its shuffles, by its size and at least the session's number: one a core, by adaptive execution or a setting for small inputs, has sorts that crowd a small heap. None: as Spark likes."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-size // PART_BYTES)) if size > WIDE_BYTES else None


def deal(df: DataFrame, parts: int | None, *keys: str) -> DataFrame:
    """Dealt by the keys into that many partitions, which stay as many; None: unchanged."""
    return df.repartition(parts, *keys) if parts else df


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: T.StructType | str | None = None, **options) -> DataFrame:
    """Any of Spark's file sources (gzip text of a raw crawl included); give a schema to spare the inference pass."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def write(df: DataFrame, path: str, kind: str = "parquet", partition_by: tuple[str, ...] = (), mode: str = "error") -> None:
    df.write.format(kind).partitionBy(*partition_by).mode(mode).save(path)


def write_edges(edges: DataFrame, name: str, buckets: int, mode: str = "overwrite") -> None:
    """A table bucketed and sorted by source: joins with node state of as many partitions never shuffle the edges again."""
    edges.write.bucketBy(buckets, "src").sortBy("src").mode(mode).saveAsTable(name)


def export_edges(edges: DataFrame, labels: DataFrame, path: str) -> None:
    """The edge list with the ends' classes as CSV, for a drawing program."""
    ends = labels.selectExpr("host_id AS src", "is_spam AS src_spam"), labels.selectExpr("host_id AS dst", "is_spam AS dst_spam")
    edges.join(ends[0], "src", "left").join(ends[1], "dst", "left").write.option("header", True).csv(path)


def shared_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``, which driver and executors share. Where it is unset, a session on one machine gets a folder of its own; a cluster is refused."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            return held.get()
        if not re.match(r"local($|\[)", spark.sparkContext.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="hostgraph-")
    return folder


def cut(df: DataFrame) -> DataFrame:
    """The same rows with their lineage cut by a reliable checkpoint in the shared folder."""
    spark = df.sparkSession
    if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
        spark.sparkContext.setCheckpointDir(shared_folder(spark))
    return df.checkpoint()
