"""The crawl archive source, bottleneck histograms by distance and the SQL of tree queries."""

import gzip
import io

import pytest
from test_additions import SMALL, by_sql

from hostgraph.plans import registry
from hostgraph.sources import archive


def record(kind, payload, uri=None, length=None):
    head = f"WARC/1.1\r\nWARC-Type: {kind}\r\n" + (f"warc-target-uri: {uri}\r\n" if uri else "") + f"Content-Length: {len(payload) if length is None else length}\r\n\r\n"
    return head.encode() + payload + b"\r\n\r\n"


def test_archives_are_read_record_by_record(spark, tmp_path):
    bodies = [b"", b"WARC/1.1\r\nnot a record\r\n\r\n", bytes(range(256)) * 9000, "é".encode()]
    made = [record("warcinfo", b"x"), *(record("response", b, f"http://h/{k}") for k, b in enumerate(bodies))]
    (tmp_path / "in").mkdir()
    (tmp_path / "a.warc").write_bytes(b"".join(made))
    (tmp_path / "in/b.warc.gz").write_bytes(b"".join(gzip.compress(m) for m in made))
    (tmp_path / "c.warc").write_bytes(b"")
    (tmp_path / "other.txt").write_bytes(b"no archive")
    wanted = [("warcinfo", None, b"x"), *(("response", f"http://h/{k}", b) for k, b in enumerate(bodies))]
    for path in (str(tmp_path), f"file://{tmp_path}"):
        got = archive.read_archives(spark, path).collect()
        files = {r.file for r in got}
        assert len(files) == 2
        for file in files:
            assert [(r.record_type, r.target_uri, bytes(r.payload)) for r in sorted(got, key=lambda r: r.place) if r.file == file] == wanted
    only = archive.read_archives(spark, str(tmp_path), "response").collect()
    assert sorted((r.place, bytes(r.payload)) for r in only) == sorted([(k + 1, b) for k, b in enumerate(bodies)] * 2)
    assert archive.read_archives(spark, str(tmp_path), "request").count() == 0
    (tmp_path / "none").mkdir()
    assert archive.read_archives(spark, str(tmp_path / "none")).count() == 0


@pytest.mark.parametrize("broken", [record("response", b"abc", length=9)[:-6], b"garbage\r\n", b"WARC/1.0\r\nWARC-Type: x\r\n\r\n"])
@pytest.mark.parametrize("kind", [None, "request"])
def test_broken_archives_are_refused(broken, kind):
    with pytest.raises(ValueError, match="record"):
        list(archive.records(io.BytesIO(broken), kind))


@pytest.mark.parametrize("name", ["bottleneck_by_distance", "information_gain", "tree_expr", "convergence_trace"])
def test_queries_equal_their_sql(spark, name):
    got = registry.queries()[name](spark, SMALL)
    assert sorted(str([r[c] for c in sorted(got.columns)]) for r in got.collect()) == by_sql(name)
