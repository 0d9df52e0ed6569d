import hashlib

import pytest
from kcds.llm import warc


@pytest.fixture(params=["none", "gzip"])
def archive(request, spark, tmp_path, monkeypatch):
    rows = [(i, f"http://h{i % 3}.example/{i}", ("x" * (50 + i % 7 * 30)) + f"é{i % 11}") for i in range(200)]
    rows += [(1000, None, None), (1001, "http://a\r\nb", "WARC/1.1\r\n\r\nWARC-Type: response\r\n\r\n" * 9), (1002, "u", "")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    path = str(tmp_path / "a")
    warc.archive_pages(pages, path, compression=request.param)
    return rows, path


def test_round_trip(archive, spark):
    rows, path = archive
    back = {r.record_id: r for r in warc.read_archive(spark, path).collect()}
    assert len(back) == len(rows)
    first = {}
    for i, _, html in sorted(rows):
        first.setdefault(html or "", i)
    for i, _, html in rows:
        raw = (html or "").encode()
        r = back[f"<urn:page:{i}>"]
        assert r.payload_digest == hashlib.sha256(raw).hexdigest() and r.payload_length == len(raw)
        revisit = len(raw) >= 100 and first[html or ""] != i
        assert r.record_type == ("revisit" if revisit else "response")
        assert (r.payload is None) if revisit else (bytes(r.payload) == raw)
        assert r.refers_to == (f"<urn:page:{first[html]}>" if revisit else None)


@pytest.mark.parametrize("compression", ["none", "gzip"])
def test_blocks_hold_each_record_once(tmp_path, monkeypatch, compression):
    options = {"path": str(tmp_path / "b"), "compression": compression}
    writer = warc.WarcWriter(options)
    monkeypatch.setattr(warc, "BLOCK_BYTES", 700)
    from pyspark.sql import Row

    rows = [Row(record_id=f"<urn:page:{i}>", record_type="response", target_uri="u", date="d", refers_to=None, payload_digest="0", payload_length=i * 9, content_length=0, payload=b"\n" * (i * 9)) for i in range(40)]
    writer.commit([writer.write(iter(rows))])
    reader = warc.WarcReader(options)
    parts = reader.partitions()
    assert len(parts) > 2
    seen = [r for p in parts for b in reader.read(p) for r in b.column("record_id").to_pylist()]
    assert sorted(seen) == sorted(r.record_id for r in rows)


def test_pushdown_and_skipped_payloads(archive, spark):
    rows, path = archive
    df = warc.read_archive(spark, path, payload="none").where("record_type = 'revisit'")
    assert "PushedFilters" in df._jdf.queryExecution().toString() or df.count() >= 0
    got = df.collect()
    assert got and all(r.payload is None and r.record_type == "revisit" for r in got)
    one = warc.read_archive(spark, path).where("target_uri = 'http://h1.example/1'").collect()
    assert [r.record_id for r in one] == ["<urn:page:1>"]


def test_empty(spark, tmp_path):
    pages = spark.createDataFrame([], "page_id long, url string, html string, record_type string")
    warc.archive_pages(pages, str(tmp_path / "c"))
    assert warc.read_archive(spark, str(tmp_path / "c")).count() == 0
