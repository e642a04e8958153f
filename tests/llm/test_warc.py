import gzip

import pytest
from pyspark.sql import functions as F
from retract.llm import warc as X


def raw(kind, uri, body, extra=""):
    b = body.encode()
    return f"WARC/1.0\r\nWARC-Type: {kind}\r\nWARC-Target-URI: {uri}\r\n{extra}Content-Length: {len(b)}\r\n\r\n".encode() + b + b"\r\n\r\n"


@pytest.mark.parametrize("packed", [True, False])
@pytest.mark.parametrize("most", [64, 700, 1 << 20])
def test_ranges_give_every_record_once(tmp_path, packed, most):
    bodies = ["x" * n + " WARC/1.0\r\nfake: header\r\n\r\n é" * (n % 3) for n in (0, 1, 50, 900, 3, 0, 70_000, 12)]
    parts = [raw("resource", f"u{i}", b) for i, b in enumerate(bodies)]
    (tmp_path / ("a.warc.gz" if packed else "a.warc")).write_bytes(b"".join(gzip.compress(p) if packed else p for p in parts))
    reader = X.WarcReader({"path": str(tmp_path), "maxpartitionbytes": most})
    got = [(r["target_uri"], r["payload"]) for p in reader.partitions() for r in X.records(p, [], True)]
    assert got == [(f"u{i}", b) for i, b in enumerate(bodies)]


def test_round_trip_and_defined_cases(spark, tmp_path):
    rows = [(1, "http://a/1", "<p>é\r\n\r\nx</p>"), (2, None, "b"), (3, "http://a/3\r\nEvil: 1", None), (4, "http://a/4", ""), (1, "http://a/1", "<p>é\r\n\r\nx</p>"), (None, "u", "y" * 300_000)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").withColumn("record_type", F.lit("z"))
    X.archive(pages, str(tmp_path / "w"))
    got = sorted(((r.page_id, r.url, r.html) for r in X.pages(spark, str(tmp_path / "w")).collect()), key=str)
    want = [(i, u and " ".join(u.splitlines()), h or "") for i, u, h in rows]
    assert got == sorted(want, key=str)
    X.archive(pages.limit(0), str(tmp_path / "none"))
    assert X.pages(spark, str(tmp_path / "none")).count() == 0
    (tmp_path / "void").mkdir()
    assert spark.read.format("warc").load(str(tmp_path / "void")).count() == 0


def test_predicates_reach_the_reader(spark, tmp_path):
    X.register(spark)
    (tmp_path / "a.warc").write_bytes(raw("response", "http://x/1", "one") + raw("request", "http://x/2", "two") + raw("response", "http://y/3", "three", "X-Field-Lang: en\r\n"))
    df = spark.read.format("warc").load(str(tmp_path))
    some = df.where("record_type = 'response' AND target_uri LIKE 'http://y%' AND content_length > 3")
    assert [(r.payload, r.fields) for r in some.collect()] == [("three", {"lang": "en"})]
    reader = X.WarcReader({"path": str(tmp_path)})
    left = list(reader.pushFilters([X.EqualTo(("record_type",), "response"), X.EqualTo(("payload",), "one"), X.In(("target_uri",), ("http://x/1",))]))
    assert [f.attribute for f in left] == [("payload",)] and len(reader.tests) == 2
    assert [r["payload"] for p in reader.partitions() for r in X.records(p, reader.tests, True)] == ["one"]
    bare = spark.read.format("warc").option("payload", "false").load(str(tmp_path))
    assert bare.where("payload IS NOT NULL").count() == 0 and bare.count() == 3


def test_broken_records(tmp_path):
    whole = raw("resource", "u1", "first")
    (tmp_path / "a.warc").write_bytes(whole + raw("resource", "u2", "second")[:-8])
    (tmp_path / "b.warc.gz").write_bytes(gzip.compress(whole) + gzip.compress(raw("resource", "u3", "z" * 5000))[:-30])
    reader = X.WarcReader({"path": str(tmp_path)})
    got = [(r["target_uri"], r["payload"]) for p in reader.partitions() for r in X.records(p, [], True)]
    assert ("u1", "first") in got and ("u2", None) in got


def raw_record(uri, body, kind="resource"):
    return f"WARC/1.0\r\nWARC-Type: {kind}\r\nWARC-Target-URI: {uri}\r\nContent-Length: {len(body)}\r\n\r\n".encode() + body + b"\r\n\r\n"


def test_members_of_many_records_and_a_single_stream(spark, tmp_path):
    five = [raw_record(f"u{k}", b"x" * (k * 50_000), "response" if k % 2 else "resource") for k in range(5)]
    (tmp_path / "many.warc.gz").write_bytes(gzip.compress(b"".join(five)) + gzip.compress(five[0]) + gzip.compress(five[1] + five[2]))
    X.register(spark)
    read = spark.read.format("warc").option("path", str(tmp_path)).option("maxPartitionBytes", 300)
    want = [(f"u{k}", k * 50_000) for k in (0, 1, 2, 3, 4, 0, 1, 2)]
    assert sorted((r.target_uri, len(r.payload)) for r in read.load().collect()) == sorted(want)
    assert sorted(r.target_uri for r in read.load().where("record_type = 'response'").collect()) == ["u1", "u1", "u3"]
    assert read.option("payload", "false").load().where("payload IS NULL").count() == 8


def test_payloads_that_look_like_records(spark, tmp_path):
    inner = raw_record("fake", b"inner") * 40
    rows = [raw_record("u0", b"a"), raw_record("u1", b"text\r\n\r\nWARC/1.0\r\nWARC-Type: resource\r\n\r\nmore"), raw_record("u2", b"\r\n\r\n" + inner), raw_record("u3", b"")]
    (tmp_path / "plain.warc").write_bytes(b"".join(rows))
    X.register(spark)
    for most in (300, 1000, 1 << 27):
        got = spark.read.format("warc").option("path", str(tmp_path)).option("maxPartitionBytes", most).load()
        assert sorted(r.target_uri for r in got.collect()) == ["u0", "u1", "u2", "u3"]


def test_long_payload_ties_and_clashing_names(spark, tmp_path):
    X.register(spark)
    long = "p" * 3_000_000
    rows = spark.createDataFrame([("resource", "u", long, "x", "y")] * 2, "record_type string, target_uri string, payload string, file string, at string")
    X.archive(rows.select(F.lit(1).alias("page_id"), F.col("target_uri").alias("url"), F.col("payload").alias("html"), "file", "at"), str(tmp_path / "w"))
    assert [(r.payload == long) for r in spark.read.format("warc").load(str(tmp_path / "w")).where("record_type = 'response'").collect()] == [True, True]
