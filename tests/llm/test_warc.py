import hashlib
import zlib

import pytest
from pyspark.sql import functions as F

from lexigram.llm import warc
from lexigram.llm.shared import Store

SCHEMA = "page_id long, url string, html string, digest string, refers_to long"
BIG = "<p>" + "same " * 400 + "</p>"
PAGES = [
    (1, "http://www.Example.com:80/a?b=1", BIG, "x", 0), (9, "https://example.org/ü ü", BIG, "x", 0), (4, None, BIG, "x", 0), (5, "http://a.b.c/", "tiny", None, None), (6, "http://a.b.c/", "tiny", None, None),
    (7, "http://[bad", "", None, None), (8, "", None, None, None), (10, "http://a.b.c/", "é" * 500, None, None), (11, "http://a.b.c/z", "é" * 500, None, None), (12, "http://a.b.c/z\r\nX: y", "é" * 499, None, None), (13, "http://b.c/", "z" * 300_000, None, None),
    (-(2**62), "http://neg.example/", "v" * 1000, None, None),
]


def test_round_trip(spark):
    uri = warc.write_archive(spark.createDataFrame(PAGES, SCHEMA), block_lines=2)
    rows = {r.page_id: r for r in warc.read_archive(spark, uri, with_payload=True).collect()}
    assert len(rows) == len(PAGES)
    for page_id, url, html, *_ in PAGES:
        r, payload = rows[page_id], (html or "").encode()
        twins = [p[0] for p in PAGES if (p[2] or "").encode() == payload]
        owner = max(twins)
        revisit = len(payload) >= 1000 and page_id != owner
        assert (r.payload_bytes, r.payload_digest) == (len(payload), hashlib.sha1(payload).hexdigest())
        assert (r.record_type, r.refers_to) == (("revisit", owner) if revisit else ("response", None))
        assert r.payload == (b"" if revisit else payload)


def test_lookups_read_one_block(spark):
    pages = [(i, f"http://host{i % 50}.example/{i:04d}", "x", None, None) for i in range(600)]
    uri = warc.write_archive(spark.createDataFrame(pages, SCHEMA).repartition(5), block_lines=16)
    index = warc.CaptureIndex(uri)
    for i in (0, 17, 333, 599):
        before = index.blocks_read
        (capture,) = index.captures(warc.reversed_host_key(pages[i][1]))
        assert index.fetch(capture)["page_id"] == i and index.blocks_read - before <= 2
    assert index.captures("com,nowhere)/") == []
    same = [(i, "http://one.example/", "x", None, None) for i in range(100)]
    index = warc.CaptureIndex(warc.write_archive(spark.createDataFrame(same, SCHEMA), block_lines=7))
    assert len(index.captures("example,one)/")) == 100
    assert warc.index_entries(spark, uri).count() == 600


def test_keys_and_ids():
    assert warc.reversed_host_key("http://www.Example.com:80/A?b=1") == "com,example)/a?b=1"
    assert warc.reversed_host_key("https://x.org:8443/") == "org,x:8443)/"
    assert warc.reversed_host_key(None) == "-"
    for v in (0, 1, 2**63 - 1, -1, -(2**63), 123456789012345):
        assert warc.page_of(warc.record_id(v)) == v


def test_damage_is_noticed():
    raw = warc.warc_record(1, "http://a/", b"payload", None)
    assert warc.parse_record(raw)["payload"] == b"payload"
    with pytest.raises(ValueError):
        warc.parse_record(raw.replace(b"payload\r\n", b"paYload\r\n"))
    assert zlib.decompress(zlib.compress(raw)) == raw


def test_empty_and_null_ids(spark):
    none = spark.createDataFrame([], SCHEMA)
    assert warc.read_archive(spark, warc.write_archive(none)).count() == 0
    pages = [(None, "u", "h"), (None, "u", "h"), (None, None, None), (None, "v", BIG), (None, "w", BIG), (3, "u", BIG), (2, "u", BIG), (None, "u", "o" * 2000), (None, "u", "o" * 2000)]
    uri = warc.write_archive(spark.createDataFrame([(*p, None, None) for p in pages], SCHEMA))
    out = sorted(((r.page_id or 0), r.payload_bytes, r.record_type, r.refers_to or 0) for r in warc.read_archive(spark, uri).collect())
    n = len(BIG)
    assert out == sorted([(0, 1, "response", 0)] * 2 + [(0, 0, "response", 0)] + [(0, n, "revisit", 3)] * 2 + [(3, n, "response", 0), (2, n, "revisit", 3)] + [(0, 2000, "response", 0)] * 2)
    assert {c[1] for c in warc.CaptureIndex(uri).captures(warc.reversed_host_key("u"))} == {None, 2, 3}


def test_repeated_rows(spark):
    rows = [(3, "u", BIG, None, None)] * 2 + [(2, "u", BIG, None, None)] * 2
    out = warc.read_archive(spark, warc.write_archive(spark.createDataFrame(rows, SCHEMA))).groupBy("page_id", "record_type").agg(F.count("*").alias("n")).collect()
    assert {tuple(r) for r in out} == {(3, "response", 2), (2, "revisit", 2)}
    assert Store("/tmp").local("x") == "/tmp/x"
