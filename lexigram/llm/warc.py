"""Operator 5: web archives with a two-level capture index.

Writing. Every page becomes one record in its own gzip member of a ``part-NNNNN.warc.gz`` file, a file per task. Of pages with equal
payloads of at least ``least_bytes`` the one with the largest ``page_id`` is stored as a response, the others as revisits that refer
to it. Copies are found by digest on rows without payloads: counts are added up per task before the shuffle, the owner of a payload is joined
back in ``SPREAD`` copies dealt by page, and what comes out is joined on the page, so a payload that makes up a third of all pages never meets in one task.

Index. Captures are sorted by reversed-host key (range shuffle of small rows) and written as blocks of ``block_lines`` compressed lines;
each part has a sparse directory with the first key of every block, and a top file has the first key of every part. A lookup is
two binary searches, one block and one range read.

Defined results: a null html is an empty payload; a null or odd url is indexed as it is, under the key ``-`` if null; a page without an id is written under a
record id made from its payload's digest and read back without one, and is a revisit where a page with an id has the same payload, since a null id is
less than any other, else a response; rows with the same id and payload are all responses where that id is the largest, else all revisits;
an empty table gives an archive without files and no rows. Other columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import json
import re
import zlib
from bisect import bisect_right
from collections.abc import Iterator
from urllib.parse import quote, urlsplit

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexigram.llm.shared import Store, bounded_batches, materialize, scratch, table

#: Copies of an owner's row, among which the pages with its payload are dealt.
SPREAD = 16
#: The beginning of record ids of pages without an id.
NAMELESS = "4c58474e"
DATE = "2024-01-01T00:00:00Z"
CAPTURE = "key string, page_id long, file string, offset long, length long, kind string, digest string"


def reversed_host_key(url: str | None) -> str:
    """``com,example,sub)/path?query``: lower-case host labels from the right, without user, default port and leading ``www``."""
    if url is None:
        return "-"
    try:
        parts = urlsplit(url.strip())
        host, port = parts.hostname or "", parts.port
    except ValueError:
        host = ""
    if not host:
        return quote(url.lower(), safe="/:?&=,)(;@!$*+.-_~%")
    host = re.sub(r"^www\d*\.", "", host.lower())
    usual = {"http": 80, "https": 443}.get(parts.scheme)
    where = ",".join(reversed(host.split("."))) + (f":{port}" if port and port != usual else "")
    path = quote((parts.path or "/") + (f"?{parts.query}" if parts.query else ""), safe="/:?&=,;@!$*+.-_~%()")
    return f"{where}){path.lower()}"


def record_id(page_id: int | None, digest: str = "") -> str:
    """A version-8 UUID whose free low bits are the page id, so that a reference can be resolved without a table."""
    if page_id is None:
        return f"<urn:uuid:{NAMELESS}-{digest[:4]}-8{digest[4:7]}-8{digest[7:10]}-{digest[10:22]}>"
    v = page_id & (1 << 64) - 1
    h = f"{(v >> 62) | 0x4C584752 << 16:012x}8000{(0x8 << 60) | (v & (1 << 60) - 1):016x}"
    top = (v >> 60) & 3
    h = h[:15] + str(top) + h[16:]
    return f"<urn:uuid:{h[:8]}-{h[8:12]}-{h[12:16]}-{h[16:20]}-{h[20:]}>"


def page_of(record: str) -> int | None:
    h = record.strip("<>").removeprefix("urn:uuid:").replace("-", "")
    if h.startswith(NAMELESS):
        return None
    high = int(h[:12], 16) & 3
    v = high << 62 | int(h[15], 16) << 60 | int(h[16:], 16) & (1 << 60) - 1
    return v - (1 << 64) if v >> 63 else v


def warc_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, date: str = DATE) -> bytes:
    """One record, uncompressed. A revisit keeps the HTTP header, whose Content-Length is that of the full payload."""
    sha1 = hashlib.sha1(payload)
    digest = base64.b32encode(sha1.digest()).decode()
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http + payload if refers_to is None else http
    lines = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: {record_id(page_id, sha1.hexdigest())}", f"WARC-Date: {date}"]
    if url is not None:
        lines.append(f"WARC-Target-URI: {quote(url, safe=':/?#[]@!$&()*+,;=%~')}")
    if refers_to is not None:
        lines += [f"WARC-Refers-To: {record_id(refers_to)}", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    block_digest = base64.b32encode(hashlib.sha1(block).digest()).decode()
    lines += [f"WARC-Payload-Digest: sha1:{digest}", f"WARC-Block-Digest: sha1:{block_digest}", "Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return "\r\n".join(lines).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse_record(raw: bytes) -> dict:
    """Fields of one uncompressed record; digests are verified."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    version, *lines = head.decode().split("\r\n")
    if not version.startswith("WARC/1."):
        raise ValueError("not a WARC record")
    fields = {k.lower(): v for k, v in (x.split(": ", 1) for x in lines)}
    n = int(fields["content-length"])
    block = rest[:n]
    if len(block) != n or rest[n:] != b"\r\n\r\n":
        raise ValueError("record length does not match")
    if base64.b32encode(hashlib.sha1(block).digest()).decode() != fields["warc-block-digest"].removeprefix("sha1:"):
        raise ValueError("block digest does not match")
    http, _, payload = block.partition(b"\r\n\r\n")
    digest = base64.b32decode(fields["warc-payload-digest"].removeprefix("sha1:"))
    if fields["warc-type"] == "response" and hashlib.sha1(payload).digest() != digest:
        raise ValueError("payload digest does not match")
    length = int(re.search(rb"\r\nContent-Length: (\d+)", http)[1])
    refers = fields.get("warc-refers-to")
    return {"page_id": page_of(fields["warc-record-id"]), "url": fields.get("warc-target-uri"), "record_type": fields["warc-type"], "payload": payload, "payload_bytes": length, "payload_digest": digest.hex(), "refers_to": page_of(refers) if refers else None}


def with_references(pages: DataFrame, least_bytes: int = 1000) -> DataFrame:
    """``page_id, url, html, refers_to``: the page whose record holds the payload, null if it is the page's own."""
    html = F.coalesce(F.col("html").cast("string"), F.lit(""))
    dealt = F.pmod(F.xxhash64("page_id", "digest"), F.lit(SPREAD)).cast("int")
    keyed = pages.select(F.col("page_id").cast("long").alias("page_id"), F.sha1(html).alias("digest"), F.octet_length(html).alias("n")).where(F.col("n") >= least_bytes).select("page_id", "digest").distinct()
    owners = keyed.groupBy("digest").agg(F.max("page_id").alias("owner"), F.count("*").alias("m")).where("m > 1 and owner is not null")
    spread = owners.select("digest", F.col("owner").alias("refers_to"), F.explode(F.sequence(F.lit(0), F.lit(SPREAD - 1))).alias("part"))
    revisits = keyed.withColumn("part", dealt).join(spread, ["digest", "part"]).where("page_id is null or page_id < refers_to")
    name = lambda page, digest: F.concat_ws(":", F.coalesce(F.col(page).cast("string"), F.lit("null")), F.col(digest))
    own = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), html.alias("html")).withColumn("digest", F.sha1("html"))
    return own.withColumn("name", name("page_id", "digest")).join(revisits.select(name("page_id", "digest").alias("name"), "refers_to"), "name", "left").select("page_id", "url", "html", "refers_to")


def write_archive(pages: DataFrame, uri: str | None = None, least_bytes: int = 1000, block_lines: int = 3000) -> str:
    """Write ``pages(page_id, url, html)`` and the index; returns the folder."""
    spark = pages.sparkSession
    uri = uri or scratch(spark, "warc")
    Store(uri).make()
    bounded_batches(spark)

    def records(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, pid, own, out, at = Store(uri), TaskContext.get().partitionId(), None, None, 0
        name = f"part-{pid:05d}.warc.gz"
        for b in batches:
            rows = []
            for page_id, url, html, refers in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if out is None:
                    own, out = store.private(name)
                payload = html.encode()
                deflate = zlib.compressobj(6, zlib.DEFLATED, 31)
                packed = deflate.compress(warc_record(page_id, url, payload, refers)) + deflate.flush()
                out.write(packed)
                rows.append((reversed_host_key(url), page_id, name, at, len(packed), "response" if refers is None else "revisit", hashlib.sha1(payload).hexdigest()))
                at += len(packed)
            if rows:
                kinds = [pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["key", "page_id", "file", "offset", "length", "kind", "digest"])
        if out is not None:
            out.close()
            store.publish(own, name)

    captures = materialize(with_references(pages, least_bytes).mapInArrow(records, CAPTURE), "captures")
    write_index(captures, uri, block_lines)
    return uri


def write_index(captures: DataFrame, uri: str, block_lines: int = 3000) -> None:
    """Sort captures by key into compressed blocks with a directory per part and one line per part at the top."""

    def blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, pid, directory, at, n = Store(uri), TaskContext.get().partitionId(), [], 0, 0
        name, own, out, lines = f"index-{pid:05d}", None, None, []

        def flush() -> int:
            packed = zlib.compress("".join(lines).encode())
            out.write(packed)
            directory.append([json.loads(lines[0])[0], at, len(packed), len(lines)])
            lines.clear()
            return at + len(packed)

        for b in batches:
            for row in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if out is None:
                    own, out = store.private(f"{name}.blocks")
                lines.append(json.dumps(row) + "\n")
                n += 1
                if len(lines) == block_lines:
                    at = flush()
        if out is None:
            return
        if lines:
            at = flush()
        out.close()
        store.publish(own, f"{name}.blocks")
        store.write(f"{name}.directory", [json.dumps(directory).encode()])
        yield pa.RecordBatch.from_arrays([pa.array([pid], pa.int32()), pa.array([directory[0][0]], pa.string()), pa.array([n], pa.int64())], ["part", "first", "captures"])

    order = ["key", "page_id", "file", "offset"]
    parts = captures.repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(blocks, "part int, first string, captures long").collect()  # one row per part
    top = [[p.first, p.part, p.captures] for p in sorted(parts, key=lambda p: p.part)]
    Store(uri).write("index.top", [json.dumps(top).encode()])


class CaptureIndex:
    """Lookups by url: binary search for the part, then for the block, then one block is read."""

    def __init__(self, uri: str):
        self.store = Store(uri)
        self.top = json.loads(self.store.read("index.top"))
        self.blocks_read = 0

    def directory(self, part: int) -> list:
        return json.loads(self.store.read(f"index-{part:05d}.directory"))

    def block(self, part: int, offset: int, length: int) -> list[list]:
        self.blocks_read += 1
        return [json.loads(x) for x in zlib.decompress(self.store.read(f"index-{part:05d}.blocks", offset, length)).decode().splitlines()]

    def captures(self, key: str) -> list[list]:
        """Index lines with exactly this key; keys may run over blocks and parts."""
        found: list[list] = []
        firsts = [_sortable(t[0]) for t in self.top]
        want = _sortable(key)
        start = bisect_right(firsts, want) - 1
        while start > 0 and firsts[start] == want:
            start -= 1
        for first, part, _ in self.top[max(start, 0) :]:
            if _sortable(first) > want:
                break
            directory = self.directory(part)
            keys = [_sortable(d[0]) for d in directory]
            at = bisect_right(keys, want) - 1
            while at > 0 and keys[at] == want:
                at -= 1
            for k, offset, length, _ in directory[max(at, 0) :]:
                if _sortable(k) > want:
                    break
                found += [x for x in self.block(part, offset, length) if x[0] == key]
        return found

    def fetch(self, capture: list) -> dict:
        """The record of an index line, by one range read; a revisit's payload is not followed."""
        _, _, file, offset, length, *_ = capture
        return parse_record(zlib.decompress(self.store.read(file, offset, length), 31))


def _sortable(key: str) -> bytes:
    """Spark sorts strings by their UTF-8 bytes."""
    return key.encode()


def index_entries(spark: SparkSession, uri: str) -> DataFrame:
    """All index lines as rows; a task per index part."""
    top = CaptureIndex(uri).top
    parts = spark.createDataFrame([(t[1],) for t in top], "part int").repartition(max(1, len(top)))

    def lines(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = CaptureIndex(uri)
        for b in batches:
            for part in b.column(0).to_pylist():
                for _, offset, length, _ in index.directory(part):
                    cols = list(zip(*index.block(part, offset, length), strict=True))
                    kinds = [pa.string(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], ["key", "page_id", "file", "offset", "length", "kind", "digest"])

    return parts.mapInArrow(lines, CAPTURE)


def read_archive(spark: SparkSession, uri: str, with_payload: bool = False) -> DataFrame:
    """Every record, through the index: entries are dealt by file and read in the order of their offsets, range by range."""
    schema = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string" + ", payload binary" * with_payload
    bounded_batches(spark)

    def fetch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = CaptureIndex(uri)
        for b in batches:
            got = [index.fetch(x) for x in zip(*(c.to_pylist() for c in b.columns), strict=True)]
            kinds = {"page_id": pa.int64(), "payload_bytes": pa.int64(), "payload_digest": pa.string(), "record_type": pa.string(), "refers_to": pa.int64(), "url": pa.string()} | ({"payload": pa.binary()} if with_payload else {})
            yield pa.RecordBatch.from_arrays([pa.array([g[k] for g in got], t) for k, t in kinds.items()], list(kinds))

    return index_entries(spark, uri).repartition("file").sortWithinPartitions("file", "offset").mapInArrow(fetch, schema)


def op5_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Write all ``pages`` as web archives with a capture index and report what is read back."""
    uri = write_archive(table(spark, sf_dir, "pages"))
    return read_archive(spark, uri).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")
