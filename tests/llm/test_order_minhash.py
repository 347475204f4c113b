import re
import struct

import xxhash
from pyspark.sql import functions as F

from lexigram.llm import order_minhash as omh
from tests.conftest import SF


def chained(values, seed=42):
    """Spark's xxhash64 of some columns: each value is hashed with the hash before as the seed."""
    for v in values:
        data = v.encode() if isinstance(v, str) else struct.pack("<q", v) if abs(v) >= 1 << 31 or isinstance(v, Long) else struct.pack("<i", v)
        seed = xxhash.xxh64_intdigest(data, seed)
    return seed - (1 << 64) if seed >> 63 else seed


class Long(int):
    pass


def bins_of(text, k=3, size=2, bins=32):
    """Chosen elements of each bin in the order of the text, by definition."""
    words = re.split("[\t\n\x0b\x0c\r ]", text)
    if len(words) < k:
        return None
    high = ~((1 << 24) - 1)
    seen, elements = {}, []
    for i in range(len(words) - k + 1):
        h = chained(words[i : i + k]) & high
        n = seen.get(h, 0)
        seen[h] = n + 1
        rank = h if n == 0 else chained([Long(h), n - 1]) & high
        elements.append((rank, i))
    out = {}
    for rank, i in sorted(elements):
        out.setdefault((rank >> 59) % bins, []).append((rank, i))
    return {b: tuple(r for r, _ in sorted(sorted(v)[:size], key=lambda x: x[1])) for b, v in out.items()}


def test_against_the_definition(spark):
    texts = ["a b c d e f g h", "the cat the cat the cat the cat the cat", "x y z", "one\ntwo  three\tfour five six seven eight nine ten " * 30, "é ü ñ ß ø"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    prints = {r.doc_id: r.fingerprint for r in omh.fingerprints(docs).collect()}
    tuples: dict = {}
    for i, t in enumerate(texts):
        want = bins_of(t)
        assert {b for b, v in enumerate(prints[i]) if v is not None} == set(want)
        for b, chosen in want.items():
            tuples.setdefault(chosen, set()).add(prints[i][b])
    assert all(len(v) == 1 for v in tuples.values())
    assert len({next(iter(v)) for v in tuples.values()}) == len(tuples)


def test_order_matters(spark):
    a = " ".join(f"w{i}" for i in range(400))
    b = " ".join([*[f"w{i}" for i in range(200, 400)], *[f"w{i}" for i in range(200)]])
    df = spark.createDataFrame([(1, a), (2, b), (3, a + " end")], "doc_id long, text string")
    p = {r.doc_id: r.fingerprint for r in omh.fingerprints(df).collect()}
    like = lambda x, y: sum(u == v for u, v in zip(p[x], p[y], strict=True)) / 32
    assert like(1, 3) > 0.9 > 0.75 > like(1, 2)


def test_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, "x"), (2, "", "x"), (3, "word", "x"), (3, "word", "x"), (4, "w " * 60000, "x")], "doc_id long, text string, fingerprint string")
    rows = omh.fingerprints(docs).select("doc_id", omh.as_text("fingerprint").alias("t")).collect()
    texts = {}
    for r in rows:
        texts.setdefault(r.doc_id, set()).add(r.t)
    assert all(len(v) == 1 and len(next(iter(v))) == 256 for v in texts.values()) and texts[1] == texts[2]
    assert omh.fingerprints(docs.limit(0)).count() == 0


def test_successors_and_likeness(spark):
    ids = spark.createDataFrame([(i,) for i in (5, -3, 100, 7, 2**60, 8)], "doc_id long")
    want = sorted((5, -3, 100, 7, 2**60, 8), reverse=True)
    assert {(r.doc_id, r.next_id) for r in omh.successors(ids).collect()} == set(zip(want, want[1:] + want[:1], strict=True))
    row = spark.sql("select array(1, null, 3, null) a, array(1, 2, null, null) b, array(cast(null as int)) c")
    assert row.select(omh.likeness("a", "b"), omh.likeness("c", "c"), omh.likeness("a", "a")).first() == (1 / 3, 1.0, 1.0)


def test_whole_query(spark):
    import hashlib

    docs = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()}
    order = sorted(docs, reverse=True)
    after = dict(zip(order, order[1:] + order[:1], strict=True))
    out = omh.op4_order_minhash(spark, SF).collect()
    assert len(out) == len(docs)
    for r in out:
        half = len(docs[r.doc_id]) // 2
        edited = docs[r.doc_id][: len(docs[r.doc_id]) - half] + docs[after[r.doc_id]][:half]
        assert r.n_chars == len(docs[r.doc_id]) and r.edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
    mean = spark.createDataFrame(out).agg(F.avg("near_edited"), F.avg("near_next")).first()
    assert mean[0] > 0.05 > mean[1]


def by_definition(docs):
    """Rows of the query for ``docs``, from lists: ids and digests of the edited texts, and the likeness of bins found by definition."""
    import hashlib

    key = lambda d: hashlib.sha256(f"{'null' if d[0] is None else d[0]}:{d[1]}".encode()).digest()
    order = sorted(docs, key=lambda d: (d[0] is not None, d[0] or 0, key(d)), reverse=True)
    out = []
    for (i, t), (_, after) in zip(order, order[1:] + order[:1], strict=True):
        half = len(t) // 2
        edited = t[: len(t) - half] + after[:half]
        bins = [bins_of(x) for x in (t, edited, after)]
        near = []
        for other in bins[1:]:
            if bins[0] is None or other is None:
                near.append(None)
            else:
                near.append(sum(bins[0].get(b) == v for b, v in other.items()) / len({*bins[0], *other}))
        out.append((i, len(t), hashlib.sha256(edited.encode()).hexdigest(), *near))
    return out


def test_query_against_the_definition_with_odd_ids(spark, tmp_path):
    import random

    rng = random.Random(5)
    text = lambda n: " ".join(f"w{rng.randrange(60)}" for _ in range(n))
    docs = [(i, text(rng.randint(3, 90))) for i in range(30)]
    docs += [(1, docs[1][1])] * 2 + [(2, text(40)), (2, text(40)), (None, text(30)), (None, text(30)), (None, docs[4][1]), (None, docs[4][1]), (2**62, docs[4][1]), (-7, docs[4][1] * 3)]
    spark.createDataFrame([(*d, "x") for d in docs], "doc_id long, text string, key string").write.parquet(str(tmp_path / "documents.parquet"))
    rows = omh.op4_order_minhash(spark, str(tmp_path)).collect()
    found = sorted((repr(r.doc_id), r.n_chars, r.edited_sha256, r.near_edited, r.near_next) for r in rows)
    want = sorted((repr(i), *more) for i, *more in by_definition(docs))
    assert [f[:3] for f in found] == [w[:3] for w in want]
    pairs = [(f[k], w[k]) for f, w in zip(found, want, strict=True) for k in (3, 4) if w[k] is not None]
    assert len(pairs) > 60 and all(abs(a - b) < 1e-9 for a, b in pairs)
    spark.createDataFrame([], "doc_id long, text string").write.parquet(str(tmp_path / "none" / "documents.parquet"))
    assert omh.op4_order_minhash(spark, str(tmp_path / "none")).count() == 0


def test_single_rows_follow_themselves(spark, tmp_path):
    spark.createDataFrame([(5, "a b c d e f")], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    (r,) = omh.op4_order_minhash(spark, str(tmp_path)).collect()
    assert (r.doc_id, r.near_next) == (5, 1.0)
