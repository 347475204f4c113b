import collections
import math
import random
import zlib

import numpy as np
import pytest

import corpus_pipeline
from lexigram.llm import hash_files, packing, ppm
from lexigram.llm.shared import scratch
from tests.conftest import SF


def texts_of(n, seed):
    rng = random.Random(seed)
    parts = ["th", "er", "on", "an", "re", "He", "in", "é"]
    return [" ".join("".join(rng.choice(parts) for _ in range(rng.randint(1, 4))) for _ in range(rng.randint(0, 40))) for _ in range(n)]


@pytest.mark.parametrize("order", [0, 2, 5])
def test_tables_equal_the_trie(spark, order):
    train, test = texts_of(60, 1), [*texts_of(20, 2), "", "zz qq Ünseen \t bytes \x00\x01", "the the the " * 500]
    model = ppm.fit_ppm(spark.createDataFrame(list(enumerate(train)), "doc_id long, text string"), order)
    rows = {r.doc_id: r for r in ppm.score_ppm(spark.createDataFrame(list(enumerate(test)), "doc_id long, text string"), model).collect()}
    trie = ppm.ByteTrie(order)
    counts = collections.Counter()
    for t in train:
        trie.train(ppm.normalized(t))
        counts.update(t.encode().lower().split())
        counts["end"] += 1
    total, distinct = sum(counts.values()), len(counts)
    for i, t in enumerate(test):
        tokens = [*t.encode().lower().split(), "end"]
        assert rows[i].score == pytest.approx(trie.score(ppm.normalized(t), adapt=False), abs=1e-7)
        assert rows[i].base_score == pytest.approx(sum(math.log10((counts[w] + 1) / (total + distinct + 1)) for w in tokens), abs=1e-7)
        assert (rows[i].n_tokens, rows[i].n_known, rows[i].train_tokens) == (len(tokens), sum(counts[w] > 0 for w in tokens), total)


def test_probabilities_sum_to_one():
    trie = ppm.ByteTrie(3)
    for t in texts_of(10, 3):
        trie.train(ppm.normalized(t))
    for context in (b"\n\n\n", b"the", b"zzz", b"n r"):
        assert sum(10 ** trie.cost(context, s) for s in range(256)) == pytest.approx(1.0)
    assert sum(10 ** ppm.ByteTrie(2).cost(b"ab", s) for s in range(256)) == pytest.approx(1.0)


def test_odd_rows_and_adaptive(spark):
    docs = spark.createDataFrame([(1, None, 0.1), (2, "", 0.1), (2, "", 0.1), (None, "x", 0.1), (3, "ab " * 400, 0.1)], "doc_id long, text string, score double")
    model = ppm.fit_ppm(docs.limit(0))
    rows = ppm.score_ppm(docs, model).collect()
    assert len(rows) == 5 and rows[0].score == pytest.approx(-math.log10(256)) and rows[0].n_known == 0 and rows[0].train_tokens == 0
    assert ppm.score_ppm(docs.limit(0), model).count() == 0
    adaptive = {r.doc_id: r.score for r in ppm.score_adaptive(docs, 3).collect()}
    assert adaptive[3] > 1201 * -math.log10(256) * 0.2 and adaptive[1] == pytest.approx(-math.log10(256))
    primed = {r.doc_id: r.score for r in ppm.score_adaptive(docs, 3, ["ab ab ab"]).collect()}
    assert primed[3] > adaptive[3]


def test_hash_maps(spark, monkeypatch):
    monkeypatch.setattr(hash_files, "SHARD_KEYS", 300)
    keys = np.unique(np.random.default_rng(0).integers(1, 1 << 62, 1000))
    at = hash_files.write_map(spark.createDataFrame([(int(k), float(i), float(-i)) for i, k in enumerate(keys)], "key long, a double, b double"), scratch(spark, "map"), ["a", "b"])
    m = hash_files.HashMap(at)
    assert len(m.shards) == 4
    found, (a, b) = m.lookup(np.concatenate([keys, keys[:50] + 1]).astype(np.uint64))
    assert found[:1000].all() and found[1000:].sum() == np.isin(keys[:50] + 1, keys).sum()
    assert (a[:1000] == np.arange(1000)).all() and (b[:1000] == -np.arange(1000)).all()


def test_held_out_texts_are_better_than_uniform(spark):
    out = ppm.op9_ppm_scores(spark, SF).collect()
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert len(out) == docs.count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 7 == 2) for r in out)
    size = sum(len(ppm.normalized(r.text or "")) for r in docs.collect())
    assert sum(r.score for r in out) > -0.5 * size * math.log10(256)


def test_pipeline(spark, tmp_path):
    documents = spark.read.parquet(f"{SF}/documents.parquet")
    docs, seen = documents, {}
    for name, stage in corpus_pipeline.STAGES:
        at = str(tmp_path / name)
        stage(spark, docs, SF).write.parquet(at)
        docs = spark.read.parquet(at)
        seen[name] = docs
        if name != "packing":
            assert docs.columns == documents.columns and docs.dtypes == documents.dtypes
    assert seen["toxicity"].count() <= documents.count()
    assert seen["near_duplicates"].count() == seen["pseudonyms"].count() < documents.count()
    ids = seen["source_mixing"].groupBy("doc_id").count().collect()
    assert all(r["count"] <= 3 for r in ids)
    fill = seen["packing"].groupBy("sequence_id").agg({"length": "sum"}).collect()
    assert max(r[1] for r in fill) <= 4096
    total = seen["packing"].agg({"length": "sum"}).first()[0]
    assert len(fill) <= -(-total // 4096) + 1
    assert packing.pack_stage(spark, seen["source_mixing"].limit(0), SF).count() == 0


def test_pipeline_on_odd_rows(spark):
    schema = spark.read.parquet(f"{SF}/documents.parquet").schema
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, "word " * 30000, "en", "a", 150000), (3, "word " * 30000, "en", "a", 150000), (4, "a@b.example.com and text", "en", None, 24)]
    for table_ in (rows, []):
        docs = spark.createDataFrame(table_, schema)
        for _, stage in corpus_pipeline.STAGES:
            docs = stage(spark, docs, SF)
        assert (docs.count() > 0) == bool(table_)
