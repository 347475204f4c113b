import re

import pytest
from pyspark.sql import functions as F

from lexigram.llm import mixing
from tests.conftest import SF


def brute_targets(sizes, weights, cap):
    given, open_, rest = {}, set(sizes), float(sum(sizes.values()))
    while open_:
        level = rest / sum(weights[s] for s in open_)
        over = [s for s in open_ if level * weights[s] > cap * sizes[s] + 1e-9]
        if not over:
            return given | {s: level * weights[s] for s in open_}
        for s in over:
            given[s] = cap * sizes[s]
            rest -= given[s]
            open_.discard(s)
    return given


def by_source(out):
    return {r.source: r for r in out.groupBy("source").agg(F.first("target").alias("target"), F.sum(F.col("copies") * F.col("size")).alias("taken"), F.first("source_size").alias("size")).collect()}


def test_given_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = mixing.mix(docs).cache()
    rows = by_source(out)
    names = sorted(rows)
    want = brute_targets({s: rows[s].size for s in names}, {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}, 3)
    for s in names:
        assert rows[s].target == pytest.approx(want[s], rel=1e-9)
        assert abs(rows[s].taken - want[s]) <= 0.05 * want[s] + 60
    assert out.where("copies > 3 or copies < 0").count() == 0
    texts = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    assert all(r.size == len(re.findall(r"[^\x20\x09-\x0D]+", texts[r.doc_id])) for r in out.collect())
    again = {(r.doc_id, r.copies) for r in mixing.mix(docs.repartition(7)).collect()}
    assert again == {(r.doc_id, r.copies) for r in out.collect()}


def test_multipliers_meet_the_targets(spark):
    sizes = spark.createDataFrame([("a", x, 3) for x in range(1, 60)] + [("b", 5, 10), ("c", 9, 4)], "source string, size long, n long")
    totals = {"a": 3 * sum(range(1, 60)), "b": 50, "c": 36}
    aimed = {"a": 0.3 * totals["a"], "b": 3.0 * totals["b"], "c": 1.7 * totals["c"]}
    sources = spark.createDataFrame([(s, totals[s], {"a": 177, "b": 10, "c": 4}[s], {"a": 1, "b": 5, "c": 9}[s], aimed[s]) for s in aimed], "source string, source_size long, n_docs long, least_size long, target double")
    solved = mixing.solve_multipliers(sizes, sources)
    rate = mixing.tilt(F.col("multiplier"), F.col("size") / F.col("mean"), 3.0)
    got = {r.source: r.g for r in sizes.join(solved, "source").groupBy("source").agg(F.sum(F.col("n") * F.col("size") * rate).alias("g")).collect()}
    assert all(got[s] == pytest.approx(aimed[s], rel=1e-5) for s in aimed)


def test_odd_rows(spark):
    schema = "doc_id long, text string, source string, size long, copies int, target double"
    rows = [(1, None, None, 5, 5, 5.0), (2, "", "a", 5, 5, 5.0), (3, "one two", "a", 1, 1, 1.0), (3, "one two", "a", 1, 1, 1.0), (4, "x " * 40000, "b", 1, 1, 1.0), (None, "y", None, 1, 1, 1.0), (6, " \t ", "only blank", 0, 0, 0.0)]
    docs = spark.createDataFrame(rows, schema)
    out = mixing.mix(docs).collect()
    assert len(out) == len(rows) and {r.source for r in out} == {None, "a", "b", "only blank"}
    assert all(0 <= r.copies <= 3 for r in out)
    assert mixing.mix(docs.limit(0)).count() == 0
    taken = mixing.take_copies(spark, docs, SF)
    assert taken.columns == docs.columns and taken.count() == sum(r.copies for r in out)
    named = mixing.mix(docs, mixing.mapped_weights({"a": 0.0, "b": 2.0})).collect()
    assert {r.target for r in named if r.source == "a"} == {0.0}


def test_many_rows_alike_and_without_ids(spark):
    text = "one two three"
    rows = [(7, text, "a")] * 20_000 + [(None, f"w {i % 50} x", "a") for i in range(5000)] + [(i, "x " * (i % 40), "b") for i in range(500)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    out = mixing.mix(docs).cache()
    assert out.count() == len(rows) and out.where("copies < 0 or copies > 3").count() == 0
    for r in by_source(out).values():
        assert abs(r.taken - r.target) <= 0.01 * r.target + 120
    one = [r.copies for r in out.where("doc_id = 7 and source = 'a'").collect()]
    assert max(one) - min(one) <= 1
    taken = mixing.take_copies(spark, docs, SF)
    assert taken.columns == docs.columns
    counted = {(r.doc_id, r.source): r.n for r in taken.groupBy("doc_id", "source").agg(F.count("*").alias("n")).collect()}
    want = {(r.doc_id, r.source): r.n for r in out.groupBy("doc_id", "source").agg(F.sum("copies").alias("n")).collect() if r.n}
    assert counted == want
