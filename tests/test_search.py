import re

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from lexigram.functions import grams, patterns
from lexigram.operators import baselines, lexicon, measures, postings, search, updates
from lexigram.operators.search import GramIndex
from tests.conftest import SF


def words_of(spark, words, order="sorted"):
    df = spark.createDataFrame([(w, 1, 0, i) for i, w in enumerate(words)], "word string, occ long, first_doc long, first_pos int")
    return lexicon.assign_ordinals(df, lexicon.order_columns(order)).select("ord", "word", "n_bytes", "byte_off", "occ", "first_doc", "first_pos")


def patterns_of(spark, values):
    return spark.createDataFrame(list(enumerate(values)), "qid long, pattern string")


def test_grams_and_markers(spark):
    df = spark.createDataFrame([("tense",), ("a",), ("",)], "word string")
    rows = df.select(grams.of_word("word", 2, marked=False).alias("u"), grams.of_word("word", 2).alias("m"), grams.of_word("word", 4).alias("f"), grams.tagged_unigrams("word").alias("t")).collect()
    assert rows[0].u == ["te", "en", "ns", "se"] and rows[0].m == ["|t", "te", "en", "ns", "se", "e|"]
    assert rows[0].t == ["tb", "em", "nm", "sm", "ee"]
    assert rows[1].m == ["|a", "a|"] and rows[1].f == [] and rows[1].u == []
    assert rows[2].m == ["||"] and rows[2].t == []


def test_false_match_without_markers(spark):
    words = words_of(spark, ["tense", "tenth", "enter"])
    q = patterns_of(spark, ["ten*"])
    bare = postings.pairs(words, 2, marked=False)
    asked = spark.createDataFrame([(0, "te"), (0, "en")], "qid long, gram string")
    unmarked = {r.word for r in lexicon.fetch(words, asked.join(bare, "gram").groupBy("item").count().where("count = 2").select(F.col("item").alias("ord"))).collect()}
    marked = {r.word for r in lexicon.fetch(words, search.candidates(q, postings.pairs(words, 2), 2).select(F.col("item").alias("ord"))).collect()}
    assert unmarked == {"tense", "tenth", "enter"} and marked == {"tense", "tenth"}


def test_whole_words_match(spark):
    words = words_of(spark, ["fron", "frozen", "frogman", "leapfrogging"])
    assert {r.word for r in search.match(patterns_of(spark, ["fro*n"]), words, 3).collect()} == {"fron", "frozen", "frogman"}


def test_rotations(spark):
    words = words_of(spark, ["frozen"])
    assert {r.rotation for r in baselines.rotations(words).collect()} == {"frozen|", "rozen|f", "ozen|fr", "zen|fro", "en|froz", "n|froze", "|frozen"}
    pieces = patterns_of(spark, ["min*cu*e", "*abc*", "*", "full"]).select("qid", baselines.rotation_fragments().alias("f")).orderBy("qid").collect()
    assert [r.f for r in pieces[:2]] == [["cu", "e|min"], ["abc"]]


def test_classes():
    assert patterns.clauses("*ab[cd]e*", 3) == [[["abc", "bce"], ["abd", "bde"]]]
    assert patterns.clauses("*" + "[abcdefghij]" * 4 + "*", 3) == []
    assert re.match(patterns.regex("a.[bc]*\\*"), "a.cxx*") and not re.match(patterns.regex("a.[bc]*\\*"), "abcxx*")


EDGE = ["*", "", "a", "a*", "*a", "a*b*c", "**a**", "th*", "*ing", "t*e*", "a_c*", "50%*", "x.y", "back\\slash", "lit\\*", "*\\**", "é*", "zzz*", "longer*than*any*word*here"]
WORDS = ["a", "ab", "abc", "the", "thing", "tree", "a_c", "abbc", "50%", "505", "x.y", "xzy", "back\\slash", "lit*", "lite", "été", "éa", "aXbYc", "then|else", "ing"]


def brute(words, pattern):
    rx = re.compile("(?s)" + ".*".join(re.escape(p.replace("\x02", "*")) for p in pattern.replace("\\*", "\x02").split("*")))
    return {w for w in words if rx.fullmatch(w)}


@pytest.mark.parametrize("n,block,code,order,threshold", [(2, 1, "delta", "first_seen", 1), (3, 4, "uniform", "sorted", 3), (4, 2, "doubling", "sorted", None), (2, 16, "raw", "shuffled", "10%"), (3, 1, "gamma", "first_seen", 10**6)])
def test_index_equals_brute_force(spark, n, block, code, order, threshold):
    words = words_of(spark, WORDS, order)
    index = GramIndex.write(words, order, n, block, code, drop_first=order == "sorted", shards=3)
    q = patterns_of(spark, EDGE)
    found, relational = {}, {}
    for r in index.search(q, threshold).collect():
        found.setdefault(r.qid, set()).add(r.word)
    for r in search.match(q, words, n, block, 1).collect():
        relational.setdefault(r.qid, set()).add(r.word)
    for i, p in enumerate(EDGE):
        expected = brute(WORDS, p)
        assert found.get(i, set()) == expected, p
        assert relational.get(i, set()) == expected, p


def test_baselines_agree(spark):
    words, q = words_of(spark, WORDS), patterns_of(spark, [p for p in EDGE if p])
    want = {(r.qid, r.word) for r in baselines.scan(words, q).collect()}
    assert {(r.qid, r.word) for r in baselines.suffix_match(baselines.suffixes(words), q, words).collect()} == want
    assert {(r.qid, r.word) for r in baselines.signature_match(baselines.signatures(words, 2, 63), q, words, 2)[1].collect()} == want
    plain = patterns_of(spark, ["th*", "*ing", "*t*", "a*b*c", "t*e*"])
    want = {(r.qid, r.word) for r in baselines.scan(words, plain).collect()}
    assert {(r.qid, r.word) for r in baselines.rotation_match(baselines.rotations(words), plain, words).collect()} == want


def test_empty_lexicon(spark):
    words = words_of(spark, [])
    q = patterns_of(spark, ["a*"])
    assert search.match(q, words, 3).count() == 0
    assert GramIndex.write(words, "sorted", 3).search(q).count() == 0


def test_threshold_moves_work(spark):
    from lexigram.workloads import queries

    words = lexicon.build(spark.read.parquet(f"{SF}/documents.parquet")).cache()
    q = queries(spark, SF, "part").cache()
    sums = []
    for t in (1, 100, 1000):
        r = search.trace(q, words, 3, 1, t).agg(F.sum("lists_merged"), F.sum("postings_decoded"), F.sum("words_checked"), F.sum("answers")).first()
        sums.append(tuple(r))
    assert sums[0][0] >= sums[1][0] >= sums[2][0] and sums[0][1] >= sums[1][1] >= sums[2][1] and sums[0][2] <= sums[1][2] <= sums[2][2]
    assert len({s[3] for s in sums}) == 1


def test_sizes_move_with_block_order_and_code(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    total = lambda order, n, block, code: measures.index_size(lexicon.build(docs, order=order), n, block, code).first().total_bits
    assert total("first_seen", 3, 1, "uniform") > total("first_seen", 3, 16, "uniform") > total("sorted", 3, 16, "doubling")
    assert total("shuffled", 3, 1, "uniform") < total("shuffled", 3, 1, "doubling") < total("shuffled", 3, 1, "raw")
    assert total("sorted", 3, 16, "doubling") < total("sorted", 3, 16, "uniform")


def test_published_identities():
    for chars_kb, words, rotation, pointer in ((537.3, 58164, 250.0, 26.4), (7348.3, 805590, 287.5, 30.8)):
        size = int(chars_kb * 1024)
        assert round(100 * measures.rotation_pointer_bits(size) / 8 / size, 1) == rotation
        assert abs(100 * measures.pointer_array_bits(words, size) / 8 / size - pointer) < 0.1


def test_insertion_equals_rebuild(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    old = lexicon.build(docs.where("doc_id < 150"))
    grown = updates.append(old, lexicon.tokens(docs.where("doc_id >= 150")))
    whole = lexicon.build(docs)
    assert grown.select("word").exceptAll(whole.select("word")).count() == 0 and grown.count() == whole.count()
    assert grown.select("ord").distinct().count() == whole.count() and grown.agg(F.max("ord")).first()[0] == whole.count() - 1


@settings(max_examples=200, deadline=None)
@given(st.lists(st.text("abc*", max_size=6), min_size=1, max_size=3))
def test_query_plan_grams_are_necessary(values):
    for p in values:
        plan = search.QueryPlan.of(0, p, 2, False)
        for w in ("abc", "a", "cab", "bbca", "abcabc"):
            if plan.matcher.match(w):
                marked = f"|{w}|"
                assert all(g in marked for g in plan.grams)
