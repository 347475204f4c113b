"""All search forms give the same answers for patterns with wildcards, classes and quoted characters; indexes grow, and read only what they need."""

import re

import pytest

from lexigram.functions import patterns
from lexigram.operators import baselines, pointers, postings, search, shards, sorted_lexicon
from lexigram.operators.search import GramIndex, QueryPlan
from lexigram.sources import gram_index
from tests.test_search import EDGE, WORDS, patterns_of, words_of

CLASSES = ["x[ab]y", "[ab]*", "th[aei]*", "*[gh][e]", "a[X]b[Y]*", "[*]*", "\\[x", "*[", "[abc", "t[hr][ei]e*", "*t[*]", "a[b]", "*e[ef]"]
ALL = [*EDGE, *CLASSES]
LEXICON = [*WORDS, "x[ab]y", "xay", "xby", "[x", "[", "bX", "a[b]", "thee"]


@pytest.fixture(scope="module")
def want():
    return {(i, w) for i, p in enumerate(ALL) for w in LEXICON if re.match(patterns.regex(p), w)}


def rows(df):
    return {(r.qid, r.word) for r in df.collect()}


def test_grammar():
    assert [w for w in LEXICON if re.match(patterns.regex("x[ab]y"), w)] == ["xay", "xby"]
    assert [w for w in LEXICON if re.match(patterns.regex("x\\[ab]y"), w)] == ["x[ab]y"]
    assert not re.match(patterns.regex("abc"), "abc\n")


def test_relational_forms(spark, want):
    words, q = words_of(spark, LEXICON).cache(), patterns_of(spark, ALL)
    assert rows(search.scan(words, q)) == rows(search.scan(words, q, at_once=5)) == want
    assert rows(search.match(q, words, 2)) == rows(search.match(q, words, 3, 4, 3)) == rows(search.match(q, words, 1)) == want
    ordered = sorted_lexicon.match(q, words, postings.pairs(words, 2, drop_first=True), 2).unionByName(sorted_lexicon.lookup(words, q))
    assert rows(ordered) == want
    part = search.verify(search.tagged_candidates(q, words), q, words).unionByName(search.scan(words, search.without_grams(q, 1)))
    assert rows(part) == want


@pytest.mark.parametrize("n,order,drop,strategy", [(1, "sorted", False, "hash"), (2, "sorted", True, "sorted"), (3, "first_seen", True, "hash"), (2, "first_seen", False, "sorted")])
def test_written_indexes(spark, want, n, order, drop, strategy):
    q = patterns_of(spark, ALL)
    index = GramIndex.write(words_of(spark, LEXICON, order), order, n, 2, "uniform", drop_first=drop, shards=3)
    assert rows(index.search(q, 1, strategy=strategy)) == rows(index.search(q, 2, skip_prefix=False)) == rows(index.search(q, None)) == want


def test_batches_of_patterns(spark, want, monkeypatch):
    monkeypatch.setattr(search, "BATCH_PATTERNS", 7)
    q = patterns_of(spark, ALL)
    assert rows(GramIndex.write(words_of(spark, LEXICON), "sorted", 2, shards=2).search(q, 1)) == want
    assert rows(pointers.PointerIndex.write(words_of(spark, LEXICON), "rotation", 2).search(q)) == want


@pytest.mark.parametrize("kind", ["rotation", "suffix"])
def test_pointers(spark, want, kind):
    words, q = words_of(spark, LEXICON), patterns_of(spark, ALL)
    index = pointers.PointerIndex.write(words, kind, 3)
    assert rows(index.search(q)) == want
    assert index.pointers() == sum(len(w) + 1 for w in LEXICON)
    relational = baselines.rotation_match(baselines.rotations(words), q, words) if kind == "rotation" else baselines.suffix_match(baselines.suffixes(words), q, words)
    assert rows(relational) == want
    assert index.search(patterns_of(spark, []).limit(0)).count() == 0


def test_word_pointers(spark, want):
    full = {(i, w) for i, w in want if not any(t[2] or t[1] for t in patterns._PART.findall(ALL[i]))}
    assert full and rows(pointers.PointerIndex.write(words_of(spark, LEXICON), "word", 3).search(patterns_of(spark, ALL))) == full


@pytest.mark.parametrize("bits", [None, 50, 500])
def test_signature_columns(spark, want, bits):
    words, q = words_of(spark, LEXICON), patterns_of(spark, ALL)
    cands = baselines.column_candidates(baselines.signature_columns(words, 2, bits), q, 2, bits)
    assert rows(search.verify(cands, q, words).unionByName(search.scan(words, search.without_grams(q, 2)))) == want
    if bits:
        assert rows(baselines.signature_match(baselines.signatures(words, 2, bits), q, words, 2, bits)[1]) == want


def test_source_with_any_pattern(spark):
    gram_index.register(spark)
    index = GramIndex.write(words_of(spark, LEXICON), "sorted", 2, 2, "uniform", drop_first=True, shards=3)
    load = lambda: spark.read.format("gramindex").load(index.uri)
    assert load().count() == len(LEXICON)
    for p in ("*", "a", "th*", "*[", "x\\[ab]y", "x[ab]y", "*t*e*", "50%*"):
        assert {r.word for r in gram_index.where_matches(load(), "word", p).collect()} == {w for w in LEXICON if re.match(patterns.regex(p), w)}, p
    assert {r.word for r in load().where("word like '%[ab]%'").collect()} == {"x[ab]y"}
    assert {r.word for r in load().where("contains(word, 'b') and startswith(word, 'a')").collect()} == {"ab", "abc", "abbc", "aXbYc", "a[b]"}


def test_growth_and_compaction(spark, want):
    q = patterns_of(spark, ALL)
    first, rest = words_of(spark, LEXICON[:12]), words_of(spark, LEXICON[8:])
    for order in ("sorted", "first_seen"):
        index = GramIndex.write(first, order, 2, 2, "doubling", drop_first=order == "sorted", shards=2)
        grown = index.append(rest).append(rest)
        assert grown.meta.words == len(LEXICON) and len(grown.meta.shards) > 2 and GramIndex(spark, index.uri).meta == grown.meta
        assert rows(grown.search(q, 1)) == rows(grown.compact(3).search(q, 1)) == want
        ords = [r.ord for r in grown.words().collect()]
        assert sorted(ords) == list(range(len(LEXICON)))


def test_search_moves_no_words(spark):
    index = GramIndex.write(words_of(spark, LEXICON), "sorted", 2, shards=4)
    plan = index.search(patterns_of(spark, ["thing"]), 1)._jdf.queryExecution().toString()
    assert "Exchange" not in plan and "Scan parquet" not in plan
    some = QueryPlan.of(0, "thing", 2, True)
    assert sum(some.may_be_in(line) for line in index.meta.shards) == 1


def test_only_asked_lists_are_decoded(spark):
    index = GramIndex.write(words_of(spark, LEXICON), "first_seen", 2, shards=1)
    own = search.Shard(0, index.uri, index.meta.shards[0], index.meta)
    own.answer(QueryPlan.of(0, "th*ng", 2, False), 1)
    assert 0 < len(own.index.decoded) <= 5 < len(own.index.file.array("p"))


def test_postings_of_a_shard_against_plain_code():
    words = ["été", "a", "", "abab", "ab", "日本語", "|x"]
    for n in (1, 2, 3, 4, 5):
        grams, sizes, items = shards.gram_postings(words, n, 2)
        mark = "|" if n > 1 else ""
        plain: dict = {}
        for i, w in enumerate(words):
            t = mark + w + mark
            for k in range(len(t) - n + 1):
                plain.setdefault(t[k : k + n], set()).add(i // 2)
        assert grams == sorted(plain, key=str.encode) and sizes.tolist() == [len(plain[g]) for g in grams]
        assert items.tolist() == [i for g in grams for i in sorted(plain[g])]


def test_gaps_over_stretches(spark, monkeypatch):
    monkeypatch.setattr(postings, "STRETCH", 10)
    pairs = spark.createDataFrame([("ab", i) for i in (0, 3, 9, 10, 11, 35, 36, 99)] + [("bc", 57)], "gram string, item long")
    gaps = postings.gaps(pairs)
    assert {(r.gram, r.item): r.gap for r in gaps.collect()} == {("ab", i): i - b for b, i in zip((-1, 0, 3, 9, 10, 11, 35, 36), (0, 3, 9, 10, 11, 35, 36, 99))} | {("bc", 57): 58}
    assert {(r.gram, r.item) for r in postings.from_gaps(gaps).collect()} == {(r.gram, r.item) for r in pairs.collect()}


def test_work_falls_with_the_threshold_and_rises_with_blocks(spark):
    from lexigram.workloads import THRESHOLDS, sweep
    from tests.conftest import SF

    found = {(r.kind, r.threshold): r for r in sweep(spark, SF, 3, (1,), THRESHOLDS).collect()}
    for kind in ("part", "full"):
        by = [found[kind, t] for t in THRESHOLDS]
        assert all(a.postings_decoded >= b.postings_decoded and a.words_checked <= b.words_checked and a.answers == b.answers for a, b in zip(by, by[1:], strict=False))
    blocked = sorted((r.block, r) for r in sweep(spark, SF, 3, (1, 4, 16, 64), (1,)).where("kind = 'part'").collect())
    assert all(a.postings_decoded >= b.postings_decoded and a.words_checked <= b.words_checked for (_, a), (_, b) in zip(blocked, blocked[1:], strict=False))
