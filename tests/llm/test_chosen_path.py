import random

import numpy as np
import pytest

from lexigram.llm import chosen_path as cp
from lexigram.llm import shingles
from tests.conftest import SF


def sets_of(texts):
    out = []
    for t in texts:
        w = (t or "").lower().split()
        out.append(frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)]) if w else frozenset())
    return out


def brute(rows):
    """Class and links of every row, from all pairs."""
    sets = sets_of([t for _, t in rows])
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    links = [0] * len(rows)
    for i in range(len(rows)):
        for j in range(i + 1, len(rows)):
            a, b = sets[i], sets[j]
            if a and b and len(a & b) >= 0.8 * len(a | b) - 1e-9:
                links[i] += 1
                links[j] += 1
                x, y = find(i), find(j)
                root[max(x, y)] = min(x, y)
    groups = {}
    for i in range(len(rows)):
        groups.setdefault(find(i), []).append(rows[i][0])
    return [(rows[i][0], min(groups[find(i)]), links[i]) for i in range(len(rows))]


def run(spark, rows, **more):
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    return sorted((r.doc_id, r.class_id, r.n_links) for r in cp.near_duplicates(docs, **more).collect())


def edited(rng, words, share):
    return [w if rng.random() > share else f"n{rng.randrange(10**6)}" for w in words]


def test_groups_against_brute_force(spark):
    rng = random.Random(1)
    rows = []
    shared = [f"s{i}" for i in range(60)]
    for g in range(12):
        base = [f"w{rng.randrange(5000)}" for _ in range(rng.randint(30, 150))] + (shared if g % 2 else [])
        for _ in range(rng.choice((1, 2, 5, 60))):
            rows.append((len(rows), " ".join(edited(rng, base, rng.choice((0, 0.005, 0.02, 0.05))))))
    rows += [(len(rows), ""), (len(rows) + 1, None), (len(rows) + 2, "a b"), (len(rows) + 3, "A  b"), (len(rows) + 4, "one two three four five"), (len(rows) + 5, "x " * 30_000), (len(rows) + 6, "x " * 29_000)]
    assert run(spark, rows) == sorted(brute(rows))


def test_one_large_group_over_several_blocks(spark, monkeypatch):
    monkeypatch.setattr(cp, "BLOCK", 3000)
    rng = random.Random(2)
    base = [f"w{i}" for i in range(120)]
    rows = [(i, " ".join(edited(rng, base, 0.012))) for i in range(150)] + [(150 + i, " ".join(base)) for i in range(20)]
    assert run(spark, rows) == sorted(brute(rows))


def test_given_documents(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    out = sorted(tuple(r) for r in cp.op8_chosen_path_join(spark, SF).select("doc_id", "class_id", "n_links").collect())
    assert out == sorted(brute(sorted(rows)))
    kept = {r.doc_id for r in cp.drop_near_duplicates(spark, docs, SF).collect()}
    assert kept == {c for _, c, _ in out}


def test_odd_tables(spark):
    empty = spark.createDataFrame([], "doc_id long, text string, class_id long, id long")
    assert cp.near_duplicates(empty).count() == 0 and cp.drop_near_duplicates(spark, empty, SF).count() == 0
    rows = [(1, "a b c d e f", 0), (1, "a b c d e f", 0), (1, "other text with other words in it", 0), (None, "a b c d e f", 0), (2, "a b c d e f", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_links int")
    out = sorted(((r.doc_id or 0, r.class_id, r.n_links) for r in cp.near_duplicates(docs).collect()))
    assert out == [(0, 1, 3), (1, 1, 0), (1, 1, 3), (1, 1, 3), (2, 1, 3)]
    kept = cp.drop_near_duplicates(spark, docs, SF)
    assert kept.columns == docs.columns and kept.where("doc_id = 1").count() == 1 and kept.where("doc_id is null").count() == 1


def test_signatures_estimate_likeness():
    sets = [np.arange(0, 1000, dtype=np.uint64), np.arange(100, 1100, dtype=np.uint64), np.zeros(0, np.uint64)]
    sets = [np.sort(shingles.mix(s)) for s in sets]
    sig = shingles.signatures(sets, 1024)
    assert abs((sig[0] == sig[1]).mean() - 900 / 1100) < 0.06
    assert (sig[2] == 0xFFFFFFFF).all()
    assert np.array_equal(shingles.signatures(sets[:1] * 500, 64), np.repeat(shingles.signatures(sets[:1], 64), 500, 0))


@pytest.mark.parametrize("texts", [["a b c d e f", "a  b\tc\nd e f", "A B C D E F"], ["x y", "x y ", "\n x y"]])
def test_shingles_ignore_space_and_case(texts):
    a, b, c = shingles.shingle_sets(texts)
    assert a.tolist() == b.tolist() == c.tolist()
    assert [len(s) for s in shingles.shingle_sets(["", "  ", "a", "a b c d", "a b c d e", "a a a a a a a"])] == [0, 0, 1, 1, 1, 1]


def test_components(spark):
    chain = [(i, i + 1) for i in range(0, 40)] + [(100, 101), (103, 101), (7, 7)]
    out = {r.id: r.root for r in cp.components(spark.createDataFrame(chain, "a long, b long")).collect()}
    assert out == {i: 0 for i in range(41)} | {100: 100, 101: 100, 103: 100}


def test_large_nodes_are_split_to_the_end(spark):
    rng = random.Random(3)
    place = lambda i: np.array([i * 64 + k for k in range(64)], np.uint32)
    common, rows = place(0), []
    for pair in range(150):  # all share half of the places; only partners share most others
        own = common.copy()
        for k in rng.sample(range(64), 32):
            own[k] = place(pair + 1)[k]
        rows += [(2 * pair, bytearray(own.tobytes())), (2 * pair + 1, bytearray(own.tobytes()))]
    sets = spark.createDataFrame(rows, "id long, signature binary")
    found = {(r.a, r.b) for r in cp.candidate_links(sets, bucket=5, depth=1).collect()}
    assert all((2 * pair, 2 * pair + 1) in found for pair in range(150))


def test_limits_are_errors(spark):
    sets = spark.createDataFrame([(i, bytearray(np.full(64, 7, np.uint32).tobytes())) for i in range(3)], "id long, signature binary")
    with pytest.raises(RuntimeError, match="rounds"):
        cp.candidate_links(sets, most_rounds=1)
    with pytest.raises(RuntimeError, match="rounds"):
        cp.components(spark.createDataFrame([(i, i + 1) for i in range(40)], "a long, b long"), most_rounds=1)
    groups = spark.createDataFrame([(1, 1), (2, 1), (3, 3), (4, 3)], "id long, root long")
    links = spark.createDataFrame([(1, 2, True), (2, 3, True), (1, 4, True), (4, 9, True), (1, 8, False)], "a long, b long, strong boolean")
    assert cp._joined(links, groups) == 2


def test_several_texts_under_one_id(spark):
    texts = [" ".join(f"{c}{i}" for i in range(20)) for c in "abcdefgh"]
    for k in (0, 2):
        rows = [(1, texts[k]), (1, texts[k + 1]), (5, texts[k]), (6, texts[k + 1]), (7, texts[k + 1]), (8, "other"), (8, "another")]
        out = run(spark, rows)
        assert out == [(1, 1, 1), (1, 1, 2), (5, 1, 1), (6, 1, 2), (7, 1, 2), (8, 8, 0), (8, 8, 0)]
        if not k:
            docs = spark.createDataFrame([*rows, (9, ""), (9, ""), (9, None)], "doc_id long, text string")
            kept = sorted((r.doc_id, r.text or "") for r in cp.drop_near_duplicates(spark, docs, SF).collect())
            assert kept == [(5, texts[0]), (6, texts[1]), (8, "another"), (8, "other"), (9, "")]


def test_rows_without_ids(spark):
    rng = random.Random(6)
    base = [[f"{c}{i}" for i in range(80)] for c in "abc"]
    near = lambda k: " ".join(edited(rng, base[k], 0.01))
    rows = [(None, near(0)), (None, near(0)), (5, near(0)), (None, " ".join(base[1])), (None, " ".join(base[1])), (None, near(1)), (None, near(2)), (-(2**63), near(2)), (None, ""), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    out = sorted((repr(r.doc_id), repr(r.class_id), r.n_links) for r in cp.near_duplicates(docs).collect())
    named = [(i if i is not None else 10**6 + k, t) for k, (i, t) in enumerate(rows)]
    back = lambda i: None if i >= 10**6 else i
    assert out == sorted((repr(back(i)), repr(back(c)), n) for i, c, n in brute(named))
    assert cp.drop_near_duplicates(spark, docs, SF).count() == len(rows)


def test_hubs_of_large_nodes_are_dealt_out(spark, monkeypatch):
    monkeypatch.setattr(cp, "HUB_ROWS", 7)
    rng = random.Random(8)
    base = [f"w{i}" for i in range(200)]
    rows = [(i, " ".join(edited(rng, base, 0.004))) for i in range(120)]
    assert run(spark, rows) == sorted(brute(rows))


def near_copies(rng, count, share=0.012):
    base = [f"w{i}" for i in range(120)]
    return [(i, " ".join(edited(rng, base, share))) for i in range(count)]


def test_nodes_that_fit_a_task_are_split_there(spark, monkeypatch):
    rows, tables, real = near_copies(random.Random(9), 130), [], cp.materialize
    monkeypatch.setattr(cp, "_next_split", None)
    monkeypatch.setattr(cp, "materialize", lambda df, tag, *more: tables.append(tag) or real(df, tag, *more))
    assert run(spark, rows) == sorted(brute(rows))
    assert tables.count("path-shared") == 1 and tables.count("edges") <= 6


def test_nodes_over_all_tasks_give_the_same(spark, monkeypatch):
    monkeypatch.setattr(cp, "LOCAL", 0)
    monkeypatch.setattr(cp, "HUB_ROWS", 7)
    levels, real = [], cp._next_split
    monkeypatch.setattr(cp, "_next_split", lambda *a: levels.append(1) or real(*a))
    rows = near_copies(random.Random(10), 130)
    assert run(spark, rows) == sorted(brute(rows))
    assert levels


def test_components_by_stars(spark, monkeypatch):
    rng = random.Random(11)
    links = [(i, i + 1) for i in range(30)] + [(100, 100 + i) for i in range(30)] + [(rng.randrange(200, 260), rng.randrange(200, 260)) for _ in range(45)]
    both = []
    for fits in (cp.FITS, 3):
        monkeypatch.setattr(cp, "FITS", fits)
        both.append(sorted(map(tuple, cp.components(spark.createDataFrame(links, "a long, b long")).collect())))
    u, v = cp._contracted(*(np.array(x) for x in zip(*links, strict=True)))
    assert both[0] == both[1] == sorted({*zip(u.tolist(), v.tolist(), strict=True), *((r, r) for r in v.tolist())})


def test_splits_of_a_group_of_near_copies_grow_with_its_size(monkeypatch):
    rng, made, real = np.random.default_rng(12), [], cp._children
    monkeypatch.setattr(cp, "_children", lambda *a: made.append(len((out := real(*a))[0])) or out)
    totals = []
    for size in (1000, 4000):
        sigs = np.broadcast_to(rng.integers(0, 1 << 32, 64, np.uint32), (size, 64)).copy()
        other = rng.random(sigs.shape) < 0.06
        sigs[other] = rng.integers(0, 1 << 32, other.sum(), np.uint32)
        made.clear()
        for run_ in range(16):
            cp._descend(np.full(size, run_ + 1, np.uint64), np.arange(size), np.full(size, 1 << 62), sigs, 0, 0.8, 40, 6, 0.7, 64)
        totals.append(sum(made))
    assert totals[1] < 6 * totals[0]  # in proportion: 4, as the square: 16
