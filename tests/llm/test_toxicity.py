import math
import random
import zlib

import pytest
from hypothesis import given
from hypothesis import strategies as st

from lexigram.llm import toxicity
from tests.conftest import SF


def all_segments(scores):
    """Maximal segments by their definition: divide at the best one (shortest, first), then left and right of it."""
    best = None
    for i in range(len(scores)):
        total = 0.0
        for j in range(i, len(scores)):
            total += scores[j]
            if total > 1e-9 and (best is None or total > best[2] + 1e-9 or (abs(total - best[2]) <= 1e-9 and j - i < best[1] - best[0])):
                best = (i, j, total)
    if best is None:
        return []
    i, j, s = best
    left = all_segments(scores[:i])
    right = [(a + j + 1, b + j + 1, t) for a, b, t in all_segments(scores[j + 1 :])]
    return [*left, (i, j, s), *right]


@given(st.lists(st.sampled_from([-1.0, 3.0, -2.5, 0.7, 1.9]), max_size=14))
def test_segments_equal_the_definition(scores):
    hits = [(i, s) for i, s in enumerate(scores) if s != -1.0]
    found = sorted(toxicity.maximal_segments(hits, 1.0))
    want = sorted(all_segments(scores))
    assert round(sum(s for _, _, s in found), 6) == round(sum(s for _, _, s in want), 6)
    assert all(scores[a] > 0 and scores[b] > 0 for a, b, _ in found)
    assert max((s for *_, s in found), default=0) == max((s for *_, s in want), default=0) or abs(max(s for *_, s in found) - max(s for *_, s in want)) < 1e-9


def planted(n=400):
    rng = random.Random(3)
    plain = [f"w{i}" for i in range(300)]
    rows, labels = [], []
    for i in range(n):
        words = [rng.choice(plain) for _ in range(rng.randint(5, 120))]
        y = int(i % 4 == 0)
        if y:
            for _ in range(3):
                words.insert(rng.randrange(len(words)), rng.choice(["vile", "awful", "nasty"]))
        rows.append((i, " ".join(words)))
        labels.append((i, y))
    return rows, labels


def test_held_out_accuracy(spark):
    rows, labels = planted()
    docs, lab = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    model = toxicity.fit_toxicity(docs, lab)
    assert {"vile", "awful", "nasty"} <= {w for w, s in model.weights.items() if s > 0}
    truth = dict(labels)
    out = toxicity.score_toxicity(docs, model).collect()
    held = [r for r in out if zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert sum(r.predicted == truth[r.doc_id] for r in held) / len(held) > 0.97
    texts = dict(rows)
    for r in out:
        for p in r.passages:
            first = texts[r.doc_id][p.begin : p.end].split()
            assert first[0] in model.weights and first[-1] in model.weights


def test_odd_rows(spark):
    rows, labels = planted(200)
    docs, lab = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([*labels, (None, 1), (5, None)], "doc_id long, toxic int")
    model = toxicity.fit_toxicity(docs, lab)
    odd = spark.createDataFrame([(1, None, 0.5, 9), (2, "", 0.5, 9), (None, "vile İ vile vile", 0.5, 9), (3, "vile " * 50000, 0.5, 9), (3, "vile " * 50000, 0.5, 9)], "doc_id long, text string, score double, predicted int")
    out = toxicity.score_toxicity(odd, model).collect()
    assert [r.predicted for r in out] == [0, 0, 1, 1, 1] and all(0 <= r.score <= 1 for r in out)
    assert toxicity.score_toxicity(odd.limit(0), model).count() == 0
    none = toxicity.fit_toxicity(docs, lab.limit(0))
    assert toxicity.score_toxicity(docs, none).where("predicted = 1").count() == 0


def test_given_labels(spark):
    out = toxicity.op2_toxicity(spark, SF)
    assert out.count() == spark.read.parquet(f"{SF}/documents.parquet").count()
    kept = toxicity.drop_toxic(spark, spark.read.parquet(f"{SF}/documents.parquet"), SF)
    assert kept.count() == out.where("predicted = 0").count() and kept.columns == spark.read.parquet(f"{SF}/documents.parquet").columns


def sampled(spark, rows, labels):
    return toxicity.training_rows(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int"), "toxic", 10**6, (5, 0))


def noisy(n=400):
    """Clean texts have a toxic word now and then, so that clean walks rise too."""
    rng = random.Random(4)
    rows, labels = planted(n)
    return [(i, t + (" vile" if i % 4 and rng.random() < 0.02 else "")) for i, t in rows], labels


def test_lambda_is_the_root_over_clean_walks(spark):
    rows, labels = noisy()
    model = toxicity.fit_toxicity(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int"))
    look = toxicity.WordWeights(model.weights)
    clean = [look[w] or -model.drift for r in sampled(spark, rows, labels).where("y = 0").collect() for w in toxicity.TOKEN.findall(r.text)]
    assert any(s > 0 for s in clean) and sum(clean) < 0
    assert sum(math.exp(model.scale * s) for s in clean) / len(clean) == pytest.approx(1.0, abs=0.01)


def test_weights_and_scores_against_brute_force(spark):
    rows, labels = noisy(200)
    docs, lab = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    model = toxicity.fit_toxicity(docs, lab)
    texts, truth, df = dict(rows), dict(labels), ({}, {})
    train = [i for i in texts if zlib.crc32(str(i).encode()) % 5]
    for i in train:
        for u in {u for w in toxicity.TOKEN.findall(texts[i]) for u in toxicity.units(w)}:
            df[truth[i]][u] = df[truth[i]].get(u, 0) + 1
    c, t = sum(df[0].values()), sum(df[1].values())
    mass, weights = min(c, t), {}
    both = {u: df[0].get(u, 0) + df[1].get(u, 0) for u in {*df[0], *df[1]}}
    bar = math.sqrt(2 * math.log(sum(n >= 3 for n in both.values())))
    for u, n in both.items():
        a, b = (df[y].get(u, 0) + mass * n / (t + c) for y in (1, 0))
        d = math.log(a / (t + mass - a)) - math.log(b / (c + mass - b))
        if n >= (12 if u.endswith("-") else 3) and abs(d / math.sqrt(1 / a + 1 / b)) >= bar:
            weights[u] = d
    assert model.weights == pytest.approx(weights)

    def score(text):
        words = toxicity.TOKEN.findall(text)
        steps = [max((weights[u] for u in toxicity.units(w) if u in weights), default=0.0) or -model.drift for w in words]
        xs = sorted((model.scale * s - math.log(model.chance * max(len(words), 1)) for _, _, s in all_segments(steps)), reverse=True)
        sums = [sum(xs[:r]) for r in range(1, sum(x > 0 for x in xs) + 1)]
        evidence = max([0.0, *[v - math.log(v ** (r - 1) / (math.factorial(r) * math.factorial(r - 1))) - (r - 1) * math.log(2) for r, v in enumerate(sums, 1)]])
        return 1 / (1 + math.exp(-(model.intercept + model.slope * evidence)))

    some = [i for i in texts if len(texts[i].split()) < 40]
    found = {r.doc_id: r.score for r in toxicity.score_toxicity(docs, model).collect()}
    assert len(some) > 20 and all(found[i] == pytest.approx(score(texts[i]), abs=1e-6) for i in some)


def test_several_passages_say_more_than_one():
    model = toxicity.ToxicityModel({"vile": 2.0}, scale=1.0, chance=0.01)
    one, far = (0, 1, 4.0), [(100 * k, 100 * k + 1, 4.0) for k in range(3)]
    assert 0 < model.evidence([one], 300) < model.evidence(far[:2], 300) < model.evidence(far, 300)
    assert model.evidence([], 300) == model.evidence([(0, 0, 0.5)], 300) == 0.0


def test_null_id_is_held_out(spark, tmp_path):
    rows, labels = planted(100)
    spark.createDataFrame([*rows, (None, "vile vile vile")], "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(labels, "doc_id long, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    out = toxicity.op2_toxicity(spark, str(tmp_path)).collect()
    assert len(out) == 101 and all(r.held_out == (zlib.crc32(str(r.doc_id if r.doc_id is not None else "").encode()) % 5 == 0) for r in out)
