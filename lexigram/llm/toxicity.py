"""Operator 2: toxic passages as maximal scoring segments.

1. Tokens are weighed by log-odds between toxic and clean labelled documents under a Dirichlet prior whose shape is the
   pooled document frequency of the token; a weight counts only where its z-score passes ``sqrt(2 ln m)`` for ``m`` tested tokens.
   Tokens are words and, for words with many endings, their first letters (``PREFIXES``); a word weighs what its heaviest token does.
2. Every other token costs a small drift, so a random walk over a clean text falls. A linear-time scan finds all maximal
   segments of positive sum, whatever the length of the text.
3. A segment's score is judged by extreme-value statistics of such walks: ``lambda`` solves ``E[exp(lambda * s)] = 1`` over
   the steps that walks over clean documents really take, ``K`` is its maximum-likelihood value over the best segments of clean
   documents, and ``K * n * exp(-lambda * S)`` such segments are expected by chance in ``n`` tokens.
4. All significant segments of a document count: the sum of the best ``r`` normalised scores has a known tail, each further one is
   charged a factor of two for having been chosen, and the ``r`` that is least likely by chance gives the evidence of the document.
   A two-parameter logistic turns that into a probability.

The model is fitted on at most about ``sample_rows`` labelled rows (documented bound; chosen by a hash of the id) and holds only
the significant tokens, so what travels to the workers is bounded by the sample. Scoring reads every whole text once, no shuffle.

Defined results: a null or empty text has no passage and gets the probability of a text without evidence; repeated rows are
scored each; a null id counts as the empty text where the fold is told, so it is held out;
labels that are null or of documents that are not there are left out; of several labels of one id the largest counts; without any toxic or any clean training row nothing is significant and every score is the share of toxic rows.
Extra columns are kept by ``score_toxicity`` unless they clash with its own results, which replace them.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexigram.llm.shared import bounded_batches, claim, discard, materialize, release_memory, table, text_or_empty

TOKEN = re.compile(r"[^\W\d_]+")
#: Lengths of the word beginnings that are tokens of their own.
PREFIXES = (4, 5, 6, 7)
#: Words whose weight a worker remembers; bounds memory, never results.
MEMO_WORDS = 200_000
#: Tokens that a task counts before it hands them on.
COUNTED = 150_000
#: Sums that differ by less are equal: rounding must not join segments.
TIE = 1e-9
PASSAGES = "array<struct<begin:int,end:int,score:double,expected:double>>"


def lowered(text: str) -> str:
    """Lower case of the same length, so that positions stay those of the text."""
    low = text.lower()
    return low if len(low) == len(text) else "".join(c.lower() if len(c.lower()) == 1 else c for c in text)


def units(word: str) -> list[str]:
    """A word and its beginnings, which end in a hyphen."""
    return [word, *[word[:k] + "-" for k in PREFIXES if len(word) > k]]


class WordWeights(dict):
    """Weights of words, worked out when first asked for."""

    def __init__(self, weights: dict[str, float]):
        super().__init__()
        self.weights = weights

    def __missing__(self, word: str) -> float:
        found = [self.weights[u] for u in units(word) if u in self.weights]
        value = max(found, default=0.0)
        if len(self) >= MEMO_WORDS:
            self.clear()
        self[word] = value
        return value


@dataclass(frozen=True)
class ToxicityModel:
    """Weights of the significant tokens, and the calibration."""

    weights: dict[str, float] = field(default_factory=dict)
    drift: float = 0.1
    scale: float = 1.0  # lambda
    chance: float = 1.0  # K
    intercept: float = -3.0
    slope: float = 1.0

    def hits(self, words: list[str], look: WordWeights) -> list[tuple[int, float]]:
        return [(i, s) for i, s in enumerate([look[x] for x in words]) if s]

    def expected(self, score: float, n: int) -> float:
        """Segments of this score or more that ``n`` clean tokens have by chance."""
        return self.chance * max(n, 1) * math.exp(-min(self.scale * score, 700.0))

    def evidence(self, segments: list[tuple[int, int, float]], n: int) -> float:
        """Minus the log of the chance of the sum of the best ``r`` normalised scores, for the ``r`` where it is least.

        Only segments of which chance gives less than one count. The tail of the sum ``t`` is ``exp(-t) * t**(r-1) / (r! (r-1)!)``.
        """
        room = math.log(self.chance * max(n, 1))
        best, total = 0.0, 0.0
        for r, x in enumerate(sorted((x for _, _, s in segments if (x := self.scale * s - room) > 0), reverse=True), 1):
            total += x
            tail = (r - 1) * math.log(total) - math.lgamma(r + 1) - math.lgamma(r)
            best = max(best, total - tail - (r - 1) * math.log(2))
        return best

    def probability(self, evidence: float) -> float:
        return 1.0 / (1.0 + math.exp(-max(-500.0, min(500.0, self.intercept + self.slope * evidence))))


def maximal_segments(hits: list[tuple[int, float]], drift: float) -> list[tuple[int, int, float]]:
    """All maximal scoring segments ``(first token, last token, score)`` of a walk that gains the hits and loses ``drift`` elsewhere.

    Open candidates keep the sums before and after them and a link to the nearest one on their left that starts lower; following
    these links passes each candidate a constant number of times.
    """
    found: list[tuple[float, float, int, int, int]] = []  # sum before, sum after, first, last, link
    total, at = 0.0, 0
    for i, gain in hits:
        total -= drift * (i - at)
        before, total, at = total, total + gain, i + 1
        if gain <= 0:
            continue
        new = (before, total, i, i)
        j = len(found) - 1
        while True:
            while j >= 0 and found[j][0] >= new[0] - TIE:
                j = found[j][4]
            if j < 0 or found[j][1] >= new[1] - TIE:
                found.append((*new, j))
                break
            left = found[j]
            del found[j:]
            new, j = (left[0], new[1], left[2], new[3]), left[4]
    return [(first, last, high - low) for low, high, first, last, _ in found]


def training_rows(docs: DataFrame, labels: DataFrame, label: str, sample_rows: int, held_out_fold: tuple[int, int]) -> DataFrame:
    """Distinct texts of about ``sample_rows`` labelled training documents: ``text, y``."""
    mod, out = held_out_fold
    fold = F.pmod(F.crc32(F.col("doc_id").cast("string")), F.lit(mod))
    known = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull()).where(fold != out).groupBy("doc_id").agg(F.max(F.col(label).cast("int")).alias("y"))
    n = known.count()
    share = min(1.0, sample_rows / max(n, 1))
    picked = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 20)) < int(share * (1 << 20)))
    rows = docs.select("doc_id", text_or_empty().alias("text")).join(F.broadcast(picked), "doc_id")  # at most about sample_rows
    return rows.groupBy(F.sha2("text", 256)).agg(F.first("text").alias("text"), F.max("y").alias("y")).select("text", "y")


def _frequencies(sample: DataFrame) -> DataFrame:
    """Documents with each token, by class; added up within the task first, a bounded number of tokens at a time."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("toxicity")
        seen: tuple[Counter, Counter] = (Counter(), Counter())

        def counted() -> pa.RecordBatch:
            words = list(seen[0].keys() | seen[1].keys())
            out = pa.RecordBatch.from_arrays([pa.array(words, pa.string()), pa.array([seen[1][w] for w in words], pa.int64()), pa.array([seen[0][w] for w in words], pa.int64())], ["token", "toxic", "clean"])
            for c in seen:
                c.clear()
            return out

        for b in batches:
            for text, y in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                seen[y > 0].update({u for w in set(TOKEN.findall(lowered(text))) for u in units(w)})
                if len(seen[0]) + len(seen[1]) > COUNTED:
                    yield counted()
        yield counted()
        release_memory()

    return sample.mapInArrow(count, "token string, toxic long, clean long").groupBy("token").agg(F.sum("toxic").alias("toxic"), F.sum("clean").alias("clean"))


def log_odds(counts: DataFrame, prior_share: float = 1.0, least: int = 3) -> dict[str, float]:
    """Weights of the significant tokens.

    The prior of a token is its pooled share times the mass of the smaller class (times ``prior_share``).
    """
    t, c, m = counts.agg(F.coalesce(F.sum("toxic"), F.lit(0)), F.coalesce(F.sum("clean"), F.lit(0)), F.count(F.when(F.col("toxic") + F.col("clean") >= least, 1))).first()
    if not t or not c or not m:
        return {}
    mass = prior_share * min(t, c)
    prior = F.lit(mass) * (F.col("toxic") + F.col("clean")) / F.lit(t + c)
    a, b = F.col("toxic") + prior, F.col("clean") + prior
    delta = F.log(a / (F.lit(t + mass) - a)) - F.log(b / (F.lit(c + mass) - b))
    z = delta / F.sqrt(1 / a + 1 / b)
    enough = F.col("toxic") + F.col("clean") >= F.when(F.endswith("token", F.lit("-")), 4 * least).otherwise(least)  # a beginning stands for several words
    kept = counts.where(enough).select("token", delta.alias("d"), z.alias("z")).where(F.abs("z") >= math.sqrt(2 * math.log(max(m, 2))))
    return {r.token: r.d for r in kept.collect()}  # significant tokens of the bounded sample


def clean_steps(sample: DataFrame, weights: dict[str, float]) -> tuple[dict[float, int], int]:
    """How often walks over the clean documents gain each weight, and all their steps. At most a row per significant token comes to the driver."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("toxicity")
        look, seen, steps = WordWeights(weights), Counter(), 0
        for b in batches:
            for text in b.column(0).to_pylist():
                words = TOKEN.findall(lowered(text))
                steps += len(words)
                seen.update(s for s in [look[w] for w in words] if s)
        yield pa.RecordBatch.from_arrays([pa.array([0.0, *seen], pa.float64()), pa.array([steps - sum(seen.values()), *seen.values()], pa.int64())], ["gain", "n"])
        release_memory()

    rows = sample.where("y = 0").select("text").mapInArrow(count, "gain double, n long").groupBy("gain").agg(F.sum("n").alias("n")).collect()
    return {r.gain: r.n for r in rows if r.gain}, sum(r.n for r in rows)


def walk_scale(gains: dict[float, int], steps: int, drift: float, least: float = 0.0) -> tuple[float, float]:
    """The positive root of ``E[exp(x * s)] = 1`` over clean steps, and the drift, doubled until a clean walk falls.

    Where no clean step rises there is no root; then one more step that gains ``least`` is taken as seen.
    """
    if not any(w > 0 for w in gains):
        if least <= 0:
            return 1.0, drift
        gains, steps = {**gains, least: 1}, steps + 1
    w, p = np.array(list(gains)), np.array(list(gains.values()), float) / steps
    rest = max(0.0, 1 - p.sum())
    if rest == 0 and (p * w).sum() >= 0:
        raise ValueError("every clean token gains: no walk could fall")
    while (p * w).sum() >= rest * drift:
        drift *= 2
    mean = lambda x: rest * math.exp(-x * drift) + float((p * np.exp(np.minimum(x * w, 600))).sum())
    low, high = 0.0, 1.0
    while mean(high) < 1 and high < 1 << 20:
        low, high = high, high * 2
    for _ in range(200):  # below the root the mean is under 1, as the walk falls
        mid = (low + high) / 2
        low, high = (mid, high) if mean(mid) < 1 else (low, mid)
    return high, drift


def logistic(x: np.ndarray, y: np.ndarray, ridge: float = 1e-3) -> tuple[float, float]:
    """Newton's method for an intercept and a slope."""
    a = np.stack([np.ones_like(x), x], 1)
    beta = np.array([math.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)), 0.0])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(a @ beta, -30, 30)))
        g = a.T @ (y - p) - ridge * beta
        h = (a * (p * (1 - p) + 1e-9)[:, None]).T @ a + ridge * np.eye(2)
        step = np.linalg.solve(h, g)
        beta = beta + step / max(1.0, float(np.abs(step).max()))
        if np.abs(step).max() < 1e-9:
            break
    return float(beta[0]), max(0.0, float(beta[1]))


def fit_toxicity(docs: DataFrame, labels: DataFrame, label: str = "toxic", sample_rows: int = 30_000, held_out_fold: tuple[int, int] = (5, 0), drift: float = 0.1) -> ToxicityModel:
    """Learn weights and calibration from labelled rows outside the held-out fold."""
    bounded_batches(docs.sparkSession)
    sample = materialize(training_rows(docs, labels, label, sample_rows, held_out_fold), "toxic-sample", "zstd")
    weights = log_odds(_frequencies(sample))
    scale, drift = walk_scale(*clean_steps(sample, weights), drift, min((w for w in weights.values() if w > 0), default=0.0))
    raw = ToxicityModel(weights, drift, scale)

    def walked(batches: Iterator[pa.RecordBatch], report: Callable[[list, int], float]) -> Iterator[pa.RecordBatch]:
        """``n``, what is reported of the segments, and the label of each text."""
        claim("toxicity")
        look = WordWeights(weights)
        for b in batches:
            words = [TOKEN.findall(lowered(t)) for t in b.column(0).to_pylist()]
            out = [report(maximal_segments(raw.hits(w, look), drift), len(w)) for w in words]
            yield pa.RecordBatch.from_arrays([pa.array([len(w) for w in words], pa.int64()), pa.array(out, pa.float64()), b.column(1)], ["n", "x", "y"])
        release_memory()

    def over(report: Callable[[list, int], float]):
        return sample.select("text", "y").mapInArrow(lambda batches: walked(batches, report), "n long, x double, y int").toPandas()  # three numbers a sampled row

    seen = over(lambda segments, n: max((s for _, _, s in segments), default=0.0))
    if not len(seen):
        return raw
    clean = seen[seen.y == 0]
    chance = len(clean) / max(1e-9, float((clean.n.clip(lower=1) * np.exp(-scale * clean.x)).sum())) if len(clean) else 1.0
    model = ToxicityModel(weights, drift, scale, chance)
    seen = over(model.evidence)
    discard(sample)
    return ToxicityModel(weights, drift, scale, chance, *logistic(seen.x.to_numpy(), seen.y.to_numpy(float)))


def score_toxicity(docs: DataFrame, model: ToxicityModel, significance: float = 0.05) -> DataFrame:
    """Add ``score, predicted, passages`` to ``docs``: probability, decision at 0.5 and the character spans of significant segments."""
    bounded_batches(docs.sparkSession)
    kept = [c for c in docs.columns if c not in ("score", "predicted", "passages")]
    source = docs.select(*kept, text_or_empty().alias("__text"))
    passage = pa.list_(pa.struct([("begin", pa.int32()), ("end", pa.int32()), ("score", pa.float64()), ("expected", pa.float64())]))

    def scan(text: str, look: WordWeights) -> tuple[float, list[dict]]:
        lower = lowered(text)
        words = TOKEN.findall(lower)
        hits = model.hits(words, look)
        if not hits:
            return model.probability(0.0), []
        n, found = len(words), maximal_segments(hits, model.drift)
        chosen = [s for s in found if model.expected(s[2], n) <= significance]
        spans = []
        if chosen:
            at = [m.span() for m in TOKEN.finditer(lower)]
            spans = [{"begin": at[a][0], "end": at[b][1], "score": s, "expected": model.expected(s, n)} for a, b, s in chosen]
        return model.probability(model.evidence(found, n)), spans

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("toxicity")
        look = WordWeights(model.weights)
        for b in batches:
            out = [scan(t, look) for t in b.column(b.num_columns - 1).to_pylist()]
            own = [pa.array([p for p, _ in out], pa.float64()), pa.array([int(p >= 0.5) for p, _ in out], pa.int32()), pa.array([s for _, s in out], passage)]
            yield pa.RecordBatch.from_arrays([*b.columns[:-1], *own], [*kept, "score", "predicted", "passages"])
        release_memory()

    schema = source.drop("__text").schema.add("score", "double").add("predicted", "integer").add("passages", source.selectExpr(f"cast(null as {PASSAGES}) p").schema["p"].dataType)
    return source.mapInArrow(score, schema)


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Score every whole text of ``documents``; learned from labelled rows whose crc32(doc_id) mod 5 is not 0."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    model = fit_toxicity(docs, table(spark, sf_dir, "labels"))
    scored = score_toxicity(docs, model)
    held = F.pmod(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))), F.lit(5)) == 0
    return scored.select("doc_id", held.alias("held_out"), "score", "predicted", F.size("passages").alias("n_passages"))


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents predicted toxic go, the others stay as they are."""
    model = fit_toxicity(docs, table(spark, sf_dir, "labels"))
    return score_toxicity(docs, model).where(F.col("predicted") == 0).select(*docs.columns)
