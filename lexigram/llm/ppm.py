"""Operator 9: language-model scores by prediction by partial matching over bytes.

A text is its lower-cased (A-Z) words between ASCII white space, joined by single spaces and closed by an end byte, so the model and the
word baseline speak of the same events. The model is a trie of byte contexts up to ``order``: a symbol is coded in the longest context that has been seen;
if it is new there, an escape is paid (method D: each new symbol takes half a count from the escape and half from itself) and the next
shorter context is tried without the symbols that the longer one had (exclusion); after the empty context come all bytes left, equally likely.
A shorter context counts a symbol only when it was new in the longer one (update exclusion).

*Pretrained* (production). The trie is counted from the training texts: tasks count their (order + 1)-grams, partial counts are added up by
Spark, shorter orders count the distinct longer ones, and what a symbol costs in each context is laid down in memory-mapped hash tables that the
scoring tasks look up batch by batch. The gathered counts grow with the corpus; nothing is pruned or capped.
*Adaptive*. ``ByteTrie`` is the same model as a trie in memory that learns symbol by symbol, from nothing or from other texts first;
``score_adaptive`` gives the code length of each document on its own.

Defined results: a null text is an empty text: one end token; repeated rows are scored each and count each in training; without training rows the model
is the uniform one. A null id counts as the empty text where the fold is told, so its row trains. Columns besides ``doc_id`` and ``text`` are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexigram.llm.hash_files import HashMap, write_map
from lexigram.llm.shared import bounded_batches, claim, forgettable, materialize, release_memory, scratch, table, text_or_empty
from lexigram.llm.shingles import word_hashes

ORDER = 5
END = b"\n"
_U = np.uint64
#: Bytes that are counted or scored together.
CHUNK = 1 << 20


def normalized(text: str) -> bytes:
    return b" ".join(text.encode().lower().split()) + END


class ByteTrie:
    """The model in memory: contexts to counts of the next byte. Contexts start as if end bytes went before."""

    def __init__(self, order: int = ORDER):
        self.order = order
        self.counts: dict[bytes, dict[int, int]] = {}

    def copy(self) -> ByteTrie:
        """A trie of its own with the same counts."""
        out = ByteTrie(self.order)
        out.counts = {c: dict(n) for c, n in self.counts.items()}
        return out

    def cost(self, context: bytes, symbol: int) -> float:
        """Log10 of the probability of a byte after ``context``."""
        total, seen = 0.0, frozenset()
        for k in range(self.order, -1, -1):
            own = self.counts.get(context[len(context) - k :])
            if own is None:
                continue
            left = {s: n for s, n in own.items() if s not in seen}
            if not left:
                continue
            n = 2 * sum(left.values())
            if symbol in left:
                return total + math.log10((2 * left[symbol] - 1) / n)
            total += math.log10(len(left) / n)
            seen = frozenset(own)
        return total - math.log10(256 - len(seen)) if len(seen) < 256 else total

    def learn(self, context: bytes, symbol: int) -> None:
        for k in range(self.order, -1, -1):
            own = self.counts.setdefault(context[len(context) - k :], {})
            own[symbol] = own.get(symbol, 0) + 1
            if own[symbol] > 1:  # the shorter contexts have counted it
                break

    def score(self, data: bytes, adapt: bool = True) -> float:
        """Log10 probability of normalised bytes; ``adapt`` learns them on the way."""
        padded, total = END * self.order + data, 0.0
        for i in range(self.order, len(padded)):
            context = padded[i - self.order : i]
            total += self.cost(context, padded[i])
            if adapt:
                self.learn(context, padded[i])
        return total

    def train(self, data: bytes) -> None:
        padded = END * self.order + data
        for i in range(self.order, len(padded)):
            self.learn(padded[i - self.order : i], padded[i])


def gram_keys(texts: list[bytes], order: int) -> tuple[np.ndarray, np.ndarray]:
    """The (order + 1)-gram ending at every byte, packed with the last byte lowest, and the number of the text of each."""
    flat = np.frombuffer(b"".join([END * order + t for t in texts]), np.uint8)
    lengths = np.fromiter((len(t) + order for t in texts), np.int64, len(texts))
    keys = flat.astype(np.uint64)
    for s in range(1, order + 1):
        keys[s:] |= flat[: len(flat) - s].astype(np.uint64) << _U(8 * s)
    owner = np.repeat(np.arange(len(texts)), lengths)
    inside = np.ones(len(flat), bool)
    starts = np.cumsum(lengths) - lengths
    for s in range(order):
        inside[starts + s] = False
    return keys[inside], owner[inside]


def _in_chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list, list[bytes]]]:
    ids, texts, held = [], [], 0
    for b in batches:
        for i, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
            ids.append(i)
            texts.append(normalized(t))
            held += len(texts[-1])
            if held >= CHUNK:
                yield ids, texts
                ids, texts, held = [], [], 0
    if texts:
        yield ids, texts


def _summed(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    keys = np.concatenate([k for k, _ in parts])
    counts = np.concatenate([n for _, n in parts])
    order = np.argsort(keys, kind="stable")
    keys, counts = keys[order], counts[order]
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return keys[first], np.add.reduceat(counts, first)


def training_counts(docs: DataFrame, order: int = ORDER) -> DataFrame:
    """``kind, key, n``: counts of grams (kind 0), hashed words (1) and texts (2), added up within tasks and then by key."""
    bounded_batches(docs.sparkSession)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("ppm")
        held: list[list[tuple[np.ndarray, np.ndarray]]] = [[], []]
        texts_seen = 0

        def out(kind: int) -> pa.RecordBatch:
            keys, n = _summed(held[kind])
            held[kind].clear()
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), kind, np.int32)), pa.array(keys.view(np.int64)), pa.array(n)], ["kind", "key", "n"])

        for _, texts in _in_chunks(batches):
            texts_seen += len(texts)
            held[0].append(np.unique(gram_keys(texts, order)[0], return_counts=True))
            words, _ = word_hashes(texts)
            if len(words):
                held[1].append(np.unique(words, return_counts=True))
            for kind in (0, 1):
                if sum(len(k) for k, _ in held[kind]) > 1_000_000:  # bounds a task's memory
                    held[kind][:] = [_summed(held[kind])]
                    if len(held[kind][0][0]) > 700_000:
                        yield out(kind)
        for kind in (0, 1):
            if held[kind]:
                yield out(kind)
        if texts_seen:
            yield pa.RecordBatch.from_arrays([pa.array([2], pa.int32()), pa.array([1], pa.int64()), pa.array([texts_seen], pa.int64())], ["kind", "key", "n"])
        release_memory(memos=False)

    counted = docs.select("doc_id", "text").mapInArrow(count, "kind int, key long, n long")
    return counted.groupBy("kind", "key").agg(F.sum("n").alias("n"))


def _tagged(order: int, key) -> F.Column:
    """Keys of different orders side by side: the order plus one in the top byte, so that no key is 0."""
    return F.lit((order + 1) << 56).bitwiseOR(key)


class PpmModel:
    """Folders of the model's tables, and the totals of the word baseline."""

    def __init__(self, order: int, grams: str, contexts: str, words: str, tokens: int, distinct: int, ends: int):
        self.order, self.grams, self.contexts, self.words = order, grams, contexts, words
        self.tokens, self.distinct, self.ends = tokens, distinct, ends


def fit_ppm(training: DataFrame, order: int = ORDER) -> PpmModel:
    """Count ``training(doc_id, text)`` and lay down the tables. At most order 6."""
    if not 0 <= order <= 6:
        raise ValueError("order must be 0 to 6")
    spark = training.sparkSession
    counts = materialize(training_counts(training, order), "ppm-counts")
    level = counts.where("kind = 0").select("key", "n")
    grams, contexts = None, None
    below = {order: level}
    for k in range(order - 1, -1, -1):
        shorter = below[k + 1].select(F.col("key").bitwiseAND(F.lit((1 << 8 * (k + 1)) - 1)).alias("key")).groupBy("key").agg(F.count("*").alias("n"))
        below[k] = materialize(shorter, "ppm-level")
    for k in range(order, -1, -1):
        own = below[k].select("key", "n", F.shiftrightunsigned("key", 8).alias("context"))
        if k:
            under = below[k - 1].select(F.col("key").alias("suffix"), F.col("n").alias("lower"))
            own = own.withColumn("suffix", F.col("key").bitwiseAND(F.lit((1 << 8 * k) - 1))).join(under, "suffix")
        else:
            own = own.withColumn("lower", F.lit(0))
        of = own.groupBy("context").agg(F.sum("n").alias("total"), F.count("*").alias("symbols"), F.sum("lower").alias("excluded"))
        rows = of.select(_tagged(k, F.col("context")).alias("key"), "total", "symbols", "excluded")
        contexts = rows if contexts is None else contexts.unionByName(rows)
        cells = below[k].select(_tagged(k, F.col("key")).alias("key"), F.col("n").alias("n"))
        if k == order:  # the usual case is one lookup: the cost itself
            whole = of.select(F.col("context"), (2 * F.col("total")).alias("whole"))
            costs = below[k].withColumn("context", F.shiftrightunsigned("key", 8)).join(whole, "context")
            cells = costs.select(_tagged(k, F.col("key")).alias("key"), F.log10((2 * F.col("n") - 1) / F.col("whole")).alias("n"))
        cells = cells.select("key", F.col("n").cast("double").alias("n"))
        grams = cells if grams is None else grams.unionByName(cells)
    at = scratch(spark, "ppm")
    write_map(materialize(grams, "ppm-grams"), f"{at}/grams", ["n"])
    write_map(materialize(contexts, "ppm-contexts"), f"{at}/contexts", ["total", "symbols", "excluded"])
    words = counts.where("kind = 1 and key <> 0").select("key", "n")
    write_map(words, f"{at}/words", ["n"])
    total, distinct, ends = counts.where("kind > 0").agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*"), F.coalesce(F.sum(F.when(F.col("kind") == 2, F.col("n"))), F.lit(0))).first()
    return PpmModel(order, f"{at}/grams", f"{at}/contexts", f"{at}/words", total, distinct, ends)


_MAPS: dict[str, HashMap] = {}


@forgettable
def _close() -> None:
    _MAPS.clear()


def _map(uri: str) -> HashMap:
    if uri not in _MAPS:
        if len(_MAPS) > 6:
            _MAPS.clear()
        _MAPS[uri] = HashMap(uri)
    return _MAPS[uri]


def symbol_costs(keys: np.ndarray, order: int, grams: HashMap, contexts: HashMap) -> np.ndarray:
    """Log10 probabilities of the last bytes of packed grams, all at once: those not settled in one order go on to the next."""
    out = np.zeros(len(keys))
    tag = lambda k: _U((k + 1) << 56)
    hit, (cost,) = grams.lookup(keys | tag(order))
    out[hit] = cost[hit]
    todo = np.flatnonzero(~hit)
    gone = np.zeros(len(todo))  # of the longer context: symbols, and their count in the shorter one
    gone_n = np.zeros(len(todo))
    for k in range(order, -1, -1):
        if not len(todo):
            break
        own = keys[todo] & _U((1 << 8 * (k + 1)) - 1)
        there, (total, symbols, excluded) = contexts.lookup((own >> _U(8)) | tag(k))
        left, kinds = total - gone_n, symbols - gone
        usable = there & (kinds > 0)
        whole = np.where(usable, 2 * left, 1.0)
        if k < order:
            seen, (n,) = grams.lookup(own | tag(k))
            seen &= usable
            out[todo[seen]] += np.log10((2 * n[seen] - 1) / whole[seen])
        else:
            seen = np.zeros(len(todo), bool)
        paid = usable & ~seen
        out[todo[paid]] += np.log10(kinds[paid] / whole[paid])
        # symbols of a context are among those of its shorter one: only the last exclusion matters
        gone, gone_n = np.where(there, symbols, 0.0)[~seen], np.where(there, excluded, 0.0)[~seen]
        todo = todo[~seen]
    if len(todo):
        rest = 256 - gone
        out[todo] -= np.log10(np.maximum(rest, 1))
    return out


def score_ppm(docs: DataFrame, model: PpmModel) -> DataFrame:
    """``doc_id, n_tokens, n_known, train_tokens, base_score, score`` of every row of ``docs(doc_id, text)``."""
    bounded_batches(docs.sparkSession)
    order, tokens, distinct, ends = model.order, model.tokens, model.distinct, model.ends
    g, c, w = model.grams, model.contexts, model.words
    floor = tokens + 1.0 * (distinct + 1)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("ppm")
        grams, contexts, words = _map(g), _map(c), _map(w)
        for ids, texts in _in_chunks(batches):
            n = len(texts)
            keys, owner = gram_keys(texts, order)
            total = np.bincount(owner, symbol_costs(keys, order, grams, contexts), n)
            hashes, of = word_hashes(texts)
            known, (count,) = words.lookup(hashes)
            base = np.bincount(of, np.log10((count + 1) / floor), n) + math.log10((ends + 1) / floor)
            yield pa.RecordBatch.from_arrays(
                [pa.array(ids, pa.int64()), pa.array(np.bincount(of, minlength=n) + 1), pa.array(np.bincount(of, known, n).astype(np.int64) + int(ends > 0)), pa.array(np.full(n, tokens, np.int64)), pa.array(base), pa.array(total)],
                ["doc_id", "n_tokens", "n_known", "train_tokens", "base_score", "score"],
            )

    rows = docs.select(F.col("doc_id").cast("long"), text_or_empty().alias("text"))
    return rows.mapInArrow(score, "doc_id long, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def score_adaptive(docs: DataFrame, order: int = ORDER, prime: list[str] | None = None) -> DataFrame:
    """``doc_id, score``: log10 probability of each text under a model that starts from the texts of ``prime`` and learns the text as it goes."""
    primed = [normalized(t) for t in prime or []]
    bounded_batches(docs.sparkSession)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("ppm")
        first = ByteTrie(order)
        for p in primed:
            first.train(p)
        for b in batches:
            out = []
            for t in b.column(1).to_pylist():
                trie = first.copy()
                out.append(trie.score(normalized(t)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(out, pa.float64())], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long"), text_or_empty().alias("text")).mapInArrow(score, "doc_id long, score double")


def op9_ppm_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Score all whole ``documents``; learned from those whose crc32(doc_id) mod 7 is not 2."""
    docs = table(spark, sf_dir, "documents").select("doc_id", text_or_empty().alias("text"))
    held = F.pmod(F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))), F.lit(7)) == 2  # a null id counts as the empty text
    out = score_ppm(docs, fit_ppm(docs.where(~held)))
    return out.select("doc_id", held.alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
