"""Sorted pointers, the fast competitors of gram indexes: one per character into rotations or suffixes, or one per word.

* ``rotation``: a word and its marker turned so that each character comes first; a fragment is a stretch of pointers, found by two binary searches, and the
  shortest stretch of a pattern's fragments gives the candidates;
* ``suffix``: the positions of the lexicon itself, without turning round; a pattern's longest fragment is looked up;
* ``word``: one pointer per word; only patterns without wildcards can be looked up.

A shard holds the words and its pointers in the order of what they point to; nothing that they point to is stored twice.
"""

from __future__ import annotations

import json
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexigram.functions import patterns
from lexigram.functions.grams import MARKER
from lexigram.operators import lexicon as lex
from lexigram.operators import search
from lexigram.operators.baselines import longest_fragment, rotation_fragments
from lexigram.operators.shards import ArrayFile, Words
from lexigram.plans.storage import Store, scratch

KINDS = ("rotation", "suffix", "word")
_MARK = MARKER.encode()


def _turned(kind: str, word: bytes, at: int) -> bytes:
    """What the pointer to a byte of a word (its terminator is the marker) stands for."""
    if kind == "rotation":
        return word[at:] + _MARK + word[:at]
    if kind == "suffix":
        return (_MARK + word + _MARK)[at:]
    return word


def _places(kind: str, word: bytes) -> list[int]:
    """Bytes of a word that pointers point to: where characters begin, and the marker."""
    if kind == "word":
        return [0]
    if kind == "rotation":
        return [i for i, c in enumerate(word) if c & 0xC0 != 0x80] + [len(word)]
    return [0] + [i + 1 for i, c in enumerate(word) if c & 0xC0 != 0x80]


def write_pointer_shard(uri: str, name: str, base: int, kind: str, words: list[str]) -> dict:
    raw = [w.encode() for w in words]
    keyed = [(_turned(kind, w, at), i, at) for i, w in enumerate(raw) for at in _places(kind, w)]
    keyed.sort()
    table = {"of": np.array([i for _, i, _ in keyed], np.int32), "at": np.array([at for _, _, at in keyed], np.int32)}
    ArrayFile.write(uri, name, {"base": base, "words": len(words)}, Words.arrays(raw) | table)
    return {"name": name, "base": base, "words": len(words), "pointers": len(keyed)}


class PointerShard:
    def __init__(self, uri: str, name: str, kind: str):
        self.kind, self.words = kind, Words(uri, name)
        self.of, self.at = self.words.file.array("of"), self.words.file.array("at")

    def key(self, k: int) -> bytes:
        return _turned(self.kind, self.words.raw(int(self.of[k])), int(self.at[k]))

    def stretch(self, fragment: str) -> tuple[int, int]:
        """Pointers to what starts with a fragment (is it, for words)."""
        want = fragment.encode()
        lo = bisect_left(range(len(self.of)), want, key=self.key)
        past = (lambda k: self.key(k) != want) if self.kind == "word" else (lambda k: not self.key(k).startswith(want))
        return lo, bisect_left(range(len(self.of)), True, lo=lo, key=past)


class PointerIndex:
    """Written pointers of one kind, a file per shard."""

    def __init__(self, spark: SparkSession, uri: str):
        self.spark, self.uri = spark, uri
        facts = json.loads(Store(uri).read("pointers.json"))
        self.kind, self.lines = facts["kind"], facts["shards"]

    @classmethod
    def write(cls, lexicon: DataFrame, kind: str = "rotation", shards: int | None = None, uri: str | None = None) -> PointerIndex:
        if kind not in KINDS:
            raise ValueError(f"kind must be one of {KINDS}")
        spark = lexicon.sparkSession
        n = lexicon.count()
        shards = shards or lex.shards(n)
        size = -(-max(n, 1) // shards)
        uri = uri or scratch(spark, "pointers")
        Store(uri).make()

        def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: dict[int, list[str]] = {}
            for b in batches:
                for s, w in zip(b.column(0).to_pylist(), b.column(2).to_pylist(), strict=True):
                    held.setdefault(s, []).append(w)
            for s, words in held.items():
                line = write_pointer_shard(uri, f"{kind}-{s:05d}.shard", s * size, kind, words)
                yield pa.RecordBatch.from_arrays([pa.array([json.dumps(line)])], ["line"])

        cut = lexicon.select(F.floor(F.col("ord") / size).cast("int").alias("shard"), "ord", "word")
        lines = cut.repartitionById(shards, F.col("shard")).sortWithinPartitions("shard", "ord").mapInArrow(build, "line string").collect()  # a line per shard
        facts = {"kind": kind, "shards": sorted((json.loads(r.line) for r in lines), key=lambda x: x["base"])}
        Store(uri).write("pointers.json", [json.dumps(facts).encode()])
        return cls(spark, uri)

    def search(self, pats: DataFrame, ranges: bool = False) -> DataFrame:
        """Answers ``qid, ord, word``, or with ``ranges`` the stretches ``qid, shard, fragment, hits``. Pointers to words pass over patterns with wildcards."""
        uri, kind, lines = self.uri, self.kind, self.lines
        schema = pa.schema([("qid", pa.int64()), ("shard", pa.int32()), ("fragment", pa.string()), ("hits", pa.int64())]) if ranges else search.ANSWER
        pieces = {"rotation": F.array_distinct(rotation_fragments()), "suffix": F.array(longest_fragment()), "word": F.array(patterns.literal("pattern"))}[kind]
        some = pats.where(patterns.is_full("pattern")) if kind == "word" else pats
        asked = some.select("qid", F.to_json(F.struct("pattern", pieces.alias("pieces"))).alias("pattern"))
        out = None
        for rows in search.batches_of(asked):
            plans = [(r.qid, *json.loads(r.pattern).values()) for r in rows]

            def run(batches: Iterator[pa.RecordBatch], plans=plans) -> Iterator[pa.RecordBatch]:
                for b in batches:
                    for i in b.column(0).to_pylist():
                        own = PointerShard(uri, lines[i]["name"], kind)
                        found = []
                        for qid, pattern, fragments in plans:
                            spans = [(hi - lo, f, lo, hi) for f in fragments for lo, hi in [own.stretch(f)]]
                            if ranges:
                                found += [(qid, i, f, n) for n, f, _, _ in spans]
                                continue
                            n, _, lo, hi = min(spans)
                            if n:
                                match = search.matcher_of(pattern).match
                                found += [(qid, own.words.base + at, w) for at, w in own.words.at(np.unique(own.of[lo:hi])) if match(w)]
                        cols = list(zip(*found, strict=True)) or [[]] * len(schema)
                        yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(cols, schema, strict=True)], schema=schema)

            part = self.spark.range(0, len(lines), 1, max(1, len(lines))).mapInArrow(run, search.ddl(schema))
            out = part if out is None else out.unionByName(part)
        return out if out is not None else self.spark.createDataFrame([], search.ddl(schema))

    def pointers(self) -> int:
        return sum(x["pointers"] for x in self.lines)
