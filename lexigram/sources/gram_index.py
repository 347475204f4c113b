"""A Python data source over a written gram index: ``spark.read.format("gramindex").load(path)`` gives ``ord, word`` of base and deltas.

Conditions on ``word`` that Spark can push (equal, starts with, ends with, contains) choose the lists to decode; every condition is
handed back, so Spark checks the rows again and the index stays a crude filter. A partition is a shard.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, Filter, InputPartition, StringContains, StringEndsWith, StringStartsWith

from lexigram.functions import patterns


@dataclass
class ShardPartition(InputPartition):
    shard: int


def quoted(text: str) -> str:
    """A pattern that matches just this text."""
    return text.replace("[", "\\[").replace("*", "\\*")


class GramIndexReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path
        self.patterns: list[str] = []

    def pushFilters(self, filters: list[Filter]) -> Iterable[Filter]:
        shapes = {EqualTo: "{}", StringStartsWith: "{}*", StringEndsWith: "*{}", StringContains: "*{}*"}
        for f in filters:
            shape = shapes.get(type(f))
            if shape and f.attribute == ("word",) and f.value:
                self.patterns.append(shape.format(quoted(f.value)))
            yield f

    def _plans(self, meta) -> list:
        from lexigram.operators.search import QueryPlan

        return [QueryPlan.of(0, p, meta.n, meta.order_by == "sorted", meta.drop_first) for p in self.patterns]

    def partitions(self) -> list[ShardPartition]:
        from lexigram.operators.search import read_meta

        meta = read_meta(self.path)
        plans = self._plans(meta)
        return [ShardPartition(i) for i, line in enumerate(meta.shards) if all(p.may_be_in(line) for p in plans)]

    def read(self, partition: ShardPartition) -> Iterator[tuple]:
        from lexigram.operators.search import Shard, read_meta

        meta = read_meta(self.path)
        own = Shard(partition.shard, self.path, meta.shards[partition.shard], meta)
        words, kept = own.words, None
        for p in self._plans(meta):
            hits = dict(own.answer(p, "1%")[1])
            kept = hits if kept is None else {i: w for i, w in kept.items() if i in hits}
        if kept is None:
            for lo in range(0, words.n, 65_536):
                yield from ((words.base + lo + i, w) for i, w in enumerate(words.stretch(lo, min(lo + 65_536, words.n))))
        else:
            yield from ((words.base + i, w) for i, w in sorted(kept.items()))


class GramIndexSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "gramindex"

    def schema(self) -> str:
        return "ord long, word string"

    def reader(self, schema) -> GramIndexReader:
        return GramIndexReader(self.options["path"])


def register(spark: SparkSession) -> None:
    """Make the source known and let Spark push conditions to it (a runtime setting)."""
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(GramIndexSource)


def where_matches(df: DataFrame, column: str, pattern: str) -> DataFrame:
    """Rows whose column matches a pattern, with a pushable condition for every literal piece beside the whole match."""
    col = F.col(column)
    parts = patterns.parse(pattern)
    out = df
    for k, f in enumerate(parts):
        first, last = k == 0 and not patterns.starts_open(pattern), k == len(parts) - 1 and not patterns.ends_open(pattern)
        letters = [next(iter(c)) if len(c) == 1 else None for c in f][int(first) : len(f) - int(last)]
        runs = "".join("\0" if c is None else c for c in letters).split("\0")
        for i, run in enumerate(runs):
            if first and last and len(runs) == 1:
                out = out.where(col == run)
            elif run:
                out = out.where(col.startswith(run) if first and i == 0 else col.endswith(run) if last and i == len(runs) - 1 else col.contains(run))
    return out.where(F.rlike(col, patterns.to_regex(F.lit(pattern))))
