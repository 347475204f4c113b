"""Pattern search with a gram index.

Two forms give the same answers and the same trace:

* relational (``candidates``, ``trace``, ``match``): joins and aggregates on (query, gram, item), for large batches of patterns and as
  the twin that SQL can check;
* sharded (``GramIndex``): every shard of some 100,000 words is a small index of its own in a file; one task maps it into memory, looks up and decodes only the
  lists that the patterns ask for, shortest first, stops when few candidates are left, and reads and verifies those words. Nothing is shuffled.

The index is a crude filter: whatever it lets through is matched in full, so answers depend on no parameter.
"""

from __future__ import annotations

import itertools
import json
import math
import re
from collections.abc import Iterator
from dataclasses import asdict, dataclass, replace
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexigram.functions import grams, patterns
from lexigram.operators import lexicon as lex
from lexigram.operators import postings
from lexigram.operators.shards import GramShard, Words, write_gram_shard
from lexigram.plans.sides import BATCH_PATTERNS, dealt, few, sent
from lexigram.plans.storage import Store, materialize, scratch


def ranked_lists(pats: DataFrame, pairs_: DataFrame, n: int, skip_prefix: bool = False) -> DataFrame:
    """``qid, gram, p, r, k``: lists of each query, shortest first; queries with a gram that the index lacks are left out."""
    asked = patterns.pattern_grams(pats, n, skip_prefix)
    lists = pairs_.groupBy("gram").agg(F.count("*").alias("p"))
    known = asked.join(lists, "gram", "left")
    by_query = Window.partitionBy("qid")
    complete = known.withColumn("missing", F.count_if(F.col("p").isNull()).over(by_query)).where("missing = 0")
    r = F.row_number().over(by_query.orderBy("p", "gram"))
    return complete.select("qid", "gram", "p", r.alias("r"), F.count("*").over(by_query).alias("k"))


def missing_grams(pats: DataFrame, pairs_: DataFrame, n: int) -> DataFrame:
    """``qid, gram`` asked for but not in the index: such queries have no answer."""
    return patterns.pattern_grams(pats, n).join(pairs_.select("gram").distinct(), "gram", "left_anti").select("qid", "gram")


def candidates(pats: DataFrame, pairs_: DataFrame, n: int, skip_prefix: bool = False) -> DataFrame:
    """``qid, item`` in all lists of the query (no threshold). Only items of the shortest list are followed into the others."""
    ranked, small = materialize(ranked_lists(pats, pairs_, n, skip_prefix), "ranked"), few(pats)
    first = pairs_.join(sent(ranked.where("r = 1"), small), "gram").select("qid", "item", "k")
    rest = dealt(followed(ranked, first, pairs_, small).groupBy("qid", "item").agg(F.count("*").alias("m")))
    return first.join(rest, ["qid", "item"], "left").where(F.coalesce("m", F.lit(0)) == F.col("k") - 1).select("qid", "item")


def followed(ranked: DataFrame, first: DataFrame, pairs_: DataFrame, small: bool) -> DataFrame:
    """``qid, item, r``: items of the shortest list that are in the others as well. Only lists that are asked for are shuffled."""
    rest = ranked.where("r > 1").select("qid", "gram", "r")
    lists = dealt(pairs_.join(sent(rest.select("gram").distinct(), small), "gram", "left_semi"))
    return first.join(sent(rest, small), "qid").join(lists, ["gram", "item"]).select("qid", "item", "r")


def survival(ranked: DataFrame, pairs_: DataFrame, small: bool = False) -> DataFrame:
    """``qid, item, m``: the item is in the m shortest lists of the query, and not in the next. ``small``: the lists are few enough to be sent to every task."""
    first = pairs_.join(sent(ranked.where("r = 1"), small), "gram").select("qid", "item")
    later = followed(ranked, first, pairs_, small)
    chain = later.withColumn("nth", F.row_number().over(Window.partitionBy("qid", "item").orderBy("r")) + 1)
    run = chain.where("nth = r").groupBy("qid", "item").agg(F.max("r").alias("m"))
    return first.join(dealt(run), ["qid", "item"], "left").select("qid", "item", F.coalesce("m", F.lit(1)).alias("m"))


def stopped(ranked: DataFrame, survivors: DataFrame, threshold: int | None) -> DataFrame:
    """``qid, s, decoded``: lists merged until fewer than ``threshold`` items are left (None: one list), and postings decoded."""
    counts = survivors.groupBy("qid", "m").agg(F.count("*").alias("c"))
    alive = ranked.join(counts, "qid", "left").groupBy("qid", "r", "k").agg(F.sum(F.when(F.col("m") >= F.col("r"), F.col("c")).otherwise(0)).alias("alive"))
    few = F.min(F.when(F.col("alive") < threshold, F.col("r"))) if threshold is not None else F.lit(1)
    s = alive.groupBy("qid").agg(few.alias("s"), F.first("k").alias("k")).select("qid", F.coalesce("s", "k").cast("int").alias("s"))
    return ranked.join(s, "qid").where("r <= s").groupBy("qid").agg(F.first("s").alias("s"), F.sum("p").alias("decoded"))


def verify(cands: DataFrame, pats: DataFrame, lexicon: DataFrame, block: int = 1, matcher: str = "like") -> DataFrame:
    """``qid, ord, word`` of candidates that match in full; blocks are opened through their ordinals."""
    word = dealt(lexicon.select(postings.item_of(lexicon, block).alias("item"), "ord", "word"))
    if matcher == "like":
        return cands.join(word, "item").join(patterns.shapes(pats), "qid").where(patterns.MATCHES).select("qid", "ord", "word")
    joined = cands.join(word, "item").join(pats.select("qid", patterns.to_regex("pattern").alias("rx")), "qid")
    return joined.where("word rlike rx").select("qid", "ord", "word")


def without_grams(pats: DataFrame, n: int) -> DataFrame:
    """Patterns from which no gram can be had: the index cannot help."""
    return pats.where(F.size(patterns.grams("pattern", n)) == 0)


def match(pats: DataFrame, lexicon: DataFrame, n: int = 3, block: int = 1, threshold: int | None = 1, pairs_: DataFrame | None = None) -> DataFrame:
    """``qid, ord, word``: the answers. Patterns without grams are matched against all words."""
    pairs_ = postings.pairs(lexicon, n, block) if pairs_ is None else dealt(pairs_)
    if threshold == 1:
        cands = candidates(pats, pairs_, n)
    else:
        ranked = materialize(ranked_lists(pats, pairs_, n), "ranked")
        survivors = survival(ranked, pairs_, few(pats))
        cands = survivors.join(stopped(ranked, survivors, threshold), "qid").where("m >= s").select("qid", "item")
    found = verify(cands, pats, lexicon, block)
    return found.unionByName(scan(lexicon, without_grams(pats, n)))


def scan(lexicon: DataFrame, pats: DataFrame, at_once: int = BATCH_PATTERNS) -> DataFrame:
    """Every word against every pattern; the patterns are the broadcast side, ``at_once`` of them at a time."""
    shapes, n = patterns.shapes(pats), pats.count()
    parts = -(-n // at_once)
    out = None
    for i in range(max(parts, 1)):
        own = shapes if parts < 2 else shapes.where(F.pmod(F.xxhash64("qid"), F.lit(parts)) == i)
        hits = lexicon.select("ord", "word").join(F.broadcast(own), F.expr(patterns.MATCHES)).select("qid", "ord", "word")
        out = hits if out is None else out.unionByName(hits)
    return out


def match_repeated(pats: DataFrame, lexicon: DataFrame, pairs_: DataFrame, n: int) -> DataFrame:
    """``qid, ord, word`` for ``pats(qid, pattern, rx)``: the literal pattern filters, a regular expression with back-references decides."""
    found = candidates(pats, pairs_, n).join(dealt(lexicon.select(F.col("ord").alias("item"), "ord", "word")), "item").select("qid", "ord", "word")
    return found.unionByName(scan(lexicon, without_grams(pats, n))).join(pats.select("qid", "rx"), "qid").where("word rlike rx").select("qid", "ord", "word")


def tagged_candidates(pats: DataFrame, lexicon: DataFrame) -> DataFrame:
    """``qid, item`` by an index of single letters that knows which are first and last in their word.

    A letter of a pattern whose place is open may be any of the three: its list is the union of theirs.
    """
    parts = patterns.fragments("pattern")
    spot = F.posexplode(parts).alias("i", "f")
    split = pats.select("qid", F.size(parts).alias("k"), spot).withColumn("c", F.explode(F.filter(F.arrays_zip(F.split("f", "").alias("c"), F.sequence(F.lit(0), F.char_length("f") - 1).alias("j")), lambda x: x["c"] != "")))
    j, size = F.col("c.j"), F.char_length("f")
    from_start, from_end = (F.col("i") == 0) & F.startswith("f", F.lit(grams.MARKER)), (F.col("i") == F.col("k") - 1) & F.endswith("f", F.lit(grams.MARKER))
    first, last = from_start & (j == 1), from_end & (j == size - 2)
    ends = (from_start & (j == 0)) | (from_end & (j == size - 1))
    letter = F.col("c.c")
    inner = (from_start & (j > 1)) | (~from_start & ~from_end)
    tags = F.when(first, F.array(F.lit("b"))).when(last, F.array(F.lit("e"), F.lit("b"))).when(inner & from_start, F.array(F.lit("m"), F.lit("e"))).otherwise(F.array(F.lit("b"), F.lit("m"), F.lit("e")))
    asked = split.where(~ends).select("qid", letter.alias("letter"), tags.alias("tags")).distinct()
    need = asked.groupBy("qid").agg(F.count("*").alias("k"))
    lists = asked.withColumn("gram", F.explode(F.transform("tags", lambda t: F.concat(F.col("letter"), t))))
    tagged = lexicon.select((F.col("ord") + 1).alias("item"), F.explode(F.array_distinct(grams.tagged_unigrams("word"))).alias("gram"))
    some = lists.join(postings.as_bitmap(tagged), "gram").groupBy("qid", "letter", "tags", "bucket").agg(F.bitmap_or_agg("bitmap").alias("bitmap"))
    every = some.groupBy("qid", "bucket").agg(F.bitmap_and_agg("bitmap").alias("bitmap"), F.count("*").alias("m")).join(need, "qid").where("m = k")
    return postings.items_of_bitmaps(every.where(F.bitmap_count("bitmap") > 0))


def trace(pats: DataFrame, lexicon: DataFrame, n: int = 3, block: int = 1, threshold: int | None = 1, pairs_: DataFrame | None = None) -> DataFrame:
    """``qid, lists_merged, postings_decoded, items_left, words_checked, answers`` of every query that has grams."""
    pairs_ = dealt(materialize(postings.pairs(lexicon, n, block), "pairs") if pairs_ is None else pairs_)
    ranked = materialize(ranked_lists(pats, pairs_, n), "ranked")
    survivors = materialize(survival(ranked, pairs_, few(pats)), "survivors")
    ends = stopped(ranked, survivors, threshold)
    left = survivors.join(ends, "qid").where("m >= s").select("qid", "item")
    words = lexicon.groupBy((F.floor(F.col("ord") / block)).cast("long").alias("item")).agg(F.count("*").alias("w"))
    checked = left.join(words, "item").groupBy("qid").agg(F.count("*").alias("items"), F.sum("w").alias("checked"))
    answers = verify(left, pats, lexicon, block).groupBy("qid").agg(F.count("*").alias("answers"))
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("long")
    asked = pats.where(F.size(patterns.grams("pattern", n)) > 0).select("qid")
    joined = asked.join(ends, "qid", "left").join(checked, "qid", "left").join(answers, "qid", "left")
    return joined.select("qid", zero("s").alias("lists_merged"), zero("decoded").alias("postings_decoded"), zero("items").alias("items_left"), zero("checked").alias("words_checked"), zero("answers").alias("answers"))


def expand_to_docs(answers: DataFrame, tokens_: DataFrame) -> DataFrame:
    """``qid, doc``: documents with a word that answers the query. Only tokens that answer some query are shuffled."""
    some = tokens_.select("word", "doc").join(answers.select("word").distinct(), "word", "left_semi").distinct()
    return answers.select("qid", "word").join(dealt(some), "word").select("qid", "doc").distinct()


def docs_all_of(docs: DataFrame, queries: int) -> DataFrame:
    """Documents that answer every one of ``queries`` queries."""
    return docs.groupBy("doc").agg(F.count_distinct("qid").alias("q")).where(F.col("q") == queries).select("doc")


# The sharded form.


@dataclass(frozen=True)
class IndexMeta:
    n: int
    block: int
    code: str
    order_by: str
    drop_first: bool
    words: int
    bytes: int
    #: a line per shard: its file, first ordinal, words, bytes, and its least and greatest word
    shards: tuple[dict, ...]
    shard_words: int


TRACE = pa.schema([("qid", pa.int64()), ("shard", pa.int32()), ("lists_merged", pa.int32()), ("postings_decoded", pa.int64()), ("items_left", pa.int64()), ("words_checked", pa.int64()), ("answers", pa.int64())])
ANSWER = pa.schema([("qid", pa.int64()), ("ord", pa.int64()), ("word", pa.string())])
DDL = {pa.int64(): "long", pa.int32(): "int", pa.string(): "string"}


def ddl(schema: pa.Schema) -> str:
    return ", ".join(f"{f.name} {DDL[f.type]}" for f in schema)


class GramIndex:
    """A written index: a file per shard and a directory of them, of which every insertion writes a new version.

    Shards of an insertion are a delta: they have the next ordinals and entries of their own, and nothing old is coded again. In a sorted index each shard
    is sorted in itself, which is all that lookups need; ``compact`` sorts and numbers everything anew.
    """

    def __init__(self, spark: SparkSession, uri: str):
        self.spark, self.uri = spark, uri
        self.meta = read_meta(uri)

    @classmethod
    def write(cls, lexicon: DataFrame, order_by: str, n: int = 3, block: int = 1, code: str = "uniform", drop_first: bool = False, shards: int | None = None, uri: str | None = None) -> GramIndex:
        """Build every shard in one task, in memory; words are dealt by ordinal, postings never leave their shard.

        ``drop_first`` leaves out the gram at the start of each word; no query asks for it then, and a sorted index has no need to.
        """
        if drop_first and n < 2:
            raise ValueError("single letters have no first gram to leave out")
        spark = lexicon.sparkSession
        words, size = lexicon.agg(F.count("*"), F.coalesce(F.sum("n_bytes"), F.lit(0))).first()
        shards = shards or lex.shards(words)
        shard_words = max(block, -(-max(words, 1) // shards // block) * block)
        uri = uri or scratch(spark, "index")
        Store(uri).make()
        lines = _write_shards(lexicon.select("ord", "word"), uri, "base", 0, words, shard_words, n, block, code, drop_first)
        write_meta(uri, 0, IndexMeta(n, block, code, order_by, drop_first, words, size, lines, shard_words))
        return cls(spark, uri)

    def append(self, fresh: DataFrame) -> GramIndex:
        """The index with a delta of the words ``fresh(word)`` that it lacks, in the order of ``ord`` if there is one, else sorted."""
        m = self.meta
        new = fresh.join(self.words().select("word"), "word", "left_anti")
        order = [F.col("ord")] if "ord" in fresh.columns and m.order_by != "sorted" else [F.col("word")]
        numbered = lex.assign_ordinals(new.select("word", *(["ord"] if "ord" in fresh.columns else [])).dropDuplicates(["word"]), order).select((F.col("ord") + m.words).alias("ord"), "word", "n_bytes")
        words, size = numbered.agg(F.count("*"), F.coalesce(F.sum("n_bytes"), F.lit(0))).first()
        if not words:
            return self
        version = latest(self.uri) + 1
        lines = _write_shards(numbered.select("ord", "word"), self.uri, f"delta{version:05d}", m.words, words, m.shard_words, m.n, m.block, m.code, m.drop_first)
        write_meta(self.uri, version, replace(m, words=m.words + words, bytes=m.bytes + size, shards=m.shards + lines))
        return GramIndex(self.spark, self.uri)

    def compact(self, shards: int | None = None) -> GramIndex:
        """A new index of base and deltas with the same parameters; sorted ones are sorted and numbered anew, others keep their ordinals."""
        m, words = self.meta, self.words()
        if m.order_by == "sorted":
            whole = lex.assign_ordinals(words.select("word"), [F.col("word")]).select("ord", "word", "n_bytes")
        else:
            whole = words.withColumn("n_bytes", F.octet_length("word").cast("long") + 1)
        return GramIndex.write(whole, m.order_by, m.n, m.block, m.code, m.drop_first, shards)

    def _each(self, numbers: list[int], read, schema: pa.Schema) -> DataFrame:
        """Rows that ``read(shard line)`` yields for some shards, a task each."""
        uri, lines = self.uri, self.meta.shards

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for i in b.column(0).to_pylist():
                    for cols in read(uri, i, lines[i]):
                        yield pa.RecordBatch.from_arrays([pa.array(c, t.type) for c, t in zip(cols, schema, strict=True)], schema=schema)

        ids = self.spark.range(0, len(numbers), 1, max(1, len(numbers)))
        if numbers != list(range(len(numbers))):
            ids = ids.select(F.get(F.array(*map(F.lit, numbers or [0])), F.col("id").cast("int")).cast("long").alias("id"))
        return ids.mapInArrow(run, ddl(schema))

    def words(self) -> DataFrame:
        """``ord, word`` of all shards."""

        def read(uri: str, i: int, line: dict) -> Iterator[list]:
            words = Words(uri, line["name"])
            for lo in range(0, words.n, 65_536):
                own = words.stretch(lo, min(lo + 65_536, words.n))
                yield [range(words.base + lo, words.base + lo + len(own)), own]

        return self._each(list(range(len(self.meta.shards))), read, pa.schema([("ord", pa.int64()), ("word", pa.string())]))

    def entries(self, asked: list[str] | None = None, strategy: str = "sorted") -> DataFrame:
        """``shard, gram, p, b, bits`` of all entries, or of those ``asked`` for, by binary search or by hash."""

        def read(uri: str, i: int, line: dict) -> Iterator[list]:
            own = GramShard(uri, line["name"], strategy)
            p, b, bits = (own.file.array(k) for k in ("p", "b", "bits"))
            at = range(len(p)) if asked is None else sorted({k for g in asked if (k := own.find(g)) is not None})
            for lo in range(0, len(at), 65_536):
                part = np.array(at[lo : lo + 65_536], np.int64)
                yield [np.full(len(part), i, np.int32), [own.gram(int(k)).decode() for k in part], p[part], b[part], bits[part]]

        return self._each(list(range(len(self.meta.shards))), read, pa.schema([("shard", pa.int32()), ("gram", pa.string()), ("p", pa.int64()), ("b", pa.int64()), ("bits", pa.int64())]))

    def size(self) -> DataFrame:
        """``shard, words, grams, entry_bytes, file_words``: what the files hold."""
        e = self.entries().groupBy("shard").agg(F.count("*").alias("grams"), F.sum(F.floor((F.col("bits") + 7) / 8)).cast("long").alias("entry_bytes"))
        lines = self.spark.createDataFrame([(i, x["words"], x["bytes"]) for i, x in enumerate(self.meta.shards)], "shard int, words long, word_bytes long")
        return lines.join(e, "shard", "left").na.fill(0)

    def search(self, pats: DataFrame, threshold: int | str | None = "1%", skip_prefix: bool | None = None, traced: bool = False, strategy: str = "sorted") -> DataFrame:
        """Answers ``qid, ord, word``, or with ``traced`` the work per query and shard.

        ``threshold`` is in items, a share of the items of a shard, or None for the shortest list alone. With a sorted lexicon the literal
        prefix of a pattern narrows the items first, and a pattern without wildcards is looked up without the index. Shards whose least and greatest
        word leave no room for any pattern are not opened. Patterns travel with the tasks; more than ``BATCH_PATTERNS`` go batch by batch.
        """
        m = self.meta
        ordered = m.order_by == "sorted" and skip_prefix is not False
        schema = TRACE if traced else ANSWER
        out = None
        for rows in batches_of(pats):
            plans = [QueryPlan.of(r.qid, r.pattern, m.n, ordered, m.drop_first) for r in rows]
            numbers = [i for i, line in enumerate(m.shards) if traced or any(p.may_be_in(line) for p in plans)]

            def read(uri: str, i: int, line: dict, plans=plans) -> Iterator[list]:
                own = Shard(i, uri, line, m, strategy)
                found = [own.answer(p, threshold) for p in plans if traced or p.may_be_in(line)]
                if traced:
                    yield list(zip(*[work for work, _ in found], strict=True)) or [[]] * len(TRACE)
                else:
                    hits = [(q, own.words.base + at, w) for (q, *_), at_words in found for at, w in at_words]
                    yield list(zip(*hits, strict=True)) or [[]] * len(ANSWER)

            part = self._each(numbers, read, schema)
            out = part if out is None else out.unionByName(part)
        return out if out is not None else self.spark.createDataFrame([], ddl(schema))


def batches_of(pats: DataFrame) -> Iterator[list]:
    """Rows ``qid, pattern`` in lists of at most ``BATCH_PATTERNS``, one on the driver at a time."""
    rows: list = []
    for r in pats.select("qid", "pattern").toLocalIterator() if pats.count() > BATCH_PATTERNS else pats.select("qid", "pattern").collect():
        rows.append(r)
        if len(rows) == BATCH_PATTERNS:
            yield rows
            rows = []
    if rows:
        yield rows


def latest(uri: str) -> int:
    return max(int(n[5:10]) for n in Store(uri).names() if n.startswith("meta-"))


def read_meta(uri: str) -> IndexMeta:
    facts = json.loads(Store(uri).read(f"meta-{latest(uri):05d}.json"))
    return IndexMeta(**facts | {"shards": tuple(facts["shards"])})


def write_meta(uri: str, version: int, meta: IndexMeta) -> None:
    Store(uri).write(f"meta-{version:05d}.json", [json.dumps(asdict(meta)).encode()])


def _write_shards(words: DataFrame, uri: str, tag: str, base: int, count: int, shard_words: int, n: int, block: int, code: str, drop_first: bool) -> tuple[dict, ...]:
    """Write ``words(ord, word)`` with ordinals from ``base`` on as shards; a line per shard comes to the driver."""
    shards = max(1, -(-count // shard_words))

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[str] = []
        shard = None

        def flush() -> pa.RecordBatch:
            line = write_gram_shard(uri, f"{tag}-{shard:05d}.shard", base + shard * shard_words, held, n, block, code, drop_first)
            return pa.RecordBatch.from_arrays([pa.array([json.dumps(line)])], ["line"])

        for b in batches:
            own = b.column(0).to_numpy(zero_copy_only=False)
            for s, lo in zip(*np.unique(own, return_index=True), strict=True):
                if shard is not None and s != shard:
                    yield flush()
                    held = []
                shard = int(s)
                held += b.column(2).slice(lo, int(np.searchsorted(own, s, "right")) - lo).to_pylist()
        if shard is not None:
            yield flush()

    cut = words.select(F.floor((F.col("ord") - base) / shard_words).cast("int").alias("shard"), "ord", "word")
    lines = cut.repartitionById(shards, F.col("shard")).sortWithinPartitions("shard", "ord").mapInArrow(build, "line string").collect()
    return tuple(sorted((json.loads(r.line) for r in lines), key=lambda x: x["base"]))


@lru_cache(BATCH_PATTERNS)
def matcher_of(pattern: str) -> re.Pattern:
    return re.compile(patterns.regex(pattern))


@dataclass(frozen=True)
class QueryPlan:
    """What a pattern asks of an index: grams that every answer has, and for pieces with classes alternatives of which one must hold."""

    qid: int
    pattern: str
    grams: tuple[str, ...]
    options: tuple[tuple[tuple[str, ...], ...], ...]
    prefix: str
    full: str | None

    @property
    def matcher(self) -> re.Pattern:
        return matcher_of(self.pattern)

    def may_be_in(self, line: dict) -> bool:
        """Whether a shard with these least and greatest words can have an answer."""
        key, first, last = (x.encode() for x in (self.full or self.prefix, line["first"], line["last"]))
        return not line["words"] or not key or (first[: len(key)] <= key <= last if self.full is None else first <= key <= last)

    @classmethod
    def of(cls, qid: int, pattern: str, n: int, ordered: bool, drop_first: bool = False) -> QueryPlan:
        parts = patterns.parse(pattern)
        from_start, from_end = not patterns.starts_open(pattern), not patterns.ends_open(pattern)
        found: set[str] = set()
        options: list[tuple[tuple[str, ...], ...]] = []
        prefix, full = "", None
        for k, f in enumerate(parts):
            anchored = k == 0 and from_start
            literal = [next(iter(c)) if len(c) == 1 else None for c in f]
            lead = next((i for i, c in enumerate(literal) if c is None), len(f)) if anchored else 0
            if anchored:
                prefix = "".join(literal[1:lead])
            if anchored and len(parts) == 1 and from_end and lead == len(f):
                prefix, full = prefix[:-1], prefix[:-1]
            lo, hi = (0, len(f)) if n > 1 else (int(anchored), len(f) - int(k == len(parts) - 1 and from_end))
            spans = [i for i in range(lo, hi - n + 1) if not (anchored and (ordered and i + n <= lead or drop_first and i == 0))]
            found |= {"".join(literal[i : i + n]) for i in spans if None not in literal[i : i + n]}
            mixed = [i for i in spans if None in literal[i : i + n]]
            size = math.prod(len(c) for c in f[mixed[0] : mixed[-1] + n]) if mixed else 0
            if 0 < size <= patterns.ALTERNATIVES:
                base = mixed[0]
                texts = ["".join(t) for t in itertools.product(*[sorted(c) for c in f[base : mixed[-1] + n]])]
                options.append(tuple(tuple(sorted({t[i - base : i - base + n] for i in mixed})) for t in texts))
        return cls(qid, pattern, tuple(sorted(found)), tuple(options), prefix if ordered else "", full if ordered else None)


class Shard:
    """One shard in one task."""

    def __init__(self, number: int, uri: str, line: dict, meta: IndexMeta, strategy: str = "sorted"):
        self.number, self.meta = number, meta
        self.index = GramShard(uri, line["name"], strategy)
        self.words, self.items = self.index.words, self.index.items

    def _options(self, options: tuple[tuple[str, ...], ...]) -> tuple[np.ndarray, int, int]:
        """Items in all lists of some alternative, lists merged and postings decoded."""
        merged, decoded, parts = 0, 0, [np.zeros(0, np.int64)]
        for alternative in options:
            lists = [self.index.find(g) for g in alternative]
            if None in lists:
                continue
            own = None
            for i in sorted(lists, key=self.index.size):
                got = self.index.list_of(i)
                merged, decoded = merged + 1, decoded + len(got)
                own = got if own is None else own[np.isin(own, got, assume_unique=True)]
            parts.append(own)
        return np.unique(np.concatenate(parts)), merged, decoded

    def answer(self, plan: QueryPlan, threshold: int | str | None) -> tuple[tuple, list[tuple[int, str]]]:
        """``(qid, shard, lists merged, postings decoded, items left, words checked, answers)`` and the answers by place."""
        cut = 0 if threshold is None else math.ceil(float(threshold[:-1]) / 100 * self.items) if isinstance(threshold, str) else threshold
        block, merged, decoded = self.meta.block, 0, 0
        lo, hi = 0, self.words.n
        left: np.ndarray | None = None
        if plan.full is not None:
            lo, hi = self.words.prefix_range(plan.full) if plan.full else (0, min(1, hi))
            hi = lo + int(lo < hi and self.words[lo] == plan.full)
            left = np.arange(lo // block, -(-hi // block)) if hi > lo else np.zeros(0, np.int64)
        else:
            if plan.prefix:
                lo, hi = self.words.prefix_range(plan.prefix)
                left = np.arange(lo // block, -(-hi // block)) if hi > lo else np.zeros(0, np.int64)
            lists = [(g, self.index.find(g)) for g in plan.grams]
            if any(i is None for _, i in lists):
                left = np.zeros(0, np.int64)
            elif left is None or len(left) >= max(cut, 1):
                enough = False
                for _, i in sorted(lists, key=lambda x: (self.index.size(x[1]), x[0])):
                    own = self.index.list_of(i)
                    decoded, merged = decoded + len(own), merged + 1
                    left = own if left is None else left[np.isin(left, own, assume_unique=True)]
                    if enough := threshold is None or len(left) < cut:
                        break
                for options in () if enough else plan.options:
                    own, m, d = self._options(options)
                    merged, decoded = merged + m, decoded + d
                    left = own if left is None else left[np.isin(left, own, assume_unique=True)]
                    if threshold is None or len(left) < cut:
                        break
                if left is None:
                    left = np.arange(self.items)
        places = (left[:, None] * block + np.arange(block)[None, :]).ravel() if block > 1 else left
        places = places[(places >= lo) & (places < hi)]
        match = plan.matcher.match if len(places) else None
        hits = [(i, w) for i, w in self.words.at(places) if match(w)]
        return (plan.qid, self.number, merged, decoded, len(left), len(places), len(hits)), hits
