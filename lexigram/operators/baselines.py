"""What gram indexes are compared with: full scans, rotations, suffixes, signatures and sorted pointers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexigram.functions import grams, patterns
from lexigram.functions.grams import MARKER
from lexigram.operators import postings, search
from lexigram.plans.sides import BATCH_PATTERNS, dealt, sent
from lexigram.plans.storage import materialize


scan = search.scan


def rotations(lexicon: DataFrame) -> DataFrame:
    """``rotation, ord, offset``: all rotations of a word and its marker, one more than it has letters."""
    marked = F.concat(F.col("word"), F.lit(MARKER))
    at = lexicon.select("ord", marked.alias("t"), F.explode(F.sequence(F.lit(0), F.char_length("word"))).alias("offset"))
    return at.select(F.concat(F.substr("t", F.col("offset") + 1), F.substr("t", F.lit(1), F.col("offset"))).alias("rotation"), "ord", "offset")


def rotation_fragments(pattern: Column | str = "pattern") -> Column:
    """Literal pieces to look up: the last and the first are one piece around the marker; a bare marker counts only when alone."""
    parts = patterns.fragments(pattern)
    n = F.size(parts)
    inner = F.when(n > 2, F.slice(parts, 2, F.greatest(n - 2, F.lit(0)))).otherwise(grams.empty_strings())
    both = F.concat(F.get(parts, n - 1), F.substr(F.get(parts, 0), F.lit(2)))
    around = F.when(n == 1, F.array(F.concat(F.substr(F.get(parts, 0), F.lit(2), F.char_length(F.get(parts, 0)) - 1), F.lit("")))).otherwise(F.array(both))
    pieces = F.concat(inner, around)
    useful = F.filter(pieces, lambda f: f != MARKER)
    return F.when(F.size(useful) > 0, useful).otherwise(pieces)


def rotation_ranges(rots: DataFrame, pats: DataFrame) -> DataFrame:
    """``qid, fragment, hits``: how many rotations start with each fragment."""
    pieces = pats.select("qid", F.explode(F.array_distinct(rotation_fragments())).alias("fragment"))
    counted = starts(rots.select(F.col("rotation").alias("text")), pieces).groupBy("fragment").agg(F.count("*").alias("hits"))
    return pieces.join(counted, "fragment", "left").select("qid", "fragment", F.coalesce("hits", F.lit(0)).alias("hits"))


def starts(texts: DataFrame, pieces: DataFrame) -> DataFrame:
    """``texts`` with each ``fragment`` of ``pieces`` that its column ``text`` starts with, by equality of beginnings of the lengths asked for."""
    some = pieces.select("fragment").distinct()
    counts = dict(map(tuple, some.groupBy(F.char_length("fragment")).count().collect()))  # at most as many rows as the longest pattern has characters
    lengths, small = sorted(counts), sum(counts.values()) <= BATCH_PATTERNS
    fitting = F.filter(F.array(*[F.lit(n) for n in lengths or [0]]), lambda n: n <= F.char_length("text"))
    cut = texts.withColumn("__n", F.explode(fitting)).withColumn("fragment", F.substr("text", F.lit(1), F.col("__n"))).drop("__n")
    return dealt(cut).join(sent(some, small), "fragment")


def rotation_match(rots: DataFrame, pats: DataFrame, lexicon: DataFrame) -> DataFrame:
    """Answers by rotations: the fragment with the fewest rotations gives the candidates, the matcher the answers."""
    best = materialize(rotation_ranges(rots, pats).groupBy("qid").agg(F.min_by("fragment", F.struct("hits", "fragment")).alias("fragment")), "fragments")
    cands = starts(rots.select(F.col("rotation").alias("text"), "ord"), best).join(best, "fragment").select("qid", F.col("ord").alias("item")).distinct()
    return search.verify(cands, pats, lexicon)


def longest_fragment(pattern: Column | str = "pattern") -> Column:
    longest = lambda a, b: F.when(F.char_length(b) > F.char_length(a), b).otherwise(a)
    return F.aggregate(patterns.fragments(pattern), F.lit(""), longest)


def suffixes(lexicon: DataFrame) -> DataFrame:
    """``suffix, ord, offset``: every position of the lexicon, without wrapping round; words are closed by markers."""
    t = F.concat(F.lit(MARKER), F.col("word"), F.lit(MARKER))
    at = lexicon.select("ord", t.alias("t"), F.explode(F.sequence(F.lit(0), F.char_length("word"))).alias("offset"))
    return at.select(F.substr("t", F.col("offset") + 1).alias("suffix"), "ord", "offset")


def suffix_match(sufs: DataFrame, pats: DataFrame, lexicon: DataFrame) -> DataFrame:
    """Answers by the longest fragment of each pattern, looked up as the start of a suffix."""
    asked = pats.select("qid", longest_fragment().alias("fragment"))
    cands = starts(sufs.select(F.col("suffix").alias("text"), "ord"), asked).join(asked, "fragment").select("qid", F.col("ord").alias("item")).distinct()
    return search.verify(cands, pats, lexicon)


def gram_bit(gram: Column, bits: int) -> Column:
    """Column of a signature that a gram sets."""
    return F.pmod(F.conv(F.substr(F.md5(gram), F.lit(1), F.lit(8)), 16, 10).cast("long"), F.lit(bits)).cast("int")


def signatures(lexicon: DataFrame, n: int, bits: int = 64, block: int = 1) -> DataFrame:
    """``item, sig``: a bitmap of hashed grams per word or block, as longs of 63 bits."""
    each = lexicon.select(postings.item_of(lexicon, block).alias("item"), F.explode(grams.of_word("word", n)).alias("gram"))
    words = each.select("item", gram_bit(F.col("gram"), bits).alias("bit")).groupBy("item", F.floor(F.col("bit") / 63).alias("k")).agg(_bits().alias("v"))
    filled = F.transform(F.sequence(F.lit(0).cast("long"), F.lit((bits - 1) // 63).cast("long")), lambda k: F.coalesce(F.try_element_at("m", k), F.expr("0L")))
    return words.groupBy("item").agg(F.map_from_entries(F.collect_list(F.struct("k", "v"))).alias("m")).select("item", filled.alias("sig"))  # a few longs an item


def _bits() -> Column:
    return F.bit_or(F.expr("shiftleft(1L, cast(bit % 63 as int))"))


def signature_match(sigs: DataFrame, pats: DataFrame, lexicon: DataFrame, n: int, bits: int = 63, block: int = 1) -> tuple[DataFrame, DataFrame]:
    """Candidates ``qid, item`` whose signature has all bits of the query, and the answers. Every signature is read against every query."""
    asked = patterns.pattern_grams(pats, n).select("qid", gram_bit(F.col("gram"), bits).alias("bit"))
    longs = asked.groupBy("qid", F.floor(F.col("bit") / 63).alias("k")).agg(_bits().alias("v")).groupBy("qid").agg(F.collect_list(F.struct("k", "v")).alias("mask"))
    masks = pats.select("qid").join(longs, "qid", "left").select("qid", F.coalesce("mask", F.expr("cast(array() as array<struct<k:bigint,v:bigint>>)")).alias("mask"))
    has = F.forall("mask", lambda x: F.get("sig", x["k"].cast("int")).bitwiseAND(x["v"]) == x["v"])
    out = None
    for part in query_blocks(masks):
        cands = sigs.join(F.broadcast(part), has).select("qid", "item")
        out = cands if out is None else out.unionByName(cands)
    return out, search.verify(out, pats, lexicon, block)


def query_blocks(queries: DataFrame, at_once: int = search.BATCH_PATTERNS) -> list[DataFrame]:
    """Queries in blocks that are small enough to be sent to every task."""
    parts = max(1, -(-queries.count() // at_once))
    return [queries] if parts == 1 else [queries.where(F.pmod(F.xxhash64("qid"), F.lit(parts)) == i) for i in range(parts)]


def signature_columns(lexicon: DataFrame, n: int, bits: int | None = None, block: int = 1) -> DataFrame:
    """``column, bucket, bitmap``: the same bits by column, each a bitmap of items; without ``bits`` every gram has a column of its own."""
    each = lexicon.select((postings.item_of(lexicon, block) + 1).alias("item"), F.explode(F.array_distinct(grams.of_word("word", n))).alias("gram"))
    column = F.col("gram") if bits is None else gram_bit(F.col("gram"), bits).cast("string")
    at, bucket = F.bitmap_bit_position("item"), F.bitmap_bucket_number("item")
    return each.groupBy(column.alias("column"), bucket.alias("bucket")).agg(F.bitmap_construct_agg(at).alias("bitmap"))


def column_candidates(columns: DataFrame, pats: DataFrame, n: int, bits: int | None = None) -> DataFrame:
    """``qid, item``: items whose bit is set in all columns of the query, by the conjunction of their bitmaps."""
    asked = patterns.pattern_grams(pats, n).select("qid", (F.col("gram") if bits is None else gram_bit(F.col("gram"), bits).cast("string")).alias("column")).distinct()
    need = asked.groupBy("qid").agg(F.count("*").alias("k"))
    both = asked.join(columns, "column").groupBy("qid", "bucket").agg(F.bitmap_and_agg("bitmap").alias("bitmap"), F.count("*").alias("m"))
    whole = both.join(need, "qid").where("m = k").where(F.bitmap_count("bitmap") > 0)
    return postings.items_of_bitmaps(whole)
