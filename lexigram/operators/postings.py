"""Gram indexes: postings, gaps and coded entries."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexigram.functions import codes, grams
from lexigram.plans.sides import dealt


def item_of(lexicon: DataFrame, block: int = 1) -> Column:
    """What a word is indexed under: the column ``item`` where a lexicon has been cut into blocks of its own, else stretches of ``block`` ordinals."""
    if "item" in lexicon.columns:
        return F.col("item")
    return F.floor(F.col("ord") / block).cast("long") if block > 1 else F.col("ord")


def pairs(lexicon: DataFrame, n: int, block: int = 1, marked: bool = True, drop_first: bool = False) -> DataFrame:
    """Distinct ``gram, item``; an item is a word or a block of ``block`` neighbours, in which a repeat counts once."""
    return dealt(lexicon.select(item_of(lexicon, block).alias("item"), F.explode(F.array_distinct(grams.of_word("word", n, marked, drop_first))).alias("gram")).distinct())


#: Items of a stretch within which windows over a list run, so that the list of a frequent gram is many tasks.
STRETCH = 65_536


def gaps(pairs_: DataFrame) -> DataFrame:
    """``gram, item, gap``: the difference from the item before, items counted from 1. Lists are cut into stretches, whose ends are joined."""
    cut = pairs_.select("gram", "item", F.floor(F.col("item") / STRETCH).alias("stretch"))
    ends = cut.groupBy("gram", "stretch").agg(F.min("item").alias("item"), F.max("item").alias("last"))
    before = F.lag("last", 1, -1).over(Window.partitionBy("gram").orderBy("stretch"))  # a row per stretch
    firsts = ends.select("gram", "stretch", F.col("item").alias("first"), before.alias("before"))
    inside = F.lag("item").over(Window.partitionBy("gram", "stretch").orderBy("item"))
    joined = cut.withColumn("previous", inside).join(firsts, ["gram", "stretch"])
    return joined.select("gram", "item", (F.col("item") - F.coalesce("previous", "before")).alias("gap"))


def from_gaps(gaps_: DataFrame) -> DataFrame:
    """The items again, as running sums: within stretches of the list, and over the stretches' totals."""
    cut = gaps_.select("gram", "item", "gap", F.floor(F.col("item") / STRETCH).alias("stretch"))
    totals = cut.groupBy("gram", "stretch").agg(F.sum("gap").alias("sum"))
    ahead = Window.partitionBy("gram").orderBy("stretch").rowsBetween(Window.unboundedPreceding, -1)  # a row per stretch
    bases = totals.select("gram", "stretch", F.coalesce(F.sum("sum").over(ahead), F.lit(0)).alias("base"))
    up = Window.partitionBy("gram", "stretch").orderBy("item").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return cut.withColumn("run", F.sum("gap").over(up)).join(bases, ["gram", "stretch"]).select("gram", (F.col("base") + F.col("run") - 1).alias("item"))


def entry_sizes(pairs_: DataFrame, code: str, items: int) -> DataFrame:
    """``gram, p, b, bits`` of every entry, from closed forms; nothing is coded. Takes gaps as well as pairs."""
    g = pairs_ if "gap" in pairs_.columns else gaps(pairs_)
    if code == "doubling":
        facts = g.groupBy("gram").agg(F.count("*").alias("p"), F.expr("cast(percentile_disc(0.5) within group (order by gap) as bigint)").alias("b"))
    else:
        facts = g.groupBy("gram").agg(F.count("*").alias("p"))
        facts = facts.withColumn("b", codes.b_uniform(items, F.col("p")) if code == "uniform" else F.lit(0).cast("long"))
    sized = g.join(facts, "gram").withColumn("x", codes.bits(code, F.col("gap"), F.col("b"), items))
    return sized.groupBy("gram").agg(F.first("p").alias("p"), F.first("b").alias("b"), F.sum("x").alias("bits"))


def entries(pairs_: DataFrame, code: str, items: int, keys: tuple[str, ...] = ("shard", "gram")) -> DataFrame:
    """Coded entries ``*keys, p, b, gaps, payload, bits``; a list holds at most the ``items`` of its shard."""
    lists = pairs_.groupBy(*keys).agg(F.array_sort(F.collect_list("item")).alias("items"), F.count("*").alias("p"))
    shifted = F.transform("items", lambda v, i: v - F.coalesce(F.get("items", i - 1), F.lit(-1).cast("long")))
    lists = lists.select(*keys, "p", shifted.alias("gaps"))
    if code == "doubling":
        b = F.get(F.array_sort("gaps"), F.floor((F.size("gaps") - 1) / 2).cast("int"))
    elif code == "uniform":
        b = codes.b_uniform(items, F.col("p"))
    else:
        b = F.lit(1).cast("long")
    return codes.encode_entries(lists.select(*keys, "p", b.cast("long").alias("b"), "gaps"), code, items)


def as_bitmap(pairs_: DataFrame) -> DataFrame:
    """``gram, bucket, bitmap``: the same lists as bitmaps of 32,768 items each; buckets and bits count items from 1."""
    at, bucket = F.bitmap_bit_position("item"), F.bitmap_bucket_number("item")
    return pairs_.groupBy("gram", bucket.alias("bucket")).agg(F.bitmap_construct_agg(at).alias("bitmap"))


def items_of_bitmaps(bitmaps: DataFrame) -> DataFrame:
    """``qid, item`` of ``bitmaps(qid, bucket, bitmap)`` whose buckets start at 1 and whose first bit is item 0."""
    spread = bitmaps.select("qid", "bucket", F.posexplode(F.filter(F.transform(F.sequence(F.lit(0), F.octet_length("bitmap") - 1), lambda i: F.struct(i.alias("i"), F.conv(F.hex(F.substr("bitmap", i + 1, F.lit(1))), 16, 10).cast("int").alias("v"))), lambda x: x["v"] > 0)).alias("k", "x"))
    bits = F.filter(F.sequence(F.lit(0), F.lit(7)), lambda j: F.col("x.v").bitwiseAND(F.call_function("shiftleft", F.lit(1), j)) > 0)
    return spread.select("qid", "bucket", "x.i", F.explode(bits).alias("j")).select("qid", ((F.col("bucket") - 1) * 32768 + F.col("i") * 8 + F.col("j")).alias("item"))
