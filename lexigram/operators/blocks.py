"""Blocks: groups of neighbouring words that are indexed as one item."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexigram.functions import grams
from lexigram.operators.lexicon import assign_ordinals


def fixed_count(lexicon: DataFrame, size: int) -> DataFrame:
    """``block, words`` with ``size`` words each; the last may hold fewer."""
    ordered = F.array_sort(F.collect_list(F.struct("ord", "word")))
    return lexicon.groupBy(F.floor(F.col("ord") / size).cast("long").alias("block")).agg(F.transform(ordered, lambda x: x["word"]).alias("words"))


def expand(blocks: DataFrame) -> DataFrame:
    """``block, word`` of blocks."""
    return blocks.select("block", F.explode("words").alias("word"))


def fixed_bytes(lexicon: DataFrame, budget: int) -> DataFrame:
    """``ord, block`` where a block is a stretch of ``budget`` bytes of the lexicon, by the word's first byte."""
    return lexicon.select("ord", F.floor(F.col("byte_off") / budget).cast("long").alias("block"))


def similarity_key(word: str = "word", n: int = 2, hashes: int = 2) -> list[Column]:
    """Least hashes of a word's grams under some salts: words with many grams in common tend to share them."""
    each = lambda salt: F.array_min(F.transform(grams.of_word(word, n), lambda g: F.md5(F.concat(F.lit(salt), g))))
    return [each(str(i)) for i in range(hashes)]


def clustered(lexicon: DataFrame, n: int = 2, hashes: int = 2) -> DataFrame:
    """The lexicon renumbered so that similar words are neighbours: ``old_ord, ord, word``."""
    words = lexicon.select(F.col("ord").alias("old_ord"), "word")
    return assign_ordinals(words, [*similarity_key("word", n, hashes), F.col("word")]).select("old_ord", "ord", "word")


def common_prefix(a: Column, b: Column) -> Column:
    """Characters that two strings share at the start."""
    n = F.least(F.char_length(a), F.char_length(b))
    differ = F.filter(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda i: F.substr(a, i, F.lit(1)) != F.substr(b, i, F.lit(1)))
    return F.when(n == 0, 0).otherwise(F.coalesce(F.array_min(differ) - 1, n)).cast("long")


def front_coded(words: DataFrame, size: int | None = None, key: str = "word") -> DataFrame:
    """``ord, word, shared``: characters that a word takes from the one before it in its block (or at all, without ``size``).

    Windows run within stretches of ordinals, so none is unbounded; the ends of stretches are joined.
    """
    stretch = size or 65_536
    part = F.floor(F.col("ord") / stretch).cast("long")
    local = words.select("ord", F.col(key).alias("word"), part.alias("part"))
    chained = local.withColumn("before", F.lag("word").over(Window.partitionBy("part").orderBy("ord")))
    if size is None:
        last = local.groupBy((F.col("part") + 1).alias("part")).agg(F.max_by("word", "ord").alias("last"))
        chained = chained.join(last, "part", "left").withColumn("before", F.coalesce("before", "last"))
    return chained.select("ord", "word", F.when(F.col("before").isNull(), F.lit(0).cast("long")).otherwise(common_prefix(F.col("before"), F.col("word"))).alias("shared"))
