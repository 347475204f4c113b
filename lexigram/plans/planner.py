"""How a pattern should be answered, and what that is expected to cost."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexigram.functions import patterns
from lexigram.operators import search


def path(pattern: Column | str, n: int, ordered: bool) -> Column:
    """``lookup``: equality in a sorted lexicon; ``index``: there are grams; ``range``: only a prefix helps; ``scan``: nothing does."""
    some = F.size(patterns.grams(pattern, n, ordered)) > 0
    out = F.when(some, "index")
    if ordered:
        out = F.when(patterns.is_full(pattern), "lookup").when(some, "index").when(patterns.prefix(pattern) != "", "range")
    return out.otherwise("scan")


def estimate(pats: DataFrame, pairs_: DataFrame, n: int, words: int, block: int = 1) -> DataFrame:
    """``qid, shortest, grams, words_at_most, use_index``: the shortest list bounds the words that are checked.

    The index pays if that list and the words behind it are fewer than the words of the lexicon.
    """
    ranked = search.ranked_lists(pats, pairs_, n)
    facts = ranked.groupBy("qid").agg(F.min("p").alias("shortest"), F.first("k").alias("grams"))
    return facts.withColumn("words_at_most", F.least(F.col("shortest") * block, F.lit(words))).withColumn("use_index", F.col("shortest") + F.col("words_at_most") < words)
