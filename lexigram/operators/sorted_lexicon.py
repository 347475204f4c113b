"""Search in a sorted lexicon: the literal prefix of a pattern narrows the ordinals before any list is read.

These are the relational forms; a sorted ``GramIndex`` does the same by binary search in its files. A prefix is met by equality: each word gives its beginnings of
the lengths that are asked for, of which there are few.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexigram.functions import patterns
from lexigram.operators import search


def beginnings(lexicon: DataFrame, asked: DataFrame) -> DataFrame:
    """``ord, prefix``: beginnings of the words, of the lengths of ``asked(prefix)``."""
    lengths = sorted(r[0] for r in asked.select(F.char_length("prefix")).distinct().collect())  # at most the length of the longest pattern
    fitting = F.filter(F.array(*[F.lit(n) for n in lengths or [0]]), lambda n: (n > 0) & (n <= F.char_length("word")))
    return lexicon.select("ord", "word", F.explode(fitting).alias("n")).select("ord", F.substr("word", F.lit(1), F.col("n")).alias("prefix"))


def prefix_range(lexicon: DataFrame, pats: DataFrame) -> DataFrame:
    """``qid, lo, hi``: half-open range of ordinals of the words with the pattern's prefix; only patterns with a prefix that occurs."""
    asked = pats.select("qid", patterns.prefix("pattern").alias("prefix")).where("prefix <> ''")
    ranges = beginnings(lexicon, asked).groupBy("prefix").agg(F.min("ord").alias("lo"), (F.max("ord") + 1).alias("hi"))
    return asked.join(ranges, "prefix").select("qid", "lo", "hi")


def lookup(lexicon: DataFrame, pats: DataFrame) -> DataFrame:
    """Patterns without wildcards: equality, the index untouched."""
    full = pats.where(patterns.is_full("pattern")).select("qid", patterns.literal("pattern").alias("word"))
    return lexicon.select("ord", "word").join(full, "word").select("qid", "ord", "word")


def match(pats: DataFrame, lexicon: DataFrame, pairs_: DataFrame, n: int) -> DataFrame:
    """Partly specified patterns: words of the prefix's range that are in the lists of the other grams, shortest first, verified."""
    part = pats.where(~patterns.is_full("pattern"))
    counts = part.select("qid", F.size(patterns.grams("pattern", n, True)).alias("k"), patterns.prefix("pattern").alias("prefix"))
    ranges = prefix_range(lexicon, part)
    in_lists = search.candidates(part, pairs_, n, skip_prefix=True).join(counts, "qid").join(ranges, "qid", "left")
    by_lists = in_lists.where("prefix = '' or (item >= lo and item < hi)").select("qid", "item")
    alone = counts.where("k = 0 and prefix <> ''")
    by_range = beginnings(lexicon, alone).join(alone, "prefix").select("qid", F.col("ord").alias("item"))
    found = search.verify(by_lists.unionByName(by_range), part, lexicon)
    return found.unionByName(search.scan(lexicon, part.join(counts.where("k = 0 and prefix = ''").select("qid"), "qid")))
