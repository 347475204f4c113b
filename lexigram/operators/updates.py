"""A lexicon that grows: new words become a delta segment with its own ordinals and entries; nothing old is coded again."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexigram.operators import lexicon as lex
from lexigram.operators import postings


def new_words(lexicon: DataFrame, tokens_: DataFrame) -> DataFrame:
    """Vocabulary of ``tokens_`` that the lexicon lacks."""
    return lex.vocabulary(tokens_).join(lexicon.select("word"), "word", "left_anti")


def append(lexicon: DataFrame, tokens_: DataFrame) -> DataFrame:
    """The lexicon with the new words after the old ones, in the order in which they appear."""
    words, size = lexicon.agg(F.count("*"), F.coalesce(F.sum("n_bytes"), F.lit(0))).first()
    fresh = lex.assign_ordinals(new_words(lexicon, tokens_), lex.order_columns("first_seen"))
    fresh = fresh.withColumns({"ord": F.col("ord") + words, "byte_off": F.col("byte_off") + size, "first_pos": F.col("first_pos").cast("int")})
    return lexicon.unionByName(fresh.select(*lexicon.columns))


def append_pairs(pairs_: DataFrame, grown: DataFrame, before: int, n: int, block: int = 1) -> DataFrame:
    """Postings after an insertion: those of the words from ordinal ``before`` on are added to the lists."""
    return pairs_.unionByName(postings.pairs(grown.where(F.col("ord") >= before), n, block)).distinct() if block > 1 else pairs_.unionByName(postings.pairs(grown.where(F.col("ord") >= before), n))
