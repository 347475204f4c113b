"""Lexicons: the distinct words of a text collection, numbered from 0 in a chosen order.

Only distinct words per map task are shuffled, never text. Numbers come from a range sort, local places and one offset per partition:
no global window, and one row per partition is all that is gathered.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lexigram.plans.sides import dealt
from lexigram.plans.storage import materialize

TOKENS = {"ascii": r"[A-Za-z]+", "unicode": r"[\p{L}\p{N}]+", "html": r"[A-Za-z]+"}
#: Words of a shard of the search structures, which one task builds in memory (some 200 MB).
SHARD_WORDS = 250_000


def tokens(df: DataFrame, text: str = "text", doc: str = "doc_id", token: str = "ascii", fold_case: bool = False) -> DataFrame:
    """``doc, pos, word`` of every token; a null text has none. ``html`` leaves tags out."""
    source = F.col(text)
    if token == "html":
        source = F.regexp_replace(source, r"<[^>]*>", " ")
    source = F.lower(source) if fold_case else source
    return df.select(F.col(doc).alias("doc"), F.posexplode(F.regexp_extract_all(source, F.lit(TOKENS[token]), F.lit(0))).alias("pos", "word"))


def vocabulary(tokens_: DataFrame) -> DataFrame:
    """``word, occ, first_doc, first_pos``: partial counts per task, then one shuffle of distinct words."""
    first = F.min(F.struct("doc", "pos"))
    grouped = tokens_.groupBy("word").agg(F.count("*").alias("occ"), first.alias("f"))
    return grouped.select("word", "occ", F.col("f.doc").alias("first_doc"), F.col("f.pos").alias("first_pos"))


def order_columns(order: str) -> list[Column]:
    return {"first_seen": [F.col("first_doc"), F.col("first_pos")], "sorted": [F.col("word")], "shuffled": [F.md5(F.col("word")), F.col("word")]}[order]


def assign_ordinals(words: DataFrame, order: list[Column]) -> DataFrame:
    """Add ``n_bytes, ord, byte_off``: dense numbers in the given order, and the bytes of the words (each with a terminator) before."""
    keys = [f"__k{i}" for i in range(len(order))]
    keyed = words.withColumns({k: c for k, c in zip(keys, order, strict=True)}).withColumn("n_bytes", F.octet_length("word").cast("long") + 1)
    dealt = keyed.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("__at", F.monotonically_increasing_id())
    placed = materialize(dealt.withColumn("__part", F.shiftrightunsigned("__at", 33)), "ordinals").drop(*keys)
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # a row per partition
    parts = placed.groupBy("__part").agg(F.count("*").alias("m"), F.sum("n_bytes").alias("s"))
    bases = parts.select("__part", F.coalesce(F.sum("m").over(before), F.lit(0)).alias("__base"), F.coalesce(F.sum("s").over(before), F.lit(0)).alias("__bytes"))
    inside = Window.partitionBy("__part").orderBy("__at")
    numbered = placed.withColumn("__nth", F.row_number().over(inside) - 1).withColumn("__off", F.coalesce(F.sum("n_bytes").over(inside.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    joined = numbered.join(F.broadcast(bases), "__part")
    return joined.withColumn("ord", (F.col("__base") + F.col("__nth")).cast("long")).withColumn("byte_off", (F.col("__bytes") + F.col("__off")).cast("long")).drop("__at", "__part", "__nth", "__off", "__base", "__bytes")


def build(df: DataFrame, text: str = "text", doc: str = "doc_id", order: str = "first_seen", token: str = "ascii", fold_case: bool = False) -> DataFrame:
    """The lexicon of a text column."""
    numbered = assign_ordinals(vocabulary(tokens(df, text, doc, token, fold_case)), order_columns(order))
    return numbered.select("ord", "word", "n_bytes", "byte_off", "occ", "first_doc", F.col("first_pos").cast("int").alias("first_pos"))


def of_column(df: DataFrame, column: str, order: str = "sorted") -> DataFrame:
    """The distinct values of any string column, as a lexicon."""
    words = df.where(F.col(column).isNotNull()).groupBy(F.col(column).alias("word")).agg(F.count("*").alias("occ")).withColumns({"first_doc": F.lit(0).cast("long"), "first_pos": F.lit(0)})
    return assign_ordinals(words, order_columns("sorted" if order == "first_seen" else order)).select("ord", "word", "n_bytes", "byte_off", "occ", "first_doc", "first_pos")


def fetch(lexicon: DataFrame, items: DataFrame) -> DataFrame:
    """Words of ``items(ord)``: the address table is a join on the ordinal."""
    return items.join(dealt(lexicon.select("ord", "word")), "ord")


def shards(words: int, shard_words: int = SHARD_WORDS) -> int:
    return max(1, -(-words // shard_words))
