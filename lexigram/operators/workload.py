"""The query sample of the experiments: words of another text collection, whole and with parts replaced by wildcards."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def sample_words(df: DataFrame, size: int = 250, least: int = 6, text: str = "text") -> DataFrame:
    """``qid, word, h``: ``size`` distinct words of at least ``least`` letters with the smallest digests."""
    words = df.select(F.explode(F.regexp_extract_all(text, F.lit("[A-Za-z]+"), F.lit(0))).alias("word")).where(F.char_length("word") >= least).distinct()
    picked = words.withColumn("h", F.md5("word")).orderBy("h").limit(size)  # the sample is the feature
    from pyspark.sql import Window

    return picked.select((F.row_number().over(Window.orderBy("h")) - 1).cast("long").alias("qid"), "word", "h")


def _hex(column: str, at: int) -> F.Column:
    return F.conv(F.substr(F.col(column), F.lit(at), F.lit(4)), 16, 10).cast("long")


def part_patterns(words: DataFrame) -> DataFrame:
    """``qid, pattern``: a run of three or more letters is kept at an end or four inside; the digest decides which."""
    n = F.char_length("word").cast("long")
    s, a, z = _hex("h", 1) % 5, 3 + _hex("h", 5) % (n - 5), 1 + _hex("h", 9) % 2
    w = F.col("word")
    head, tail, end = F.substr(w, F.lit(1), a.cast("int")), F.right(w, a), F.right(w, z)
    pattern = (
        F.when(s == 0, F.concat(head, F.lit("*")))
        .when(s == 1, F.concat(F.lit("*"), tail))
        .when(s == 3, F.concat(F.lit("*"), F.substr(w, F.lit(2), F.lit(4)), F.lit("*")))
        .when((s == 4) & (n >= 7), F.concat(F.substr(w, F.lit(1), F.lit(1)), F.lit("*"), F.substr(w, F.lit(3), F.lit(1)), F.lit("*"), F.right(w, F.lit(3))))
        .otherwise(F.concat(head, F.lit("*"), end))
    )
    return words.select("qid", pattern.alias("pattern"))


def query_set(df: DataFrame, size: int = 250) -> DataFrame:
    """``qid, kind, pattern``: ``part`` queries first, then the same words as ``full`` ones."""
    words = sample_words(df, size)
    part = part_patterns(words).select("qid", F.lit("part").alias("kind"), "pattern")
    return part.unionByName(words.select((F.col("qid") + size).alias("qid"), F.lit("full").alias("kind"), F.col("word").alias("pattern")))
