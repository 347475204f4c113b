"""Character n-grams of words and of pattern fragments, as column expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MARKER = "|"


def _col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def empty_strings() -> Column:
    return F.expr("cast(array() as array<string>)")


def of_text(text: Column | str, n: int) -> Column:
    """All substrings of length ``n``, in order, with repeats; none where the text is shorter."""
    text = _col(text)
    length = F.char_length(text)
    return F.when(length >= n, F.transform(F.sequence(F.lit(1), F.greatest(length - n + 1, F.lit(1))), lambda i: F.substr(text, i, F.lit(n)))).otherwise(empty_strings())


def of_word(word: Column | str, n: int, marked: bool = True, drop_first: bool = False) -> Column:
    """n-grams of a word; for n of 2 and more with a marker at each end. ``drop_first`` leaves out the one at the start."""
    word = _col(word)
    grams = of_text(F.concat(F.lit(MARKER), word, F.lit(MARKER)) if marked and n >= 2 else word, n)
    return F.slice(grams, 2, 1 << 30) if drop_first else grams


def tagged_unigrams(word: Column | str) -> Column:
    """Letters with their place: ``b`` first, ``e`` last, ``m`` between; a single letter is first."""
    word = _col(word)
    length = F.char_length(word)
    place = lambda i: F.when(i == 1, "b").when(i == length, "e").otherwise("m")
    return F.when(length > 0, F.transform(F.sequence(F.lit(1), F.greatest(length, F.lit(1))), lambda i: F.concat(F.substr(word, i, F.lit(1)), place(i)))).otherwise(empty_strings())


def overlap_distance(a: Column | str, b: Column | str, n: int = 2) -> Column:
    """Distinct n-grams that only one of two words has: a distance between strings."""
    x, y = F.array_distinct(of_word(a, n)), F.array_distinct(of_word(b, n))
    return (F.size(x) + F.size(y) - 2 * F.size(F.array_intersect(x, y))).cast("long")


def explode_grams(words: DataFrame, n: int, marked: bool = True, drop_first: bool = False) -> DataFrame:
    """A row per gram occurrence; the other columns are kept."""
    return words.withColumn("gram", F.explode(of_word("word", n, marked, drop_first)))
