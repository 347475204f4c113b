"""Sizes and work of the methods. Sizes are whole bits and bytes; shares are thousandths of a percent of the lexicon, rounded down."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lexigram.functions import codes, grams
from lexigram.operators import blocks as blk
from lexigram.operators import postings
from lexigram.plans.sides import dealt
from lexigram.plans.storage import materialize


def ceil_log2(x: Column) -> Column:
    """Bits that tell ``x`` things apart; 0 for one."""
    return F.when(x <= 1, F.lit(0)).otherwise(F.length(F.bin(x - 1))).cast("long")


def lexicon_profile(lexicon: DataFrame) -> DataFrame:
    """``words, bytes, letters, alphabet, mean_milli``: the parameters of a lexicon; the mean word length in thousandths."""
    base = lexicon.agg(F.count("*").alias("words"), F.coalesce(F.sum("n_bytes"), F.lit(0)).alias("bytes"), F.coalesce(F.sum(F.char_length("word")), F.lit(0)).alias("letters"))
    used = lexicon.select(F.explode(F.split("word", "")).alias("c")).where("c <> ''").agg(F.count_distinct("c").alias("alphabet"))
    return base.crossJoin(used).select("words", "bytes", "letters", "alphabet", F.expr("letters * 1000 div greatest(words, 1)").alias("mean_milli"))


def gram_census(lexicon: DataFrame, sizes: tuple[int, ...] = (1, 2, 3, 4, 5)) -> DataFrame:
    """``n, grams, occurrences, mean_milli`` for each length of gram, with repeats within words."""
    out = None
    for n in sizes:
        g = lexicon.select(F.explode(grams.of_word("word", n)).alias("gram")).groupBy("gram").agg(F.count("*").alias("c"))
        row = g.agg(F.count("*").alias("grams"), F.coalesce(F.sum("c"), F.lit(0)).alias("occurrences")).select(F.lit(n).alias("n"), "grams", "occurrences", F.expr("occurrences * 1000 div greatest(grams, 1)").alias("mean_milli"))
        out = row if out is None else out.unionByName(row)
    return out


def lexicon_totals(lexicon: DataFrame) -> tuple[int, int]:
    """Words and bytes, as numbers."""
    return tuple(lexicon.agg(F.count("*"), F.coalesce(F.sum("n_bytes"), F.lit(0))).first())


def index_size(lexicon: DataFrame, n: int, block: int, code: str, drop_first: bool = False, totals: tuple[int, int] | None = None, gaps: DataFrame | None = None) -> DataFrame:
    """One row: ``n, block, code, grams, gram_bits, pointer_bits, entry_bytes, address_bits, total_bits, share``.

    A lexicon with a column ``item`` is indexed under that instead. The gram table holds n bytes a gram and a pointer into the entries; the address table a pointer per item; entries are whole bytes.
    """
    words, size = totals or lexicon_totals(lexicon)
    items = -(-words // block) if "item" not in lexicon.columns else (lexicon.agg(F.max("item")).first()[0] or 0) + 1
    sized = postings.entry_sizes(postings.pairs(lexicon, n, block, drop_first=drop_first) if gaps is None else gaps, code, items)
    total = sized.agg(F.count("*").alias("grams"), F.sum(F.floor((F.col("bits") + 7) / 8).cast("long")).alias("entry_bytes"))
    pointer = F.col("grams") * ceil_log2(F.col("entry_bytes"))
    address = items * max(1, (size - 1).bit_length())
    row = total.select(F.lit(n).alias("n"), F.lit(block).alias("block"), F.lit(code).alias("code"), "grams", (F.col("grams") * 8 * n).alias("gram_bits"), pointer.alias("pointer_bits"), "entry_bytes", F.lit(address).cast("long").alias("address_bits"))
    row = row.withColumn("total_bits", F.col("gram_bits") + F.col("pointer_bits") + 8 * F.col("entry_bytes") + F.col("address_bits"))
    return row.withColumn("share", F.expr(f"total_bits * 100000 div {8 * max(size, 1)}"))


def pointer_array_bits(words: int, size: int) -> int:
    return words * max(1, (size - 1).bit_length())


def rotation_pointer_bits(size: int) -> int:
    return size * max(1, (size - 1).bit_length())


def front_coded_bytes(words: DataFrame, block: int | None = None, key: str = "word") -> DataFrame:
    """``words, plain_bytes, coded_bytes``: a byte for the shared length, the rest of the word and a terminator."""
    coded = blk.front_coded(words, block, key)
    return coded.agg(F.count("*").alias("words"), F.sum(F.char_length("word") + 1).alias("plain_bytes"), F.sum(F.char_length("word") - F.col("shared") + 2).alias("coded_bytes"))


def block_pointer_bits(lexicon: DataFrame, block: int, code: str = "gamma") -> DataFrame:
    """``blocks, plain_bits, coded_bits``: addresses of blocks outright, and as coded differences."""
    size = lexicon_totals(lexicon)[1]
    firsts = lexicon.where(F.col("ord") % block == 0).select("ord", "byte_off")
    nexts = firsts.select((F.col("ord") - block).alias("ord"), F.col("byte_off").alias("next_off"))
    gap = F.col("next_off") - F.col("byte_off")
    length = codes.bits_gamma(gap) if code == "gamma" else codes.bits_delta(gap)
    joined = firsts.join(nexts, "ord", "left")
    return joined.agg(F.count("*").alias("blocks"), (F.count("*") * max(1, (size - 1).bit_length())).alias("plain_bits"), F.coalesce(F.sum(F.when(F.col("next_off").isNotNull(), length)), F.lit(0)).alias("coded_bits"))


def exactness(found: DataFrame, expected: DataFrame) -> DataFrame:
    """``missed, wrong``: answers that one side has and the other has not; both 0 for an exact method."""
    keys = ["qid", "word"]
    missed = expected.select(keys).exceptAll(found.select(keys)).agg(F.count("*").alias("missed"))
    wrong = found.select(keys).exceptAll(expected.select(keys)).agg(F.count("*").alias("wrong"))
    return missed.crossJoin(wrong)


def false_match_rate(traced: DataFrame) -> DataFrame:
    """``checked, answers, false_per_million`` over all queries."""
    total = traced.agg(F.sum("words_checked").alias("checked"), F.sum("answers").alias("answers"))
    return total.select("checked", "answers", F.expr("(checked - answers) * 1000000 div greatest(checked, 1)").alias("false_per_million"))


def overlap_matches(lexicon: DataFrame, n: int) -> DataFrame:
    """``pairs_, apart``: words with both overlapping n-grams of an (n+1)-gram of the lexicon, and how many of them lack it.

    Two n-grams of a word that share n-1 letters are neighbours in it, so that it has the longer gram, unless those letters come twice in it. So only words
    with such a repeat are joined with themselves; all others give as many pairs as they have longer grams.
    """
    words = lexicon.select("word")
    shared = grams.of_word("word", n - 1)
    twice = materialize(words.where(F.size(shared) > F.size(F.array_distinct(shared))), "twice")
    each = lambda df, k, name: df.select("word", F.explode(F.array_distinct(grams.of_word("word", k))).alias(name))
    left, right = each(twice, n, "a").withColumn("mid", F.substring("a", 2, n - 1)), each(twice, n, "b").withColumn("mid", F.substring("b", 1, n - 1))
    formed = left.join(dealt(right), ["word", "mid"]).select("word", F.concat("a", F.substring("b", n, 1)).alias("g"))
    lacking = formed.join(dealt(each(twice, n + 1, "g")), ["word", "g"], "left_anti")
    asked = dealt(each(words, n + 1, "g").select("g").distinct())
    apart = lacking.join(asked, "g", "left_semi").select(F.lit(1).cast("long").alias("pairs_"), F.lit(1).cast("long").alias("apart"))
    whole = words.select(F.size(F.array_distinct(grams.of_word("word", n + 1))).cast("long").alias("pairs_"), F.lit(0).cast("long").alias("apart"))
    zero = lambda c: F.coalesce(F.sum(c), F.lit(0).cast("long")).alias(c)
    return whole.unionByName(apart).agg(zero("pairs_"), zero("apart"))


def character_code(lexicon: DataFrame) -> DataFrame:
    """``characters, plain_bits, coded_bits``: the words and their terminators under a code whose lengths are the logarithms of the shares, rounded up."""
    letters = lexicon.select(F.explode(F.split(F.concat("word", F.lit("\0")), "")).alias("c")).where("c <> ''").groupBy("c").agg(F.count("*").alias("n"))
    total = letters.agg(F.sum("n").alias("total"))
    sized = letters.crossJoin(total).withColumn("q", F.expr("(total + n - 1) div n"))  # one row on the right
    return sized.agg(F.count("*").alias("characters"), (8 * F.max("total")).alias("plain_bits"), F.sum(F.col("n") * ceil_log2(F.col("q"))).alias("coded_bits"))
