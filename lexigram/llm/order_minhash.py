"""Operator 4: Order MinHash fingerprints. DataFrame operations only.

A text is its words, cut at every ASCII white-space character; a k-mer is ``k`` words in a row (all words, if fewer). The n-th time a k-mer occurs it counts
as an element of its own, so repeats matter. Elements are dealt by a hash into ``bins`` bins; of each bin the ``tuple_size``
smallest elements are put back in the order of the text and hashed together. Two texts agree in a bin if the same
elements are smallest *and stand in the same order*, so moving passages around lowers the likeness, unlike a plain MinHash.
One hash deals and ranks all elements (one-permutation form), so the cost of a text is a sort of its k-mers, whatever the number of bins.

Everything happens inside a row: no k-mer is shuffled. Elements are packed into longs, 40 bits of hash above 24 bits of position, so sorting is a
sort of primitive longs. In a text beyond 16 million words positions count in steps of two, four, ... words, so that they fit; of two
elements within one step the one with the lesser hash goes first.

Neighbours: rows stand in descending order of their id, null ids last, rows with one id in descending order of a digest of id and text; rows alike in both
follow each other, so that all but the last have a row like themselves as the next. The last row of all is followed by the first.

Defined results: every row has a result, whatever its id; a null text is an empty text; it has one empty word; likeness counts the bins that either text
fills, and is 1 if neither fills any; equal texts have equal fingerprints, as have texts that differ in the kind of white space only; an empty table gives
no rows; columns besides ``doc_id`` and ``text`` are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexigram.llm.shared import materialize, table, text_or_empty

BINS = 32
_LOW = (1 << 24) - 1




def with_fingerprint(df: DataFrame, text: str, out: str, k: int = 3, tuple_size: int = 2, bins: int = BINS) -> DataFrame:
    """Add ``out``: an array of ``bins`` ints, null where a bin is empty.

    The first occurrence of a k-mer ranks by the hash of the k-mer, so the sorted hashes are nearly the answer; only later
    occurrences are numbered and hashed again. Each step reads the step before more than once, so that the optimizer keeps
    them apart instead of evaluating one inside another's lambda.
    """
    shift = 64 - (bins - 1).bit_length()
    if 1 << 64 - shift != bins:
        raise ValueError("bins must be a power of two")
    high, low = F.lit(~_LOW), F.lit(_LOW)
    none = F.expr("cast(array() as array<bigint>)")
    start = df.columns
    df = df.withColumn("__w", F.split(F.translate(F.col(text), "\t\n\x0b\x0c\r", "     "), " ", -1))
    n = F.size("__w")
    step = F.greatest(F.length(F.bin(n.cast("long"))) - 24, F.lit(0)).cast("int")
    gram = lambda i: F.xxhash64(*[F.get("__w", i + j) for j in range(k)])
    grams = F.transform(F.sequence(F.lit(0), F.greatest(n - k, F.lit(0))), lambda i: gram(i).bitwiseAND(high).bitwiseOR(F.call_function("shiftright", i.cast("long"), step).bitwiseAND(low)))
    df = df.select(*start, F.sort_array(F.when(n >= k, grams).otherwise(F.array(F.xxhash64("__w").bitwiseAND(high)))).alias("__s"))
    other = lambda v, u: F.shiftright(v, 24) != F.shiftright(u, 24)
    df = df.select(*start, "__s", F.filter("__s", lambda v, i: (i == 0) | other(v, F.get("__s", i - 1))).alias("__u"))
    df = df.select(*start, "__u", F.when(F.size("__u") < F.size("__s"), F.array_except("__s", "__u")).otherwise(none).alias("__d"))
    # later occurrences: the place in the run of equal k-mers numbers them
    first = F.filter(F.transform("__d", lambda v, i: F.when((i == 0) | other(v, F.get("__d", i - 1)), i).otherwise(F.lit(-1))), lambda i: i >= 0)
    df = df.select(*start, "__u", "__d", F.when(F.size("__d") > 0, first).otherwise(F.expr("cast(array() as array<int>)")).alias("__r"))
    end = lambda i: F.coalesce(F.get("__r", i + 1), F.size("__d"))
    packed = lambda v, o: F.xxhash64(v.bitwiseAND(high), o).bitwiseAND(high).bitwiseOR(v.bitwiseAND(low))
    later = F.flatten(F.transform("__r", lambda r, i: F.transform(F.slice("__d", r + 1, end(i) - r), packed)))
    df = df.select(*start, F.when(F.size("__r") > 0, F.sort_array(F.concat("__u", later))).otherwise(F.col("__u")).alias("__e"))
    # the first of each bin: those with another bin `tuple_size` places before
    bin_of = lambda v: F.shiftright(v, shift)
    df = df.select(*start, F.filter("__e", lambda v, j: (j < tuple_size) | (bin_of(v) != bin_of(F.get("__e", j - tuple_size)))).alias("__m"))
    heads = F.filter(F.sequence(F.lit(0), F.size("__m") - 1), lambda j: (j == 0) | (bin_of(F.get("__m", j)) != bin_of(F.get("__m", j - 1))))
    df = df.select(*start, "__m", heads.alias("__h"))
    # position above hash sorts a bin's elements back into the order of the text; the hash alone goes into the tuple
    turned = lambda v: F.shiftleft(v.bitwiseAND(low), 40).bitwiseOR(F.shiftrightunsigned(v, 24))
    own = lambda j, i: F.slice("__m", j + 1, F.coalesce(F.get("__h", i + 1), F.size("__m")) - j)
    hashed = F.transform("__h", lambda j, i: F.hash(F.transform(F.sort_array(F.transform(own(j, i), turned)), lambda v: v.bitwiseAND(F.lit((1 << 40) - 1)))))
    keys = F.transform("__h", lambda j: F.pmod(bin_of(F.get("__m", j)), F.lit(bins)).cast("int"))
    df = df.select(*start, F.map_from_arrays(keys, hashed).alias("__f"))
    aligned = F.transform(F.sequence(F.lit(0), F.lit(bins - 1)), lambda i: F.try_element_at("__f", i))
    return df.select(*start, F.when(F.size("__f") > 0, aligned).alias(out))  # read twice: else the map would be made anew for every bin


def as_text(fingerprint: str) -> Column:
    """Eight hexadecimal digits a bin, eight dots for an empty one."""
    return F.array_join(F.transform(fingerprint, lambda v: F.coalesce(F.lower(F.lpad(F.hex(v.cast("long").bitwiseAND(F.lit(0xFFFFFFFF))), 8, "0")), F.lit("........"))), "")


def likeness(a: str, b: str) -> Column:
    """Share of agreeing bins among those that either fills."""
    filled = F.size(F.filter(F.zip_with(a, b, lambda x, y: x.isNotNull() | y.isNotNull()), lambda v: v))
    same = F.size(F.filter(F.zip_with(a, b, lambda x, y: x.isNotNull() & y.isNotNull() & (x == y)), lambda v: v))
    return F.when(filled == 0, F.lit(1.0)).otherwise(same.cast("double") / F.greatest(filled, F.lit(1)))


def _key(doc_id: str, text: str) -> Column:
    """Names a row by its id and its text; rows alike in both share it."""
    return F.unhex(F.sha2(F.concat_ws(":", F.coalesce(F.col(doc_id).cast("string"), F.lit("null")), F.col(text)), 256))


def followers(rows: DataFrame) -> DataFrame:
    """``doc_id, key, next_id, next_key`` for distinct ``rows(doc_id, key)`` in descending order, the last followed by the first.

    Ids are cut into ranges by approximate quantiles, rows without an id by the beginnings of their keys; a window numbers neighbours within each range,
    and the ends of ranges (one row each) are joined. Only ids and keys move.
    """
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    cuts = rows.select(F.percentile_approx("doc_id", [i / parts for i in range(1, parts)] or [0.5], 1000)).first()[0] or []
    cuts = sorted(set(cuts))
    place = F.size(F.filter(F.array(*map(F.lit, cuts)), lambda p: p > F.col("doc_id"))) if cuts else F.lit(0)
    head = F.conv(F.substring(F.hex("key"), 1, 4), 16, 10).cast("long")
    ranged = rows.select("doc_id", "key", F.when(F.col("doc_id").isNotNull(), place).otherwise(len(cuts) + 1 + F.floor((65535 - head) * parts / 65536)).cast("int").alias("range"))
    down = Window.partitionBy("range").orderBy(F.col("doc_id").desc_nulls_last(), F.col("key").desc())
    row = F.struct("doc_id", "key")
    inner = ranged.withColumn("next", F.lead(row).over(down))
    heads = ranged.groupBy("range").agg(F.max(row).alias("head"))  # a row per range, none with and without ids
    after = heads.select("range", F.coalesce(F.lead("head").over(Window.orderBy("range")), F.min_by("head", "range").over(Window.partitionBy())).alias("head"))
    joined = inner.join(F.broadcast(after), "range").withColumn("next", F.coalesce("next", "head"))
    return joined.select("doc_id", "key", F.col("next.doc_id").alias("next_id"), F.col("next.key").alias("next_key"))


def successors(ids: DataFrame) -> DataFrame:
    """``doc_id, next_id`` in descending order of distinct ids, the last followed by the first."""
    return followers(ids.select("doc_id").distinct().withColumn("key", F.unhex(F.sha2(F.col("doc_id").cast("string"), 256)))).select("doc_id", "next_id")


def neighbour_rows(rows: DataFrame) -> DataFrame:
    """``taker, giver, need, doc_id, n_chars, times`` for ``rows(key, doc_id, n_chars)``: how often a row like the taker is followed by one like the giver."""
    distinct = materialize(rows.groupBy("key").agg(F.first("doc_id").alias("doc_id"), F.first("n_chars").alias("n_chars"), F.count("*").alias("m")), "givers")
    following = followers(distinct.select("doc_id", "key")).select(F.col("key").alias("taker"), F.col("next_key").alias("giver"))
    ends = F.filter(F.array(F.struct("giver", F.lit(1).cast("long").alias("times")), F.struct(F.col("taker").alias("giver"), (F.col("m") - 1).alias("times"))), lambda e: e["times"] > 0)
    links = following.join(distinct, F.col("taker") == F.col("key")).select("taker", "doc_id", "n_chars", F.explode(ends).alias("e"))
    return links.select("taker", "e.giver", F.floor(F.col("n_chars") / 2).cast("int").alias("need"), "doc_id", "n_chars", "e.times")


def edited_neighbours(texts: DataFrame, links: DataFrame) -> DataFrame:
    """``links`` with ``edited``: the takers' texts, whose second half is replaced by the beginning of the givers'; ``texts(key, text)`` has distinct keys.

    A text is shuffled once, by key; what a row gives to its neighbour is only the prefix that the neighbour needs.
    """
    sent = texts.join(links, F.col("key") == F.col("giver")).select("taker", "giver", "doc_id", "n_chars", "times", F.substring("text", F.lit(1), F.col("need")).alias("prefix"))
    kept = F.substring("text", F.lit(1), (F.col("n_chars") - F.floor(F.col("n_chars") / 2)).cast("int"))
    joined = texts.join(sent, F.col("key") == F.col("taker"))  # the exchange of texts serves both sides
    return joined.select("taker", "giver", "doc_id", "n_chars", "times", F.concat(kept, "prefix").alias("edited"))


def fingerprints(docs: DataFrame, k: int = 3, tuple_size: int = 2, bins: int = BINS) -> DataFrame:
    """``doc_id, fingerprint`` (array of ints) of every row of ``docs(doc_id, text)``; no shuffle."""
    return with_fingerprint(docs.select("doc_id", text_or_empty().alias("text")), "text", "fingerprint", k, tuple_size, bins).drop("text")


def op4_order_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint every whole text of ``documents``, its edited text, and compare them with each other and the next document's."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    keyed = docs.withColumn("key", _key("doc_id", "text"))
    sized = keyed.select("key", "doc_id", F.char_length("text").cast("long").alias("n_chars"), "text")
    prints = materialize(with_fingerprint(sized, "text", "fingerprint").drop("text"), "fingerprints")
    links = materialize(neighbour_rows(prints), "neighbours")
    texts, own = keyed.select("key", "text"), prints.select("key", "fingerprint")
    if not links.where("taker = giver").isEmpty():  # some rows are alike: one of each will do
        texts, own = texts.dropDuplicates(["key"]), own.dropDuplicates(["key"])
    edited = with_fingerprint(edited_neighbours(texts, links), "edited", "edited_print").withColumn("edited_sha256", F.sha2("edited", 256)).drop("edited")
    following = own.select(F.col("key").alias("giver"), F.col("fingerprint").alias("next_print"))
    out = edited.join(own.withColumnRenamed("key", "taker"), "taker").join(following, "giver").withColumn("one", F.explode(F.sequence(F.lit(1).cast("long"), "times")))
    return out.select(
        "doc_id", "n_chars", "edited_sha256", as_text("fingerprint").alias("fingerprint"), as_text("edited_print").alias("edited_fingerprint"),
        likeness("fingerprint", "edited_print").alias("near_edited"), likeness("fingerprint", "next_print").alias("near_next"),
    )
