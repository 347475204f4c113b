"""Operator 3: mixing sources to target weights by entropy balancing. DataFrame operations only.

Rates are the distribution nearest to "every document once" (least relative entropy) under which each source yields its target
number of tokens, with no rate above a cap. Its convex dual has one multiplier per source; the rate of a document with ``x`` tokens
(in units of its source's mean) is the exponential tilt ``min(cap, exp(m * x))``. Newton's method finds all multipliers at once:
each step is one aggregation of the gradient and curvature over the table of distinct sizes, guarded by a bracket that
halves where a step would leave it. That table has a row per (source, size), so a hot source is as wide as any other.

Rates become whole copies by carrying the rounding error from document to document, longest first, inside hash buckets of
bounded size: each bucket ends within about half of its shortest document of what it should give, and nothing needs a global order.

Targets: weights share 100 % of all tokens; a source's target stops at ``cap`` times its tokens and the excess is dealt out
again by weight among the others until none is above.

Rows alike in source, id, size and a hash of the text are one entry with a number of rows, whose copies are dealt out evenly among
them; so neither repeated rows nor rows without an id make a bucket large.

Defined results: a null text has no tokens; a document without tokens has rate 1 (its source's target may be 0) and takes none;
a null source is a source of its own, weighed last; repeated rows and rows without an id count each; an empty table gives no rows. Results depend on
ids, sources and texts only, so reruns agree. Columns other than ``doc_id``, ``text``, ``source`` do not matter.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lexigram.llm.shared import discard, materialize, table

TOKENS = r"[^\x20\x09-\x0D]+"
#: Documents that a rounding bucket holds on average.
BUCKET = 256


def token_count(col: str) -> Column:
    """Maximal runs without ASCII white space; 0 for null."""
    return F.coalesce(F.regexp_count(F.col(col).cast("string"), F.lit(TOKENS)), F.lit(0)).cast("long")


def cycle_weights(values: tuple[float, ...] = (5.0, 2.0, 1.0)) -> Callable[[DataFrame], DataFrame]:
    """Weights that repeat over the sources in code-point order, null last."""

    def add(sources: DataFrame) -> DataFrame:
        place = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
        return sources.withColumn("weight", F.element_at(F.array(*map(F.lit, values)), F.pmod(place, F.lit(len(values))).cast("int") + 1))

    return add


def mapped_weights(weights: dict[str, float], other: float = 1.0) -> Callable[[DataFrame], DataFrame]:
    """Weights by name."""

    def add(sources: DataFrame) -> DataFrame:
        col: Column = F.lit(other)
        for name, w in weights.items():
            col = F.when(F.col("source") == name, F.lit(float(w))).otherwise(col)
        return sources.withColumn("weight", col.cast("double"))

    return add


def targets(sources: DataFrame, cap: float = 3.0) -> DataFrame:
    """``target`` for ``sources(source, source_size, weight)``: capped shares of the total, in closed form.

    With sources in the order of ``source_size / weight``, those capped are a prefix: the first place at which the water level
    (what is left to give over the weight that is left) does not lift the next source above its cap ends it.
    """
    ease = F.when(F.col("weight") > 0, F.try_divide(F.col("source_size"), F.col("weight"))).otherwise(F.lit(float("inf")))
    order = Window.orderBy(ease, F.col("source").asc_nulls_last())  # a row per source
    ahead = order.rowsBetween(Window.unboundedPreceding, -1)
    rest = order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    given = cap * F.coalesce(F.sum("source_size").over(ahead), F.lit(0))
    level = F.try_divide(F.sum("source_size").over(Window.partitionBy()) - given, F.sum("weight").over(rest))
    marked = sources.withColumn("level", F.greatest(F.coalesce(level, F.lit(0.0)), F.lit(0.0)))
    opens = F.when(F.col("level") * F.col("weight") <= cap * F.col("source_size"), F.col("level"))
    water = F.first(opens, ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    most = cap * F.col("source_size")
    final = marked.withColumn("water", water)
    return final.withColumn("target", F.least(most, F.coalesce(F.col("water") * F.col("weight"), most)).cast("double")).drop("level", "water")


def tilt(multiplier: Column, x: Column, cap: float) -> Column:
    return F.exp(F.least(multiplier * x, F.log(F.lit(cap))))


def solve_multipliers(sizes: DataFrame, sources: DataFrame, cap: float = 3.0, tolerance: float = 1e-7, most_steps: int = 80) -> DataFrame:
    """``sources`` with ``multiplier``: the dual's solution for ``sizes(source, size, n)``. Rows with size 0 have no say.

    A bracket holds the root: for a target above the source the multiplier lies in [0, log(cap) / least x], else
    in [log(target / tokens) / least x, 0], where all rates are at their end. Each step narrows it by the gradient's sign.
    """
    mean = F.greatest(F.col("source_size") / F.greatest(F.col("n_docs"), F.lit(1)), F.lit(1e-9))
    least = F.greatest(F.col("least_size"), F.lit(1)) / mean
    ratio = F.greatest(F.col("target") / F.greatest(F.col("source_size"), F.lit(1)), F.lit(1e-12))
    low = F.when(ratio >= 1, F.lit(0.0)).otherwise(F.log(ratio) / least)
    high = F.when(ratio >= 1, F.log(F.lit(cap)) / least).otherwise(F.lit(0.0))
    start = F.when(ratio >= cap * (1 - 1e-9), high).otherwise(F.lit(0.0))
    state = materialize(sources.select("source", "target", mean.alias("mean"), start.alias("multiplier"), low.alias("low"), high.alias("high")), "mix-state")
    for _ in range(most_steps):
        joined = sizes.join(state.drop("done").withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s")))
        x, m = F.col("size") / F.col("mean"), F.col("multiplier")
        tokens = F.col("n") * F.col("size") * tilt(m, x, cap)
        curved = F.when(m * x < F.log(F.lit(cap)), tokens * x).otherwise(F.lit(0.0))
        exact = "decimal(38,9)"  # sums that do not depend on the order of rows
        step = joined.groupBy("s").agg(
            *[F.first(c).alias(c) for c in ("target", "mean", "multiplier", "low", "high")],
            F.sum(tokens.cast(exact)).cast("double").alias("got"), F.sum(curved.cast(exact)).cast("double").alias("slope"),
        )
        gap = F.col("got") - F.col("target")
        low, high = F.when(gap < 0, m).otherwise(F.col("low")), F.when(gap > 0, m).otherwise(F.col("high"))
        newton = m - F.try_divide(gap, F.col("slope"))
        done = (F.abs(gap) <= tolerance * F.greatest(F.col("target"), F.lit(1.0))) | (low >= high)
        fresh = F.when(done, m).when((newton > low) & (newton < high), newton).otherwise((low + high) / 2)
        state, last = materialize(step.select(F.col("s").alias("source"), "target", "mean", fresh.alias("multiplier"), low.alias("low"), high.alias("high"), done.alias("done")), "mix-state"), state
        discard(last)
        if state.where(~F.col("done")).isEmpty():
            break
    return state.select("source", "target", "mean", "multiplier")


def copies_by_diffusion(rated: DataFrame, cap: float = 3.0) -> DataFrame:
    """Whole ``copies`` of all rows together for entries ``rated(doc_id, source, size, h, rows, rate, n_docs)``.

    Buckets are dealt by a hash of the entry; within one, entries go longest first and each takes the number of copies that leaves
    the smallest error in tokens, with a row at the rate rounded either way or one copy more or less.
    """
    buckets = F.greatest(F.ceil(F.col("n_docs") / F.lit(BUCKET)), F.lit(1))
    keyed = rated.withColumn("bucket", F.pmod(F.when(F.col("doc_id").isNull(), F.xxhash64("h", "size")).otherwise(F.xxhash64("doc_id", "size")), buckets))
    row = F.struct((-F.col("size")).alias("k"), F.xxhash64(F.col("doc_id"), F.lit(17)).alias("t"), "doc_id", "size", "h", "rows", "rate")
    grouped = keyed.groupBy("source", "bucket").agg(F.array_sort(F.collect_list(row)).alias("entries"))
    start = F.struct(F.lit(0.0).alias("error"), F.expr("cast(array() as array<bigint>)").alias("copies"))

    def take(state: Column, r: Column) -> Column:
        m, whole = r["rows"], F.floor(r["rate"])
        owed = state["error"] + r["rate"] * r["size"] * m
        n = F.when(r["size"] == 0, whole * m).otherwise(F.round(owed / r["size"]))
        n = F.least(F.greatest(n, (whole - 1) * m, F.lit(0)), (F.ceil(r["rate"]) + 1) * m, F.lit(int(cap)) * m).cast("long")
        return F.struct((owed - n * r["size"]).cast("double").alias("error"), F.concat(state["copies"], F.array(n)).alias("copies"))

    folded = grouped.select("source", F.explode(F.arrays_zip("entries", F.aggregate("entries", start, take)["copies"].alias("copies"))).alias("p"))
    return folded.select("source", *[F.col(f"p.entries.{c}").alias(c) for c in ("doc_id", "size", "h", "rows", "rate")], F.col("p.copies").alias("copies"))


def decide(docs: DataFrame, weigh: Callable[[DataFrame], DataFrame] | None = None, cap: float = 3.0) -> DataFrame:
    """``doc_id, source, size, h, rows, source_size, target, rate, copies``: an entry per different row of ``docs(doc_id, text, source)``, with the copies of all of them."""
    h = F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")))
    columns = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), token_count("text").alias("size"), h.alias("h"))
    sized = materialize(columns.groupBy("doc_id", "source", "size", "h").agg(F.count("*").alias("rows")), "mix-sizes")
    histogram = materialize(sized.groupBy("source", "size").agg(F.sum("rows").alias("n")), "mix-histogram")
    sources = histogram.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size"), F.sum("n").alias("n_docs"), F.min(F.when(F.col("size") > 0, F.col("size"))).alias("least_size"))
    aimed = materialize(targets((weigh or cycle_weights())(sources), cap), "mix-targets")
    solved = solve_multipliers(histogram.where("size > 0"), aimed.where("source_size > 0"), cap)
    by_source = aimed.select("source", "source_size", "n_docs", "target").join(solved.select(F.col("source").alias("s"), "mean", "multiplier"), F.col("source").eqNullSafe(F.col("s")), "left").drop("s")
    rates = by_source.select(F.col("source").alias("s"), "source_size", "n_docs", "target", F.coalesce("mean", F.lit(1.0)).alias("mean"), F.coalesce("multiplier", F.lit(0.0)).alias("multiplier"))
    rated = sized.join(rates, F.col("source").eqNullSafe(F.col("s"))).withColumn("rate", tilt(F.col("multiplier"), F.col("size") / F.col("mean"), cap))
    copied = copies_by_diffusion(rated.select("doc_id", "source", "size", "h", "rows", "rate", "n_docs"), cap)
    facts = rates.select("s", "source_size", "target")
    return copied.join(facts, F.col("source").eqNullSafe(F.col("s"))).select("doc_id", "source", "size", "h", "rows", "source_size", "target", "rate", "copies")


def share(nth: Column, rows: Column, copies: Column) -> Column:
    """Copies of the ``nth`` (from 1) of ``rows`` rows alike."""
    return (F.floor(copies / rows) + F.when(nth <= copies % rows, 1).otherwise(0)).cast("int")


def mix(docs: DataFrame, weigh: Callable[[DataFrame], DataFrame] | None = None, cap: float = 3.0) -> DataFrame:
    """``doc_id, source, size, source_size, target, rate, copies`` for every row of ``docs(doc_id, text, source)``."""
    each = decide(docs, weigh, cap).withColumn("nth", F.explode(F.sequence(F.lit(1).cast("long"), "rows")))
    return each.select("doc_id", "source", "size", "source_size", "target", "rate", share(F.col("nth"), F.col("rows"), F.col("copies")).alias("copies"))


def op3_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mix all ``documents``: sources weigh 5, 2, 1 in turn, at most three times each."""
    out = mix(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), "source", "copies")


def take_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: each document as often as the mix takes it. Decisions come back by id and text; only rows alike in both are numbered."""
    name = lambda d, s, n, h: F.concat_ws(":", *[F.coalesce(F.col(c).cast("string"), F.lit("null")) for c in (d, n, h)], F.col(s))
    taken = materialize(decide(docs).where("copies > 0").select(name("doc_id", "source", "size", "h").alias("__key"), "rows", "copies"), "mix-taken")
    own = docs.withColumns({"__id": F.col("doc_id").cast("long"), "__source": F.col("source").cast("string"), "__n": token_count("text"), "__h": F.xxhash64(F.coalesce(F.col("text").cast("string"), F.lit("")))})
    own = own.withColumn("__key", name("__id", "__source", "__n", "__h"))

    def copied(rows: DataFrame, nth: Column, some: Column) -> DataFrame:
        joined = rows.join(taken.where(some).select("__key", F.col("rows").alias("__rows"), F.col("copies").alias("__copies")), "__key")
        times = joined.withColumn("__nth", nth).withColumn("__times", share(F.col("__nth"), F.col("__rows"), F.col("__copies"))).where("__times > 0")
        return times.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__times")))).select(*docs.columns)

    single = copied(own, F.lit(1), F.col("rows") == 1)
    if taken.where("rows > 1").isEmpty():
        return single
    return single.unionByName(copied(own, F.row_number().over(Window.partitionBy("__key").orderBy(F.lit(1))), F.col("rows") > 1))
