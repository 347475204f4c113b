"""Structured Streaming jobs; each runs what is there (``availableNow``) into a folder in shared storage and gives the result back as a table.

Sinks write a folder per batch, replacing it whole, so a batch that is run again leaves one copy.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexigram.operators import lexicon as lex
from lexigram.operators.search import GramIndex
from lexigram.plans.sides import dealt
from lexigram.plans.storage import is_folder, materialize, scratch, table


def stream(spark: SparkSession, sf_dir: str, name: str, files_a_batch: int = 1) -> DataFrame:
    """A table as a file stream: the one file of its name, or all files of the folder of its name."""
    schema, at = table(spark, sf_dir, name).schema, f"{sf_dir}/{name}.parquet"
    files = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_a_batch)
    rows = files.parquet(at) if is_folder(spark, at) else files.option("pathGlobFilter", f"{name}.parquet").parquet(sf_dir)
    zoneless = [c for c, kind in rows.dtypes if kind == "timestamp_ntz"]  # watermarks need instants
    return rows.withColumns({c: F.col(c).cast("timestamp") for c in zoneless}) if zoneless else rows


def stream_of(parts: list[DataFrame]) -> DataFrame:
    """Tables as a file stream, a batch each, in their order."""
    spark, at = parts[0].sparkSession, scratch(parts[0].sparkSession, "stream-in")
    for i, part in enumerate(parts):  # files come in the order of their writing
        part.coalesce(1).write.parquet(f"{at}/part={i}")
    return spark.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(at)


def run(df: DataFrame, mode: str) -> DataFrame:
    """Run to the end. With ``complete`` the last batch is the result, else all batches together."""
    spark = df.sparkSession
    out, state = scratch(spark, "stream-out"), scratch(spark, "stream-state")
    last = {"batch": None}

    def sink(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")
        last["batch"] = number

    df.writeStream.foreachBatch(sink).outputMode(mode).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    if last["batch"] is None:
        return spark.createDataFrame([], df.schema)
    where = f"{out}/batch={last['batch']}" if mode == "complete" else f"{out}/batch=*"
    return spark.read.schema(df.schema).parquet(where)


def tumbling(events: DataFrame, hours: int = 1) -> DataFrame:
    """``start, event_type, n`` per window; works on streams and tables alike."""
    marked = events.withWatermark("ts", "2 hours") if events.isStreaming else events
    return marked.groupBy(F.window("ts", f"{hours} hours").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def sliding(events: DataFrame) -> DataFrame:
    marked = events.withWatermark("ts", "2 hours") if events.isStreaming else events
    return marked.groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    marked = events.withWatermark("ts", "2 hours") if events.isStreaming else events
    return marked.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def _stored(known: DataFrame) -> DataFrame:
    """The words of a static lexicon, which every batch reads again."""
    return dealt(materialize(known.select("word"), "known"))


def lexicon_growth(texts: DataFrame, known: DataFrame | None = None, doc: str = "conv_id") -> DataFrame:
    """New words of a stream of texts: state holds one flag a word; a static lexicon takes out the words known before."""
    words = lex.tokens(texts, "text", doc).select("word")
    if known is not None:
        words = words.join(_stored(known), "word", "left_anti")
    return words.dropDuplicates(["word"])


def once(events: DataFrame, key: str = "event_id", delay: str = "2 hours") -> DataFrame:
    """Rows whose key has not come within the watermark's delay; state is dropped behind it."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark([key])


def grow_index(texts: DataFrame, index: GramIndex, doc: str) -> GramIndex:
    """Feed a stream of texts to a written index: the new words of every batch become a delta. A batch that is run again finds its words there."""
    now = {"index": index}

    def add(batch: DataFrame, number: int) -> None:
        fresh = lex.vocabulary(lex.tokens(batch, "text", doc))
        now["index"] = now["index"].append(fresh)

    texts.writeStream.foreachBatch(add).option("checkpointLocation", scratch(texts.sparkSession, "stream-state")).trigger(availableNow=True).start().awaitTermination()
    return now["index"]


def known_tokens(texts: DataFrame, known: DataFrame) -> DataFrame:
    """Stream-static join: tokens per role that the lexicon has."""
    tokens = texts.select("role", F.explode(F.regexp_extract_all("text", F.lit("[A-Za-z]+"), F.lit(0))).alias("word"))
    return tokens.join(_stored(known), "word").groupBy("role").agg(F.count("*").alias("n"))


def follow_ups(events: DataFrame, later: DataFrame, minutes: int = 30) -> DataFrame:
    """Stream-stream join: a purchase within some minutes after a click of the same user."""
    first, second = events.where("event_type = 'click'"), later.where("event_type = 'purchase'")
    if events.isStreaming:
        first, second = first.withWatermark("ts", "1 hour"), second.withWatermark("ts", "1 hour")
    a = first.select(F.col("event_id").alias("click_id"), F.col("user_id").alias("u"), F.col("ts").alias("clicked"))
    b = second.select(F.col("event_id").alias("purchase_id"), "user_id", F.col("ts").alias("bought"))
    near = F.expr(f"user_id = u and bought >= clicked and bought <= clicked + interval {minutes} minutes")
    return a.join(b, near).select("click_id", "purchase_id")


def user_totals(events: DataFrame) -> DataFrame:
    """Custom state: events and the sum of cents per user so far, a row per user and batch."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        n, cents = state.get if state.exists else (0, 0)
        for f in frames:
            n += len(f)
            cents += int((f["value"].fillna(0.0) * 100).round().sum())
        state.update((n, cents))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n], "cents": [cents]})

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id long, n long, cents long", "n long, cents long", "update", "NoTimeout")
