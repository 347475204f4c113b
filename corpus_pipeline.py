"""A corpus pipeline of five stages over ``documents``: toxic documents go, one document of each near-duplicate class stays, personal data
is replaced, sources are mixed to target weights, and what is left is packed into sequences.

Each stage is written as Parquet to shared storage and read back as the next one's input. All but the last return the columns of
``documents``; the last returns a row per packed piece.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from lexigram.llm.chosen_path import drop_near_duplicates
from lexigram.llm.mixing import take_copies
from lexigram.llm.packing import pack_stage
from lexigram.llm.pseudonyms import replace_private
from lexigram.llm.shared import materialize, table
from lexigram.llm.toxicity import drop_toxic

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]

STAGES: list[tuple[str, Stage]] = [
    ("toxicity", drop_toxic),
    ("near_duplicates", drop_near_duplicates),
    ("pseudonyms", replace_private),
    ("source_mixing", take_copies),
    ("packing", pack_stage),
]

#: The stages learn, hash and encode in ways that SQL does not have; tests compare them with brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply all stages to ``documents``."""
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), f"stage-{name}", "zstd")
    return docs
