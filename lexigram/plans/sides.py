"""Which side of a join is gathered in the driver and sent to every task.

The planner reckons a table's size from the files below it and does not know that ``explode`` makes many rows of one: grams or rotations of a lexicon of a few MB
look small enough to be broadcast, and would fill the driver. So what is exploded is dealt out, and what patterns ask for is sent.
"""

from __future__ import annotations

from pyspark.sql import DataFrame

#: Patterns that travel inside a task's closure, or are broadcast, at a time.
BATCH_PATTERNS = 20_000


def dealt(df: DataFrame) -> DataFrame:
    """``df`` as a side of joins that is shuffled, whatever size the planner takes it for."""
    return df.hint("merge")


def sent(df: DataFrame, few: bool) -> DataFrame:
    """``df``, which grows with the patterns only, as the side that every task gets, where they are ``few``."""
    return df.hint("broadcast") if few else df


def few(pats: DataFrame, at_most: int = BATCH_PATTERNS) -> bool:
    return pats.limit(at_most + 1).count() <= at_most
