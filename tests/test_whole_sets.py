"""Baselines answer every sample pattern, as the scan does."""

import pytest

import __spark_entry__ as entry
from lexigram.operators import baselines
from lexigram.workloads import lexicon, queries
from tests.conftest import SF


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def scanned(spark):
    return rows(baselines.scan(lexicon(spark, SF), queries(spark, SF)).select("qid", "word"))


@pytest.mark.parametrize("name", ["rotation_match", "suffix_match"])
def test_every_pattern_is_answered(spark, scanned, name):
    assert queries(spark, SF).count() == 500 and any(q % 10 for q, _ in scanned)
    assert rows(entry.queries()[name](spark, SF)) == scanned


def test_documents_of_every_part_pattern(spark, scanned):
    found = {r.qid for r in entry.queries()["docs_for_pattern"](spark, SF).select("qid").distinct().collect()}
    assert found == {q for q, _ in scanned if q < 250} and max(found) >= 20
