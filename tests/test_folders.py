"""Tables may be one file or a folder of files."""

import os

import pytest

import __spark_entry__ as entry
from tests.conftest import SF
from tests.harness import spark_rows


@pytest.mark.parametrize("name", ["stream_known_tokens", "stream_lexicon"])
def test_stream_reads_a_table_of_many_files(spark, tmp_path, name):
    for t in ("documents", "pages"):
        os.symlink(f"{SF}/{t}.parquet", tmp_path / f"{t}.parquet")
    spark.read.parquet(f"{SF}/conversations.parquet").repartition(3).write.parquet(str(tmp_path / "conversations.parquet"))
    found = spark_rows(entry.queries()[name](spark, str(tmp_path)))
    assert found[1] and found == spark_rows(entry.queries()[name](spark, SF))
