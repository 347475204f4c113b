"""The operators' queries on the smallest tables: against SQL where there is some, else against the library or plain code."""

import hashlib
import zlib

import numpy as np
import pytest

import __spark_entry__ as entry
from lexigram.llm import facts, mpeg, token_files
from tests.conftest import SF
from tests.harness import spark_rows, sql_rows, views


@pytest.fixture(scope="module")
def texts(spark):
    return {r.doc_id: r.text or "" for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()}


@pytest.fixture(scope="module")
def ids(texts):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(token_files.default_vocabulary())
    return {i: np.array([*library.encode(t, add_special_tokens=False).ids, 1], "<u4") for i, t in texts.items()}


def rows(spark, name):
    return entry.queries()[name](spark, SF).collect()


@pytest.mark.parametrize("name", facts.QUERIES)
def test_against_sql(spark, name):
    assert spark_rows(entry.queries()[name](spark, SF)) == sql_rows(views(SF), entry.oracle_sql()[name])


def test_token_files(spark, ids):
    found = sorted(rows(spark, "op1_token_files"), key=lambda r: r.doc_id)
    at = 0
    assert [r.doc_id for r in found] == sorted(ids)
    for r in found:
        assert (r.start, r.n_tokens, r.ids_crc32) == (at, len(ids[r.doc_id]), zlib.crc32(ids[r.doc_id].tobytes()))
        at += r.n_tokens


def test_packing(spark, ids):
    found = rows(spark, "op10_best_fit_packing")
    want = sorted((i, k, 4096 * k, len(x[4096 * k : 4096 * (k + 1)]), zlib.crc32(x[4096 * k : 4096 * (k + 1)].tobytes())) for i, x in ids.items() for k in range(-(-len(x) // 4096)))
    assert sorted((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in found) == want
    fill = {}
    for r in sorted(found, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == fill.get(r.sequence_id, 0)
        fill[r.sequence_id] = r.offset + r.length
    assert max(fill.values()) <= 4096 and len(fill) <= -(-sum(map(len, ids.values())) // 4096) + 1


def test_media(spark, texts):
    found = rows(spark, "op6_mpeg_audio")
    assert len(found) == len(texts)
    for r in found:
        payload, n = mpeg.payload_of(texts[r.doc_id])
        media = mpeg.store_payload(payload, n)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
        assert (r.media_bytes, r.media_sha256) == (len(media), hashlib.sha256(media).hexdigest())


def test_mixing_takes_what_it_aims_at(spark, texts):
    found = rows(spark, "op3_source_mixing")
    assert {r.doc_id for r in found} == set(texts) and all(r.taken <= 3 * r.size for r in found)
    for s in {r.source for r in found}:
        own = [r for r in found if r.source == s]
        assert abs(sum(r.taken for r in own) - own[0].target) <= 0.05 * own[0].target + 60
    assert sorted(map(tuple, rows(spark, "op3_source_mixing"))) == sorted(map(tuple, found))
