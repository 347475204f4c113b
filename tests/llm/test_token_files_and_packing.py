import math
import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from lexigram.llm import packing, token_files
from tests.conftest import SF

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, start long, part int"
ODD = [
    (3, "Hello, World.", "en", "a", 1, 7, 7), (1, None, None, None, None, None, None), (2, "", "x", "b", 0, 0, 0), (2, "", "x", "b", 0, 0, 0), (None, "null id", "x", "b", 0, 0, 0),
    (5, "a\x1cb  c d é É İstanbul Straße ﬁn 's don't we'LL <|startoftext|> <|STARTOFTEXT|> <|endoftext|>x", "x", "b", 0, 0, 0), (6, "word, word. " * 3000, "x", "b", 0, 0, 0), (7, "日本語 ñandú,. ., ¿qué? Ωmega ǅ ..., 12,5 x,y", "x", "b", 0, 0, 0),
]


@pytest.fixture(scope="module")
def tokenizer():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(token_files.default_vocabulary())


def ids_of(tokenizer, text):
    return tokenizer.encode(text or "", add_special_tokens=False).ids + [1]


def test_memo_gives_the_librarys_ids(spark, tokenizer):
    texts = [r[1] or "" for r in ODD] + [r.text for r in spark.read.parquet(f"{SF}/documents.parquet").select("text").collect()]
    coded = token_files.WordMemoEncoder(token_files.default_vocabulary()).encode_all(texts)
    assert [np.frombuffer(c, "<u4").tolist() for c in coded] == [ids_of(tokenizer, t) for t in texts]
    whole = token_files.WordMemoEncoder(token_files.default_vocabulary(), by_word=False)
    assert whole.encode_all(texts[:9]) == coded[:9]


@settings(max_examples=150, deadline=None)
@given(st.text(max_size=40))
def test_memo_on_any_text(text):
    enc = token_files.encoder(token_files.default_vocabulary(), 1)
    assert np.frombuffer(enc.encode(text), "<u4").tolist() == ids_of(enc.tokenizer, text)


def test_store_round_trip(spark, tokenizer):
    docs = spark.createDataFrame(ODD, SCHEMA)
    uri = token_files.write_token_files(docs)
    rows = token_files.read_token_files(spark, uri, with_ids=True).collect()
    want = sorted(ODD, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    at = 0
    for r, w in zip(sorted(rows, key=lambda r: r.start), want, strict=True):
        ids = ids_of(tokenizer, w[1])
        assert (r.doc_id, r.start, r.n_tokens, list(r.ids)) == (w[0], at, len(ids), ids)
        assert r.ids_crc32 == zlib.crc32(np.array(ids, "<u4").tobytes())
        at += len(ids)
    store = token_files.TokenStore(uri)
    assert len(store) == len(ODD) and store[1].tolist() == ids_of(tokenizer, want[1][1])
    with pytest.raises(IndexError):
        store[len(ODD)]


def test_empty_table(spark):
    docs = spark.createDataFrame([], SCHEMA)
    assert token_files.read_token_files(spark, token_files.write_token_files(docs)).count() == 0
    assert packing.pack_documents(docs).count() == 0


def check_packed(rows, texts, tokenizer, capacity):
    by_doc = {}
    for r in rows:
        by_doc.setdefault(r.doc_id, []).append(r)
    for doc, text in texts.items():
        ids = ids_of(tokenizer, text)
        own = sorted(by_doc[doc], key=lambda r: r.piece)
        assert [(r.piece, r.start, r.length) for r in own] == [(k, capacity * k, min(capacity, len(ids) - capacity * k)) for k in range(math.ceil(len(ids) / capacity))]
        assert all(r.ids_crc32 == zlib.crc32(np.array(ids[r.start : r.start + r.length], "<u4").tobytes()) for r in own)
    fill = {}
    for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == fill.get(r.sequence_id, 0)
        fill[r.sequence_id] = r.offset + r.length
    assert max(fill.values()) <= capacity
    return len(fill)


@pytest.mark.parametrize("capacity", [16, 200, 4096])
def test_packing(spark, tokenizer, capacity):
    rows = [(i, t, "x", "y", 0, 0, 0) for i, t in enumerate([None, "", "a b c", "word " * 500, "x, " * 37, *["same text here"] * 40])]
    packed = packing.pack_documents(spark.createDataFrame(rows, SCHEMA), capacity).collect()
    texts = {r[0]: r[1] for r in rows}
    used = check_packed(packed, texts, tokenizer, capacity)
    assert used <= 1 + math.ceil(sum(len(ids_of(tokenizer, t)) for t in texts.values()) / capacity) + 2


def test_sequences_hold_the_ids(spark, tokenizer):
    docs = spark.createDataFrame([(i, f"text number {i} " * (i % 7), "x", "y", 0, 0, 0) for i in range(60)], SCHEMA)
    packed = packing.pack_documents(docs, 64, with_ids=True)
    sequences = packing.assemble(packed).collect()
    assert sum(len(s.ids) for s in sequences) == packed.agg(F.sum("length")).first()[0] and max(len(s.ids) for s in sequences) <= 64


@settings(max_examples=120, deadline=None)
@given(st.dictionaries(st.integers(1, 50), st.integers(1, 40), max_size=30))
def test_packer_places_every_length(histogram):
    patterns = packing.ComplementPacker(histogram, 50).pack()
    placed = {}
    for lengths, times in patterns:
        assert 0 < sum(lengths) <= 50 and times > 0
        for x in lengths:
            placed[x] = placed.get(x, 0) + times
    assert placed == histogram


def test_exact_complements_are_found():
    p = packing.ComplementPacker({60: 3, 40: 1, 25: 1, 15: 1, 10: 1, 20: 1, 100: 2}, 100)
    p.exact()
    assert sorted((sorted(x), n) for x, n in p.patterns) == [([10, 20, 70], 1)][:0] + [([15, 25, 60], 1), ([40, 60], 1), ([100], 2)]
    assert p.left[60] == 1 and p.left[10] == 1 and p.left[20] == 1


def test_complements_at_any_capacity():
    for capacity in (70, 70_000, 1_000_000):
        unit = capacity // 70
        packer = packing.ComplementPacker({40 * unit: 3, 20 * unit: 3, 10 * unit: 3}, 70 * unit)
        packer.exact()
        assert not packer.left.any() and sum(times for _, times in packer.patterns) == 3


def test_other_tokenizers_get_whole_texts(spark, tmp_path):
    from tokenizers import Tokenizer
    from tokenizers.models import BPE

    path = str(tmp_path / "joins_across_space.json")
    Tokenizer(BPE({"a": 3, "b": 4, " ": 5, "c": 6, " c": 7, "ab": 14, "b c": 8, "ab c": 9}, [("a", "b"), (" ", "c"), ("ab", " c")])).save(path)
    library = Tokenizer.from_file(path)
    assert token_files.works_by_word(Tokenizer.from_file(token_files.default_vocabulary())) and not token_files.works_by_word(library)
    docs = spark.createDataFrame([(1, "ab c"), (2, "a b")], "doc_id long, text string")
    rows = token_files.read_token_files(spark, token_files.write_token_files(docs, vocabulary=path), with_ids=True).collect()
    assert {r.doc_id: list(r.ids) for r in rows} == {i: [*library.encode(t).ids, 1] for i, t in ((1, "ab c"), (2, "a b"))} and len(rows[0].ids) == 2
    pieces = packing.cut_pieces(docs, 16, path, with_ids=True).collect()
    assert {r.doc_id: list(r.ids) for r in pieces} == {r.doc_id: list(r.ids) for r in rows}


def test_memo_is_bounded_in_bytes(monkeypatch):
    monkeypatch.setattr(token_files, "MEMO_BYTES", 100_000)
    enc = token_files.WordMemoEncoder(token_files.default_vocabulary())
    for k in range(40):
        enc.encode_all([" ".join(f"w{k}x{i}" for i in range(100))])
        assert len(enc.memo) + len(enc.older) <= 2 * (100_000 // token_files.MEMO_ENTRY + 102)
