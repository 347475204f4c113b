"""Operator 1: token-id files.

A token store is a folder of flat little-endian unsigned integers, one file per range of documents:

* ``part-NNNNN.bin``  ids of the documents of the part, one after another (16 bits where the vocabulary fits, else 32)
* ``part-NNNNN.off``  64-bit start of each document within the part, plus the end of the last one
* ``part-NNNNN.doc``  64-bit document ids, in the same order
* ``manifest.json``   width, and per part the number of documents and ids before it: exclusive prefix sums over the parts,
  so that a document's global start is the part's base plus its offset

Documents are dealt out by ranges of ``doc_id`` and each task writes its part on its own; nothing but one line per part
comes to the driver. Parts are written under a private name and renamed, so a lost executor's task can simply run again.

Defined results: a null text is an empty text and holds the end id alone; repeated rows are kept, ordered by text within
one id; a null ``doc_id`` comes first and is kept in a validity bit (``.nul``); columns besides ``doc_id`` and ``text`` are ignored;
an empty table gives a store without parts.
"""

from __future__ import annotations

import json
import os
import re
import struct
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexigram.llm.shared import Store, bounded_batches, claim, forgettable, release_memory, scratch, table, text_or_empty

#: Bytes, as estimated, of a generation of a worker's memo of encoded words; two are kept, which bounds memory, never results.
MEMO_BYTES = 96 << 20
#: What an entry takes besides its letters and ids.
MEMO_ENTRY = 150
#: Latin letters that are their own composed form and lower-case one by one.
LATIN = re.compile("[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u024f]+").fullmatch
_ENCODERS: dict[tuple[str, int], WordMemoEncoder] = {}


def default_vocabulary() -> str:
    from lexigram import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class Memo(dict):
    """Ids of parts; those of a part that is not there are worked out when it is looked up."""

    def __init__(self, learn: Callable[[bytes], bytes]):
        super().__init__()
        self.learn = learn

    def __missing__(self, part: bytes) -> bytes:
        ids = self[part] = self.learn(part)
        return ids


def works_by_word(tokenizer) -> bool:
    """Whether ids of a text are those of its parts between ASCII white space: it lower-cases, makes white space plain, drops it, never joins across it."""
    spec = json.loads(tokenizer.to_str())
    steps = lambda part, inner: [] if not spec[part] else spec[part][inner] if spec[part]["type"] == "Sequence" else [spec[part]]
    normal, cuts = steps("normalizer", "normalizers"), steps("pre_tokenizer", "pretokenizers")
    plain = [n["type"] for n in normal] == ["NFC", "Replace", "Lowercase"] and normal[1]["pattern"] == {"Regex": r"\s+"} and normal[1]["content"] == " "
    split = [c["type"] for c in cuts] == ["Split", "ByteLevel"] and cuts[0]["behavior"] == "Removed" and cuts[0]["invert"] and not (cuts[1]["add_prefix_space"] or cuts[1]["use_regex"])
    # what the split keeps are runs of letters, single numbers and runs of other marks, none with white space, a comma or full stop apart from letters
    kept = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
    special = all(a["content"].startswith("<|") and not a["normalized"] for a in spec["added_tokens"])
    return plain and split and cuts[0]["pattern"] == {"Regex": kept} and special and spec["model"]["type"] == "BPE" and not spec["model"]["dropout"]


class WordMemoEncoder:
    """Encodes texts with a tokenizer whose pre-tokenizer drops white space, never joins across it, and whose normaliser lower-cases.

    Such a tokenizer gives the ids of a text as the ids of its parts between ASCII white space, so each distinct part is encoded by the
    library once and remembered. Parts that are Latin letters only, for which normalising is lower-casing, go straight to the library's
    model; a comma or full stop after such a part is an id of its own. All others go through the library's whole pipeline.
    Other tokenizers, told by their normaliser and pre-tokenizer (or by ``by_word=False``), get whole texts.
    """

    def __init__(self, path: str, end_id: int | None = 1, by_word: bool | None = None, memo_bytes: int | None = None):
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # the executor's cores are dealt out by Spark
        self.tokenizer = Tokenizer.from_file(path)
        self.end = b"" if end_id is None else struct.pack("<I", end_id)
        self.by_word = works_by_word(self.tokenizer) if by_word is None else by_word
        self.most = MEMO_BYTES if memo_bytes is None else memo_bytes
        self.forget()
        self.packed = [struct.pack("<I", i) for i in range(self.tokenizer.get_vocab_size())]
        level = ByteLevel(add_prefix_space=False, use_regex=False)
        self.ends = {x: self._library(x) for x in (b",", b".")} if self.by_word else {}
        #: the model's letters for the bytes of two-byte Latin letters, by letter
        self.letters = {c: level.pre_tokenize_str(chr(c))[0][0] for c in range(0xC0, 0x250)}

    def forget(self) -> None:
        self.memo, self.older, self.held = Memo(self._ids), Memo(self._ids), 0

    def _library(self, part: bytes) -> bytes:
        return b"".join([self.packed[i] for i in self.tokenizer.encode_batch_fast([part.decode()], add_special_tokens=False)[0].ids])

    def _ids(self, part: bytes) -> bytes:
        """Ids of a part that the memo lacks."""
        ids = self.older.get(part)
        if ids is None:
            end = self.ends.get(part[-1:])
            core = part[:-1] if end else part
            plain = None
            if core.isalpha():  # ASCII letters
                plain = core.decode().lower()
            elif LATIN(s := core.decode()):
                plain = s.lower().translate(self.letters)
            if plain is None:
                ids = self._library(part)
            else:
                packed = self.packed
                ids = self.memo.get(core) if end else None
                if ids is None:
                    ids = b"".join([packed[t.id] for t in self.tokenizer.model.tokenize(plain)])
                if end:
                    ids += end
        self.held += len(part) + len(ids) + MEMO_ENTRY
        return ids

    def encode_all(self, texts: list[str]) -> list[bytes]:
        """Ids of whole texts, each with the end id, as little-endian 32-bit integers."""
        if not self.by_word:
            whole = self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)
            return [np.array(c.ids, "<u4").tobytes() + self.end for c in whole]
        # lower case first, for fewer distinct words, unless that could make up a special token
        parts = [(data if b"<|" in data else data.lower()).split() for data in (t.encode() for t in texts)]
        if self.held > self.most:
            self.memo, self.older, self.held = Memo(self._ids), self.memo, 0
        look = self.memo.__getitem__
        return [b"".join(map(look, words)) + self.end for words in parts]

    def encode(self, text: str) -> bytes:
        return self.encode_all([text])[0]


def encoder(path: str, end_id: int | None, memo_bytes: int | None = None) -> WordMemoEncoder:
    """One encoder per worker process, kept over its tasks; ``memo_bytes`` bounds a generation of its memo."""
    key = (path, end_id)
    if key not in _ENCODERS:
        _ENCODERS[key] = WordMemoEncoder(path, end_id)
    _ENCODERS[key].most = MEMO_BYTES if memo_bytes is None else memo_bytes
    return _ENCODERS[key]


@forgettable
def _forget() -> None:
    """Drop the memos; the encoders stay."""
    for e in _ENCODERS.values():
        e.forget()


def _width(path: str) -> str:
    from tokenizers import Tokenizer

    return "<u2" if Tokenizer.from_file(path).get_vocab_size() <= 1 << 16 else "<u4"


def write_token_files(docs: DataFrame, uri: str | None = None, vocabulary: str | None = None, end_id: int = 1) -> str:
    """Encode ``docs(doc_id, text)`` into a token store and return its folder."""
    spark = docs.sparkSession
    uri, vocabulary = uri or scratch(spark, "tokens"), vocabulary or default_vocabulary()
    width = _width(vocabulary)
    Store(uri).make()
    bounded_batches(spark)

    def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        claim("encoder")
        code, store, pid = encoder(vocabulary, end_id), Store(uri), TaskContext.get().partitionId()
        offsets, ids, nulls, own, out, name = [0], [], [], None, None, f"part-{pid:05d}"
        for batch in batches:
            for doc_id, ids32 in zip(batch.column(0).to_pylist(), code.encode_all(batch.column(1).to_pylist()), strict=True):
                if out is None:
                    own, out = store.private(f"{name}.bin")
                coded = np.frombuffer(ids32, "<u4")
                out.write(coded.astype(width).tobytes())
                offsets.append(offsets[-1] + len(coded))
                ids.append(doc_id or 0)
                nulls.append(doc_id is None)
        if out is None:
            return
        out.close()
        release_memory(memos=False)
        store.publish(own, f"{name}.bin")
        for kind, values in (("off", np.array(offsets, "<i8")), ("doc", np.array(ids, "<i8")), ("nul", np.packbits(nulls))):
            store.write(f"{name}.{kind}", [values.tobytes()])
        yield pa.RecordBatch.from_arrays([pa.array([pid], pa.int32()), pa.array([len(ids)], pa.int64()), pa.array([offsets[-1]], pa.int64())], ["part", "docs", "ids"])

    rows = docs.select(F.col("doc_id").cast("long"), text_or_empty().alias("text"))
    dealt = rows.repartitionByRange(F.col("doc_id")).sortWithinPartitions("doc_id", "text")
    parts = sorted(dealt.mapInArrow(part, "part int, docs long, ids long").collect())  # one row per part
    manifest, doc_base, id_base = [], 0, 0
    for p in parts:
        manifest.append({"part": p.part, "docs": p.docs, "ids": p.ids, "doc_base": doc_base, "id_base": id_base})
        doc_base, id_base = doc_base + p.docs, id_base + p.ids
    Store(uri).write("manifest.json", [json.dumps({"width": width, "end_id": end_id, "parts": manifest}).encode()])
    return uri


class TokenPart:
    """One part of a token store, memory-mapped where the store is mounted and read whole otherwise."""

    def __init__(self, store: Store, width: str, entry: dict):
        self.entry, name = entry, f"part-{entry['part']:05d}"
        self.offsets = np.frombuffer(store.read(f"{name}.off"), "<i8")
        self.doc_ids = np.frombuffer(store.read(f"{name}.doc"), "<i8")
        self.nulls = np.unpackbits(np.frombuffer(store.read(f"{name}.nul"), "u1"), count=len(self.doc_ids)).astype(bool)
        at = store.local(f"{name}.bin")
        self.ids = np.memmap(at, width, "r") if at else np.frombuffer(store.read(f"{name}.bin"), width)

    def __len__(self) -> int:
        return len(self.doc_ids)

    def document(self, k: int) -> np.ndarray:
        return self.ids[self.offsets[k] : self.offsets[k + 1]]

    def start(self, k: int) -> int:
        return self.entry["id_base"] + int(self.offsets[k])


class TokenStore:
    """Random access to a whole store: ``store[k]`` are the ids of the k-th document."""

    def __init__(self, uri: str):
        self.store = Store(uri)
        self.manifest = json.loads(self.store.read("manifest.json"))
        self.parts = self.manifest["parts"]
        self.bases = [p["doc_base"] for p in self.parts]
        self.open: dict[int, TokenPart] = {}

    def __len__(self) -> int:
        return sum(p["docs"] for p in self.parts)

    def part(self, i: int) -> TokenPart:
        if i not in self.open:
            self.open[i] = TokenPart(self.store, self.manifest["width"], self.parts[i])
        return self.open[i]

    def __getitem__(self, k: int) -> np.ndarray:
        if not 0 <= k < len(self):
            raise IndexError(k)
        i = int(np.searchsorted(self.bases, k, "right")) - 1
        return self.part(i).document(k - self.bases[i])


def read_token_files(spark: SparkSession, uri: str, with_ids: bool = False) -> DataFrame:
    """The documents of a store: ``doc_id, start, n_tokens, ids_crc32`` and, if asked for, ``ids``; a task per part."""
    n = len(TokenStore(uri).parts)
    schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store = TokenStore(uri)
        for batch in batches:
            for i in batch.column(0).to_pylist():
                part = store.part(i)
                for low in range(0, len(part), 1024):
                    span = range(low, min(low + 1024, len(part)))
                    out = {
                        "doc_id": pa.array([None if part.nulls[k] else int(part.doc_ids[k]) for k in span], pa.int64()),
                        "start": pa.array([part.start(k) for k in span], pa.int64()),
                        "n_tokens": pa.array([len(part.document(k)) for k in span], pa.int64()),
                        "ids_crc32": pa.array([zlib.crc32(part.document(k).astype("<u4").tobytes()) for k in span], pa.int64()),
                    }
                    if with_ids:
                        out["ids"] = pa.array([part.document(k).tolist() for k in span], pa.list_(pa.int64()))
                    yield pa.RecordBatch.from_pydict(out)
                store.open.clear()

    return spark.range(0, n, 1, max(n, 1)).mapInArrow(rows, schema)


def op1_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Write every whole text of ``documents`` as token-id files, then report per document what they hold."""
    return read_token_files(spark, write_token_files(table(spark, sf_dir, "documents")))
