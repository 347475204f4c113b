"""The files of a shard: words, gram lists and pointers in flat arrays that a task maps into memory and reads where it must.

A file has one line of JSON that tells where its arrays are, then the arrays. Words lie one after another, a zero byte after each, in the order of their
ordinals; grams are sorted by their bytes and also in a hash table of open addressing; entries are coded gaps. Everything is built by one task from the words of its
shard, without an intermediate sort on disk; postings leave no shard.

Where the store is mounted an opened shard costs the pages it touches. Elsewhere arrays are read whole when first asked for, payloads and words by ranges.
"""

from __future__ import annotations

import json
import zlib
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np

from lexigram.functions import codes
from lexigram.functions.grams import MARKER
from lexigram.plans.storage import Store


class ArrayFile:
    """Named arrays in one file."""

    def __init__(self, uri: str, name: str):
        self.store, self.name = Store(uri), name
        at = self.store.local(name)
        self.map = np.memmap(at, np.uint8, "r") if at else None
        size = int.from_bytes(self.raw(0, 8), "little")
        head = json.loads(self.raw(8, 8 + size))
        self.facts, self.places, self.base = head["facts"], head["arrays"], 8 + size
        self.held: dict[str, np.ndarray] = {}

    @staticmethod
    def write(uri: str, name: str, facts: dict, arrays: dict[str, np.ndarray]) -> None:
        places, at = {}, 0
        for key, a in arrays.items():
            places[key] = [at, len(a), a.dtype.str]
            at += -(-a.nbytes // 8) * 8
        head = json.dumps({"facts": facts, "arrays": places}).encode()
        head += b" " * (-len(head) % 8)
        Store(uri).write(name, [len(head).to_bytes(8, "little"), head, *(a.tobytes() + bytes(-a.nbytes % 8) for a in arrays.values())])

    def raw(self, lo: int, hi: int) -> bytes:
        return self.map[lo:hi].tobytes() if self.map is not None else self.store.read(self.name, lo, hi - lo)

    def array(self, key: str) -> np.ndarray:
        if key not in self.held:
            at, n, kind = self.places[key]
            lo, hi = self.base + at, self.base + at + n * np.dtype(kind).itemsize
            self.held[key] = self.map[lo:hi].view(kind) if self.map is not None else np.frombuffer(self.raw(lo, hi), kind)
        return self.held[key]

    def bytes_of(self, key: str, lo: int, hi: int) -> bytes:
        at = self.base + self.places[key][0]
        return self.raw(at + lo, at + hi)


class Words:
    """The words of a shard by their place: the address table and what it points to."""

    def __init__(self, uri: str, name: str):
        self.file = ArrayFile(uri, name)
        self.base, self.n = self.file.facts["base"], self.file.facts["words"]
        self.starts = self.file.array("starts")

    @staticmethod
    def arrays(words: list[bytes]) -> dict[str, np.ndarray]:
        lengths = np.fromiter(map(len, words), np.int64, len(words)) + 1
        return {"starts": np.concatenate([[0], np.cumsum(lengths)]), "heap": np.frombuffer(b"".join([w + b"\0" for w in words]), np.uint8)}

    def raw(self, i: int) -> bytes:
        return self.file.bytes_of("heap", int(self.starts[i]), int(self.starts[i + 1]) - 1)

    def __getitem__(self, i: int) -> str:
        return self.raw(i).decode()

    def stretch(self, lo: int, hi: int) -> list[str]:
        """Words from ``lo`` up to ``hi``, by one read."""
        ends = self.starts[lo : hi + 1].tolist()
        data, first = self.file.bytes_of("heap", ends[0], ends[-1]), ends[0]
        return [data[a - first : b - first - 1].decode() for a, b in zip(ends, ends[1:], strict=False)]

    def at(self, places: np.ndarray) -> Iterator[tuple[int, str]]:
        """Words at ascending places; neighbours are read together."""
        if not len(places):
            return
        cuts = np.flatnonzero(np.diff(places) > 4) + 1
        for run in np.split(places, cuts) if len(cuts) else [places]:
            lo = int(run[0])
            own = self.stretch(lo, int(run[-1]) + 1)
            yield from ((i, own[i - lo]) for i in run.tolist())

    def prefix_range(self, prefix: str) -> tuple[int, int]:
        """Places of the words with a prefix, by binary search; the words must be sorted by their bytes."""
        key = prefix.encode()
        lo = bisect_left(range(self.n), key, key=self.raw)
        hi = bisect_left(range(self.n), True, lo=lo, key=lambda i: not self.raw(i).startswith(key))
        return lo, hi


def gram_postings(words: list[str], n: int, block: int, drop_first: bool = False) -> tuple[list[str], np.ndarray, np.ndarray]:
    """Distinct grams in the order of their bytes, the lengths of their lists, and the lists (items ascending) one after another."""
    mark = MARKER if n >= 2 else ""
    flat = np.frombuffer("".join([mark + w + mark for w in words]).encode("utf-32-le"), np.uint32)
    lengths = np.fromiter(map(len, words), np.int64, len(words)) + 2 * len(mark)
    starts = np.cumsum(lengths) - lengths
    owner = np.repeat(np.arange(len(words)), lengths)
    at = np.arange(len(flat))
    inside = at + n <= (starts + lengths)[owner]
    if drop_first:
        inside &= at != starts[owner]
    at = at[inside]
    if not len(at):
        return [], np.zeros(0, np.int64), np.zeros(0, np.int64)
    letters, dense = np.unique(flat, return_inverse=True)
    key = dense[at].astype(np.int64)
    for j in range(1, n):
        if int(key.max()) * len(letters) >= 1 << 62:  # number the beginnings anew, in their order
            key = np.unique(key, return_inverse=True)[1].astype(np.int64)
        key = key * len(letters) + dense[at + j]
    _, first, key = np.unique(key, return_index=True, return_inverse=True)
    items = -(-len(words) // block)
    pairs = np.unique(key.astype(np.int64) * items + owner[at] // block)
    gram, item = pairs // items, pairs % items
    text = flat[at[first][:, None] + np.arange(n)].tobytes().decode("utf-32-le")
    return [text[i : i + n] for i in range(0, len(text), n)], np.bincount(gram, minlength=len(first)), item


def coded_lists(sizes: np.ndarray, items: np.ndarray, code: str, total: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Parameters of the lists, their payload, where each begins, and bits."""
    last = np.cumsum(sizes)
    first = last - sizes
    gaps = np.diff(items, prepend=-1)
    gaps[first] = items[first] + 1
    if code == "uniform":
        b = np.maximum(1, (69 * total + 50 * sizes) // (100 * np.maximum(sizes, 1)))
    elif code == "doubling":
        b = gaps[np.lexsort((gaps, np.repeat(np.arange(len(sizes)), sizes)))][first + (sizes - 1) // 2]
    else:
        b = np.ones(len(sizes), np.int64)
    payload, offsets, bits = codes.encode_lists(items + 1 if code == "raw" else gaps, sizes, code, b, codes.bits_raw(total))
    return b, payload, offsets, bits


def write_gram_shard(uri: str, name: str, base: int, words: list[str], n: int, block: int, code: str, drop_first: bool) -> dict:
    """Build and write one shard; returns its line of the index's directory."""
    raw = [w.encode() for w in words]
    grams, sizes, items = gram_postings(words, n, block, drop_first)
    total = -(-len(words) // block)
    if len(grams):
        b, payload, offsets, bits = coded_lists(sizes, items, code, total)
    else:
        b, payload, offsets, bits = np.zeros(0, np.int64), np.zeros(0, np.uint8), np.zeros(1, np.int64), np.zeros(0, np.int64)
    heap = [g.encode() for g in grams]
    slots = np.full(1 << max(1, (2 * len(grams)).bit_length()), -1, np.int32)
    for i, g in enumerate(heap):
        at = zlib.crc32(g) & len(slots) - 1
        while slots[at] >= 0:
            at = at + 1 & len(slots) - 1
        slots[at] = i
    table = {"gram_starts": np.concatenate([[0], np.cumsum(np.fromiter(map(len, heap), np.int64, len(heap)))]).astype(np.int64), "grams": np.frombuffer(b"".join(heap), np.uint8), "slots": slots}
    lists = {"p": sizes.astype(np.int64), "b": b.astype(np.int64), "bits": bits.astype(np.int64), "payload_starts": offsets.astype(np.int64), "payload": payload}
    facts = {"base": base, "words": len(words), "items": total, "code": code, "width": codes.bits_raw(total)}
    ArrayFile.write(uri, name, facts, Words.arrays(raw) | table | lists)
    return {"name": name, "base": base, "words": len(words), "bytes": sum(map(len, raw)) + len(raw), "first": min(raw, default=b"").decode(), "last": max(raw, default=b"").decode()}


class GramShard:
    """A shard's search structure and lists; only lists that are asked for are decoded."""

    def __init__(self, uri: str, name: str, strategy: str = "sorted"):
        self.words = Words(uri, name)
        self.file, self.strategy = self.words.file, strategy
        self.items, self.code, self.width = (self.file.facts[k] for k in ("items", "code", "width"))
        self.decoded: dict[int, np.ndarray] = {}
        self.found: dict[str, int | None] = {}

    def gram(self, i: int) -> bytes:
        starts = self.file.array("gram_starts")
        return self.file.array("grams")[starts[i] : starts[i + 1]].tobytes()

    def find(self, gram: str) -> int | None:
        """The number of a gram's list: binary search in the sorted table, or a probe of the hash table."""
        if gram not in self.found:
            want, n = gram.encode(), len(self.file.array("p"))
            if self.strategy == "sorted":
                i = bisect_left(range(n), want, key=self.gram)
                self.found[gram] = i if i < n and self.gram(i) == want else None
            else:
                slots = self.file.array("slots")
                at = zlib.crc32(want) & len(slots) - 1
                while slots[at] >= 0 and self.gram(int(slots[at])) != want:
                    at = at + 1 & len(slots) - 1
                self.found[gram] = int(slots[at]) if slots[at] >= 0 else None
        return self.found[gram]

    def size(self, i: int) -> int:
        return int(self.file.array("p")[i])

    def payload(self, i: int) -> bytes:
        lo, hi = self.file.array("payload_starts")[i : i + 2].tolist()
        return self.file.bytes_of("payload", lo, hi)

    def list_of(self, i: int) -> np.ndarray:
        if i not in self.decoded:
            gaps = codes.decode_array(self.payload(i), self.code, self.size(i), int(self.file.array("b")[i]), self.width)
            self.decoded[i] = gaps - 1 if self.code == "raw" else np.cumsum(gaps) - 1
        return self.decoded[i]

    def places_bytes(self) -> int:
        """Bytes of all entries."""
        return int(self.file.array("payload_starts")[-1])
