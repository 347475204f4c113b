"""Integer codes for gaps: lengths as column expressions, and a codec.

Buckets are told by a run of zeros and a one; within a bucket numbers have a truncated binary code: of ``v`` values the first
``2**ceil(log2 v) - v`` take one bit less.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CODES = ("raw", "gamma", "delta", "uniform", "doubling")


def _length(x: Column) -> Column:
    """Binary digits of a positive number."""
    return F.length(F.bin(x)).cast("long")


def _shifted(n: int, by: Column) -> Column:
    return F.call_function("shiftleft", F.lit(n).cast("long"), by.cast("int"))


def bits_gamma(x: Column) -> Column:
    return 2 * _length(x) - 1


def bits_delta(x: Column) -> Column:
    return bits_gamma(_length(x)) + _length(x) - 1


def bits_truncated(d: Column, v: Column) -> Column:
    """Bits of ``d`` among ``0 .. v-1``."""
    k = _length(v) - 1
    return F.when(d < _shifted(2, k) - v, k).otherwise(k + 1)


def bits_uniform(x: Column, b: Column) -> Column:
    """All buckets of ``b`` values."""
    return F.floor((x - 1) / b).cast("long") + 1 + bits_truncated((x - 1) % b, b)


def bits_doubling(x: Column, b: Column) -> Column:
    """Buckets of b, 2b, 4b, ... values."""
    k = _length(F.floor((x + b - 1) / b).cast("long"))
    below = _shifted(1, k - 1)
    return k + bits_truncated(x - b * (below - 1) - 1, b * below)


def bits_raw(items: int) -> int:
    return max(1, (items - 1).bit_length())


def b_uniform(items: Column | int, p: Column) -> Column:
    """0.69 of the mean gap, rounded, in whole-number arithmetic."""
    n = F.lit(items) if isinstance(items, int) else items
    return F.greatest(F.lit(1).cast("long"), F.floor((69 * n + 50 * p) / (100 * p)).cast("long"))


def bits(code: str, x: Column, b: Column, items: int) -> Column:
    if code == "raw":
        return F.lit(bits_raw(items)).cast("long")
    return {"gamma": lambda: bits_gamma(x), "delta": lambda: bits_delta(x), "uniform": lambda: bits_uniform(x, b), "doubling": lambda: bits_doubling(x, b)}[code]()


# The codec of single numbers: bit strings in, bit strings out. It is the reference for the one of whole lists below.


def _unary(k: int) -> str:
    return "0" * (k - 1) + "1"


def truncated(d: int, v: int) -> str:
    k = v.bit_length() - 1
    short = (2 << k) - v
    if d < short:
        return format(d, f"0{k}b") if k else ""
    return format(d + short, f"0{k + 1}b")


def gamma(x: int) -> str:
    return "0" * (x.bit_length() - 1) + format(x, "b")


def delta(x: int) -> str:
    return gamma(x.bit_length()) + format(x, "b")[1:]


class VectorCode:
    """A code given by the sizes of its buckets, finite or endless; the bucket is told in unary, gamma or delta."""

    def __init__(self, sizes: Callable[[], Iterator[int]], selector: str = "unary"):
        self.sizes = sizes
        self.tell = {"unary": _unary, "gamma": gamma, "delta": delta}[selector]
        self.hear = {"unary": _read_unary, "gamma": _read_gamma, "delta": _read_delta}[selector]

    def encode(self, x: int) -> str:
        below = 0
        for k, v in enumerate(self.sizes(), 1):
            if x <= below + v:
                return self.tell(k) + truncated(x - below - 1, v)
            below += v
        raise ValueError(f"{x} is beyond the last bucket")

    def decode(self, s: str, at: int) -> tuple[int, int]:
        k, at = self.hear(s, at)
        below = 0
        for i, v in enumerate(self.sizes(), 1):
            if i == k:
                d, at = _read_truncated(s, at, v)
                return below + d + 1, at
            below += v
        raise ValueError("no such bucket")


def _read_unary(s: str, at: int) -> tuple[int, int]:
    one = s.index("1", at)
    return one - at + 1, one + 1


def _read_gamma(s: str, at: int) -> tuple[int, int]:
    one = s.index("1", at)
    end = one + (one - at) + 1
    return int(s[one:end], 2), end


def _read_delta(s: str, at: int) -> tuple[int, int]:
    n, at = _read_gamma(s, at)
    return int("1" + s[at : at + n - 1], 2), at + n - 1


def _read_truncated(s: str, at: int, v: int) -> tuple[int, int]:
    k = v.bit_length() - 1
    short = (2 << k) - v
    d = int(s[at : at + k], 2) if k else 0
    if d < short:
        return d, at + k
    return int(s[at : at + k + 1], 2) - short, at + k + 1


def _doubling(x: int, b: int) -> str:
    k = (-(-x // b)).bit_length()
    below = 1 << k - 1
    return _unary(k) + truncated(x - b * (below - 1) - 1, b * below)


def encode(gaps: list[int], code: str, b: int = 1, width: int = 32) -> tuple[bytes, int]:
    """An entry: its bytes (last one filled up) and its length in bits."""
    if code == "uniform":
        bits_ = "".join([_unary((x - 1) // b + 1) + truncated((x - 1) % b, b) for x in gaps])
    elif code == "doubling":
        bits_ = "".join([_doubling(x, b) for x in gaps])
    elif code == "raw":
        bits_ = "".join([format(x - 1, f"0{width}b") for x in gaps])
    else:
        one = {"gamma": gamma, "delta": delta}[code]
        bits_ = "".join([one(x) for x in gaps])
    n = len(bits_)
    return (int(bits_ + "0" * (-n % 8), 2).to_bytes(-(-n // 8), "big") if n else b""), n


def decode(payload: bytes, code: str, p: int, b: int = 1, width: int = 32) -> list[int]:
    """The ``p`` gaps of an entry."""
    s = format(int.from_bytes(payload, "big"), f"0{8 * len(payload)}b") if payload else ""
    out, at = [], 0
    for _ in range(p):
        if code == "uniform":
            q, at = _read_unary(s, at)
            d, at = _read_truncated(s, at, b)
            x = (q - 1) * b + d + 1
        elif code == "doubling":
            k, at = _read_unary(s, at)
            d, at = _read_truncated(s, at, b << k - 1)
            x = b * ((1 << k - 1) - 1) + d + 1
        elif code == "raw":
            x, at = int(s[at : at + width], 2) + 1, at + width
        else:
            x, at = (_read_gamma if code == "gamma" else _read_delta)(s, at)
        out.append(x)
    return out


def to_gaps(items: list[int]) -> list[int]:
    """Sorted numbers from 1 to the differences between neighbours."""
    return [b - a for a, b in zip([0, *items], items, strict=False)]


def from_gaps(gaps: list[int]) -> list[int]:
    out, at = [], 0
    for g in gaps:
        at += g
        out.append(at)
    return out


# The codec of whole lists.


def bit_lengths(x: np.ndarray) -> np.ndarray:
    """Binary digits of positive numbers below 2**53."""
    return np.frexp(x.astype(np.float64))[1].astype(np.int64)


def _tails(x: np.ndarray, code: str, b: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Code words of numbers: all bits from the first one on, how many they are, and how many with the zeros before."""
    one = np.int64(1)
    if code == "raw":
        t = np.full(len(x), width, np.int64)
        return x - 1, t, t
    if code == "gamma":
        n = bit_lengths(x)
        return x, n, 2 * n - 1
    if code == "delta":
        n = bit_lengths(x)
        z = bit_lengths(n)
        return (n << (n - 1)) | (x - (one << (n - 1))), z + n - 1, 2 * z - 1 + n - 1
    if code == "uniform":
        zeros, d, v = (x - 1) // b, (x - 1) % b, b
    else:
        zeros = bit_lengths(-(-x // b)) - 1
        v = b << zeros
        d = x - b * ((one << zeros) - 1) - 1
    k = bit_lengths(v) - 1
    short = (np.int64(2) << k) - v
    rest = np.where(d < short, d, d + short)
    n = np.where(d < short, k, k + 1)
    return (one << n) | rest, n + 1, zeros + n + 1


def encode_lists(gaps: np.ndarray, sizes: np.ndarray, code: str, b: np.ndarray, width: int = 32) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Entries of many lists of gaps, one after another: their bytes, where each starts and ends, and the bits of each.

    ``gaps`` holds the lists in turn, ``sizes`` their lengths and ``b`` their parameters. All bits are set at once, one place of the code words after the other.
    """
    sizes, b = sizes.astype(np.int64), b.astype(np.int64)
    owner = np.repeat(np.arange(len(sizes)), sizes)
    tail, t, length = _tails(gaps.astype(np.int64), code, b[owner], width)
    ends = np.concatenate([[0], np.cumsum(length)])
    last = np.cumsum(sizes)
    bits = ends[last] - ends[last - sizes]
    offsets = np.concatenate([[0], np.cumsum(-(-bits // 8))])
    stop = ends[1:] - (ends[last - sizes] - 8 * offsets[:-1])[owner]
    out = np.zeros(8 * int(offsets[-1]), np.uint8)
    for j in range(int(t.max(initial=0))):
        on = (t > j) & (tail >> j & 1 == 1)
        out[stop[on] - 1 - j] = 1
    return np.packbits(out), offsets, bits


def decode_array(payload: bytes, code: str, p: int, b: int = 1, width: int = 32) -> np.ndarray:
    """The ``p`` gaps of an entry.

    Where a code word ends is known only when it has been read, so they are read in turn (working out all bits at once was measured
    and is no faster); runs of zeros are found by the interpreter's own search.
    """
    if code == "raw":
        bits = np.unpackbits(np.frombuffer(payload, np.uint8))[: p * width].reshape(p, width)
        return bits @ (np.int64(1) << np.arange(width - 1, -1, -1, dtype=np.int64)) + 1
    s = format(int.from_bytes(payload, "big"), f"0{8 * len(payload)}b") if payload else ""
    find, out, at = s.index, [], 0
    add = out.append
    if code == "uniform":
        k = b.bit_length() - 1
        short = (2 << k) - b
        for _ in range(p):
            one = find("1", at)
            x = (one - at) * b + 1
            at = one + 1 + k
            d = int(s[one + 1 : at], 2) if k else 0
            if d >= short:
                at += 1
                d = int(s[one + 1 : at], 2) - short
            add(x + d)
    elif code == "doubling":
        for _ in range(p):
            one = find("1", at)
            v = b << one - at
            k = v.bit_length() - 1
            at = one + 1 + k
            d = int(s[one + 1 : at], 2) if k else 0
            if d >= (2 << k) - v:
                at += 1
                d = int(s[one + 1 : at], 2) - (2 << k) + v
            add(v - b + d + 1)
    elif code == "gamma":
        for _ in range(p):
            one = find("1", at)
            at = 2 * one - at + 1
            add(int(s[one:at], 2))
    else:
        for _ in range(p):
            one = find("1", at)
            end = 2 * one - at + 1
            n = int(s[one:end], 2) - 1
            at = end + n
            add(1 << n | int(s[end:at], 2) if n else 1)
    return np.array(out, np.int64)


def encode_entries(entries: DataFrame, code: str, items: int) -> DataFrame:
    """Add ``payload, bits`` to ``entries(..., gaps, b)``; batches of entries, each on its own."""
    width = bits_raw(items)
    kept = [c for c in entries.columns if c not in ("payload", "bits")]
    at, b_at = kept.index("gaps"), kept.index("b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists, b = batch.column(at), batch.column(b_at).to_numpy(zero_copy_only=False)
            sizes = lists.value_lengths().to_numpy(zero_copy_only=False)
            gaps = lists.flatten().to_numpy(zero_copy_only=False)
            if code == "raw" and len(gaps):  # raw entries hold the numbers themselves
                total = np.cumsum(gaps)
                first = np.cumsum(sizes) - sizes
                gaps = total - np.repeat((total - gaps)[first], sizes)
            payload, offsets, bits = encode_lists(gaps, sizes, code, b, width)
            data = payload.tobytes()
            own = [pa.array([data[i:j] for i, j in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)], pa.binary()), pa.array(bits, pa.int64())]
            yield pa.RecordBatch.from_arrays([*batch.columns, *own], [*kept, "payload", "bits"])

    schema = entries.select(*kept).schema
    for name, kind in (("payload", "binary"), ("bits", "long")):
        schema = schema.add(name, kind)
    return entries.select(*kept).mapInArrow(run, schema)
