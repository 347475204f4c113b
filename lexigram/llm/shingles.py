"""Hashed word shingles and MinHash signatures of batches of texts, vectorised over the batch."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

_U = np.uint64
_BASE, _STEP = _U(0x9E3779B97F4A7C15), _U(0xD6E8FEB86659FD93)
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
#: Bytes of texts that are worked on together.
CHUNK = 1 << 20
_powers: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on 64-bit integers."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> _U(27))
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64."""
    if "base" not in _powers or len(_powers["base"]) < n:
        size = max(n, 2 * CHUNK)
        inverse = _U(pow(int(_BASE), -1, 1 << 64))
        for name, b in (("base", _BASE), ("inverse", inverse)):
            p = np.full(size, b, np.uint64)
            p[0] = 1
            _powers[name] = np.multiply.accumulate(p)
    return _powers["base"][:n], _powers["inverse"][:n]


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words (runs without ASCII white space), and the number of the text of each."""
    data = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)
    space = _SPACE[data]
    edge = np.flatnonzero(np.diff(space.astype(np.int8), prepend=np.int8(1)))
    starts, stops = edge[0::2], edge[1::2]
    up, down = _power(len(data))
    total = np.concatenate([[_U(0)], np.cumsum((data.astype(np.uint64) + _U(1)) * up, dtype=np.uint64)])
    hashes = mix((total[stops] - total[starts]) * down[starts])
    lengths = np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts))
    return hashes, np.searchsorted(np.cumsum(lengths), starts, "right")


def _chunks(texts: list[bytes]) -> Iterator[list[bytes]]:
    own, size = [], 0
    for t in texts:
        if own and size + len(t) > CHUNK:
            yield own
            own, size = [], 0
        own.append(t)
        size += len(t)
    if own:
        yield own


def shingle_sets(texts: list[str], words: int = 5) -> list[np.ndarray]:
    """Per text the sorted distinct hashes of its shingles of lower-cased words; a shorter text is one shingle, one without words none."""
    out: list[np.ndarray] = []
    for part in _chunks([t.lower().encode() for t in texts]):
        hashes, owner = word_hashes(part)
        n = len(hashes)
        mixed = np.zeros(max(0, n - words + 1), np.uint64)
        for j in range(words):
            mixed = mixed * _STEP + hashes[j : j + len(mixed)]
        mixed = mix(mixed)
        first = np.searchsorted(owner, np.arange(len(part) + 1))
        for a, b in zip(first[:-1], first[1:], strict=True):
            if b - a >= words:
                out.append(np.unique(mixed[a : b - words + 1]))
            elif b > a:
                v = 0
                for h in hashes[a:b].tolist():
                    v = (v * int(_STEP) + h) % (1 << 64)
                out.append(mix(np.array([(v + int(b - a)) % (1 << 64)], np.uint64)))
            else:
                out.append(np.zeros(0, np.uint64))
    return out


def signatures(sets: list[np.ndarray], size: int = 64, seed: int = 7) -> np.ndarray:
    """MinHash values (32 bits) of every set, a row each; an empty set has all bits set."""
    out = np.full((len(sets), size), 0xFFFFFFFF, np.uint32)
    full = [i for i, s in enumerate(sets) if len(s)]
    rng = np.random.default_rng(seed)
    odd = rng.integers(0, 1 << 63, size, np.uint64) * _U(2) + _U(1)
    add = rng.integers(0, 1 << 63, size, np.uint64)
    at, group, held = 0, [], 0
    while at <= len(full):
        if at == len(full) or (group and held + len(sets[full[at]]) > 200_000):
            if group:
                flat = np.concatenate([sets[i] for i in group])
                starts = np.concatenate([[0], np.cumsum([len(sets[i]) for i in group])[:-1]])
                for k in range(size):
                    out[group, k] = np.minimum.reduceat(((flat * odd[k] + add[k]) >> _U(32)).astype(np.uint32), starts)
            group, held = [], 0
            if at == len(full):
                break
        group.append(full[at])
        held += len(sets[full[at]])
        at += 1
    return out
