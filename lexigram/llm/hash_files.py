"""Large read-only maps from 64-bit keys to columns of numbers, as sharded hash tables in shared storage.

Each shard is an open-addressing table written by one task and memory-mapped by those that look things up, where the store is mounted, so a
worker holds no map: what is touched comes from the page cache, and in the end that is all of it. Where the store is not mounted a worker reads
whole shards, the memory of which it must have. The driver holds one line per shard. Empty slots hold the key 0, which is kept apart.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lexigram.llm.shared import Store
from lexigram.llm.shingles import mix

#: Keys that a shard holds on average.
SHARD_KEYS = 1_000_000


def _slots(n: int) -> int:
    return 1 << max(4, (2 * n).bit_length())


def build_table(keys: np.ndarray, columns: list[np.ndarray]) -> tuple[np.ndarray, list[np.ndarray]]:
    """Slots of an open-addressing table with linear probing, for distinct non-zero keys."""
    size = _slots(len(keys))
    slots = np.zeros(size, np.uint64)
    place = np.zeros(len(keys), np.int64)
    at = (mix(keys) & np.uint64(size - 1)).astype(np.int64)
    todo = np.arange(len(keys))
    while len(todo):
        free = slots[at[todo]] == 0
        spots, first = np.unique(at[todo[free]], return_index=True)
        won = todo[free][first]
        slots[spots] = keys[won]
        place[won] = spots
        lost = np.ones(len(keys), bool)
        lost[won] = False
        todo = todo[lost[todo]]
        taken = slots[at[todo]] != 0
        at[todo[taken]] = (at[todo[taken]] + 1) & (size - 1)
    out = []
    for c in columns:
        v = np.zeros(size, np.float64)
        v[place] = c
        out.append(v)
    return slots, out


class HashMap:
    """Lookups in a map written by ``write_map``."""

    def __init__(self, uri: str):
        store = Store(uri)
        self.meta = json.loads(store.read("map.json"))
        self.columns = len(self.meta["columns"])
        self.shards = []
        for name in self.meta["shards"]:
            at = store.local(name)
            raw = np.memmap(at, np.uint8, "r") if at else np.frombuffer(store.read(name), np.uint8)
            width = len(raw) // (8 * (1 + self.columns))
            parts = [raw[8 * width * i : 8 * width * (i + 1)] for i in range(1 + self.columns)]
            self.shards.append((parts[0].view(np.uint64), [p.view(np.float64) for p in parts[1:]]))

    def lookup(self, keys: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
        """Which keys are there, and their values (0 where not)."""
        found = np.zeros(len(keys), bool)
        out = [np.zeros(len(keys)) for _ in range(self.columns)]
        if not self.shards or not len(keys):
            return found, out
        h = mix(keys)
        which = (h >> np.uint64(48)) % np.uint64(len(self.shards)) if len(self.shards) > 1 else None
        for s, (slots, values) in enumerate(self.shards):
            rows = np.arange(len(keys)) if which is None else np.flatnonzero(which == s)
            last = np.uint64(len(slots) - 1)
            at = h[rows] & last
            want = keys[rows]
            while len(rows):
                there = slots[at]
                hit = there == want
                if hit.any():
                    found[rows[hit]] = True
                    for o, v in zip(out, values, strict=True):
                        o[rows[hit]] = v[at[hit]]
                on = np.flatnonzero(~hit & (there != 0))
                rows, want, at = rows[on], want[on], (at[on] + np.uint64(1)) & last
        return found, out


def write_map(rows: DataFrame, uri: str, columns: list[str]) -> str:
    """Write ``rows(key, *columns)``, keys distinct and not 0, into the folder ``uri``."""
    Store(uri).make()
    n = rows.count()
    shards = max(1, -(-n // SHARD_KEYS))

    def shard_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            h = mix(b.column(0).to_numpy(zero_copy_only=False).view(np.uint64))
            yield pa.RecordBatch.from_arrays([pa.array(((h >> np.uint64(48)) % np.uint64(shards)).astype(np.int32)), *b.columns], ["shard", *b.schema.names])

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, held = Store(uri), {}
        for b in batches:
            own = b.column(0).to_numpy(zero_copy_only=False)
            cols = [c.to_numpy(zero_copy_only=False) for c in b.columns[1:]]
            for s in np.unique(own):
                held.setdefault(int(s), []).append([c[own == s] for c in cols])
        for s, parts in held.items():
            keys, *values = (np.concatenate([p[i] for p in parts]) for i in range(1 + len(columns)))
            slots, out = build_table(keys.view(np.uint64), values)
            name = f"shard-{s:05d}.tab"
            store.write(name, [slots.tobytes(), *(v.tobytes() for v in out)])
            yield pa.RecordBatch.from_arrays([pa.array([s], pa.int32())], ["shard"])

    typed = rows.select(F.col("key").cast("long"), *[F.col(c).cast("double") for c in columns])
    schema = "shard int, key long, " + ", ".join(f"{c} double" for c in columns)
    dealt = typed.mapInArrow(shard_of, schema).repartition(shards, "shard") if shards > 1 else typed.withColumn("shard", F.lit(0)).select("shard", "key", *columns).coalesce(1)
    done = sorted(r.shard for r in dealt.mapInArrow(write, "shard int").collect())  # a row per shard
    meta = {"columns": columns, "keys": n, "shards": [f"shard-{s:05d}.tab" if s in done else None for s in range(shards)]}
    for s in range(shards):
        if meta["shards"][s] is None:
            meta["shards"][s] = f"shard-{s:05d}.tab"
            Store(uri).write(meta["shards"][s], [np.zeros(16 * (1 + len(columns)), np.uint64).tobytes()])
    Store(uri).write("map.json", [json.dumps(meta).encode()])
    return uri
