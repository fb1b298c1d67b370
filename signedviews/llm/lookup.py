"""Sorted key tables in shard files that tasks map into memory instead of receiving a broadcast."""

from __future__ import annotations

import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from signedviews.llm.common import get_buffer, pack_arrays, put_bytes, unpack_arrays

ROWS_PER_SHARD = 2_000_000
#: Tables, and shards of all of them, that a worker keeps open at once.
OPEN_TABLES, OPEN_SHARDS = 2, 256
_open: dict[str, dict[str, np.ndarray]] = {}


def write_lookup(rows: DataFrame, folder: str) -> list[tuple[int, str]]:
    """Writes `rows` (level int, key long, val double; keys unique in a level), a shard for each remainder of the key; returns (remainder, file).

    The number of shards follows the rows, so a shard stays small; the driver sees the list of files only.
    """
    shards = max(1, -(-rows.count() // ROWS_PER_SHARD))

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [(b.column("_shard").to_numpy(), b.column("level").to_numpy(), b.column("key").to_numpy(), b.column("val").to_numpy()) for b in batches if b.num_rows]
        if not parts:
            return
        shard, level, key, val = (np.concatenate(x) for x in zip(*parts, strict=True))
        done = np.unique(shard)
        for s in done.tolist():
            arrays = {}
            for lv in np.unique(level[shard == s]).tolist():
                at = np.flatnonzero((shard == s) & (level == lv))
                at = at[np.argsort(key[at], kind="stable")]
                arrays |= {f"k{lv}": key[at], f"v{lv}": val[at]}
            put_bytes(f"{folder}/lookup-{s:05d}.bin", *pack_arrays(arrays))
        yield pa.record_batch({"shard": pa.array(done, pa.int32())})

    placed = rows.select(F.pmod("key", F.lit(shards)).cast("int").alias("_shard"), F.col("level").cast("int").alias("level"), F.col("key").cast("long").alias("key"), F.col("val").cast("double").alias("val"))
    return [(r.shard, f"{folder}/lookup-{r.shard:05d}.bin", shards) for r in placed.repartitionById(shards, F.col("_shard")).mapInArrow(store, "shard int").collect()]


class Lookup:
    def __init__(self, files: list[tuple]):
        self.files = {s: uri for s, uri, _ in files}
        self.shards = files[0][2] if files else 1

    def _shard(self, s: int) -> dict[str, np.ndarray]:
        uri = self.files[s]
        if uri not in _open:
            # tables of earlier jobs go first
            folders = list(dict.fromkeys(os.path.dirname(x) for x in _open))
            if os.path.dirname(uri) not in folders and len(folders) >= OPEN_TABLES:
                for x in [x for x in _open if os.path.dirname(x) == folders[0]]:
                    del _open[x]
            while len(_open) >= OPEN_SHARDS:
                _open.pop(next(iter(_open)))
            _open[uri] = unpack_arrays(get_buffer(uri))
        return _open[uri]

    def find(self, level: int, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(found, value) of each key (long); values of keys not found are zero."""
        hit, out = np.zeros(keys.size, dtype=bool), np.zeros(keys.size)
        rest = keys % self.shards if self.shards > 1 else None
        for s in self.files:
            at = slice(None) if rest is None else np.flatnonzero(rest == s)
            arrays = self._shard(s)
            if f"k{level}" not in arrays:
                continue
            k, q = arrays[f"k{level}"], keys[at]
            place = np.minimum(np.searchsorted(k, q), k.size - 1)
            ok = k[place] == q
            hit[at], out[at] = ok, np.where(ok, arrays[f"v{level}"][place], 0.0)
        return hit, out


def keep_rows(docs: DataFrame, key: Column, keys: DataFrame, folder: str) -> DataFrame:
    """Rows of `docs` whose `key` (a long, never null) is in the one column of `keys`, all columns as they were, without moving the rows."""
    keys, own = keys.select(F.lit(0).alias("level"), F.col(keys.columns[0]).alias("key"), F.lit(0.0).alias("val")).distinct(), "_row_key_of_lookup"
    chosen = Lookup(write_lookup(keys, folder))

    def choose(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            hit, _ = chosen.find(0, batch.column(batch.num_columns - 1).to_numpy())
            out = batch.filter(pa.array(hit)).select(range(batch.num_columns - 1))
            if out.num_rows:
                yield out

    return docs.withColumn(own, key).mapInArrow(choose, docs.schema)
