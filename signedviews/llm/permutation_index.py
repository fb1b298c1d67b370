"""Approximate nearest neighbours by pivot permutations.

Nearness is the largest inner product. Vectors are divided by the largest norm and get one more coordinate that
makes them all one long, so that the order by inner product is the order by angle; queries get a zero there. Pivots
are the axes, both ways, of FRAMES random rotations of that space. A vector is represented by its PREFIX nearest
pivots in order (as shares of the dimension).

Vectors lie in blocks of about INDEX_BLOCK rows. A block's index is one file, written once: for each pivot a posting
list with the rank that it has in each vector, a byte for each vector and the prefix's length where it is not listed
(with so long a prefix this is shorter than numbers and ranks). A query adds up the posting lists of its QUERY_PREFIX
nearest pivots to the footrule distance over these, an absent pivot standing behind the last; the nearest CANDIDATES of
a block (and all at the same distance) are ranked again by the exact inner product. Every vector is indexed; queries meet
all blocks, by tasks that open one index file after another, so vectors are never copied for queries.

Defined results: vectors that are null, zero, of another length than the most common one (the smaller of
equally common ones), or hold a null or non-finite component take no part; rows with the query's own vec_id
are not its neighbours; a query id with several rows asks with the smallest of its vectors; other repeated rows count
each; ties go to the smaller vec_id; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from signedviews.llm.common import get_buffer, new_folder, pack_arrays, put_bytes, unpack_arrays

FRAMES, PREFIX, QUERY_PREFIX, CANDIDATES, LEAST_CANDIDATES = 2, 1.5, 0.6, 0.06, 200
INDEX_BLOCK, QUERY_BLOCK, NEIGHBOURS = 16_384, 1_024, 20
#: Pairs of an index and a block of queries go to at most so many tasks, neighbouring pairs to one.
MOST_TASKS = 100_000
SCHEMA = "query_id long, vec_id long, score double"


def pivots(dimension: int, frames: int = FRAMES, seed: int = 3) -> np.ndarray:
    rng = np.random.default_rng(seed)
    axes = [np.linalg.qr(rng.normal(size=(dimension, dimension)))[0] for _ in range(frames)]
    return np.concatenate([x for a in axes for x in (a, -a)])


def permutations(vectors: np.ndarray, p: np.ndarray, length: int) -> np.ndarray:
    """(n, length): the nearest pivots of each vector, nearest first; ties to the smaller pivot."""
    return np.argsort(-(vectors @ p.T), axis=1, kind="stable")[:, :length]


def prefix(share: float, dimension: int) -> int:
    """So many of the pivots; a byte must hold the length."""
    return max(1, min(2 * FRAMES * (dimension + 1), round(share * dimension), 255))


def raised(vectors: np.ndarray, largest: float) -> np.ndarray:
    """Vectors one long in one more dimension."""
    x = vectors / largest
    return np.concatenate([x, np.sqrt(np.maximum(0.0, 1.0 - (x * x).sum(axis=1)))[:, None]], axis=1)


class PivotIndex:
    """A block's vectors and posting lists."""

    def __init__(self, arrays: dict[str, np.ndarray], dimension: int):
        self.ids, self.vectors = arrays["ids"], arrays["vectors"].reshape(-1, dimension)
        self.length = prefix(PREFIX, dimension)
        self.ranks = arrays["ranks"].reshape(-1, self.ids.size)

    @staticmethod
    def encode(ids: np.ndarray, vectors: np.ndarray, largest: float) -> dict[str, np.ndarray]:
        dimension = vectors.shape[1]
        p, length = pivots(dimension + 1), prefix(PREFIX, dimension)
        ranks = np.full((len(p), len(ids)), length, dtype=np.uint8)
        for i in range(0, len(ids), 4096):
            order = permutations(raised(vectors[i : i + 4096], largest), p, length)
            ranks[order, np.arange(i, i + len(order))[:, None]] = np.arange(length, dtype=np.uint8)
        return {"ids": ids, "vectors": vectors.ravel(), "ranks": ranks.ravel()}

    def distance(self, order: np.ndarray) -> np.ndarray:
        """Of every vector to a query's pivots: the sum of each pivot's rank on the side where it is further back."""
        own = np.maximum(self.ranks[order], np.arange(order.size, dtype=np.uint8)[:, None])
        return own.sum(axis=0, dtype=np.uint16 if order.size * self.length < 65536 else np.uint32)

    def search(self, own: int, x: np.ndarray, order: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
        """(vec_id, score) of the k nearest found."""
        n = max(LEAST_CANDIDATES, k + 1, round(CANDIDATES * self.ids.size))
        if n < self.ids.size:
            far = self.distance(order)
            most = int(np.searchsorted(np.cumsum(np.bincount(far)), n))
            rows = np.flatnonzero(far <= most)
        else:
            rows = np.arange(self.ids.size)
        rows = rows[self.ids[rows] != own]
        score = (self.vectors[rows] * x).sum(axis=1)
        best = np.lexsort((self.ids[rows], -score))[:k]
        return self.ids[rows[best]], score[best]


def usable(vectors: DataFrame) -> DataFrame:
    """(vec_id, vector array<double>) of the vectors that take part."""
    v = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").cast("array<double>").alias("vector"))
    bad = F.exists("vector", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    v = v.where(F.col("vec_id").isNotNull() & F.col("vector").isNotNull() & (F.size("vector") > 0)).where(~bad).where(F.exists("vector", lambda x: x != 0))
    length = v.groupBy(F.size("vector").alias("n")).count().orderBy(F.desc("count"), "n").first()
    return v.where(F.size("vector") == (length.n if length else 0))


def _collected(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(block, ids, vectors) of each block, over rows sorted by block."""
    block, ids, parts = None, [], []

    def done():
        return block, np.concatenate(ids), np.concatenate(parts)

    for batch in batches:
        blocks = batch.column("block").to_numpy()
        for s, e in zip(*(lambda cut: (np.concatenate([[0], cut]), np.concatenate([cut, [blocks.size]])))(np.flatnonzero(np.diff(blocks)) + 1), strict=True):
            if s < e:
                if blocks[s] != block:
                    if ids:
                        yield done()
                    block, ids, parts = int(blocks[s]), [], []
                part = batch.slice(s, e - s)
                ids.append(part.column("vec_id").to_numpy())
                parts.append(part.column("vector").flatten().to_numpy().reshape(e - s, -1))
    if ids:
        yield done()


def _write(rows: DataFrame, blocks: int, folder: str, name: str, encode) -> None:
    """A file for each block of rows, which are dealt out by their place, so that repeated ids spread too."""

    def store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block, ids, vectors in _collected(batches):
            order = np.lexsort((*vectors.T[::-1], ids))
            put_bytes(f"{folder}/{name}-{block:08d}.bin", *pack_arrays(encode(ids[order], vectors[order])))
            yield pa.record_batch({"n": pa.array([len(ids)], pa.int64())})

    placed = rows.withColumn("block", F.pmod(F.monotonically_increasing_id(), F.lit(blocks)).cast("int"))
    placed.repartitionById(blocks, F.col("block")).sortWithinPartitions("block").mapInArrow(store, "n long").agg(F.sum("n")).collect()


def _open(folder: str, name: str, block: int) -> dict[str, np.ndarray] | None:
    """None for a block that got no row."""
    try:
        return unpack_arrays(get_buffer(f"{folder}/{name}-{block:08d}.bin"))
    except FileNotFoundError:
        return None


def neighbours(vectors: DataFrame, query_modulus: int = 20, k: int = NEIGHBOURS) -> DataFrame:
    """query_id, rank, vec_id, score: the k nearest found of every vector whose id is divisible by `query_modulus`."""
    spark, v = vectors.sparkSession, usable(vectors)
    folder = new_folder(spark, "pivots")
    asked = v.where(F.col("vec_id") % query_modulus == 0).groupBy("vec_id").agg(F.min("vector").alias("vector"))
    size = v.agg(F.count("*").alias("n"), F.max(F.aggregate("vector", F.lit(0.0), lambda a, x: a + x * x)).alias("square"), F.max(F.size("vector")).alias("dimension")).first()
    n_queries = asked.count()
    blocks, query_blocks = max(1, -(-size.n // INDEX_BLOCK)), max(1, -(-n_queries // QUERY_BLOCK))
    if not size.n or not n_queries:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    largest, dimension = float(np.sqrt(size.square)) * (1 + 1e-12), size.dimension

    def with_order(ids: np.ndarray, own: np.ndarray) -> dict[str, np.ndarray]:
        flat = np.concatenate([own / np.sqrt((own * own).sum(axis=1))[:, None], np.zeros((len(own), 1))], axis=1)
        return {"ids": ids, "vectors": own.ravel(), "order": permutations(flat, pivots(dimension + 1), prefix(QUERY_PREFIX, dimension)).astype(np.int32).ravel()}

    _write(v, blocks, folder, "index", lambda ids, own: PivotIndex.encode(ids, own, largest))
    _write(asked, query_blocks, folder, "queries", with_order)

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        opened, index = -1, None
        for batch in batches:
            for pair in batch.column("id").to_pylist():
                i, j = divmod(pair, query_blocks)
                if i != opened:
                    arrays = _open(folder, "index", i)
                    opened, index = i, arrays and PivotIndex(arrays, dimension)
                queries = _open(folder, "queries", j)
                if index is None or queries is None:
                    continue
                ids, own = queries["ids"], queries["vectors"].reshape(-1, dimension)
                order = queries["order"].reshape(ids.size, -1)
                found = [index.search(int(ids[q]), own[q], order[q], k) for q in range(ids.size)]
                yield pa.record_batch({"query_id": pa.array(np.repeat(ids, [a.size for a, _ in found])), "vec_id": pa.array(np.concatenate([a for a, _ in found])), "score": pa.array(np.concatenate([b for _, b in found]))})

    found = spark.range(0, blocks * query_blocks, 1, min(blocks * query_blocks, MOST_TASKS)).mapInArrow(search, SCHEMA)
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def exact_neighbours(vectors: DataFrame, query_modulus: int = 20, k: int = NEIGHBOURS) -> dict[int, list[int]]:
    """Brute force for small tables, to measure recall."""
    rows = usable(vectors).collect()
    ids, x = np.array([r.vec_id for r in rows]), np.array([r.vector for r in rows])
    out = {}
    for i in np.flatnonzero(ids % query_modulus == 0) if len(ids) else []:
        score = (x * x[i]).sum(axis=1)
        order = [j for j in np.lexsort((ids, -score)) if ids[j] != ids[i]]
        out[int(ids[i])] = ids[order[:k]].tolist()
    return out
