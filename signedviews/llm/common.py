"""Shared helpers of the training-data operators: batches, folds, words and the folder all executors share.

Defined results that hold for every operator: a null text counts as the empty text, extra columns are
ignored (each operator selects what it needs under its own names first), repeated rows give repeated
results and an empty table gives an empty result of the same schema.
"""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))

#: Python works on slices of about so many characters, whatever size Arrow's batches have.
SLICE_CHARS = 2_000_000
#: A staged file holds at least so many estimated bytes where there are more; a key with more rows than this is dealt out in joins.
FILE_BYTES, HOT_ROWS = 4 << 20, 500_000


def words(text: str | None) -> list[bytes]:
    """Lower-cased (A-Z) words between the six ASCII white-space characters, as UTF-8."""
    return (text or "").encode("utf-8", "surrogatepass").translate(LOWER).split()


def in_fold(modulus: int, remainder: int, col: str = "doc_id") -> Column:
    """True where crc32 of the id as text has this remainder; a null id counts as the empty text."""
    text = F.coalesce(F.col(col).cast("string"), F.lit(""))
    return F.crc32(text.cast("binary")) % F.lit(modulus) == F.lit(remainder)


def slices(batch: pa.RecordBatch, text_col: str = "text", limit: int = SLICE_CHARS) -> Iterator[pa.RecordBatch]:
    """The batch in runs of rows whose texts have about `limit` bytes, a longer text alone."""
    sizes = np.diff(np.frombuffer(_offsets(batch.column(text_col)), dtype=np.int64))
    start, total = 0, 0
    for i, n in enumerate(sizes.tolist()):
        if i > start and total + n > limit:
            yield batch.slice(start, i - start)
            start, total = i, 0
        total += n
    if start < batch.num_rows:
        yield batch.slice(start)


def _offsets(column: pa.Array) -> bytes:
    import pyarrow.compute as pc

    sizes = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    return np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64).tobytes()


def map_slices(df: DataFrame, work: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema: str, text_col: str = "text", limit: int = SLICE_CHARS) -> DataFrame:
    """`work` over bounded slices of a frame with a text column."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, text_col, limit):
                out = work(part)
                if out is not None and out.num_rows:
                    yield out
            # workers live on for other tasks; what this batch took goes back
            pa.default_memory_pool().release_unused()

    return df.mapInArrow(run, schema)


def base_uri(spark: SparkSession) -> str:
    """The folder that driver and executors share; an own one only in local mode where the session names none."""
    uri = spark.conf.get("spark.checkpoint.dir", None)
    if not uri:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        uri = "file://" + os.path.join(tempfile.gettempdir(), "signedviews-shared")
    return uri if "://" in uri else "file://" + os.path.abspath(uri)


def new_folder(spark: SparkSession, name: str) -> str:
    return f"{base_uri(spark).rstrip('/')}/{name}-{uuid.uuid4().hex[:12]}"


def plan_bytes(df: DataFrame) -> int:
    """Spark's own estimate of a frame's size."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())


def by_bytes(df: DataFrame, each: int = FILE_BYTES) -> DataFrame:
    """In no more partitions than its estimated bytes need. Partitions are merged, never made larger than `each` by the estimate, whatever the number of cores."""
    return df.coalesce(int(min(max(1, -(-plan_bytes(df) // each)), 1 << 30)))


def stage_table(df: DataFrame, uri: str, parts: int | None = None) -> DataFrame:
    """Cuts the lineage: the frame as a table in the shared folder, which survives lost executors.

    `parts` is given where the rows are known to be few; else the estimated bytes decide. Zstandard, because Snappy's
    buffers outside the heap wait for a collection.
    """
    (df.coalesce(parts) if parts else by_bytes(df)).write.mode("overwrite").option("compression", "zstd").parquet(uri)
    return df.sparkSession.read.schema(df.schema).parquet(uri)


def stage_packed(df: DataFrame, uri: str, rows: int = 1_000_000, parts: int | None = None) -> tuple[DataFrame, int]:
    """The same, read back in as few partitions as its rows need, and how many these are: what is small goes through further groupings and joins without a shuffle."""
    out = stage_table(df, uri, parts)
    parts = max(1, -(-out.count() // rows))
    return out.coalesce(parts), parts


def join_unique(many: DataFrame, one: DataFrame, key: str, place: Column, hot: int = HOT_ROWS) -> DataFrame:
    """`many` joined with `one` on `key`, which is unique in `one`; a key with more than `hot` rows in `many` is dealt out over several tasks.

    Its row in `one` is repeated for each of them. `place`: an expression over `many` that spreads a key's rows. The hot
    keys are at most rows / hot, counted before they are broadcast.
    """
    counts = many.groupBy(key).agg(F.count("*").alias("_n")).where(F.col("_n") > hot).select(F.col(key).alias("_key"), F.ceil(F.col("_n") / hot).cast("int").alias("_salts"))
    n = counts.count()
    if not n:
        return many.join(one, key)
    small = F.broadcast(counts) if n <= 1_000_000 else counts
    salted = many.join(small, F.col(key) == F.col("_key"), "left").withColumn("_salt", F.coalesce(F.pmod(place, F.col("_salts")), F.lit(0)).cast("int")).drop("_key", "_salts")
    copies = one.join(small, F.col(key) == F.col("_key"), "left").withColumn("_salt", F.explode(F.sequence(F.lit(0), F.coalesce(F.col("_salts"), F.lit(1)) - 1))).drop("_key", "_salts")
    return salted.join(copies, [key, "_salt"]).drop("_salt")


def drop_folder(spark: SparkSession, uri: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(uri)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def filesystem(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def put_bytes(uri: str, *chunks) -> None:
    """Writes under a name of its own first, so a repeated or speculative task leaves one whole file."""
    files, path = filesystem(uri)
    files.create_dir(os.path.dirname(path), recursive=True)
    with files.open_output_stream(own := f"{path}.{uuid.uuid4().hex[:8]}.tmp") as out:
        for x in chunks:
            out.write(x)
    files.move(own, path)


def get_buffer(uri: str):
    """A file's bytes: memory-mapped where the shared folder is mounted, read once elsewhere."""
    files, path = filesystem(uri)
    if uri.startswith("file:"):
        return np.asarray(np.memmap(path, dtype=np.uint8, mode="r")) if os.path.getsize(path) else np.zeros(0, np.uint8)
    with files.open_input_file(path) as f:
        return np.frombuffer(f.read(), dtype=np.uint8)


def shard_frame(spark: SparkSession, rows: list[tuple], schema: str, key: str) -> DataFrame:
    """One task for each row of a short list of shards."""
    df = spark.createDataFrame(rows, schema)
    return df.repartitionById(max(1, len(rows)), F.col(key).cast("int")) if rows else df


def pack_arrays(arrays: dict[str, np.ndarray]) -> list:
    """Named arrays as one file: a line of JSON, then each array at a multiple of 64 bytes."""
    import json

    head, at, body = {}, 0, []
    for name, a in arrays.items():
        a = np.ascontiguousarray(a)
        head[name] = [a.dtype.str, a.size, at]
        pad = -a.nbytes % 64
        body += [a.tobytes(), b"\0" * pad]
        at += a.nbytes + pad
    text = json.dumps(head).encode()
    size = 8 + len(text)
    return [np.uint64(len(text)).tobytes(), text, b"\0" * (-size % 64), *body]


def unpack_arrays(buffer: np.ndarray) -> dict[str, np.ndarray]:
    import json

    n = int(buffer[:8].view(np.uint64)[0])
    start = 8 + n + -(8 + n) % 64
    return {name: buffer[start + at : start + at + size * np.dtype(kind).itemsize].view(np.dtype(kind)) for name, (kind, size, at) in json.loads(buffer[8 : 8 + n].tobytes()).items()}
