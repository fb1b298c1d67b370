"""Where views and changes are kept: folders behind numbered pointers, signed changes by epoch, buckets for joins and for partial overwrites."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _fs(spark: SparkSession, path: str):
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), p


def put_pointer(spark: SparkSession, path: str, number: int, value: dict) -> None:
    """Adds a pointer file; readers take the one with the largest number. It is written aside and named at the end, and none is ever removed before a later one stands, so a crash leaves the last whole one."""
    fs, tmp = _fs(spark, f"{path}/pointer-{number:012d}.tmp")
    out = fs.create(tmp, True)
    out.write(bytearray(json.dumps(value).encode()))
    out.close()
    _, final = _fs(spark, f"{path}/pointer-{number:012d}.json")
    if fs.exists(final):
        # the same number again says the same
        fs.delete(tmp, False)
    elif not fs.rename(tmp, final):
        raise OSError(f"could not add pointer {number} of {path}")


def pointers(spark: SparkSession, path: str) -> list[str]:
    """The pointers' names, oldest first."""
    fs, p = _fs(spark, path)
    if not fs.exists(p):
        return []
    return sorted(x for x in (s.getPath().getName() for s in fs.listStatus(p)) if x.startswith("pointer-") and x.endswith(".json"))


def current(spark: SparkSession, path: str) -> dict | None:
    names = pointers(spark, path)
    return json.loads(spark.read.text(f"{path}/{names[-1]}").first()[0]) if names else None


def write_view(view: DataFrame, path: str, epoch: int) -> str:
    """Writes the view as a version of its own and then adds a pointer to it: readers see the old one or the new one, a replayed epoch changes nothing."""
    target = f"{path}/version={epoch}"
    now = current(view.sparkSession, path)
    if now is not None and now["epoch"] >= epoch:
        return now["path"]
    view.write.mode("overwrite").parquet(target)
    put_pointer(view.sparkSession, path, epoch, {"epoch": epoch, "path": target})
    return target


def read_view(spark: SparkSession, path: str) -> DataFrame:
    now = current(spark, path)
    if now is None:
        raise FileNotFoundError(f"no view at {path}")
    return spark.read.parquet(now["path"])


def append_changes(changes: DataFrame, path: str, epoch: int) -> None:
    """Signed changes in a folder for each epoch; writing an epoch again replaces it."""
    changes.write.mode("overwrite").parquet(f"{path}/epoch={epoch}")


def compact(spark: SparkSession, path: str, columns: list[str]) -> DataFrame:
    """All epochs' changes, added up."""
    return spark.read.parquet(path).groupBy(*columns).agg(F.sum("mult").cast("bigint").alias("mult")).where("mult <> 0")


def write_bucketed(view: DataFrame, table: str, buckets: int, *by: str) -> None:
    """A table hashed on the view's tuple or key, so that later changes join it without moving it."""
    view.write.mode("overwrite").bucketBy(buckets, *by).sortBy(*by).saveAsTable(table)


def in_buckets(view: DataFrame, buckets: int, *by: str) -> DataFrame:
    """With a column `bucket`, the remainder of a hash of these columns."""
    return view.withColumn("bucket", F.pmod(F.xxhash64(*by), F.lit(buckets)).cast("int"))


def write_in_buckets(view: DataFrame, path: str, buckets: int, *by: str) -> None:
    in_buckets(view, buckets, *by).write.mode("overwrite").partitionBy("bucket").parquet(path)


def overwrite_buckets(spark: SparkSession, path: str, changes: DataFrame, buckets: int, *by: str) -> None:
    """Adds signed changes to a view kept in buckets; only the buckets that they touch are read and written again.

    The new buckets are staged first, since they are made from those they replace.
    """
    columns = [c for c in changes.columns if c != "mult"]
    placed = in_buckets(changes, buckets, *by)
    touched = [r.bucket for r in placed.select("bucket").distinct().collect()]
    if not touched:
        return
    old = spark.read.parquet(path).where(F.col("bucket").isin(touched)).select(*columns, "mult", "bucket")
    new = old.unionByName(placed.select(*columns, "mult", "bucket")).groupBy(*columns, "bucket").agg(F.sum("mult").cast("bigint").alias("mult")).where("mult <> 0")
    staged = f"{path.rstrip('/')}-staged"
    new.write.mode("overwrite").parquet(staged)
    whole = spark.read.schema(new.schema).parquet(staged)
    left = {r.bucket for r in whole.select("bucket").distinct().collect()}
    whole.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("bucket").parquet(path)
    for b in set(touched) - left:
        fs, p = _fs(spark, f"{path}/bucket={b}")
        fs.delete(p, True)
    fs, p = _fs(spark, staged)
    fs.delete(p, True)
