"""Numbers and running totals over a whole log without one task that sees all of it.

Rows fall into buckets that keep the order: each bucket's total goes through a window over the short list of
buckets, rows through one inside their bucket. Nothing depends on sampled boundaries, so a repeated task gives the same.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Update numbers of one bucket.
SPAN_OF_SEQ = 50_000


def seq_bucket(column: str) -> Column:
    return F.expr(f"{column} div {SPAN_OF_SEQ}")


def _with_before(df: DataFrame, totals: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Joined on `_bucket`, without a hint: the list of buckets is broadcast where its measured size allows it."""
    return df.join(totals, [*by, "_bucket"])


def numbered(df: DataFrame, bucket: Column, order: list, name: str = "seq", first: int = 1) -> DataFrame:
    """`df` with consecutive numbers in the order of `order`, which never goes down from one bucket to the next."""
    df = df.withColumn("_bucket", bucket)
    before = Window.orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    totals = df.groupBy("_bucket").agg(F.count("*").alias("_n")).select("_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    own = F.row_number().over(Window.partitionBy("_bucket").orderBy(*order))
    return _with_before(df, totals).withColumn(name, (F.col("_before") + own + (first - 1)).cast("bigint")).drop("_bucket", "_before")


def running_sums(df: DataFrame, bucket: Column, order: list, values: dict[str, Column], by: tuple[str, ...] = (), kind: str = "bigint") -> DataFrame:
    """`df` with, for each name, the sum of its value over all rows (of the same `by`) up to each row, itself included."""
    names = list(values)
    df = df.withColumn("_bucket", bucket).withColumns({f"_value_{n}": v for n, v in values.items()})
    before = Window.partitionBy(*by).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    totals = df.groupBy(*by, "_bucket").agg(*(F.sum(f"_value_{n}").alias(f"_n_{n}") for n in names))
    totals = totals.select(*by, "_bucket", *(F.coalesce(F.sum(f"_n_{n}").over(before).cast(kind), F.lit(0).cast(kind)).alias(f"_before_{n}") for n in names))
    own = Window.partitionBy(*by, "_bucket").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    out = _with_before(df, totals, by).withColumns({n: (F.col(f"_before_{n}") + F.sum(f"_value_{n}").over(own)).cast(kind) for n in names})
    return out.drop("_bucket", *(f"_before_{n}" for n in names), *(f"_value_{n}" for n in names))


def running_sum(df: DataFrame, bucket: Column, order: list, value: Column, name: str, by: tuple[str, ...] = ()) -> DataFrame:
    return running_sums(df, bucket, order, {name: value}, by)


def running_max(df: DataFrame, bucket: Column, order: list, value: Column, name: str, strictly: bool = False) -> DataFrame:
    """`df` with the largest `value` of all rows up to each row, with `strictly` before it; null as long as all are null."""
    df = df.withColumn("_bucket", bucket).withColumn("_value", value)
    before = Window.orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    totals = df.groupBy("_bucket").agg(F.max("_value").alias("_n")).select("_bucket", F.max("_n").over(before).alias("_before"))
    own = F.max("_value").over(Window.partitionBy("_bucket").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1 if strictly else 0))
    return _with_before(df, totals).withColumn(name, F.greatest("_before", own)).drop("_bucket", "_before", "_value")


def next_min(df: DataFrame, bucket: Column, order: list[str], value: Column, name: str) -> DataFrame:
    """`df` with the smallest `value` of all rows from each row on; `order` goes up. Windows go down, so that their frames only grow."""
    df = df.withColumn("_bucket", bucket).withColumn("_value", value)
    after = Window.orderBy(F.desc("_bucket")).rowsBetween(Window.unboundedPreceding, -1)
    totals = df.groupBy("_bucket").agg(F.min("_value").alias("_n")).select("_bucket", F.min("_n").over(after).alias("_after"))
    own = F.min("_value").over(Window.partitionBy("_bucket").orderBy(*(F.desc(c) for c in order)).rowsBetween(Window.unboundedPreceding, 0))
    return _with_before(df, totals).withColumn(name, F.least("_after", own)).drop("_bucket", "_after", "_value")
