"""Bags with signed multiplicities: a frame with a BIGINT column `mult`, any sign, never clamped.

Addition is then commutative and associative and the product distributes over it; a set-like clamp at zero
would break both. Rows count as equal when all their other columns are (nulls equal each other).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MULT = "mult"


def _others(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c != MULT]


def from_rows(df: DataFrame) -> DataFrame:
    """Plain rows as a signed bag."""
    return consolidate(df.withColumn(MULT, F.lit(1).cast("bigint")))


def consolidate(df: DataFrame) -> DataFrame:
    """One row for each distinct tuple with a count other than zero."""
    return df.groupBy(*_others(df)).agg(F.sum(MULT).cast("bigint").alias(MULT)).where(F.col(MULT) != 0)


def expand(df: DataFrame) -> DataFrame:
    """A bag without negative counts as plain repeated rows."""
    return df.where(F.col(MULT) > 0).withColumn("_i", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col(MULT)))).drop("_i", MULT)


def negate(df: DataFrame) -> DataFrame:
    return df.withColumn(MULT, -F.col(MULT))


def add(*parts: DataFrame) -> DataFrame:
    return consolidate(reduce(DataFrame.unionByName, parts))


def subtract(a: DataFrame, b: DataFrame) -> DataFrame:
    return add(a, negate(b))


def pos(df: DataFrame) -> DataFrame:
    return df.where(F.col(MULT) > 0)


def neg(df: DataFrame) -> DataFrame:
    """The deleted tuples, with their counts as positive numbers."""
    return negate(df.where(F.col(MULT) < 0))


def select(df: DataFrame, condition: Column | str) -> DataFrame:
    return df.where(condition)


def project(df: DataFrame, *columns: Column | str) -> DataFrame:
    """Signs stay; tuples that become equal add up."""
    return consolidate(df.select(*columns, MULT))


def product(a: DataFrame, b: DataFrame, on: Column | None = None) -> DataFrame:
    """Signs multiply. Column names of the two sides must differ."""
    b = b.withColumnRenamed(MULT, "_right")
    joined = a.crossJoin(b) if on is None else a.join(b, on)
    return joined.withColumn(MULT, F.col(MULT) * F.col("_right")).drop("_right")


def difference(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows whose counts differ, with a's count minus b's."""
    return subtract(a, b)


def same(a: DataFrame, b: DataFrame) -> bool:
    return difference(a, b.select(*a.columns)).isEmpty()


def fingerprint(columns: list[str]) -> list[Column]:
    """Three sums that are linear in the count: of states kept as sums of changes, running sums are the states' fingerprints."""
    h = [F.pmod(F.xxhash64(*columns, F.lit(seed)), F.lit(2147483647)).cast("decimal(38,0)") for seed in (11, 29)]
    m = F.col(MULT).cast("decimal(38,0)")
    return [F.sum(m * h[0]).cast("decimal(38,0)").alias("f1"), F.sum(m * h[1]).cast("decimal(38,0)").alias("f2"), F.sum(m).cast("decimal(38,0)").alias("f3")]
