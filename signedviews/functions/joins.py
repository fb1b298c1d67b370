"""Joins that have no equality to hash on."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def band_join(left: DataFrame, right: DataFrame, a: str, b: str, width: float, also: Column | None = None) -> DataFrame:
    """Rows with |a - b| <= width: both sides in cells of that width, the right one in three, so that it is an equi-join whose cells the shuffle spreads. Null and NaN match nothing."""
    cell = lambda c: F.floor(F.col(c) / F.lit(float(width))).cast("bigint")
    known = lambda df, c: df.where(F.col(c).isNotNull() & ~F.isnan(F.col(c).cast("double")))
    near = known(right, b).withColumn("_cell", F.explode(F.array(*(cell(b) + F.lit(i) for i in (-1, 0, 1)))))
    on = F.abs(F.col(a) - F.col(b)) <= F.lit(float(width))
    joined = known(left, a).withColumn("_own", cell(a)).join(near, (F.col("_own") == F.col("_cell")) & on)
    return (joined if also is None else joined.where(also)).drop("_own", "_cell")
