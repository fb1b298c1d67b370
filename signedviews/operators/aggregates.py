"""Aggregate views kept from signed changes: counts and sums by adding, minima and maxima by looking again at touched groups."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from signedviews.functions.signed import MULT


def totals(signed_rows: DataFrame, group: list[str], sums: dict[str, Column]) -> DataFrame:
    """(group, n, sums): of a view or of its changes; the two add up group by group."""
    return signed_rows.groupBy(*group).agg(F.sum(MULT).cast("bigint").alias("n"), *(F.sum(F.col(MULT) * x).alias(a) for a, x in sums.items()))


def maintain_totals(current: DataFrame, changes: DataFrame, group: list[str], sums: dict[str, Column]) -> DataFrame:
    """The totals after the changes: `current` is totals() of the view before. Groups whose count falls to zero go."""
    both = current.unionByName(totals(changes, group, sums))
    return both.groupBy(*group).agg(F.sum("n").cast("bigint").alias("n"), *(F.sum(a).alias(a) for a in sums)).where("n <> 0")


def maintain_extremes(current: DataFrame, view: DataFrame, changes: DataFrame, group: list[str], value: str) -> DataFrame:
    """(group, least, most): touched groups are read again from the view (after the changes), the others stay."""
    touched = changes.select(*group).distinct()
    again = view.where(F.col(MULT) > 0).join(touched, group, "left_semi").groupBy(*group).agg(F.min(value).alias("least"), F.max(value).alias("most"))
    return current.join(touched, group, "left_anti").unionByName(again)
