"""When a view is maintained: at once, when it is read, or every so many updates; and by what method."""

from __future__ import annotations

from pyspark.sql import DataFrame

from signedviews.functions import cost
from signedviews.operators import maintain
from signedviews.operators.maintain import Run
from signedviews.plans.model import ViewSpec
from signedviews.sources import schedule
from signedviews.sources.source_log import SourceLog


def immediate(view: ViewSpec, src: SourceLog) -> Run:
    return maintain.eager(view, src, schedule.best(src.spark, src.k))


def periodic(view: ViewSpec, src: SourceLog, every: int) -> Run:
    return maintain.batched(view, src, every)


def deferred(view: ViewSpec, src: SourceLog) -> Run:
    """All updates since the last read as one batch."""
    return maintain.batched(view, src, max(1, src.k))


def measured(view: ViewSpec, src: SourceLog) -> tuple[float, float]:
    """(rows of the largest base, rows for a join value on average), for the choice below."""
    from pyspark.sql import functions as F

    counts = {n: df.count() for n, df in src.base.items()}
    factors = []
    for a, b in view.joins:
        for c in (a, b):
            n = view.owner[c]
            distinct = src.base[n].agg(F.approx_count_distinct(c)).first()[0] or 1
            factors.append(counts[n] / max(1, distinct))
    return float(max(counts.values())), max(1.0, sum(factors) / max(1, len(factors)))


def cheapest(view: ViewSpec, src: SourceLog, worst: bool = True) -> Run:
    """Increments or one recomputation, by the rows that either would move."""
    C, J = measured(view, src)
    k = src.k
    if cost.choose(k, C, J, n=len(view.names), worst=worst) == "eager":
        return maintain.batched(view, src, max(1, k), factored=True)
    return maintain.recompute(view, src, schedule.worst(src.spark, k), max(1, k))


def read(run: Run) -> DataFrame:
    return run.final
