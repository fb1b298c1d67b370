"""How well a run's view follows the source: five levels of correctness, anomalies, staleness.

States are compared by fingerprints that are linear in the counts, so all source states and all view states
come from two running sums over changes, without evaluating a view once for each state.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from signedviews.functions import signed
from signedviews.functions.signed import MULT
from signedviews.operators import maintain
from signedviews.operators.maintain import Run
from signedviews.sources.ordering import SPAN_OF_SEQ, running_max, running_sums

PRINTS = ["f1", "f2", "f3"]


def _running(first: DataFrame, changes: DataFrame, steps: DataFrame, output: list[str], span: int) -> DataFrame:
    """(at, f1, f2, f3): the fingerprint at zero and at each step; `span` steps are one bucket of the running sums."""
    zero = first.agg(*signed.fingerprint(output)).select(F.lit(0).cast("bigint").alias("at"), *PRINTS)
    per = changes.groupBy("at").agg(*signed.fingerprint(output))
    marks = steps.select("at").distinct().select("at", *(F.lit(0).cast("decimal(38,0)").alias(p) for p in PRINTS))
    rows = zero.unionByName(per).unionByName(marks).groupBy("at").agg(*(F.sum(F.coalesce(p, F.lit(0).cast("decimal(38,0)"))).cast("decimal(38,0)").alias(p) for p in PRINTS))
    return running_sums(rows, maintain.divided("at", span), ["at"], {p: F.col(p) for p in PRINTS}, kind="decimal(38,0)").select("at", *PRINTS)


def source_states(run: Run) -> DataFrame:
    """(at, prints): the view as the source would have it after each update, from 0 to k."""
    exact = maintain.mirror(run.view, run.src)
    changes = maintain.owner_deltas(exact.answers, run.view.output).withColumnRenamed("owner", "at")
    return _running(run.initial, changes, run.sched.table().select(F.col("seq").alias("at")), run.view.output, SPAN_OF_SEQ)


def view_states(run: Run) -> DataFrame:
    """(at, prints): the view at the start and after each event that may change it, at its position."""
    changes = run.steps.withColumnRenamed("step", "at")
    steps = run.installs.select(F.col("step").alias("at")) if run.installs is not None else changes.select("at")
    return _running(run.initial, changes, steps, run.view.output, SPAN_OF_SEQ * 2 * (run.sched.k + 1) * _scale(run))


def _scale(run: Run) -> int:
    """Positions of runs that place updates one by one are split further."""
    return 2 * (run.sched.k + 1) if run.algo in ("lazy", "local", "patient") else 1


def _states(run: Run) -> tuple[DataFrame, DataFrame]:
    """View and source states of a run, persisted with it: one row for each event or update, used by every level."""
    if "states" not in run.notes:
        run.notes["states"] = view_states(run).persist(), source_states(run).persist()
    return run.notes["states"]


def _matches(run: Run) -> DataFrame:
    """(at, first, last, n): of each view state the first and last source state that equals it."""
    v, s = _states(run)
    return v.join(s.withColumnRenamed("at", "_s"), PRINTS, "left").groupBy("at").agg(F.min("_s").alias("first"), F.max("_s").alias("last"), F.count("_s").alias("n"))


def convergent(run: Run) -> bool:
    """The last view is the view of the last source state; checked on the rows themselves."""
    truth = run.view.evaluate(run.src.as_of(run.view, run.sched.k))
    return signed.same(truth, run.final)


def weakly_consistent(run: Run) -> bool:
    """Every view state is some source state."""
    return _matches(run).where("n = 0").isEmpty()


def consistent(run: Run, mode: str = "pairwise") -> bool:
    """Every view state is a source state, in an order that agrees.

    pairwise: for any two view states there are source states in the same order. monotone: one assignment
    does for all of them at once, taken greedily from the first source state on.
    """
    m = _matches(run)
    if not m.where("n = 0").isEmpty():
        return False
    if mode == "pairwise":
        span = SPAN_OF_SEQ * 2 * (run.sched.k + 1) * _scale(run)
        before = running_max(m, maintain.divided("at", span), ["at"], F.col("first"), "_furthest", strictly=True)
        return before.where(F.col("_furthest") > F.col("last")).isEmpty()
    v, s = _states(run)
    matched = v.join(s.withColumnRenamed("at", "_s"), PRINTS).select("at", "_s")
    return monotone(matched)


def monotone(matched: DataFrame) -> bool:
    """Whether each `at` can be given one of its `_s` so that these never fall from one `at` to the next.

    The smallest that still fits is best for all that follow, so one pass in order decides. The rows stream through one
    task that holds one number; there are as many as states match.
    """

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        low, at, found, ok = -1, None, True, True
        for batch in batches:
            for a, s in zip(batch.column("at").to_pylist(), batch.column("_s").to_pylist(), strict=True):
                if a != at:
                    ok, at, found, floor = ok and found, a, False, low
                if not found and s >= floor:
                    low, found = s, True
        yield pa.record_batch({"ok": pa.array([ok and found])})

    return all(r.ok for r in matched.repartition(1).sortWithinPartitions("at", "_s").mapInArrow(fold, "ok boolean").collect())


def strongly_consistent(run: Run) -> bool:
    return consistent(run) and convergent(run)


def complete(run: Run) -> bool:
    """Strongly consistent, and every source state shows."""
    return strongly_consistent(run) and _states(run)[1].join(_states(run)[0].select(*PRINTS), PRINTS, "left_anti").isEmpty()


def measured(run: Run) -> tuple[bool, bool, bool, bool, bool]:
    """All five levels, from the rows at the end and one pass over view states, source states and their matches."""
    v, s = _states(run)
    span = SPAN_OF_SEQ * 2 * (run.sched.k + 1) * _scale(run)
    m = running_max(_matches(run), maintain.divided("at", span), ["at"], F.col("first"), "_furthest", strictly=True)
    unlike = m.agg(F.count(F.when(F.col("n") == 0, 1)).alias("unlike"), F.count(F.when(F.col("_furthest") > F.col("last"), 1)).alias("back"))
    hidden = s.join(v.select(*PRINTS), PRINTS, "left_anti").agg(F.count("*").alias("hidden"))
    r, ends = unlike.crossJoin(hidden).first(), convergent(run)
    weak = r.unlike == 0
    ordered = weak and r.back == 0
    return ends, weak, ordered, ordered and ends, ordered and ends and r.hidden == 0


def levels(runs: list[Run]) -> DataFrame:
    """(algo and five booleans) of each run; what several measures read is computed once and let go at the end."""
    rows, exact = [], {}
    for r in runs:
        r.steps.persist()
        key = (r.view.name, id(r.src.updates), r.sched.k)
        if key not in exact:
            exact[key] = source_states(r).persist()
        r.notes["states"] = view_states(r).persist(), exact[key]
        rows.append((r.algo, *measured(r)))
    for r in runs:
        r.steps.unpersist()
        for df in r.notes.pop("states"):
            df.unpersist()
    return runs[0].src.spark.createDataFrame(rows, "algo string, convergent boolean, weakly_consistent boolean, consistent boolean, strongly_consistent boolean, complete boolean")


def anomaly(final: DataFrame, truth: DataFrame) -> DataFrame:
    """(kind, view_rows, copies): what a view has too much and too little at the end; both kinds always."""
    d = signed.subtract(final, truth.select(*final.columns))
    kind = F.when(F.col(MULT) > 0, "spurious").otherwise("missing")
    both = final.sparkSession.createDataFrame([("spurious",), ("missing",)], "kind string")
    found = d.groupBy(kind.alias("kind")).agg(F.count("*").alias("view_rows"), F.sum(F.abs(MULT)).cast("bigint").alias("copies"))
    return both.join(found, "kind", "left").select("kind", F.coalesce("view_rows", F.lit(0)).cast("bigint").alias("view_rows"), F.coalesce("copies", F.lit(0)).cast("bigint").alias("copies"))


def worst_rows(final: DataFrame, truth: DataFrame, n: int = 20) -> DataFrame:
    """The view rows whose counts are furthest off."""
    d = signed.subtract(final, truth.select(*final.columns))
    return d.orderBy(F.desc(F.abs(MULT)), *[c for c in d.columns if c != MULT]).limit(n)


def staleness(run: Run) -> DataFrame:
    """(step, unreflected): updates heard but not shown, after each event at the warehouse."""
    k = run.sched.k
    t = run.sched.table()
    none = F.lit(None).cast("bigint")
    heard = t.select(maintain.heard(F.col("seq"), k).alias("step"), F.col("seq").alias("h"), none.alias("s"))
    shown = run.installs.where("reflected is not null").select(maintain.divided("step", _scale(run)).alias("step"), none.alias("h"), F.col("reflected").alias("s"))
    per = heard.unionByName(shown).groupBy("step").agg(F.max("h").alias("h"), F.max("s").alias("s"))
    bucket = maintain.step_bucket("step", k)
    per = running_max(running_max(per, bucket, ["step"], F.col("h"), "_h"), bucket, ["step"], F.col("s"), "_s")
    return per.select("step", (F.coalesce("_h", F.lit(0)) - F.coalesce("_s", F.lit(0))).cast("bigint").alias("unreflected"))


def staleness_summary(run: Run) -> DataFrame:
    return staleness(run).agg(F.max("unreflected").alias("most"), F.avg("unreflected").alias("mean")).withColumn("algo", F.lit(run.algo))


def together(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)
