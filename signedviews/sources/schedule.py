"""When each query is evaluated: ev(j), the number of updates that the source had applied by then.

First-in-first-out delivery makes ev at least j, never falling, and at most k. A query i is pending when
update j arrives just where ev(i) >= j, and none is pending after answer j just where ev(j) = j.
"""

from __future__ import annotations

import random as _random
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from signedviews.sources.ordering import running_max, running_sum, seq_bucket
from signedviews.sources.tables import literal

#: Clock time of one bucket of events.
MICROS_OF_BUCKET = 3_600_000_000


@dataclass
class Schedule:
    """k updates; ev either as a formula over the update's number or as a frame (seq, ev)."""

    spark: SparkSession
    k: int
    formula: Callable[[Column], Column] | None = None
    frame: DataFrame | None = None
    #: The formula as SQL over a column `seq`, for those who check it elsewhere.
    sql: str | None = None
    #: Known without looking: every answer comes before the next update.
    never_overlaps: bool = False

    def with_ev(self, df: DataFrame, seq: str = "seq", name: str = "ev") -> DataFrame:
        if self.formula is not None:
            return df.withColumn(name, self.formula(F.col(seq)).cast("bigint"))
        return df.join(self.frame.select(F.col("seq").alias("_seq"), F.col("ev").alias(name)), F.col(seq) == F.col("_seq")).drop("_seq")

    def table(self) -> DataFrame:
        """(seq, ev), all k rows."""
        return self.with_ev(self.spark.range(1, self.k + 1).select(F.col("id").alias("seq"))) if self.formula is not None else self.frame.select("seq", "ev")

    @property
    def overlaps(self) -> bool:
        return not self.table().where("ev > seq").isEmpty()


def best(spark: SparkSession, k: int) -> Schedule:
    """Every answer comes before the next update."""
    return Schedule(spark, k, lambda s: s, sql="seq", never_overlaps=True)


def worst(spark: SparkSession, k: int) -> Schedule:
    """All updates come before the first query is evaluated."""
    return Schedule(spark, k, lambda s: F.lit(k), sql=str(k))


def lagged(spark: SparkSession, k: int, d: int) -> Schedule:
    return Schedule(spark, k, lambda s: F.least(F.lit(k), s + d), sql=f"least({k}, seq + {d})")


def batched(spark: SparkSession, k: int, g: int) -> Schedule:
    """g updates in a row are answered together."""
    return Schedule(spark, k, lambda s: F.least(F.lit(k), F.ceil(s / g) * g), sql=f"least({k}, ((seq + {g} - 1) // {g}) * {g})")


def from_pairs(spark: SparkSession, pairs: list[tuple[int, int]]) -> Schedule:
    return Schedule(spark, len(pairs), frame=literal(spark, pairs, ["seq", "ev"]))


def random(spark: SparkSession, k: int, seed: int) -> Schedule:
    """Some schedule that keeps the rules; for tests."""
    rng, ev, out = _random.Random(seed), 0, []
    for j in range(1, k + 1):
        ev = max(ev, j, rng.choice([j, min(k, j + rng.randrange(0, 4)), ev]))
        out.append((j, ev))
    return from_pairs(spark, out)


def clocked(updates: DataFrame, latency: Column | str, ts: str = "ts") -> Schedule:
    """From clock times: a query is evaluated `latency` seconds after its update, but not before earlier ones; ev counts the updates up to then.

    updates: (seq, ts, ...). The count is a running one over updates and evaluations in order of time.
    """
    latency = F.expr(latency) if isinstance(latency, str) else latency
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    u = updates.select("seq", micros(ts).alias("_t"), (micros(ts) + (latency * 1_000_000).cast("bigint")).alias("_e"))
    u = running_max(u, seq_bucket("seq"), ["seq"], F.col("_e"), "_e2")
    marks = u.select(F.col("_t").alias("_at"), F.lit(0).alias("_kind"), "seq").unionByName(u.select(F.col("_e2").alias("_at"), F.lit(1).alias("_kind"), "seq"))
    counted = running_sum(marks, F.expr(f"_at div {MICROS_OF_BUCKET}"), ["_at", "_kind", "seq"], F.when(F.col("_kind") == 0, 1).otherwise(0), "ev")
    frame = counted.where("_kind = 1").select(F.col("seq").cast("bigint").alias("seq"), F.greatest("ev", F.col("seq")).cast("bigint").alias("ev"))
    return Schedule(updates.sparkSession, updates.count(), frame=frame)


def validate(s: Schedule) -> None:
    w = Window.orderBy("seq")
    bad = s.table().withColumn("_before", F.lag("ev").over(w)).where((F.col("ev") < F.col("seq")) | (F.col("ev") > s.k) | (F.col("_before") > F.col("ev")))
    if not bad.isEmpty():
        raise ValueError("a schedule needs seq <= ev <= k and ev must not fall")


def pending(s: Schedule) -> DataFrame:
    """(seq, pending): how many earlier queries are open when an update arrives; a running count of opened less answered."""
    t = s.table()
    marks = t.select("seq", F.lit(1).alias("_d"), F.lit(0).alias("_kind"), F.col("seq").alias("_at")).unionByName(t.select("seq", F.lit(-1).alias("_d"), F.lit(1).alias("_kind"), F.col("ev").alias("_at")))
    counted = running_sum(marks, seq_bucket("_at"), ["_at", "_kind", "seq"], F.col("_d"), "_open")
    return counted.where("_kind = 0").select("seq", (F.col("_open") - 1).cast("bigint").alias("pending"))


def pending_sets(s: Schedule) -> DataFrame:
    """(seq, at, open): the queries that are open when update `seq` is heard (at 'W_up'), and after its answer (at 'W_ans'), itself left out.

    The set form: as large as its sets, which under a bounded lag is the log times the lag. A query i is open from i on
    until ev(i) updates are applied, so each one meets the updates of that range, by explosion and not by a join of all with all.
    """
    t = s.table()
    upto = t.where("ev > seq").select(F.col("seq").alias("_i"), F.explode(F.sequence(F.col("seq") + 1, F.col("ev"))).alias("seq"))
    heard = upto.groupBy("seq").agg(F.array_sort(F.collect_list("_i")).alias("open"))
    # after answer j: those heard by ev(j) that come later than j in the order of answers, which is that of numbers
    left = t.where("ev > seq").select("seq", F.sequence(F.col("seq") + 1, F.col("ev")).alias("open"))
    rows = lambda df, at: t.select("seq").join(df, "seq", "left").select("seq", F.lit(at).alias("at"), F.coalesce("open", F.array().cast("array<bigint>")).alias("open"))
    return rows(heard, "W_up").unionByName(rows(left, "W_ans"))


def event_trace(s: Schedule, queried: DataFrame | None = None) -> DataFrame:
    """(state, phase, seq, site, kind, n_applied): four events for each update, in the order of (state, phase, seq).

    Phases: 0 the source applies, 1 the warehouse hears, 2 the source evaluates, 3 the warehouse gets the answer.
    `queried`: a frame of the updates (seq) that send a query; all do without it.
    """
    t = s.table()
    q = t if queried is None else t.join(queried.select("seq"), "seq", "left_semi")
    event = lambda df, at, phase, site, kind: df.select(F.col(at).alias("state"), F.lit(phase).alias("phase"), "seq", F.lit(site).alias("site"), F.lit(kind).alias("kind"))
    return event(t, "seq", 0, "source", "S_up").unionByName(event(t, "seq", 1, "warehouse", "W_up")).unionByName(event(q, "ev", 2, "source", "S_qu")).unionByName(event(q, "ev", 3, "warehouse", "W_ans"))


def check_liveness(trace: DataFrame) -> bool:
    """Every update is heard and every query that the warehouse sent is evaluated and answered."""
    kinds = lambda k: trace.where(F.col("kind") == k).select("seq")
    return kinds("S_up").join(kinds("W_up"), "seq", "left_anti").isEmpty() and kinds("S_qu").join(kinds("W_ans"), "seq", "left_anti").isEmpty()


def check_fifo(trace: DataFrame) -> bool:
    """Events that others trigger come in the order of their triggers, at each site."""
    for kind in ("W_up", "S_qu", "W_ans"):
        own = trace.where(F.col("kind") == kind).select("seq", F.struct("state", "phase", "seq").alias("_at"))
        if not own.withColumn("_before", F.lag("_at").over(Window.orderBy("seq"))).where(F.col("_before") > F.col("_at")).isEmpty():
            return False
    return True
