"""The maintainers as set-oriented plans over the log and the schedule.

All of them return a Run. `steps` tells what each change of the view was: rows (step, columns, mult), where a
step is a position in the warehouse's order of events. Position of hearing update j: (j, 0, j); of answer j:
(ev(j), 1, j); both as one number.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from signedviews.functions import signed
from signedviews.functions.signed import MULT
from signedviews.plans.model import ViewSpec, ViewSum
from signedviews.sources import schedule as schedules
from signedviews.sources.ordering import SPAN_OF_SEQ, next_min, running_max, running_sum, seq_bucket
from signedviews.sources.schedule import Schedule
from signedviews.sources.source_log import SourceLog, evaluate_terms, value_bytes


@dataclass
class Run:
    """A maintenance run; everything is lazy.

    answers: (seq, owner, ev, bound, remote, columns, mult), not added up; steps: (step, columns, mult);
    installs: (step, reflected), the updates that the view reflects after a step, where the method says so;
    spans: (first, last, columns, mult), a recomputation's answers, each row once for all points from `first` to `last`;
    adds_up: the view at the end is the first one and all answers.
    """

    algo: str
    view: ViewSpec
    src: SourceLog
    sched: Schedule
    initial: DataFrame
    steps: DataFrame
    answers: DataFrame | None = None
    installs: DataFrame | None = None
    queried: DataFrame | None = None
    final: DataFrame | None = None
    notes: dict = field(default_factory=dict)
    spans: DataFrame | None = None
    adds_up: bool = False

    def __post_init__(self):
        if self.final is None:
            self.final = signed.add(self.initial, self.steps.drop("step"))

    def at(self, step: int) -> DataFrame:
        return signed.add(self.initial, self.steps.where(F.col("step") <= step).drop("step"))

    def explain(self) -> str:
        return self.final._jdf.queryExecution().explainString(self.final.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def position(state: Column, phase: int, seq: Column, k: int) -> Column:
    """An event's place in the warehouse's order, as one number."""
    return (state * F.lit(2 * (k + 1)) + F.lit(phase * (k + 1)) + seq).cast("bigint")


def step_bucket(column: str, k: int, scale: int = 1) -> Column:
    """Positions of SPAN_OF_SEQ states; `scale` where each position is split further."""
    return divided(column, SPAN_OF_SEQ * 2 * (k + 1) * scale)


def divided(column: str, by: int) -> Column:
    """The whole part of `column` by a number that may be beyond 64 bits."""
    return F.expr(f"{column} div {by}{'L' if by < 1 << 63 else 'BD'}")


def split_position(at: Column, owner: Column, k: int) -> Column:
    """A position with owners in order inside it, as a decimal: of 1.4 million updates on it is beyond 64 bits."""
    return (at.cast("decimal(24,0)") * F.lit(2 * (k + 1)).cast("decimal(12,0)") + owner.cast("decimal(12,0)")).cast("decimal(38,0)")


def heard(seq: Column, k: int) -> Column:
    return position(seq, 0, seq, k)


def answered(ev: Column, seq: Column, k: int) -> Column:
    return position(ev, 1, seq, k)


def initial_view(view: ViewSpec, src: SourceLog) -> DataFrame:
    return view.evaluate(src.as_of(view, 0))


def all_terms(view: ViewSpec, src: SourceLog, sched: Schedule, most: int | None = None, state: str = "ev", side: int = 0) -> DataFrame:
    """The answers to every term of every query, of up to `most` bound tuples; `side`: of terms that count up (1) or down (-1) only.

    Where the schedule says that no query is ever pending, terms with more than one bound tuple are not planned at all.
    """
    if most is None and sched.never_overlaps:
        most = 1
    parts = []
    for bound in view.subsets():
        if most is not None and len(bound) > most:
            continue
        if (t := evaluate_terms(view, src, sched, bound, state, side=side)) is not None:
            parts.append(t.withColumns({"bound": F.lit("+".join(n for n in view.names if n in bound)), "remote": F.lit(len(bound) < len(view.names))}))
    if not parts:
        raise ValueError("no relation of the view has a log")
    return reduce(DataFrame.unionByName, parts)


def _epochs(sched: Schedule) -> DataFrame:
    """(seq, epoch): the first update from seq on after whose answer nothing is pending."""
    return next_min(sched.table(), seq_bucket("seq"), ["seq"], F.when(F.col("ev") == F.col("seq"), F.col("seq")), "epoch").select("seq", "epoch")


def _after_all(initial: DataFrame, changes: DataFrame, output: list[str]) -> DataFrame:
    """The view at the end: after the last event nothing is pending, so every change is installed, wherever its step was."""
    return signed.add(initial, changes.select(*output, MULT))


def _step(df: DataFrame, step: Column, output: list[str]) -> DataFrame:
    return df.select(step.alias("step"), *output, MULT).groupBy("step", *output).agg(F.sum(MULT).cast("bigint").alias(MULT)).where(F.col(MULT) != 0)


def basic(view: ViewSpec, src: SourceLog, sched: Schedule) -> Run:
    """Each answer goes into the view as it comes, without compensation: wrong as soon as updates overtake queries."""
    answers, k = all_terms(view, src, sched, most=1), sched.k
    steps = _step(answers, answered(F.col("ev"), F.col("seq"), k), view.output)
    installs = sched.table().select(answered(F.col("ev"), F.col("seq"), k).alias("step"), F.lit(None).cast("bigint").alias("reflected"))
    initial = initial_view(view, src)
    return Run("basic", view, src, sched, initial, steps, answers, installs, sched.table(), _after_all(initial, answers, view.output), adds_up=True)


def eager(view: ViewSpec, src: SourceLog, sched: Schedule, buffer: bool = True, local_bound_terms: bool = True, signed_source: bool = True, factored: bool = False) -> Run:
    """Each query carries terms that take back what its update adds to pending queries; answers are collected until nothing is pending.

    buffer=False applies them as they come: it converges, through wrong states. local_bound_terms: terms with
    every relation bound are computed at the warehouse, from its log; without it they travel like all others, and their
    rows count as sent. signed_source=False: the source knows no signs and gets two plain queries in one message, the
    terms that count up and those that count down, each evaluated by itself to rows without signs. factored: one term
    for each update, read as of its own update, in place of its chain of compensations.
    """
    k, most, state = sched.k, 1 if factored else None, "owner" if factored else "ev"
    if signed_source:
        answers = all_terms(view, src, sched, most, state)
    else:
        up, down = (plain_answers(view, all_terms(view, src, sched, most, state, side=s)) for s in (1, -1))
        answers = up.unionByName(signed.negate(down))
    if not local_bound_terms:
        answers = answers.withColumn("remote", F.lit(True))
    if buffer:
        epochs = _epochs(sched)
        placed = answers.join(epochs, "seq")
        steps = _step(placed, answered(F.col("epoch"), F.col("epoch"), k), view.output)
        installs = epochs.select("epoch").distinct().select(answered(F.col("epoch"), F.col("epoch"), k).alias("step"), F.col("epoch").alias("reflected"))
    else:
        steps = _step(answers, answered(F.col("ev"), F.col("seq"), k), view.output)
        installs = sched.table().select(answered(F.col("ev"), F.col("seq"), k).alias("step"), F.lit(None).cast("bigint").alias("reflected"))
    initial = initial_view(view, src)
    return Run("eager" if buffer else "eager_unbuffered", view, src, sched, initial, steps, answers, installs, sched.table(), _after_all(initial, answers, view.output), adds_up=True)


def plain_answers(view: ViewSpec, answers: DataFrame) -> DataFrame:
    """What a source without signs returns for each term: rows with a count of copies, which is never negative."""
    own = answers.withColumn(MULT, F.col(MULT) * F.col("_sign"))
    by = [c for c in answers.columns if c not in (MULT, "_sign")]
    return own.groupBy(*by).agg(F.sum(MULT).cast("bigint").alias(MULT)).where(F.col(MULT) != 0).select(*by, MULT)


def batched(view: ViewSpec, src: SourceLog, g: int, **options) -> Run:
    """g updates as one notification: the main method under a schedule that answers g together."""
    run = eager(view, src, schedules.batched(src.spark, src.k, g), **options)
    run.algo, run.notes["batch"] = "batched", g
    return run


def _visible(view: ViewSpec, sched: Schedule) -> DataFrame:
    """(owner, state, seq): by when every query that may correct an owner's change is answered, in owners' order.

    A chain has at most as many members as the view has relations, and its last one is at most ev applied
    so many times to the owner.
    """
    t = sched.table()
    reach = t.select(F.col("seq").alias("owner"), F.col("seq").alias("last"))
    for _ in range(len(view.names) - 1):
        reach = reach.join(t.select(F.col("seq").alias("last"), F.col("ev").alias("_next")), "last").select("owner", F.col("_next").alias("last"))
    reach = reach.join(t.select(F.col("seq").alias("last"), F.col("ev").alias("state")), "last")
    reach = running_max(reach, seq_bucket("owner"), ["owner"], F.struct("state", "last"), "_most")
    return reach.select("owner", F.col("_most.state").alias("state"), F.col("_most.last").alias("seq"))


def owner_deltas(answers: DataFrame, output: list[str]) -> DataFrame:
    """(owner, columns, mult): the change that each update makes, whole: its own term and all that correct it."""
    return answers.groupBy("owner", *output).agg(F.sum(MULT).cast("bigint").alias(MULT)).where(F.col(MULT) != 0)


def _in_order(run_k: int, output: list[str], deltas: DataFrame, visible: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Steps, one for each update, each at its turn once it is visible. Owners that become visible together are ordered by number."""
    place = split_position(position(F.col("state"), 1, F.col("seq"), run_k), F.col("owner"), run_k)
    at = visible.select("owner", place.alias("step"))
    return deltas.join(at, "owner").select("step", *output, MULT), at.select("step", F.col("owner").alias("reflected"))


def lazy(view: ViewSpec, src: SourceLog, sched: Schedule) -> Run:
    """The same queries, but each update's change is applied alone, in order, once all that correct it is in: every source state shows."""
    answers = all_terms(view, src, sched)
    steps, installs = _in_order(sched.k, view.output, owner_deltas(answers, view.output), _visible(view, sched))
    initial = initial_view(view, src)
    return Run("lazy", view, src, sched, initial, steps, answers, installs, sched.table(), _after_all(initial, answers, view.output), adds_up=True)


def patient(view: ViewSpec, src: SourceLog, sched: Schedule, patience: int) -> Run:
    """The main method, with a way out where overlapping updates never leave a quiet moment: an epoch of more than `patience` updates is installed update by update, each as soon as all that correct it is in."""
    k, out = sched.k, view.output
    answers, epochs = all_terms(view, src, sched), _epochs(sched)
    long = epochs.groupBy("epoch").agg(F.count("*").alias("_n")).where(F.col("_n") > patience).select("epoch")
    # an epoch's queries have no pending ones of another, so owners and corrections lie in one
    slow, quick = (epochs.join(long, "epoch", how).select("seq", "epoch") for how in ("left_semi", "left_anti"))
    one_by_one, alone = _in_order(k, out, owner_deltas(answers.join(slow.select("seq"), "seq", "left_semi"), out), _visible(view, sched).join(slow.select(F.col("seq").alias("owner")), "owner", "left_semi"))
    at = split_position(answered(F.col("epoch"), F.col("epoch"), k), F.col("epoch"), k)
    together = _step(answers.join(quick, "seq"), at, out)
    installs = alone.unionByName(quick.select("epoch").distinct().select(at.alias("step"), F.col("epoch").alias("reflected")))
    initial = initial_view(view, src)
    return Run("patient", view, src, sched, initial, one_by_one.unionByName(together), answers, installs, sched.table(), _after_all(initial, answers, out), notes={"patience": patience}, adds_up=True)


def mirror(view: ViewSpec, src: SourceLog, sched: Schedule | None = None) -> Run:
    """Copies of the relations at the warehouse: each change is computed there as of its own update, without queries.

    The copies are the view's own columns of each relation, with the number of the update that made or took each row,
    so that every state the warehouse has been in can be read; they are persisted, and the terms read them instead of the source.
    """
    sched = sched or schedules.best(src.spark, src.k)
    kept = mirrored(view, src)
    answers = all_terms(view, kept, sched, most=1, state="owner").withColumn("remote", F.lit(False))
    steps = _step(answers, heard(F.col("seq"), sched.k), view.output)
    installs = sched.table().select(heard(F.col("seq"), sched.k).alias("step"), F.col("seq").alias("reflected"))
    initial = initial_view(view, kept)
    return Run("mirror", view, src, sched, initial, steps, answers, installs, sched.table().where("false"), _after_all(initial, answers, view.output), {"copies": kept}, adds_up=True)


def mirrored(view: ViewSpec, src: SourceLog) -> SourceLog:
    """The warehouse's own copies: the bases' columns that the view needs, persisted, and the logs."""
    base = {n: src.base[n].select(*view.relation(n).columns).persist() for n in view.names}
    return SourceLog(base, src.updates, src.most_broadcast, src._counts)


def mirror_storage(run: Run) -> DataFrame:
    """(relation, copies, bytes): what the copies hold after the last update; strings by their length, other values eight bytes."""
    parts = []
    for n in run.view.names:
        kept, r = run.notes["copies"], run.view.relation(n)
        rows = kept.base[n].select(*r.columns, F.lit(1).cast("bigint").alias(MULT))
        if n in kept.updates:
            rows = rows.unionByName(kept.updates[n].select(*r.columns, F.col("sgn").cast("bigint").alias(MULT)))
        width = reduce(lambda a, b: a + b, [value_bytes(c, t) for c, t in rows.dtypes if c != MULT])
        parts.append(rows.agg(F.sum(MULT).cast("bigint").alias("copies"), F.sum(F.col(MULT) * width).cast("bigint").alias("bytes")).select(F.lit(n).alias("relation"), "copies", "bytes"))
    return reduce(DataFrame.unionByName, parts)


def recompute_points(sched: Schedule, s: int, flush: bool = True) -> DataFrame:
    """(seq, ev) of the updates after which the view is asked for as a whole."""
    t = sched.table()
    return t.where((F.col("seq") % s == 0) | (F.lit(flush) & (F.col("seq") == sched.k)))


def first_points(sched: Schedule, points: DataFrame) -> DataFrame:
    """(seq, first): the first of `points` (point, ev) that sees an update; updates that none sees are left out."""
    own = points.groupBy(F.col("ev").alias("seq")).agg(F.min("point").alias("point"))
    marks = sched.table().select("seq").join(own, "seq", "left")
    return next_min(marks, seq_bucket("seq"), ["seq"], F.col("point"), "first").where("first is not null").select("seq", "first")


def update_changes(view: ViewSpec, src: SourceLog) -> DataFrame:
    """(seq, columns, mult): what the view has more or less after each update than before it, the first state's rows as seq 0; every derivation is found once, with the last update that it needs."""
    joined, done = None, set()
    for name in view.join_order(frozenset()):
        df = src.history(view, name)
        joined = df if joined is None else view.joined(joined, df, done, name)
        done.add(name)
    states = [F.col(f"_s_{n}") for n in view.names]
    mult = F.expr(" * ".join(f"_m_{n}" for n in view.names)).cast("bigint")
    return signed.consolidate(view.projected(joined.withColumns({MULT: mult, "seq": F.greatest(*states) if len(states) > 1 else states[0]}), "seq", MULT))


def point_changes(view: ViewSpec, src: SourceLog, firsts: DataFrame, known: DataFrame | None = None) -> DataFrame:
    """(point, columns, mult): what each point's view has more or less than the one before, the first state's as point 0; every derivation is found once, with the first point that sees all its rows.

    `known`: the `update_changes` of this log, or of one that goes on where it ends, so that nothing is joined again.
    """
    if known is not None:
        out = view.output
        first = known.where("seq = 0").select(F.lit(0).cast("bigint").alias("point"), *out, MULT)
        seen = known.where("seq > 0").join(firsts, "seq").select(F.col("first").alias("point"), *out, MULT)
        return first.unionByName(signed.consolidate(seen))
    logs = {n: src.log(view, n).join(firsts, "seq").withColumn("seq", F.col("first")).drop("first") for n in view.names if src.log(view, n) is not None}
    # numbered by points, so that a row's state is the first point that sees it
    return update_changes(view, SourceLog(src.base, logs, src.most_broadcast)).withColumnRenamed("seq", "point")


def answer_spans(changes: DataFrame, output: list[str], n: int) -> DataFrame:
    """(first, last, columns, mult): the whole view at every point from 0 to n, a row once for all points in a row at which it has the same count."""
    w = Window.partitionBy(*output).orderBy("point")
    now = F.sum(MULT).over(w.rowsBetween(Window.unboundedPreceding, 0)).cast("bigint")
    upto = F.coalesce(F.lead("point").over(w) - 1, F.lit(n)).cast("bigint")
    return changes.select(F.col("point").alias("first"), upto.alias("last"), *output, now.alias(MULT)).where(F.col(MULT) != 0)


def recompute(view: ViewSpec, src: SourceLog, sched: Schedule, s: int, flush: bool = True, known: DataFrame | None = None) -> Run:
    """The whole view again after every s updates. Without `flush`, updates after the last multiple of s are never shown.

    The answers of all points are evaluated in one plan: each derivation once, then each row of the view with the points
    in whose answers it stands (`spans`), from which the view at the end is the last answer. `answers` repeats the rows for every point. Runs over one log, or over
    its beginnings, share the derivations with `known`, the log's `update_changes`.
    """
    points = recompute_points(sched, s, flush)
    n = -(-sched.k // s) if flush else sched.k // s
    out, initial = view.output, initial_view(view, src)
    at = points.select(F.least(F.ceil(F.col("seq") / s), F.lit(-(-sched.k // s))).cast("bigint").alias("point"), "seq", "ev", answered(F.col("ev"), F.col("seq"), sched.k).alias("step"))
    installs = at.select("step", F.col("ev").alias("reflected"))
    if n == 0:
        return Run("recompute", view, src, sched, initial, initial.limit(0).withColumn("step", F.lit(0).cast("bigint")).select("step", *out, MULT), None, installs, points.select("seq", "ev"), notes={"s": s, "flush": flush})
    changes = point_changes(view, src, first_points(sched, at), known)
    spans = answer_spans(changes, out, n)
    steps = _step(changes.where("point > 0").join(at.select("point", "step"), "point"), F.col("step"), out)
    every = F.explode(F.sequence(F.greatest("first", F.lit(1).cast("bigint")), F.col("last"))).alias("point")
    sent = spans.where("last > 0").select(every, *out, MULT).join(at.select("point", "seq", "ev"), "point").select("seq", F.col("seq").alias("owner"), "ev", F.lit("").alias("bound"), F.lit(True).alias("remote"), *out, MULT)
    last = spans.where(F.col("last") == n).select(*out, MULT)
    return Run("recompute", view, src, sched, initial, steps, sent, installs, points.select("seq", "ev"), last, {"s": s, "flush": flush, "points": at, "n": n}, spans)


def key_delete(mv: DataFrame, view: ViewSpec, rel: str, deleted: DataFrame) -> DataFrame:
    """The view without the tuples that hold a deleted row's key; `deleted` has the relation's key columns."""
    keys = view.key_outputs(rel)
    if keys is None:
        raise ValueError(f"{view.name} holds no key of {rel}")
    gone = deleted.select(*(F.col(k).alias(f"_k{i}") for i, (k, _) in enumerate(keys))).distinct()
    on = reduce(lambda a, b: a & b, [F.col(o).eqNullSafe(F.col(f"_k{i}")) for i, (_, o) in enumerate(keys)])
    return mv.join(gone, on, "left_anti")


def _quiet(sched: Schedule, queried: DataFrame) -> DataFrame:
    """(step): the warehouse's events after which no query is pending, where some updates send none."""
    k, t = sched.k, sched.table()
    q = t.join(queried.select("seq"), "seq", "left_semi")
    opened = t.join(queried.select("seq", F.lit(1).alias("_q")), "seq", "left").select(heard(F.col("seq"), k).alias("step"), F.coalesce("_q", F.lit(0)).alias("_d"))
    closed = q.select(answered(F.col("ev"), F.col("seq"), k).alias("step"), F.lit(-1).alias("_d"))
    return running_sum(opened.unionByName(closed), step_bucket("step", k), ["step"], F.col("_d"), "_open").where("_open = 0").select("step")


def keyed(view: ViewSpec, src: SourceLog, sched: Schedule, guard: bool = True, wait: bool = True) -> Run:
    """For views that hold a key of every relation: deletes are applied to the working copy at once by key, inserts ask without compensation, duplicates are dropped.

    guard drops answers to an insert whose own row was deleted before the answer came; without it (the printed
    form) such rows stay for good. wait=False shows the working copy after each event.
    """
    if not view.keyed():
        raise ValueError(f"{view.name} does not hold a key of every relation")
    k, out = sched.k, view.output
    logs = {n: sched.with_ev(src.log(view, n)) for n in view.names if src.log(view, n) is not None}
    initial = initial_view(view, src)
    inserts = SourceLog(src.base, src.updates, src.most_broadcast, src._counts)
    adds = [initial.select(F.lit(0).cast("bigint").alias("pos"), *out)]
    answers, sent = [], []
    for n in logs:
        # only inserts are bound; the free relations are read from the whole log
        t = evaluate_terms(view, _only_inserts(inserts, n), sched, frozenset({n}))
        t = t.withColumns({"bound": F.lit(n), "remote": F.lit(len(view.names) > 1)})
        # what the guard drops has been sent all the same
        sent.append(t)
        if guard:
            keys = view.key_outputs(n)
            dels = logs[n].where("sgn < 0").select(F.col("seq").alias("_d"), *(F.col(c).alias(f"_k{i}") for i, (c, _) in enumerate(keys)))
            on = reduce(lambda a, b: a & b, [F.col(o).eqNullSafe(F.col(f"_k{i}")) for i, (_, o) in enumerate(keys)]) & (F.col("_d") > F.col("seq")) & (F.col("_d") <= F.col("ev"))
            t = t.join(src.hinted(dels, n), on, "left_anti")
        answers.append(t)
    answer_rows = reduce(DataFrame.unionByName, answers) if answers else None
    if answer_rows is not None:
        adds.append(signed.select(answer_rows.groupBy("seq", "ev", *out).agg(F.sum(MULT).alias(MULT)), F.col(MULT) > 0).select(answered(F.col("ev"), F.col("seq"), k).alias("pos"), *out))
    added = reduce(DataFrame.unionByName, adds)
    tuples = added.select(*out).distinct()
    removed = []
    for n, log in logs.items():
        keys = view.key_outputs(n)
        dels = log.where("sgn < 0").select(heard(F.col("seq"), k).alias("pos"), *(F.col(c).alias(f"_k{i}") for i, (c, _) in enumerate(keys)))
        on = reduce(lambda a, b: a & b, [F.col(o).eqNullSafe(F.col(f"_k{i}")) for i, (_, o) in enumerate(keys)])
        removed.append(tuples.join(src.hinted(dels, n), on).select("pos", *out, F.lit(0).cast("bigint").alias("there")))
    events = reduce(DataFrame.unionByName, [added.select("pos", *out, F.lit(1).cast("bigint").alias("there")), *removed])
    every = events
    queried = reduce(DataFrame.unionByName, [log.where("sgn > 0").select("seq") for log in logs.values()]) if logs else sched.table().where("false").select("seq")
    if wait:
        # an event shows at the first quiet position from it on
        quiet = _quiet(sched, queried)
        marks = events.select("pos").distinct().select(F.col("pos").alias("step"), F.lit(0).alias("_q")).unionByName(quiet.select("step", F.lit(1).alias("_q")))
        marks = next_min(marks, step_bucket("step", k), ["step", "_q"], F.when(F.col("_q") == 1, F.col("step")), "_show")
        shown = marks.where("_q = 0").select(F.col("step").alias("pos"), F.when(F.col("step") == 0, F.lit(0)).otherwise(F.col("_show")).cast("bigint").alias("step")).distinct()
        events = events.join(shown, "pos")
    else:
        events = events.withColumn("step", F.col("pos"))
    state = events.groupBy("step", *out).agg(F.max_by("there", "pos").alias("there"))
    before = F.lag("there", 1, 0).over(Window.partitionBy(*out).orderBy("step"))
    steps = state.withColumn(MULT, (F.col("there") - before).cast("bigint")).where((F.col(MULT) != 0) & (F.col("step") > 0)).select("step", *out, MULT)
    installs = (_quiet(sched, queried) if wait else sched.table().select(heard(F.col("seq"), k).alias("step"))).withColumn("reflected", F.lit(None).cast("bigint"))
    # the last answer leaves nothing pending, so in the end the working copy shows
    last = every.groupBy(*out).agg(F.max_by("there", "pos").alias("there")).where("there = 1").select(*out, F.lit(1).cast("bigint").alias(MULT))
    return Run("keyed" if guard else "keyed_unguarded", view, src, sched, initial, steps, reduce(DataFrame.unionByName, sent) if sent else None, installs, queried, last)


@dataclass
class _InsertsBound(SourceLog):
    """The bound relation's log gives inserts only; histories stay whole."""

    bound_name: str = ""

    def log(self, view: ViewSpec, name: str) -> DataFrame | None:
        u = super().log(view, name)
        return u.where("sgn > 0") if u is not None and name == self.bound_name else u


def _only_inserts(src: SourceLog, name: str) -> SourceLog:
    return _InsertsBound(src.base, src.updates, src.most_broadcast, src._counts, name)


# ---- local updates -------------------------------------------------------------------------------------

FULLY_BOUND, IRRELEVANT, KEY_DELETE, PARENT_INSERT = "fully_bound", "irrelevant", "key_delete", "parent_insert"


def classify(view: ViewSpec, src: SourceLog, rules: tuple[str, ...] = (FULLY_BOUND, IRRELEVANT, KEY_DELETE), parents: dict[str, str] | None = None) -> DataFrame:
    """(seq, rel, sgn, rule): how each update can be handled without the source, or null.

    fully_bound: the view has this relation only. irrelevant: the row fails the relation's own condition.
    key_delete: a delete from a relation whose key the view holds. parent_insert: an insert into the referenced
    side of a foreign key that is known to hold (`parents`: relation -> its key column); nothing can refer to it yet.
    """
    parts = []
    for n in view.names:
        if n not in src.updates:
            continue
        r, rule = view.relation(n), F.lit(None).cast("string")
        if PARENT_INSERT in rules and parents and n in parents:
            rule = F.when(F.col("sgn") > 0, PARENT_INSERT).otherwise(rule)
        if KEY_DELETE in rules and view.key_outputs(n) is not None:
            rule = F.when(F.col("sgn") < 0, KEY_DELETE).otherwise(rule)
        if IRRELEVANT in rules and r.where:
            rule = F.when(~F.coalesce(F.expr(r.where), F.lit(False)), IRRELEVANT).otherwise(rule)
        if FULLY_BOUND in rules and len(view.names) == 1:
            rule = F.lit(FULLY_BOUND)
        parts.append(src.updates[n].select("seq", F.lit(n).alias("rel"), "sgn", rule.alias("rule")))
    return reduce(DataFrame.unionByName, parts)


def local(view: ViewSpec, src: SourceLog, sched: Schedule, rules: tuple[str, ...] = (FULLY_BOUND, IRRELEVANT, KEY_DELETE), parents: dict[str, str] | None = None) -> Run:
    """Updates that the warehouse can handle itself send no query of their own; the others are compensated as ever.

    Answers are split by owner, the update whose change they belong to, so each update's change is known apart
    from corrections, and all changes are applied in order. A key delete takes out what the view then holds
    under its key: the sum of the changes since the last delete that hit the tuple. Local updates still correct
    the pending queries of others.
    """
    k, out = sched.k, view.output
    kinds = classify(view, src, rules, parents)
    own = all_terms(view, src, sched)
    asked = kinds.where(F.col("rule").isNull() | (F.col("rule") == FULLY_BOUND)).select(F.col("seq").alias("owner"), F.col("rule"))
    remote = own.join(asked, "owner").withColumn("remote", F.col("remote") & F.col("rule").isNull()).drop("rule")
    changes = owner_deltas(remote, out)
    initial = initial_view(view, src)
    rows = initial.select(F.lit(0).cast("bigint").alias("owner"), *out, MULT, F.lit(0).alias("reset")).unionByName(changes.select("owner", *out, MULT, F.lit(0).alias("reset")))
    tuples = rows.select(*out).distinct()
    resets = []
    for n in view.names:
        if KEY_DELETE in rules and n in src.updates and (keys := view.key_outputs(n)) is not None:
            dels = src.log(view, n).where("sgn < 0").select(F.col("seq").alias("owner"), *(F.col(c).alias(f"_k{i}") for i, (c, _) in enumerate(keys)))
            on = reduce(lambda a, b: a & b, [F.col(o).eqNullSafe(F.col(f"_k{i}")) for i, (_, o) in enumerate(keys)])
            resets.append(tuples.join(src.hinted(dels, n), on).select("owner", *out, F.lit(0).cast("bigint").alias(MULT), F.lit(1).alias("reset")))
    if resets:
        rows = reduce(DataFrame.unionByName, [rows, *resets])
        by = Window.partitionBy(*out).orderBy("owner", "reset")
        rows = rows.withColumn("_part", F.sum("reset").over(by.rowsBetween(Window.unboundedPreceding, 0)))
        # a reset stands first in its part; what it takes out is the sum of the part before
        part = Window.partitionBy(*out, "_part")
        rows = rows.withColumn("_sum", F.sum(MULT).over(part))
        taken = rows.groupBy(*out, "_part").agg(F.first("_sum").alias("_sum"), F.max(F.when(F.col("reset") == 1, F.col("owner"))).alias("_at"))
        before = F.lag("_sum", 1, 0).over(Window.partitionBy(*out).orderBy("_part"))
        gone = taken.withColumn(MULT, -before).where(F.col("_at").isNotNull() & (F.col(MULT) != 0)).select(F.col("_at").alias("owner"), *out, MULT)
        changes = changes.select("owner", *out, MULT).unionByName(gone)
    steps, installs = _in_order(k, out, changes, _visible(view, sched))
    asks = remote.where("remote").select("seq").distinct()
    queried = kinds.where("rule is null").select("seq").union(asks).distinct()
    return Run("local", view, src, sched, initial, steps, remote, installs, queried, _after_all(initial, changes, out), {"kinds": kinds}, adds_up=not resets)


# ---- several views, sums of views ------------------------------------------------------------------------


def many(views: list[ViewSpec], src: SourceLog, sched: Schedule, method=eager) -> dict[str, Run]:
    """The method on each view of one source; the logs are persisted once for all."""
    shared = src.cached()
    return {v.name: method(v, shared, sched) for v in views}


def maintain_sum(total: ViewSum, src: SourceLog, sched: Schedule, method=eager) -> DataFrame:
    """The final rows of a signed sum of views; each part is maintained by itself."""
    parts = [method(v, src, sched).final for _, v in total.parts]
    return signed.add(*(p if s > 0 else signed.negate(p) for (s, _), p in zip(total.parts, parts, strict=True)))
