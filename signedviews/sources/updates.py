"""Update logs: derived from tables by residue classes of their ids, from two snapshots, and rewritten.

A log is a frame for each relation: seq BIGINT (the source's own order over all relations), sgn INT (+1 for
an insert, -1 for a delete) and the relation's columns. A modification is a delete and an insert.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from signedviews.plans.model import Relation, ViewSpec
from signedviews.sources.ordering import SPAN_OF_SEQ, numbered
from signedviews.sources.source_log import SourceLog

PRIME, SPAN, MODULUS = 7919, 10007, 97
SNAPSHOT_SPAN = 100_000


@dataclass(frozen=True)
class Rule:
    """Which rows of a stored table change: by its integer id modulo `modulus`.

    insert: kept out of the base and inserted; delete: in the base and deleted; both: inserted, later deleted.
    ties: further integer expressions that order rows of one id.
    """

    id: str
    insert: tuple[int, ...] = (3,)
    delete: tuple[int, ...] = (5,)
    both: tuple[int, ...] = (13,)
    ties: tuple[str, ...] = ()
    modulus: int = MODULUS

    def classes(self) -> str:
        return f"({self.id} % {self.modulus})"


def _among(rule: Rule, residues: tuple[int, ...]) -> Column:
    return F.expr(rule.classes()).isin(*residues) if residues else F.lit(False)


def base_of(df: DataFrame, rule: Rule | None) -> DataFrame:
    """The rows that are there before the first update."""
    return df if rule is None else df.where(~_among(rule, (*rule.insert, *rule.both)) | F.col(rule.id).isNull())


def derive(relations: list[tuple[Relation, DataFrame, Rule | None]], limit: int | None = None) -> dict[str, DataFrame]:
    """Each relation's log under one common order, which starts with a number below 2 * SPAN: its values are the buckets
    inside which rows are numbered, so no task sees the whole log."""
    parts = []
    for number, (r, df, rule) in enumerate(relations):
        if rule is None:
            continue
        # one scan for all classes: each changing row comes once, or twice where it is inserted and later deleted
        event = lambda sgn, later: F.struct(F.lit(sgn).alias("sgn"), F.lit(later).alias("later"))
        events = F.when(_among(rule, rule.insert), F.array(event(1, 0))).when(_among(rule, rule.delete), F.array(event(-1, 0))).when(_among(rule, rule.both), F.array(event(1, 0), event(-1, SPAN)))
        ties = [F.expr(t).cast("bigint") for t in rule.ties] + [F.lit(0).cast("bigint")] * (5 - len(rule.ties))
        own = dict(r.rename)
        rows = df.where(_among(rule, (*rule.insert, *rule.delete, *rule.both))).select(
            F.explode(events).alias("_event"),
            F.expr(f"({rule.id} * {PRIME}) % {SPAN}").alias("_order"),
            F.col(rule.id).cast("bigint").alias("i"),
            *(t.alias(f"t{x}") for x, t in enumerate(ties)),
            F.struct(*(F.col(own.get(c, c)).alias(c) for c in r.columns)).alias(f"p_{r.name}"),
        )
        parts.append(rows.select((F.col("_order") + F.col("_event.later")).cast("bigint").alias("o"), F.lit(number).alias("n"), F.col("_event.sgn").alias("sgn"), "i", *(f"t{x}" for x in range(5)), f"p_{r.name}"))
    if not parts:
        return {}
    log = reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), parts)
    log = numbered(log, F.col("o"), ["o", "n", F.desc("sgn"), "i", "t0", "t1", "t2", "t3", "t4"])
    if limit is not None:
        log = log.where(F.col("seq") <= limit)
    # numbered once, then split by relation, in as few partitions as its rows need
    log = log.persist()
    log = _cut_off(log.coalesce(max(1, -(-log.count() // SPAN_OF_SEQ))), log)
    return {r.name: log.where(F.col("n") == number).select("seq", "sgn", f"p_{r.name}.*") for number, (r, _, rule) in enumerate(relations) if rule is not None}


def _cut_off(log: DataFrame, kept: DataFrame) -> DataFrame:
    """The log as files in the shared checkpoint folder, where one is set; what it was made of (`kept`) is then let go.

    A plan names each log dozens of times and the driver holds its text again for every stage, each time with all that the log was made of.
    """
    if log.sparkSession.conf.get("spark.checkpoint.dir", None) is None:
        return log
    log = log.checkpoint()
    kept.unpersist()
    return log


def round_robin(logs: dict[str, DataFrame], k: int) -> dict[str, DataFrame]:
    """The first k updates when the relations take turns: the first of each log, the second of each, and so on; a log that ends leaves its turns to the others."""
    names, out = list(logs), {}
    # no more than k rows of each log, and k in all, go through a window
    rows = [logs[n].orderBy("seq").limit(k).select(F.lit(i).alias("n"), "seq", F.row_number().over(Window.orderBy("seq")).alias("turn")) for i, n in enumerate(names)]
    first = reduce(DataFrame.unionByName, rows).orderBy("turn", "n").limit(k)
    first = first.select(F.col("seq").alias("_old"), F.row_number().over(Window.orderBy("turn", "n")).cast("bigint").alias("_new"))
    for n in names:
        out[n] = logs[n].join(F.broadcast(first), F.col("seq") == F.col("_old")).withColumn("seq", F.col("_new")).drop("_old", "_new")
    return out


def check_parent(view: ViewSpec, src: SourceLog, parent: str, key: str, child: str, reference: str) -> bool:
    """Whether no child row ever stands without its parent: the first state has none, and no child comes before its parent or stays after it."""
    p, c = src.history(view, parent).select(F.col(key).alias("_key"), F.col(f"_s_{parent}").alias("_ps"), F.col(f"_m_{parent}").alias("_pm")), src.history(view, child)
    life = p.groupBy("_key").agg(F.min(F.when(F.col("_pm") > 0, F.col("_ps"))).alias("_born"), F.max(F.when(F.col("_pm") < 0, F.col("_ps"))).alias("_gone"))
    rows = c.where(f"{reference} is not null").groupBy(F.col(reference).alias("_ref")).agg(F.min(f"_s_{child}").alias("_first"), F.max(f"_s_{child}").alias("_last"), F.sum(f"_m_{child}").alias("_left"))
    bad = rows.join(life, F.col("_ref") == F.col("_key"), "left").where("_born is null or _first < _born or (_gone is not null and (_left > 0 or _last > _gone))")
    return bad.isEmpty()


def from_snapshots(old: DataFrame, new: DataFrame, first_seq: int = 1) -> DataFrame:
    """The changes between two dumps as a log (seq, sgn, columns): deletes, then inserts, each by its values.

    Bucketed by sign and the first column's leading digits where it is a number, so that the numbering spreads.
    """
    changes = old.exceptAll(new).select(F.lit(-1).alias("sgn"), "*").unionByName(new.exceptAll(old).select(F.lit(1).alias("sgn"), "*"))
    lead = old.columns[0]
    number = dict(old.dtypes)[lead] in ("tinyint", "smallint", "int", "bigint")
    bucket = F.struct("sgn", (F.expr(f"`{lead}` div {SNAPSHOT_SPAN}") if number else F.substring(F.col(lead).cast("string"), 1, 3) if dict(old.dtypes)[lead] == "string" else F.lit(0)).alias("lead"))
    out = numbered(changes, bucket, ["sgn", *old.columns], first=first_seq)
    return out.select("seq", "sgn", *old.columns)


def expand_modifications(log: DataFrame, columns: list[str]) -> DataFrame:
    """A log (seq, op, columns, old_columns) with op insert, delete or modify as signed rows: seq 2j - 1 and 2j for a modification, 2j else.

    Schedules must be doubled with it: ev becomes 2 ev.
    """
    side = lambda seq, sgn, prefix: F.struct(seq.cast("bigint").alias("seq"), F.lit(sgn).alias("sgn"), *(F.col(prefix + c).alias(c) for c in columns))
    double = F.col("seq") * 2
    rows = F.when(F.col("op") == "modify", F.array(side(double - 1, -1, "old_"), side(double, 1, ""))).when(F.col("op") == "insert", F.array(side(double, 1, ""))).otherwise(F.array(side(double, -1, "old_")))
    return log.select(F.explode(rows).alias("x")).select("x.*")


def expand_occurrences(log: DataFrame, occurrences: list[Relation], stored: list[str]) -> dict[str, DataFrame]:
    """One stored relation that a view uses several times: each update is handled once for each use, m numbers for each.

    The uses are distinct relations for the rest of the engine. Occurrence i of update j has number m (j - 1) + i;
    a schedule's ev becomes m ev, so that an update's parts are always answered together.
    """
    m = len(occurrences)
    return {r.name: log.select((F.col("seq") * m - (m - 1 - i)).cast("bigint").alias("seq"), "sgn", *(F.col(dict(r.rename).get(c, c)).alias(c) for c in r.columns)) for i, r in enumerate(occurrences)}
