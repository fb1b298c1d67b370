"""The source: base relations, their logs, and what a query sees of them after so many updates."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce
from itertools import permutations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from signedviews.functions.signed import MULT
from signedviews.plans.model import ViewSpec
from signedviews.sources.schedule import Schedule

#: A log with more bytes than this, by its rows' own widths, is joined by shuffle instead of being broadcast. A plan of all
#: terms broadcasts one log up to eight times, with other columns each time, and the driver holds each as a hash table: 12 MB
#: of orders' updates made 41 MB and 34 to 50 MB for each further one.
MOST_BROADCAST = 4 << 20


def value_bytes(column: str, kind: str) -> Column:
    """About the bytes of a value: strings by length, arrays and maps by eight for each element, nested ones by their JSON, others eight."""
    c = F.col(column)
    if kind in ("string", "binary"):
        return F.coalesce(F.octet_length(c), F.lit(0))
    if kind.startswith(("array<struct", "array<array", "array<string", "map", "struct")):
        return F.coalesce(F.octet_length(F.to_json(c)), F.lit(0))
    return F.coalesce(F.size(c), F.lit(0)) * 8 if kind.startswith("array") else F.lit(8)


@dataclass
class SourceLog:
    """base: relation's rows before the first update; updates: its log (seq, sgn, columns). Relations without a log stand still."""

    base: dict[str, DataFrame]
    updates: dict[str, DataFrame]
    most_broadcast: int = MOST_BROADCAST
    _counts: dict[str, tuple[int, int]] = field(default_factory=dict)

    @property
    def spark(self) -> SparkSession:
        return next(iter(self.base.values())).sparkSession

    def cached(self) -> SourceLog:
        """The logs persisted: every plan reads them, and they are small beside the bases."""
        return SourceLog(self.base, {n: u.persist() for n, u in self.updates.items()}, self.most_broadcast)

    def _measured(self, name: str) -> tuple[int, int]:
        """(rows, bytes) of a relation's log, in one pass that also fills its cache."""
        if name not in self._counts:
            rows = self.updates.get(name)
            if rows is None:
                self._counts[name] = (0, 0)
            else:
                width = reduce(lambda a, b: a + b, [value_bytes(f"`{c}`", t) for c, t in rows.dtypes])
                r = rows.agg(F.count("*").alias("n"), F.coalesce(F.sum(width), F.lit(0)).alias("b")).first()
                self._counts[name] = (int(r.n), int(r.b))
        return self._counts[name]

    def count(self, name: str) -> int:
        return self._measured(name)[0]

    @property
    def k(self) -> int:
        return sum(self.count(n) for n in self.updates)

    def hinted(self, df: DataFrame, name: str) -> DataFrame:
        """Broadcast behind a measure of the log's bytes."""
        return F.broadcast(df) if self._measured(name)[1] <= self.most_broadcast else df

    def release(self) -> None:
        """Lets go of the persisted logs and bases."""
        for df in (*self.updates.values(), *self.base.values()):
            df.unpersist()

    def log(self, view: ViewSpec, name: str) -> DataFrame | None:
        """A relation's log without the updates that its own condition makes irrelevant."""
        if name not in self.updates:
            return None
        u, r = self.updates[name], view.relation(name)
        return u.where(r.where) if r.where else u

    def history(self, view: ViewSpec, name: str) -> DataFrame:
        """Base rows (state 0) and log rows (their number) with their signs: the relation after s updates is the sum up to s."""
        r = view.relation(name)
        rows = self.base[name].where(r.where) if r.where else self.base[name]
        rows = rows.select(*r.columns, F.lit(0).cast("bigint").alias(f"_s_{name}"), F.lit(1).cast("bigint").alias(f"_m_{name}"))
        log = self.log(view, name)
        return rows if log is None else rows.unionByName(log.select(*r.columns, F.col("seq").alias(f"_s_{name}"), F.col("sgn").cast("bigint").alias(f"_m_{name}")))

    def as_of(self, view: ViewSpec, state: int) -> dict[str, DataFrame]:
        """All relations after `state` updates, as signed rows with a column `mult`."""
        return {n: self.history(view, n).where(F.col(f"_s_{n}") <= state).withColumnRenamed(f"_m_{n}", MULT) for n in view.names}


def chain_condition(bound: list[str]) -> Column:
    """Whether updates, in order of their numbers, each arrived while the one before was pending."""
    if len(bound) < 2:
        return F.lit(True)
    if len(bound) == 2:
        a, b = bound
        s = lambda n: F.col(f"_seq_{n}")
        return F.when(s(a) < s(b), F.col(f"_ev_{a}") >= s(b)).otherwise(F.col(f"_ev_{b}") >= s(a))
    chain = F.array_sort(F.array(*(F.struct(F.col(f"_seq_{n}").alias("seq"), F.col(f"_ev_{n}").alias("ev")) for n in bound)))
    return reduce(lambda x, y: x & y, [chain[i]["ev"] >= chain[i + 1]["seq"] for i in range(len(bound) - 1)])


def evaluate_terms(view: ViewSpec, src: SourceLog, sched: Schedule, bound: frozenset[str], state: str = "ev", compensate: bool = True, side: int = 0) -> DataFrame | None:
    """The answers to all terms of all queries that bind just these relations: one plan, whatever the number of updates.

    Rows: seq (the query's update, the chain's last), owner (its first), ev, the view's columns and mult, with
    one row for each derivation (not added up). A free relation is read as of `state`: `ev`, when the query is
    evaluated; `seq`, when its update was applied (single-bound terms only); `owner`, the factored form, which
    reads the state just after the owner's update whatever came since. `side`: only terms whose sign, that of the bound
    tuples and the term's own, is this one; decided before the free relations are joined, and given as `_sign`.
    """
    if any(src.log(view, n) is None for n in bound):
        return None
    order, joined, done = view.join_order(bound), None, set()
    for name in order:
        r = view.relation(name)
        if name in bound:
            log = sched.with_ev(src.log(view, name))
            df = log.select(*r.columns, F.col("seq").alias(f"_seq_{name}"), F.col("ev").alias(f"_ev_{name}"), F.col("sgn").cast("bigint").alias(f"_m_{name}"))
            df = src.hinted(df, name)
        else:
            df = src.history(view, name)
        if joined is None:
            joined = df
        else:
            joined = view.joined(joined, df, done, name)
            if name in bound and len(done & bound) and not (set(order) & bound) - done - {name}:
                joined = joined.where(chain_condition([n for n in order if n in bound]))
        done.add(name)
        if side and done & bound == bound and "_sign" not in joined.columns:
            own = F.expr(" * ".join(f"_m_{n}" for n in order if n in bound))
            joined = joined.withColumn("_sign", (-own if compensate and len(bound) % 2 == 0 else own).cast("int")).where(F.col("_sign") == side)
    names = [n for n in order if n in bound]
    most = lambda p: F.greatest(*(F.col(f"_{p}_{n}") for n in names)) if len(names) > 1 else F.col(f"_{p}_{names[0]}")
    least = F.least(*(F.col(f"_seq_{n}") for n in names)) if len(names) > 1 else F.col(f"_seq_{names[0]}")
    joined = joined.withColumns({"seq": most("seq"), "owner": least, "ev": most("ev")})
    for n in view.names:
        if n not in bound:
            joined = joined.where(F.col(f"_s_{n}") <= F.col(state))
    sign = F.expr(" * ".join(f"_m_{n}" for n in view.names))
    if compensate and len(names) % 2 == 0:
        sign = -sign
    more = ["_sign"] if side else []
    out = view.projected(joined.withColumn(MULT, sign.cast("bigint")), "seq", "owner", "ev", *more, MULT)
    return out.select("seq", "owner", "ev", *more, *view.output, MULT)


def chains(view: ViewSpec, src: SourceLog, sched: Schedule, bound: frozenset[str], matched: bool = False) -> DataFrame | None:
    """(seq, owner, ev, bound, columns of the bound relations): the terms themselves, answers or not. With `matched`, only chains whose bound tuples agree on the view's equalities.

    Without it a chain goes from each update to those that come while it is pending, found by their numbers: joins as
    large as their result, which is the number of terms. Who only counts them takes `cost.chain_counts`.
    """
    if any(src.log(view, n) is None for n in bound):
        return None
    label = F.lit("+".join(n for n in view.names if n in bound)).alias("bound")
    columns = [c for n in view.names if n in bound for c in view.relation(n).columns]
    logs = {n: sched.with_ev(src.log(view, n)).select("seq", "ev", *view.relation(n).columns) for n in bound}
    if not matched:
        parts = []
        for order in permutations(sorted(bound)):
            path = logs[order[0]].withColumn("owner", F.col("seq"))
            for name in order[1:]:
                # the updates that come while the chain's last one is pending
                path = path.where("ev > seq").withColumn("_next", F.explode(F.sequence(F.col("seq") + 1, F.col("ev")))).drop("seq", "ev").join(logs[name], F.col("_next") == F.col("seq")).drop("_next")
            parts.append(path.select("seq", "owner", "ev", label, *columns))
        return reduce(DataFrame.unionByName, parts)
    joined, done, names = None, set(), [n for n in view.join_order(bound) if n in bound]
    for name in names:
        df = logs[name].select(*view.relation(name).columns, F.col("seq").alias(f"_seq_{name}"), F.col("ev").alias(f"_ev_{name}"))
        joined = df if joined is None else view.joined(joined, df, done, name)
        done.add(name)
    joined = joined.where(chain_condition(names))
    most = lambda p: F.greatest(*(F.col(f"_{p}_{n}") for n in names)) if len(names) > 1 else F.col(f"_{p}_{names[0]}")
    least = F.least(*(F.col(f"_seq_{n}") for n in names)) if len(names) > 1 else F.col(f"_seq_{names[0]}")
    return joined.select(most("seq").alias("seq"), least.alias("owner"), most("ev").alias("ev"), label, *columns)


def affected(view: ViewSpec, src: SourceLog) -> SourceLog:
    """The source cut down to the rows that some term can reach.

    Every term binds a tuple and walks over the view's equalities, so a relation's reachable values of a join column are
    those in a neighbour's log and in the neighbour's own reachable rows. They go along the join graph from every log at
    once, one step for each edge; each base is then semi-joined once with what reaches it. The slices are persisted.
    """
    keys: dict[str, list[tuple[str, DataFrame]]] = {n: [] for n in view.names}
    whole: set[str] = set()
    for start in view.names:
        log = src.log(view, start)
        if log is None:
            continue
        seen, frontier = {start}, {start: log.select(*view.relation(start).columns)}
        for name in view.join_order(frozenset({start}))[1:]:
            pairs = view.pairs_between(seen, name)
            if not pairs:
                whole.add(name)
                frontier[name] = src.base[name]
            else:
                a, b = pairs[0]
                reached = frontier[view.owner[a]].select(F.col(a).alias("_k")).where("_k is not null").distinct()
                keys[name].append((b, reached))
                later = [p for m in view.names if m not in seen | {name} for p in view.pairs_between({name}, m)]
                if later:
                    hit = src.base[name].join(reached, F.col(b) == F.col("_k"), "left_semi").select(*view.relation(name).columns)
                    near = src.log(view, name)
                    frontier[name] = hit if near is None else hit.unionByName(near.select(*view.relation(name).columns))
            seen.add(name)
    slices: dict[str, DataFrame] = {}
    for name in view.names:
        base = src.base[name].select(*view.relation(name).columns)
        by: dict[str, list[DataFrame]] = {}
        for column, reached in keys[name]:
            by.setdefault(column, []).append(reached)
        if name in whole or len(by) > 1:
            # reached over several columns: a row counts once, so the conditions are tried in turn
            rest, parts = base, []
            for column, reached in () if name in whole else by.items():
                own = reduce(DataFrame.union, reached).distinct()
                parts.append(rest.join(own, F.col(column) == F.col("_k"), "left_semi"))
                rest = rest.join(own, F.col(column) == F.col("_k"), "left_anti")
            slices[name] = reduce(DataFrame.unionByName, parts) if parts else base
        elif by:
            ((column, reached),) = by.items()
            slices[name] = base.join(reduce(DataFrame.union, reached).distinct(), F.col(column) == F.col("_k"), "left_semi")
        else:
            slices[name] = base.limit(0)
        slices[name] = slices[name].persist()
    return SourceLog(slices, src.updates, src.most_broadcast, dict(src._counts))
