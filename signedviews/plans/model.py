"""View definitions: a projection of a selection of a product of relations, with its equi-joins spelled out."""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from signedviews.functions import signed


@dataclass(frozen=True)
class Relation:
    """A base relation as the view sees it: the columns that it needs, under names that no other relation of the view has."""

    name: str
    columns: tuple[str, ...]
    key: tuple[str, ...] = ()
    #: Condition over this relation's columns alone.
    where: str | None = None
    #: The stored table, and the stored column for each renamed one, where they differ from the names.
    table: str | None = None
    rename: tuple[tuple[str, str], ...] = ()

    @property
    def stored(self) -> str:
        return self.table or self.name

    def shaped(self, df: DataFrame) -> DataFrame:
        """The stored table's rows with just the relation's columns."""
        own = dict(self.rename)
        return df.select(*(F.col(own.get(c, c)).alias(c) for c in self.columns))


@dataclass(frozen=True)
class ViewSpec:
    name: str
    relations: tuple[Relation, ...]
    #: Pairs of columns that must be equal.
    joins: tuple[tuple[str, str], ...]
    #: Output name and SQL expression over the relations' columns.
    select: tuple[tuple[str, str], ...]
    #: Condition over several relations that is no equality of columns.
    where: str | None = None
    owner: dict[str, str] = field(init=False, compare=False, hash=False)

    def __post_init__(self):
        owner: dict[str, str] = {}
        for r in self.relations:
            for c in r.columns:
                if c in owner:
                    raise ValueError(f"column {c} is in {owner[c]} and in {r.name}")
                owner[c] = r.name
        for a, b in self.joins:
            if owner.get(a, a) == owner.get(b, b):
                raise ValueError(f"{a} = {b} joins no two relations")
        object.__setattr__(self, "owner", owner)

    @property
    def names(self) -> tuple[str, ...]:
        return tuple(r.name for r in self.relations)

    @property
    def output(self) -> list[str]:
        return [n for n, _ in self.select]

    def relation(self, name: str) -> Relation:
        return next(r for r in self.relations if r.name == name)

    def subsets(self) -> list[frozenset[str]]:
        """Every non-empty set of relations: those that a term may have bound."""
        return [frozenset(c) for n in range(1, len(self.names) + 1) for c in combinations(self.names, n)]

    def pairs_between(self, done: set[str], new: str) -> list[tuple[str, str]]:
        out = []
        for a, b in self.joins:
            if self.owner[a] in done and self.owner[b] == new:
                out.append((a, b))
            elif self.owner[b] in done and self.owner[a] == new:
                out.append((b, a))
        return out

    def join_order(self, bound: frozenset[str]) -> list[str]:
        """From a bound relation along the join graph, bound ones first, so that every step has an equality where the view has one."""
        left = list(self.names)
        order = [next((r for r in left if r in bound), left[0])]
        left.remove(order[0])
        while left:
            near = [r for r in left if self.pairs_between(set(order), r)] or left
            order.append(next((r for r in near if r in bound), near[0]))
            left.remove(order[-1])
        return order

    def projected(self, df: DataFrame, *more: str) -> DataFrame:
        """The residual condition and the projection over joined relations; columns in `more` stay."""
        if self.where:
            df = df.where(self.where)
        return df.select(*more, *(F.expr(e).alias(n) for n, e in self.select))

    def evaluate(self, rels: dict[str, DataFrame]) -> DataFrame:
        """The view over relations with a column `mult`, as a consolidated signed bag."""
        joined = None
        done: set[str] = set()
        for name in self.join_order(frozenset()):
            r = self.relation(name)
            df = rels[name].where(r.where) if r.where else rels[name]
            df = df.select(*r.columns, F.col(signed.MULT).alias(f"_m_{name}"))
            joined = df if joined is None else self.joined(joined, df, done, name)
            done.add(name)
        mult = F.expr(" * ".join(f"_m_{n}" for n in self.names)).cast("bigint")
        return signed.consolidate(self.projected(joined.withColumn(signed.MULT, mult), signed.MULT))

    def joined(self, left: DataFrame, right: DataFrame, done: set[str], name: str) -> DataFrame:
        pairs = self.pairs_between(done, name)
        if not pairs:
            return left.crossJoin(right)
        on = F.col(pairs[0][0]) == F.col(pairs[0][1])
        for a, b in pairs[1:]:
            on = on & (F.col(a) == F.col(b))
        return left.join(right, on)

    def equal_columns(self, column: str) -> set[str]:
        """The columns that the view's equalities force to this one's value."""
        same = {column}
        while True:
            more = {x for p in self.joins for x in p if set(p) & same} | same
            if more == same:
                return same
            same = more

    def output_of(self, column: str) -> str | None:
        """The output column that carries a relation's column, directly or through an equality."""
        same = self.equal_columns(column)
        return next((n for n, e in self.select if e in same), None)

    def key_outputs(self, name: str) -> list[tuple[str, str]] | None:
        """(key column, output column) for the relation's key where the view holds all of it."""
        r = self.relation(name)
        out = [(k, self.output_of(k)) for k in r.key]
        return out if out and all(o for _, o in out) else None

    def keyed(self) -> bool:
        """Whether the view holds a key of every relation."""
        return all(self.key_outputs(n) is not None for n in self.names)


def assert_unique(df: DataFrame, columns: tuple[str, ...]) -> None:
    """A declared key is checked, not trusted."""
    twice = df.groupBy(*columns).count().where("count > 1").limit(1).collect()
    if twice:
        raise ValueError(f"{columns} is no key: {twice[0]}")


@dataclass(frozen=True)
class ViewSum:
    """A signed sum of views with the same output: union all, and a difference that keeps negative counts."""

    name: str
    parts: tuple[tuple[int, ViewSpec], ...]

    def __post_init__(self):
        if len({tuple(v.output) for _, v in self.parts}) != 1:
            raise ValueError("the parts have different outputs")
        if any(s not in (1, -1) for s, _ in self.parts):
            raise ValueError("a part counts as +1 or -1; a clamped difference is not linear and can't be maintained this way")
