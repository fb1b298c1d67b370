"""The worked examples as literal inputs: a view, base rows, updates, when each query is evaluated, and the final views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from signedviews.functions import correctness
from signedviews.operators import maintain
from signedviews.plans.model import Relation, ViewSpec
from signedviews.sources import schedule
from signedviews.sources.schedule import Schedule
from signedviews.sources.source_log import SourceLog
from signedviews.sources.tables import literal

COLUMNS = {"r1": ("w", "x"), "r2": ("x2", "y"), "r3": ("y3", "z")}
R1, R2, R3 = (Relation(n, c) for n, c in COLUMNS.items())
W2 = ViewSpec("w2", (R1, R2), (("x", "x2"),), (("w", "w"),))
WY = ViewSpec("wy", (R1, R2), (("x", "x2"),), (("w", "w"), ("y", "y")))
WY_KEYED = ViewSpec("wyk", (Relation("r1", ("w", "x"), key=("w",)), Relation("r2", ("x2", "y"), key=("y",))), (("x", "x2"),), (("w", "w"), ("y", "y")))
W3 = ViewSpec("w3", (R1, R2, R3), (("x", "x2"), ("y", "y3")), (("w", "w"),))

#: view, base, updates (relation, sign, row), ev, final view without compensation, truth
EXAMPLES = {
    "ex1": (W2, {"r1": [(1, 2)], "r2": [(2, 4)]}, [("r2", 1, (2, 3))], [1], {(1,): 2}, {(1,): 2}),
    "ex2": (W2, {"r1": [(1, 2)], "r2": []}, [("r2", 1, (2, 3)), ("r1", 1, (4, 2))], [2, 2], {(1,): 1, (4,): 2}, {(1,): 1, (4,): 1}),
    "ex3": (WY, {"r1": [(1, 2)], "r2": [(2, 3)]}, [("r1", -1, (1, 2)), ("r2", -1, (2, 3))], [2, 2], {(1, 3): 1}, {}),
    "ex4": (W3, {"r1": [(1, 2)], "r2": [], "r3": []}, [("r1", 1, (4, 2)), ("r3", 1, (5, 3)), ("r2", 1, (2, 5))], [3, 3, 3], {(1,): 2, (4,): 3}, {(1,): 1, (4,): 1}),
    "ex7": (W3, {"r1": [(1, 2)], "r2": [], "r3": []}, [("r1", 1, (4, 2)), ("r3", 1, (5, 3)), ("r2", 1, (2, 5))], [2, 3, 3], {(1,): 2, (4,): 2}, {(1,): 1, (4,): 1}),
    "ex8": (W2, {"r1": [(1, 2), (4, 2)], "r2": [(2, 3)]}, [("r1", -1, (4, 2)), ("r2", -1, (2, 3))], [2, 2], {(4,): 1}, {}),
    "ex9": (W2, {"r1": [(1, 2), (4, 2)], "r2": []}, [("r1", -1, (4, 2)), ("r2", 1, (2, 3))], [2, 2], {(1,): 1, (4,): -1}, {(1,): 1}),
}
EX5 = (WY_KEYED, {"r1": [(1, 2)], "r2": [(2, 3)]}, [("r2", 1, (2, 4)), ("r1", 1, (3, 2)), ("r1", -1, (1, 2))], [3, 3, 3])
#: An insert and a delete of the same row while its query is pending.
STRAY = (WY_KEYED, {"r1": [(1, 2)], "r2": []}, [("r2", 1, (2, 3)), ("r2", -1, (2, 3))], [2, 2])


def source(spark: SparkSession, view: ViewSpec, base: dict, rows: list) -> SourceLog:
    columns = {n: list(view.relation(n).columns) for n in view.names}
    frames = {n: literal(spark, base[n], columns[n]) for n in view.names}
    logs = {n: literal(spark, [(j, s, *row) for j, (rel, s, row) in enumerate(rows, 1) if rel == n], ["seq", "sgn", *columns[n]]) for n in view.names}
    return SourceLog(frames, logs)


def case(spark: SparkSession, view: ViewSpec, base: dict, rows: list, ev: list[int]) -> tuple[SourceLog, Schedule]:
    return source(spark, view, base, rows), schedule.from_pairs(spark, list(enumerate(ev, 1)))


def keys_of(orders: DataFrame) -> dict[int, int]:
    """Keys that stand for the examples' values: the smallest customer with four orders for 2, its first four orders for 1, 3, 4 and 5."""
    own = orders.where("o_custkey is not null and o_orderkey is not null").select("o_custkey", "o_orderkey").distinct()
    first = own.groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 4").agg(F.min("o_custkey")).first()[0]
    if first is None:
        raise ValueError("the examples need a customer with four orders")
    return {2: first, **dict(zip((1, 3, 4, 5), (r[0] for r in own.where(F.col("o_custkey") == first).select("o_orderkey").orderBy("o_orderkey").limit(4).collect()), strict=True))}


def on_keys(base: dict, rows: list, keys: dict[int, int]) -> tuple[dict, list]:
    """An example's rows and updates with keys in place of its values."""
    own = lambda row: tuple(keys[v] for v in row)
    return {n: [own(row) for row in r] for n, r in base.items()}, [(rel, sign, own(row)) for rel, sign, row in rows]


def suite(spark: SparkSession, keys: dict[int, int]) -> DataFrame:
    """(ex, algo, tuple, mult): the final view of each example by each method; a few rows each, gathered run by run."""
    rows = []

    def add(name: str, run) -> None:
        rows.extend((name, run.algo, ",".join(str(r[c]) for c in run.view.output), r["mult"]) for r in run.final.collect())

    for name, (view, base, log, ev, _, _) in EXAMPLES.items():
        src, sched = case(spark, view, *on_keys(base, log, keys), ev)
        for method in (maintain.basic, maintain.eager, maintain.lazy):
            add(name, method(view, src, sched))
    view, base, log, ev = EX5
    src, sched = case(spark, view, *on_keys(base, log, keys), ev)
    add("ex5", maintain.keyed(view, src, sched))
    return spark.createDataFrame(rows, "ex string, algo string, tuple string, mult bigint")


def suite_sql() -> str:
    """The same rows from constants, with the keys looked up."""
    rows = []
    for name, (_, _, _, _, plain, truth) in EXAMPLES.items():
        for algo, final in (("basic", plain), ("eager", truth), ("lazy", truth)):
            rows += [(name, algo, t[0], t[1] if len(t) > 1 else "NULL", m) for t, m in final.items()]
    rows += [("ex5", "keyed", 3, 3, 1), ("ex5", "keyed", 3, 4, 1)]
    values = ", ".join(f"('{e}', '{g}', {a}, {b}, {m})" for e, g, a, b, m in rows)
    return f"""WITH own AS (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS place FROM (SELECT DISTINCT o_custkey, o_orderkey FROM orders WHERE o_custkey IS NOT NULL AND o_orderkey IS NOT NULL)),
c AS (SELECT min(o_custkey) AS c FROM own WHERE place = 4), keys AS (SELECT 2 AS v, c AS k FROM c UNION ALL SELECT CASE place WHEN 1 THEN 1 ELSE place + 1 END, o_orderkey FROM own JOIN c ON o_custkey = c WHERE place <= 4)
SELECT ex, algo, concat_ws(',', x.k, y.k) AS "tuple", CAST(m AS BIGINT) AS mult FROM (VALUES {values}) AS t(ex, algo, a, b, m) JOIN keys AS x ON a = x.v LEFT JOIN keys AS y ON b = y.v"""


#: Updates whose source states differ but for one that comes back, and a row that is inserted and deleted while its query is pending.
LEVELS = (WY_KEYED, {"r1": [(1, 2)], "r2": [(2, 3)]}, [("r2", 1, (2, 4)), ("r1", 1, (5, 2)), ("r2", 1, (2, 6)), ("r2", -1, (2, 6)), ("r1", -1, (1, 2))])


def level_table(spark: SparkSession) -> DataFrame:
    """(algo and five levels) of each method on updates that all overlap, and of some under a schedule without overlap."""
    view, base, rows = LEVELS
    k = len(rows)
    src, sched = case(spark, view, base, rows, [k] * k)
    src, calm = src.cached(), schedule.best(spark, k)
    run = lambda method, name=None, when=sched, **options: _called(method(view, src, when, **options), name)
    runs = [
        run(maintain.basic),
        run(maintain.eager),
        run(maintain.eager, buffer=False),
        run(maintain.lazy),
        run(maintain.local),
        run(maintain.mirror),
        run(maintain.keyed),
        run(maintain.keyed, "keyed_unguarded", guard=False),
        run(maintain.keyed, "keyed_not_waiting", wait=False),
        run(maintain.recompute, s=2),
        run(maintain.recompute, "recompute_each", calm, s=1),
        run(maintain.recompute, "recompute_unflushed", calm, s=2, flush=False),
        run(maintain.eager, "eager_calm", calm),
    ]
    return correctness.levels(runs)


def _called(run, name: str | None):
    # lazy and local keep their names, by which their positions are known
    run.algo = name or run.algo
    return run


def defined_levels(view_states: list, source_states: list) -> tuple[bool, bool, bool, bool, bool]:
    """The five levels by their definitions, on sequences of states."""
    match = [[i for i, s in enumerate(source_states) if s == v] for v in view_states]
    ends, weak = view_states[-1] == source_states[-1], all(match)
    ordered = weak and all(min(a) <= max(b) for j, b in enumerate(match) for a in match[:j])
    return ends, weak, ordered, ordered and ends, ordered and ends and all(s in view_states for s in source_states)


def level_sql() -> str:
    """The levels from the event-by-event interpreter's states, by their definitions."""
    from signedviews.plans.refmachine import TinyView, machine_updates
    from signedviews.plans.refmachine import run as machine

    view, base, rows = LEVELS
    tiny = TinyView(("r1", "r2"), lambda a, b: a[1] == b[0], lambda a, b: (a[0], b[1]))
    keys, view_keys = {"r1": lambda r: r[0], "r2": lambda r: r[1]}, {"r1": lambda t: t[0], "r2": lambda t: t[1]}
    k, updates = len(rows), machine_updates(rows)
    worst, calm = {j: k for j in range(1, k + 1)}, {j: j for j in range(1, k + 1)}
    go = lambda algo, ev=worst, **more: machine(tiny, base, updates, ev, algo, keys, view_keys, **more)
    truth = go("basic", calm).source_states
    at = lambda points, ev: [truth[0], *(truth[ev[p]] for p in points)]
    states = {
        "basic": go("basic").states,
        "eager": go("eager").states,
        "eager_unbuffered": go("eager_unbuffered").states,
        "lazy": go("lazy").states,
        "local": truth,
        "mirror": truth,
        "keyed": go("keyed").states,
        "keyed_unguarded": go("keyed", guard=False).states,
        "keyed_not_waiting": [truth[0], *go("keyed").collects],
        "recompute": at((2, 4, 5), worst),
        "recompute_each": at(range(1, k + 1), calm),
        "recompute_unflushed": at((2, 4), calm),
        "eager_calm": go("eager", calm).states,
    }
    values = ", ".join(f"('{n}', {', '.join(str(x).lower() for x in defined_levels(s, truth))})" for n, s in states.items())
    return f"SELECT * FROM (VALUES {values}) AS t(algo, convergent, weakly_consistent, consistent, strongly_consistent, complete)"
