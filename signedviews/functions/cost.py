"""Cost measures: messages, bytes and block reads, in closed form and as observed on runs.

C rows in a relation, S bytes of a view row, sigma selectivity of the condition, J rows for a join value, K rows
in a block, k updates, s updates between recomputations. I and I2 are blocks of a relation, of one and two rows' width.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from signedviews.functions.signed import MULT
from signedviews.operators import maintain
from signedviews.operators.maintain import Run
from signedviews.plans.model import ViewSpec
from signedviews.sources.ordering import running_sum, seq_bucket
from signedviews.sources.schedule import Schedule
from signedviews.sources.source_log import SourceLog, chains, value_bytes


@dataclass(frozen=True)
class CostParams:
    """Defaults: the fixed values of the reference's parameter table."""

    C: float = 100
    S: float = 4
    sigma: float = 0.5
    J: float = 4
    K: float = 20
    k: float = 3
    s: float = 1

    def columns(self, **swept: Column) -> dict[str, Column]:
        return {n: swept.get(n, F.lit(float(v))) for n, v in self.__dict__.items()}


def closed_form(p: dict[str, Column]) -> dict[str, Column]:
    """All measures for k updates on three relations; `_3` are the forms for three updates, one on each relation."""
    C, S, g, J, K, k, s = (p[n] for n in ("C", "S", "sigma", "J", "K", "k", "s"))
    blocks, wide = F.ceil(C / K).cast("double"), F.ceil(C / (K * 2)).cast("double")
    pairs = k * (k - 1) / 3
    probe = F.when(J < blocks, J + 1).otherwise(blocks + 1)
    return {
        "messages_recompute": 2 * F.ceil(k / s).cast("double"),
        "messages_eager": 2 * k,
        "bytes_recompute_best": S * g * C * J * J,
        "bytes_recompute_worst": k * S * g * C * J * J,
        "bytes_eager_best": k * S * g * J * J,
        "bytes_eager_worst": k * S * g * J * J + pairs * S * g * J,
        "bytes_eager_best_3": 3 * S * g * J * J,
        "bytes_eager_worst_3": 3 * S * g * J * (J + 1),
        "bytes_recompute_worst_3": 3 * S * g * C * J * J,
        "io1_recompute_best": 3 * blocks,
        "io1_recompute_worst": 3 * k * blocks,
        "io1_eager_best": k * probe,
        "io1_eager_worst": k * probe + pairs,
        "io1_eager_best_3": 3 * F.least(blocks, J) + 3,
        "io1_eager_worst_3": 3 * F.least(blocks, J) + 6,
        "io2_recompute_best": blocks * blocks * blocks,
        "io2_recompute_worst": k * blocks * blocks * blocks,
        "io2_eager_best": k * blocks * wide,
        "io2_eager_worst": k * blocks * wide + blocks * pairs,
        "io2_eager_best_3": 3 * blocks * wide,
        "io2_eager_worst_3": 3 * blocks * (wide + 1),
    }


def sweep(spark: SparkSession, over: str, first: int, last: int, measures: list[str], params: CostParams = CostParams()) -> DataFrame:
    """(x and a column for each measure), one row for each value of the parameter."""
    x = F.col("id").cast("double")
    forms = closed_form(params.columns(**{over: x}))
    return spark.range(first, last + 1).select(F.col("id").alias("x"), *(F.round(forms[m], 6).alias(m) for m in measures))


def crossovers(spark: SparkSession, params: CostParams = CostParams(), most: int = 500) -> DataFrame:
    """(metric, curve, first_k): the fewest updates from which one recomputation costs no more."""
    forms = closed_form(params.columns(k=F.col("id").cast("double")))
    parts = []
    for metric in ("bytes", "io1", "io2"):
        for curve in ("best", "worst"):
            parts.append(spark.range(1, most + 1).where(forms[f"{metric}_eager_{curve}"] >= forms[f"{metric}_recompute_best"]).agg(F.min("id").alias("first_k")).select(F.lit(metric).alias("metric"), F.lit(curve).alias("curve"), "first_k"))
    return reduce(DataFrame.unionByName, parts)


def crossovers_in_cardinality(spark: SparkSession, params: CostParams = CostParams(), most: int = 500) -> DataFrame:
    """(metric, curve, first_c): the smallest relations, of three updates on them, for which increments move no more than one recomputation."""
    forms = closed_form(params.columns(C=F.col("id").cast("double")))
    parts = []
    for metric in ("bytes", "io1", "io2"):
        for curve in ("best", "worst"):
            parts.append(spark.range(1, most + 1).where(forms[f"{metric}_eager_{curve}_3"] <= forms[f"{metric}_recompute_best"]).agg(F.min("id").alias("first_c")).select(F.lit(metric).alias("metric"), F.lit(curve).alias("curve"), "first_c"))
    return reduce(DataFrame.unionByName, parts)


def general(n: int, bound: int, C: float, J: float, sigma: float) -> float:
    """Rows of a term over n relations with so many bound; zero bound is the whole view."""
    return sigma * (C * J ** (n - 1) if bound == 0 else J ** (n - bound))


def choose(k: float, C: float, J: float, sigma: float = 0.5, n: int = 3, worst: bool = True) -> str:
    """What moves fewer rows: compensated increments or one recomputation."""
    rows = k * general(n, 1, C, J, sigma) + (k * (k - 1) / 3 * general(n, 2, C, J, sigma) if worst else 0)
    return "eager" if rows < general(n, 0, C, J, sigma) else "recompute"


def messages(run: Run) -> int:
    """Queries and answers; a query in two parts counts once, notifications don't count."""
    return 2 * (run.queried.count() if run.queried is not None else 0)


def shipped(run: Run) -> DataFrame:
    """(seq, owner, bound, rows): rows of each term's answer that the source sends, opposite signs within a term netted, terms not."""
    if run.spans is not None:
        return _span_rows(run)
    own = run.answers.where("remote").groupBy("seq", "owner", "bound", *run.view.output).agg(F.abs(F.sum(MULT)).alias("_n"))
    return own.groupBy("seq", "owner", "bound").agg(F.sum("_n").cast("bigint").alias("rows"))


def _span_rows(run: Run) -> DataFrame:
    """`shipped` of a recomputation: rows that come and go, summed up to each point, so that no answer is written out."""
    come = F.struct(F.greatest("first", F.lit(1).cast("bigint")).alias("point"), F.abs(MULT).alias("n"))
    go = F.struct((F.col("last") + 1).alias("point"), (-F.abs(MULT)).alias("n"))
    moves = run.spans.where("last > 0").select(F.explode(F.array(come, go)).alias("c")).groupBy("c.point").agg(F.sum("c.n").alias("n"))
    points = run.notes["points"]
    # a bucket has so many points, as elsewhere updates
    per = points.select("point").join(moves, "point", "left").select("point", F.coalesce("n", F.lit(0)).alias("n"))
    rows = running_sum(per, seq_bucket("point"), ["point"], F.col("n"), "rows").where("rows > 0")
    return points.join(rows.select("point", "rows"), "point").select("seq", F.col("seq").alias("owner"), F.lit("").alias("bound"), "rows")


def span_totals(run: Run, width: Column | None = None) -> DataFrame:
    """One row (moved, size, end_rows, end) of a recomputation, in one pass over its spans: rows of all answers, their bytes by `width`, rows of the last answer and their copies."""
    stands = F.col("last") - F.greatest("first", F.lit(1).cast("bigint")) + 1
    last = F.col("last") == run.notes["n"]
    rows = run.spans.select(*run.view.output, (F.abs(MULT) * stands).alias("_n"), F.when(last, F.col(MULT)).alias("_end"))
    return rows.agg(F.sum("_n").alias("moved"), F.sum(F.col("_n") * (F.lit(0) if width is None else width)).alias("size"), F.count("_end").alias("end_rows"), F.sum("_end").alias("end"))


def chain_counts(view: ViewSpec, src: SourceLog, sched: Schedule, asked: DataFrame | None = None) -> DataFrame:
    """(bound, bound_size, terms): how many terms all queries have, empty ones too, by the relations that they bind; with `asked` (seq), those of these queries.

    A chain is longer by one update that comes while its last one is pending. So the number of chains that end at an
    update is a running sum, of those that ended at earlier updates of the other relations less those that were answered
    since: one round of running sums for each size, and no join of the log with itself.
    """
    logged = [n for n in view.names if src.log(view, n) is not None]
    log = reduce(DataFrame.unionByName, [sched.with_ev(src.log(view, n)).select("seq", "ev", F.lit(n).alias("rel")) for n in logged])
    names, none = F.array(*(F.lit(n) for n in view.names)), F.lit(None).cast("bigint")
    label = lambda kept: F.concat_ws("+", F.filter(names, lambda n: F.array_contains(kept, n)))
    ends = log.select("seq", "ev", "rel", F.array("rel").alias("kept"), F.lit(1).cast("bigint").alias("n"))
    of = lambda df: df if asked is None else df.join(asked.select("seq"), "seq", "left_semi")
    sizes = [of(ends).groupBy(label(F.col("kept")).alias("bound")).agg(F.lit(1).alias("bound_size"), F.sum("n").alias("terms"))]
    for size in range(2, len(logged) + 1):
        # for each set that is to be made and the relation that comes last: what opens, what closes, and who asks; each input is read once
        more = ends.withColumn("last", F.explode(F.array_except(names, F.col("kept")))).withColumn("kept", F.array_sort(F.concat("kept", F.array("last"))))
        mark = lambda at, kind, n: F.struct(F.col(at).alias("at"), F.lit(kind).alias("kind"), n.alias("n"))
        moves = more.select("kept", "last", F.explode(F.array(mark("seq", 0, F.col("n")), mark("ev", 2, -F.col("n")))).alias("m")).select("kept", "last", "m.*", none.alias("seq"), none.alias("ev"))
        sets = F.array(*(F.array(*(F.lit(n) for n in c)) for c in combinations(sorted(logged), size)))
        asks = log.select("seq", "ev", F.col("rel").alias("last"), F.explode(sets).alias("kept")).where(F.array_contains("kept", F.col("last"))).select("kept", "last", F.col("seq").alias("at"), F.lit(1).alias("kind"), F.lit(0).cast("bigint").alias("n"), "seq", "ev")
        counted = running_sum(moves.unionByName(asks), seq_bucket("at"), ["at", "kind"], F.col("n"), "open", by=("kept", "last"))
        ends = counted.where("kind = 1 and open > 0").select("seq", "ev", F.col("last").alias("rel"), "kept", F.col("open").alias("n"))
        sizes.append(of(ends).groupBy(label(F.col("kept")).alias("bound")).agg(F.lit(size).alias("bound_size"), F.sum("n").alias("terms")))
    return reduce(DataFrame.unionByName, sizes)


def term_counts(view: ViewSpec, src: SourceLog, sched: Schedule) -> DataFrame:
    """(bound_size, terms) over all queries, empty terms too."""
    return chain_counts(view, src, sched).groupBy("bound_size").agg(F.sum("terms").cast("bigint").alias("terms"))


def pair_terms(view: ViewSpec, src: SourceLog, sched: Schedule) -> int:
    """How many compensating terms bind two tuples: pairs of updates on different relations of which the first was pending."""
    return int(chain_counts(view, src, sched).where("bound_size = 2").agg(F.sum("terms")).first()[0] or 0)


# ---- block reads ----------------------------------------------------------------------------------------


def _up(x: Column, by: float) -> Column:
    return F.ceil(x / F.lit(float(by))).cast("bigint")


def _sizes(view: ViewSpec, src: SourceLog, k: int) -> DataFrame:
    """(ev, n_<relation>): rows of each relation after each number of updates."""
    spark, rows = src.spark, src.spark.range(0, k + 1).select(F.col("id").alias("ev"))
    for n in view.names:
        per = src.history(view, n).groupBy(F.col(f"_s_{n}").alias("ev")).agg(F.sum(f"_m_{n}").alias("_m"))
        own = spark.range(0, k + 1).select(F.col("id").alias("ev")).join(per, "ev", "left").withColumn("_m", F.coalesce("_m", F.lit(0)))
        rows = rows.join(running_sum(own, seq_bucket("ev"), ["ev"], F.col("_m"), f"n_{n}").select("ev", f"n_{n}"), "ev")
    return rows


def _matches(terms: DataFrame, key: str, src: SourceLog, view: ViewSpec, name: str, column: str, out: str, more: str | None = None) -> DataFrame:
    """`terms` (with a column `_t` that tells them apart) with the number of rows of a relation that a term's key finds as of its `ev`; with `more`, for each value of that column."""
    h = src.history(view, name).select(F.col(column).alias("_k"), F.col(f"_s_{name}").alias("_s"), F.col(f"_m_{name}").alias("_m"), *([F.col(more).alias(f"_{more}")] if more else []))
    by = ["_t"] + ([f"_{more}"] if more else [])
    found = terms.select("_t", "ev", F.col(key).alias("_q")).join(h, (F.col("_q") == F.col("_k")) & (F.col("_s") <= F.col("ev"))).groupBy(*by).agg(F.sum("_m").cast("bigint").alias(out)).where(F.col(out) > 0)
    return found if more else terms.join(found, "_t", "left").withColumn(out, F.coalesce(out, F.lit(0)))


def probes(view: ViewSpec, src: SourceLog, sched: Schedule, K: int = 20) -> DataFrame:
    """(seq, bound, rel, key, blocks, times, scan): what the terms of all queries look up at the source, for a view r1 - r2 - r3 along two equalities.

    The first two relations are clustered on the first equality and the last one on the second, by which r2 has an
    unclustered index: a clustered lookup of m rows reads ceil(m / K) blocks, an unclustered one m. `times`: for how many
    rows of the step before; `scan`: blocks of the whole relation, which a step reads instead where that is less.
    """
    r1, r2, r3 = view.names
    (x1, x2), (y2, y3) = view.joins
    sizes = _sizes(view, src, sched.k)
    out = []

    def terms(*bound: str) -> DataFrame | None:
        t = chains(view, src, sched, frozenset(bound))
        return None if t is None else t.join(sizes, "ev").withColumn("_t", F.struct("seq", "owner", F.monotonically_increasing_id().alias("i")) if len(bound) > 2 else F.struct("seq", "owner"))

    def probe(t: DataFrame, rel: str, key: str, blocks: Column, times: Column = F.lit(1)) -> None:
        out.append(t.select("seq", "owner", "bound", F.lit(rel).alias("rel"), F.col(key).cast("string").alias("key"), blocks.cast("bigint").alias("blocks"), times.cast("bigint").alias("times"), _up(F.col(f"n_{rel.split('.')[0]}"), K).alias("scan")))

    if (t := terms(r1)) is not None:
        probe(_matches(t, x1, src, view, r2, x2, "_m2"), f"{r2}.x", x1, _up(F.col("_m2"), K))
        step = t.join(_matches(t, x1, src, view, r2, x2, "_n", y2), "_t").withColumn("_t", F.struct("_t", f"_{y2}"))
        probe(_matches(step, f"_{y2}", src, view, r3, y3, "_m3"), f"{r3}.y", f"_{y2}", _up(F.col("_m3"), K), F.col("_n"))
    if (t := terms(r2)) is not None:
        probe(_matches(t, x2, src, view, r1, x1, "_m1"), f"{r1}.x", x2, _up(F.col("_m1"), K))
        probe(_matches(t, y2, src, view, r3, y3, "_m3"), f"{r3}.y", y2, _up(F.col("_m3"), K))
    if (t := terms(r3)) is not None:
        probe(_matches(t, y3, src, view, r2, y2, "_m2"), f"{r2}.y", y3, F.col("_m2"))
        step = t.join(_matches(t, y3, src, view, r2, y2, "_n", x2), "_t").withColumn("_t", F.struct("_t", f"_{x2}"))
        probe(_matches(step, f"_{x2}", src, view, r1, x1, "_m1"), f"{r1}.x", f"_{x2}", _up(F.col("_m1"), K), F.col("_n"))
    if (t := terms(r1, r2)) is not None:
        probe(_matches(t, y2, src, view, r3, y3, "_m3"), f"{r3}.y", y2, _up(F.col("_m3"), K))
    if (t := terms(r2, r3)) is not None:
        probe(_matches(t, x2, src, view, r1, x1, "_m1"), f"{r1}.x", x2, _up(F.col("_m1"), K))
    if (t := terms(r1, r3)) is not None:
        probe(_matches(t, x1, src, view, r2, x2, "_m2"), f"{r2}.x", x1, _up(F.col("_m2"), K))
    return reduce(DataFrame.unionByName, out)


def block_reads(view: ViewSpec, src: SourceLog, sched: Schedule, K: int = 20) -> DataFrame:
    """(io_s1, io_s2): block reads of all terms of all queries, in both scenarios, each term with its own matches and sizes as of its evaluation; nothing is shared between terms.

    Scenario 1 looks up by index or scans, step by step, whichever reads less. Scenario 2 has no index and three blocks
    of memory: a term with two free relations reads one of them block by block, beside it the other in pieces of two blocks.
    """
    steps = probes(view, src, sched, K).groupBy("seq", "owner", "bound", "rel").agg(F.least(F.sum(F.col("blocks") * F.col("times")), F.max("scan")).alias("io"))
    one = steps.agg(F.coalesce(F.sum("io"), F.lit(0)).cast("bigint").alias("io_s1"))
    sizes, two = _sizes(view, src, sched.k), None
    for bound in view.subsets():
        free = [n for n in view.names if n not in bound]
        if free and (t := chains(view, src, sched, bound)) is not None:
            cost = _up(F.col(f"n_{free[0]}"), K) * (_up(F.col(f"n_{free[1]}"), 2 * K) if len(free) > 1 else F.lit(1))
            part = t.join(sizes, "ev").select(cost.alias("io"))
            two = part if two is None else two.unionByName(part)
    return one.crossJoin(two.agg(F.coalesce(F.sum("io"), F.lit(0)).cast("bigint").alias("io_s2")))


def shared_probes(view: ViewSpec, src: SourceLog, sched: Schedule, K: int = 20) -> DataFrame:
    """(probe_blocks, shared_blocks): lookups of all terms by index, and with each key of a relation looked up once a query."""
    p = probes(view, src, sched, K)
    once = p.groupBy("seq", "rel", "key").agg(F.max("blocks").alias("blocks"))
    return p.agg(F.coalesce(F.sum(F.col("blocks") * F.col("times")), F.lit(0)).cast("bigint").alias("probe_blocks")).crossJoin(once.agg(F.coalesce(F.sum("blocks"), F.lit(0)).cast("bigint").alias("shared_blocks")))


# ---- what a run cost -------------------------------------------------------------------------------------


def _term_totals(run: Run) -> tuple[int, int]:
    """(terms, local terms) of the queries of a run; local ones need no source."""
    view, src = run.view, run.src
    logged = [n for n in view.names if src.log(view, n) is not None]
    if run.algo in ("basic", "mirror"):
        n = sum(src.log(view, x).count() for x in logged)
        return (n, 0) if run.algo == "basic" else (0, n)
    if run.algo in ("eager", "eager_unbuffered", "lazy", "batched", "patient", "local"):
        rows = chain_counts(view, src, run.sched, run.queried if run.algo == "local" else None).collect()
        own = sum(r.terms for r in rows if r.bound_size == len(view.names))
        return sum(r.terms for r in rows) - own, own
    return run.queried.count() if run.queried is not None else 0, 0


def observed(run: Run, S: int = 4, first_rows: int | None = None) -> DataFrame:
    """(algo, messages, terms, local_terms, rows_moved, bytes_moved, width_bytes, mv_rows, mirror_rows) of a run.

    Rows are those of every remote term, netted within a term and not across terms; a recomputation's are those of all
    its answers. bytes_moved counts S for each, width_bytes the rows' own widths. mirror_rows: what copies at the warehouse hold.
    All answers are evaluated once, for what was sent and for the view at the end; `first_rows`: copies in the first view, if known.
    """
    width = reduce(lambda a, b: a + b, [value_bytes(f"`{c}`", t) for c, t in run.initial.dtypes if c != MULT])
    kept = []
    if run.algo == "local":
        # which updates ask is known from the answers, and read for each size of terms
        run.answers, run.queried = run.answers.persist(), run.queried.persist()
        kept = [run.answers, run.queried]
    terms, own = _term_totals(run)
    copies = maintain.mirror_storage(run).agg(F.sum("copies")).first()[0] if "copies" in run.notes else 0
    held = lambda df: int(df.agg(F.sum(MULT)).first()[0] or 0)
    moved, size, view_rows = 0, 0, None
    if run.answers is not None:
        if run.spans is not None:
            r = span_totals(run, width).first()
        else:
            sent = run.answers.groupBy("seq", "owner", "bound", "remote", *run.view.output).agg(F.sum(MULT).alias("_end")).withColumn("_n", F.when(F.col("remote"), F.abs("_end")).otherwise(0))
            r = sent.agg(F.sum("_n").alias("moved"), F.sum(F.col("_n") * width).alias("size"), F.sum("_end").alias("end")).first()
        moved, size = int(r.moved or 0), int(r.size or 0)
        if run.spans is not None:
            view_rows = int(r.end or 0)
        elif run.adds_up:
            view_rows = (held(run.initial) if first_rows is None else first_rows) + int(r.end or 0)
    if view_rows is None:
        view_rows = held(run.final)
    row = (run.algo, messages(run), terms, own, moved, moved * S, size, view_rows, int(copies or 0))
    for df in kept:
        df.unpersist()
    return run.src.spark.createDataFrame([row], "algo string, messages bigint, terms bigint, local_terms bigint, rows_moved bigint, bytes_moved bigint, width_bytes bigint, mv_rows bigint, mirror_rows bigint")
