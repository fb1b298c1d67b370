"""The experiments on the given tables: views, update rules, and one function for each query."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from signedviews.functions import correctness, cost, signed
from signedviews.functions.cost import CostParams
from signedviews.functions.signed import MULT
from signedviews.operators import aggregates, maintain
from signedviews.plans import examples
from signedviews.plans.model import Relation, ViewSpec, ViewSum
from signedviews.sources import schedule, updates
from signedviews.sources.ordering import numbered, running_sums, seq_bucket
from signedviews.sources.source_log import SourceLog
from signedviews.sources.tables import load
from signedviews.sources.updates import Rule

CUSTOMER = Relation("customer", ("c_custkey", "c_acctbal"), key=("c_custkey",))
ORDERS = Relation("orders", ("o_orderkey", "o_custkey"), key=("o_orderkey",))
LINEITEM = Relation("lineitem", ("l_orderkey", "l_quantity"))
LINE_TIES = ("l_linenumber", "l_partkey", "l_suppkey", "round(l_quantity * 100)", "round(l_extendedprice * 100)")
RULES = {
    "customer": Rule("c_custkey"),
    "orders": Rule("o_orderkey"),
    "lineitem": Rule("l_orderkey", (7,), (11,), (17,), LINE_TIES),
    "supplier": Rule("s_suppkey"),
    "part": Rule("p_partkey"),
    "documents": Rule("doc_id"),
    "labels": Rule("doc_id", (7,), (11,), (17,)),
    "embeddings": Rule("vec_id"),
    "events": Rule("event_id", ties=("user_id",)),
    "conversations": Rule("conv_id", ties=("turn",)),
    "pages": Rule("page_id"),
}
#: New customers come before their orders, so that no order ever lacks its customer.
PARENTS = {"customer": Rule("c_custkey", (3,), (), ()), "orders": Rule("o_custkey", (3,), (), (), ("o_orderkey",))}
VIEWS = {
    "chain3": ViewSpec("chain3", (CUSTOMER, ORDERS, LINEITEM), (("c_custkey", "o_custkey"), ("o_orderkey", "l_orderkey")), (("w", "c_acctbal"), ("z", "l_quantity")), "c_acctbal > l_quantity * 175"),
    "cust_orders": ViewSpec("cust_orders", (Relation("customer", ("c_custkey",), key=("c_custkey",)), Relation("orders", ("o_orderkey", "o_custkey", "o_totalprice"), key=("o_orderkey",))), (("c_custkey", "o_custkey"),), (("c_custkey", "c_custkey"), ("o_orderkey", "o_orderkey"), ("o_totalprice", "o_totalprice"))),
    "docs_labels": ViewSpec("docs_labels", (Relation("documents", ("doc_id", "lang"), key=("doc_id",)), Relation("labels", ("label_id", "quality"), key=("label_id",), rename=(("label_id", "doc_id"),))), (("doc_id", "label_id"),), (("doc_id", "doc_id"), ("lang", "lang"), ("quality", "quality"))),
    "nation_customer": ViewSpec("nation_customer", (Relation("nation", ("n_nationkey",), key=("n_nationkey",)), Relation("customer", ("c_custkey", "c_nationkey"), key=("c_custkey",))), (("n_nationkey", "c_nationkey"),), (("n_nationkey", "n_nationkey"), ("c_custkey", "c_custkey"))),
    "supp_line": ViewSpec("supp_line", (Relation("supplier", ("s_suppkey",), key=("s_suppkey",)), Relation("lineitem", ("l_suppkey", "l_quantity"))), (("s_suppkey", "l_suppkey"),), (("s_suppkey", "s_suppkey"), ("l_quantity", "l_quantity"))),
    "part_line": ViewSpec("part_line", (Relation("part", ("p_partkey", "p_size"), key=("p_partkey",), where="p_size < 25"), Relation("lineitem", ("l_partkey", "l_suppkey", "l_quantity")), Relation("supplier", ("s_suppkey",), key=("s_suppkey",))), (("p_partkey", "l_partkey"), ("l_suppkey", "s_suppkey")), (("p_partkey", "p_partkey"), ("s_suppkey", "s_suppkey"), ("l_quantity", "l_quantity"))),
    "chain4": ViewSpec("chain4", (Relation("region", ("r_regionkey", "r_name")), Relation("nation", ("n_nationkey", "n_regionkey")), Relation("customer", ("c_custkey", "c_nationkey")), Relation("orders", ("o_custkey", "o_orderstatus"))), (("r_regionkey", "n_regionkey"), ("n_nationkey", "c_nationkey"), ("c_custkey", "o_custkey")), (("r_name", "r_name"), ("n_nationkey", "n_nationkey"), ("o_orderstatus", "o_orderstatus"))),
    "chain5": ViewSpec("chain5", (Relation("region", ("r_regionkey", "r_name")), Relation("nation", ("n_nationkey", "n_regionkey")), Relation("customer", ("c_custkey", "c_nationkey")), Relation("orders", ("o_orderkey", "o_custkey")), Relation("lineitem", ("l_orderkey", "l_quantity"))), (("r_regionkey", "n_regionkey"), ("n_nationkey", "c_nationkey"), ("c_custkey", "o_custkey"), ("o_orderkey", "l_orderkey")), (("r_name", "r_name"), ("l_quantity", "l_quantity"))),
    "dialog": ViewSpec("dialog", (Relation("turn_a", ("conv_a", "turn_a", "role_a"), table="conversations", rename=(("conv_a", "conv_id"), ("turn_a", "turn"), ("role_a", "role"))), Relation("turn_b", ("conv_b", "before_b", "role_b"), table="conversations", rename=(("conv_b", "conv_id"), ("before_b", "before"), ("role_b", "role")))), (("conv_a", "conv_b"), ("turn_a", "before_b")), (("conv_id", "conv_a"), ("turn", "turn_a"), ("role_a", "role_a"), ("role_b", "role_b"))),
    "vec_docs": ViewSpec("vec_docs", (Relation("embeddings", ("vec_id", "embedding", "label")), Relation("documents", ("doc_id", "lang"))), (("vec_id", "doc_id"),), (("label", "label"), ("lang", "lang"), ("dims", "cast(size(embedding) as bigint)"))),
    "pages_docs": ViewSpec("pages_docs", (Relation("pages", ("page_id", "url")), Relation("documents", ("doc_id", "lang"))), (("page_id", "doc_id"),), (("host", "parse_url(url, 'HOST')"), ("lang", "lang"))),
    "status": ViewSpec("status", (Relation("orders", ("o_orderkey", "o_orderstatus", "o_orderpriority"), where="o_orderstatus <> 'F'"),), (), (("o_orderstatus", "o_orderstatus"), ("o_orderpriority", "o_orderpriority"))),
    "balances": ViewSpec("balances", (Relation("customer", ("c_custkey", "c_acctbal"), key=("c_custkey",)), Relation("orders", ("o_orderkey", "o_custkey"))), (("c_custkey", "o_custkey"),), (("c_acctbal", "c_acctbal"), ("o_orderkey", "o_orderkey"))),
    "events_props": ViewSpec("events_props", (Relation("events", ("user_id", "props")), Relation("customer", ("c_custkey", "c_nationkey"))), (("user_id", "c_custkey"),), (("user_id", "user_id"), ("k", "cast(get_json_object(props, '$.k') as bigint)"))),
}


def source(spark: SparkSession, folder: str, view: ViewSpec, rules: dict[str, Rule] | None = None, limit: int | None = None, only: str | None = None) -> SourceLog:
    """The view's relations with the logs that the rules derive; `only`: insert or delete updates alone."""
    rules = rules if rules is not None else {r.name: RULES.get(r.stored) for r in view.relations if r.stored not in ("region", "nation")}
    if only:
        none: tuple[int, ...] = ()
        rules = {n: Rule(r.id, r.insert if only == "insert" else none, r.delete if only == "delete" else none, none, r.ties, r.modulus) for n, r in rules.items() if r}
    stored = {r.name: load(spark, folder, r.stored) for r in view.relations}
    logs = updates.derive([(r, stored[r.name], rules.get(r.name)) for r in view.relations], limit)
    base = {r.name: r.shaped(updates.base_of(stored[r.name], rules.get(r.name))) for r in view.relations}
    return SourceLog(base, logs).cached()


def at(spark: SparkSession, src: SourceLog, name: str) -> schedule.Schedule:
    """best, worst, lag<d> or batch<g>."""
    k = src.k
    if name.startswith("lag"):
        return schedule.lagged(spark, k, int(name[3:]))
    if name.startswith("batch"):
        return schedule.batched(spark, k, int(name[5:]))
    return getattr(schedule, name)(spark, k)


Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}


def query(f: Query) -> Query:
    QUERIES[f.__name__] = f
    return f


def final(name: str, view: str, when: str, method=maintain.eager, **options) -> None:
    def run(spark: SparkSession, folder: str) -> DataFrame:
        src = source(spark, folder, VIEWS[view])
        return method(VIEWS[view], src, at(spark, src, when), **options).final

    run.__name__ = name
    QUERIES[name] = run


final("chain3_eager_worst", "chain3", "worst")
final("chain3_eager_best", "chain3", "best")
final("chain3_eager_lag8", "chain3", "lag8")
final("chain3_eager_batch16", "chain3", "batch16")
final("chain3_eager_factored", "chain3", "worst", factored=True)
final("chain3_eager_split_signs", "chain3", "lag8", signed_source=False)
final("chain3_eager_local_terms_off", "chain3", "lag8", local_bound_terms=False)
final("chain3_eager_unbuffered", "chain3", "lag8", buffer=False)
final("chain3_lazy_worst", "chain3", "worst", maintain.lazy)
final("chain3_mirror", "chain3", "worst", maintain.mirror)
final("chain3_recompute_s10", "chain3", "worst", maintain.recompute, s=10)
final("cust_orders_recompute_s100", "cust_orders", "batch100", maintain.recompute, s=100)
final("nation_customer_recompute_s1", "nation_customer", "best", maintain.recompute, s=1)
final("chain3_eager_patient", "chain3", "lag8", maintain.patient, patience=50)
final("status_local", "status", "worst", maintain.local)
final("pages_hosts_eager", "pages_docs", "lag8")
final("chain3_basic_worst", "chain3", "worst", maintain.basic)
final("chain4_eager", "chain4", "worst")
final("chain5_eager", "chain5", "batch32", factored=False)
final("supp_line_mixed", "supp_line", "worst")
final("vec_docs_eager", "vec_docs", "lag8")
final("local_part_line", "part_line", "lag8", maintain.local)


@query
def chain3_eager_sliced(spark: SparkSession, folder: str) -> DataFrame:
    """The same final view, with the terms evaluated on the affected slices of the bases."""
    from signedviews.sources.source_log import affected

    view = VIEWS["chain3"]
    src = source(spark, folder, view)
    run = maintain.eager(view, affected(view, src), at(spark, src, "worst"))
    return signed.add(maintain.initial_view(view, src), run.answers.select(*view.output, MULT))


@query
def chain3_basic_anomaly(spark: SparkSession, folder: str) -> DataFrame:
    view = VIEWS["chain3"]
    src = source(spark, folder, view)
    sched = at(spark, src, "worst")
    return correctness.anomaly(maintain.basic(view, src, sched).final, maintain.mirror(view, src).final)


@query
def chain3_eager_installs(spark: SparkSession, folder: str) -> DataFrame:
    """(epoch, view_rows, copies): the view's size after each installation, 16 updates at a time."""
    view = VIEWS["chain3"]
    src = source(spark, folder, view)
    run = maintain.eager(view, src, at(spark, src, "batch16"))
    rows = run.initial.withColumn("step", F.lit(0).cast("bigint")).unionByName(run.steps)
    w = Window.partitionBy(*view.output).orderBy("step")
    rows = rows.withColumn("_now", F.sum(MULT).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    rows = rows.withColumn("_rows", F.when(F.col("_now") != 0, 1).otherwise(0) - F.coalesce(F.lag(F.when(F.col("_now") != 0, 1).otherwise(0)).over(w), F.lit(0)))
    per = rows.groupBy("step").agg(F.sum("_rows").alias("r"), F.sum(MULT).alias("c"))
    marks = run.installs.select("step", F.lit(0).cast("bigint").alias("r"), F.lit(0).cast("bigint").alias("c"), F.col("reflected").alias("epoch"))
    total = per.withColumn("epoch", F.lit(None).cast("bigint")).unionByName(marks).groupBy("step").agg(F.sum("r").alias("r"), F.sum("c").alias("c"), F.max("epoch").alias("epoch"))
    # read twice below: a row for each step, for which all terms are evaluated
    total = total.persist()
    upto = running_sums(total, maintain.step_bucket("step", src.k), ["step"], {"view_rows": F.col("r"), "copies": F.col("c")})
    return upto.where("epoch is not null").select("epoch", "view_rows", "copies")


@query
def chain3_source_states(spark: SparkSession, folder: str) -> DataFrame:
    """(s, copies): the true view's tuples after s updates, for multiples of 16, from the owners' changes."""
    view = VIEWS["chain3"]
    src = source(spark, folder, view)
    run = maintain.lazy(view, src, at(spark, src, "lag8"))
    # an owner's change has as many tuples as its answers add up to, so these need no rows of the view beside them
    changes = run.answers.groupBy("owner").agg(F.sum(MULT).alias("c"))
    zero = run.initial.agg(F.sum(MULT).alias("c")).select(F.lit(0).cast("bigint").alias("owner"), F.coalesce("c", F.lit(0)).alias("c"))
    marks = run.sched.table().select(F.col("seq").alias("owner"), F.lit(0).cast("bigint").alias("c"))
    # read twice below: a row for each update, for which all terms are evaluated
    rows = changes.unionByName(zero).unionByName(marks).groupBy("owner").agg(F.sum("c").alias("c")).persist()
    return running_sums(rows, seq_bucket("owner"), ["owner"], {"copies": F.col("c")}).where("owner % 16 = 0").select(F.col("owner").alias("s"), "copies")


@query
def eager_terms_by_size(spark: SparkSession, folder: str) -> DataFrame:
    """(bound_size, terms): the terms of all queries by the number of tuples they bind, counted by running sums."""
    view = VIEWS["chain3"]
    src = source(spark, folder, view)
    return cost.term_counts(view, src, at(spark, src, "lag8"))


@query
def eager_pair_terms(spark: SparkSession, folder: str) -> DataFrame:
    """Compensating terms with two bound tuples over the whole log, counted by running counts instead of a join."""
    view = VIEWS["chain3"]
    src = source(spark, folder, view)
    return spark.createDataFrame([(cost.pair_terms(view, src, at(spark, src, "lag8")),)], "pairs bigint")


@query
def eager_answer_rows(spark: SparkSession, folder: str) -> DataFrame:
    """(seq, bound, rows): derivations in each term's answer before anything is netted, deletes among them."""
    view = VIEWS["chain3"]
    src = source(spark, folder, view)
    run = maintain.eager(view, src, at(spark, src, "worst"))
    return run.answers.groupBy("seq", "bound").agg(F.count("*").cast("bigint").alias("rows"))


@query
def pending_depth(spark: SparkSession, folder: str) -> DataFrame:
    src = source(spark, folder, VIEWS["chain3"])
    return schedule.pending(at(spark, src, "lag8"))


@query
def pending_sets(spark: SparkSession, folder: str) -> DataFrame:
    """(seq, at, open): the queries pending when an update is heard and after its answer, as lists of numbers."""
    src = source(spark, folder, VIEWS["chain3"])
    return schedule.pending_sets(at(spark, src, "lag8")).select("seq", "at", F.array_join("open", ",").alias("open"))


@query
def event_trace(spark: SparkSession, folder: str) -> DataFrame:
    src = source(spark, folder, VIEWS["chain3"])
    return schedule.event_trace(at(spark, src, "lag8"))


@query
def starved_updates(spark: SparkSession, folder: str) -> DataFrame:
    """(seq, since): updates more than 50 after the last installation under a constant lag."""
    from signedviews.streaming.maintenance import starving

    src = source(spark, folder, VIEWS["chain3"])
    return starving(at(spark, src, "lag8"), 50)


@query
def levels(spark: SparkSession, folder: str) -> DataFrame:
    return examples.level_table(spark)


@query
def example_suite(spark: SparkSession, folder: str) -> DataFrame:
    """The worked examples on keys of a customer and its orders."""
    return examples.suite(spark, examples.keys_of(load(spark, folder, "orders")))


@query
def staleness_by_algo(spark: SparkSession, folder: str) -> DataFrame:
    """(algo, most): the most updates that were heard but not shown; answers come eight updates late, a recomputation every 50."""
    view = VIEWS["supp_line"]
    src = source(spark, folder, view)
    sched = at(spark, src, "lag8")
    runs = [maintain.eager(view, src, sched), maintain.patient(view, src, sched, 50), maintain.lazy(view, src, sched), maintain.local(view, src, sched), maintain.mirror(view, src, sched), maintain.recompute(view, src, schedule.best(spark, src.k), 50)]
    return reduce(DataFrame.unionByName, [correctness.staleness(r).agg(F.max("unreflected").cast("bigint").alias("most")).select(F.lit(r.algo).alias("algo"), "most") for r in runs])


@query
def observed_costs(spark: SparkSession, folder: str) -> DataFrame:
    """(algo, messages, terms, local_terms, rows_moved, bytes_moved, mv_rows, mirror_rows): what each method asked, was sent and keeps; all updates come before the first answer."""
    view = VIEWS["chain3"]
    src = source(spark, folder, view)
    sched = at(spark, src, "worst")
    runs = [maintain.basic(view, src, sched), maintain.eager(view, src, sched), maintain.local(view, src, sched), maintain.mirror(view, src, sched), maintain.recompute(view, src, sched, max(1, src.k // 4))]
    # one method after the other, so that the driver holds one method's plan at a time; the mirror's first view is of its own copies
    first = int(runs[0].initial.agg(F.sum(MULT)).first()[0] or 0)
    return reduce(DataFrame.unionByName, [cost.observed(r, first_rows=None if "copies" in r.notes else first) for r in runs]).drop("width_bytes")


@query
def mirror_storage(spark: SparkSession, folder: str) -> DataFrame:
    """(relation, copies, bytes) that a mirror of the view's columns holds after the last update."""
    view = VIEWS["cust_orders"]
    src = source(spark, folder, view)
    return maintain.mirror_storage(maintain.mirror(view, src))


#: Numbers of updates, from the three of the smallest case on, going up.
FEW = (3, 300)


def turns(spark: SparkSession, folder: str, view: ViewSpec, ks: tuple[int, ...], only: str | None) -> list[SourceLog]:
    """The view's source with the first k updates, which take turns over the relations, for each k; so few that they are literal rows of the plan. The log is derived once."""
    src = source(spark, folder, view, only=only)
    logs = updates.round_robin(src.updates, max(ks))
    few = {n: (df.schema, df.collect()) for n, df in logs.items()}
    src.release()
    return [SourceLog(src.base, {n: spark.createDataFrame([r for r in rows if r.seq <= k], schema) for n, (schema, rows) in few.items()}) for k in ks]


def _digest(run, **more) -> DataFrame:
    """One row of counts; the answers are computed once."""
    if run.spans is not None:
        r = cost.span_totals(run).first()
        moved, size = r.moved or 0, (r.end_rows, r.end or 0)
    else:
        answers = run.answers.persist() if run.answers is not None else None
        moved = cost.shipped(run).agg(F.coalesce(F.sum("rows"), F.lit(0))).first()[0] if answers is not None else 0
        size = run.final.agg(F.count("*"), F.coalesce(F.sum(MULT), F.lit(0))).first()
        if answers is not None:
            answers.unpersist()
    row = {**more, "messages": cost.messages(run), "rows_moved": int(moved), "view_rows": int(size[0]), "copies": int(size[1])}
    return run.src.spark.createDataFrame([tuple(row.values())], ", ".join(f"{n} {'string' if isinstance(v, str) else 'bigint'}" for n, v in row.items()))


def _k_updates(name: str, view: str, method, shared=None, **options) -> None:
    """`shared`: what the method takes as `known` for all k, found once from the longest log."""

    def run(spark: SparkSession, folder: str) -> DataFrame:
        """(kind, k, messages, rows_moved, view_rows, copies): k updates, of inserts and of both kinds, all before the first answer."""
        parts = []
        for kind, only in (("inserts", "insert"), ("mixed", None)):
            sources = turns(spark, folder, VIEWS[view], FEW, only)
            known = {"known": shared(VIEWS[view], sources[-1]).persist()} if shared else {}
            parts += [_digest(method(VIEWS[view], src, at(spark, src, "worst"), **known, **options), kind=kind, k=k) for k, src in zip(FEW, sources, strict=True)]
            for df in known.values():
                df.unpersist()
        return reduce(DataFrame.unionByName, parts)

    run.__name__ = name
    QUERIES[name] = run


_k_updates("chain3_k_updates_basic", "chain3", maintain.basic)
_k_updates("chain3_k_updates_eager", "chain3", maintain.eager)
_k_updates("chain3_k_updates_lazy", "chain3", maintain.lazy)
_k_updates("chain3_k_updates_local", "chain3", maintain.local)
_k_updates("chain3_k_updates_recompute", "chain3", maintain.recompute, maintain.update_changes, s=10)
_k_updates("cust_orders_k_updates_keyed", "cust_orders", maintain.keyed)


@query
def chain3_three_updates(spark: SparkSession, folder: str) -> DataFrame:
    """(method, messages, rows_moved, view_rows, copies): one insert for each relation, by the compensating method without and with overlap, and recomputed once and each time."""
    view = VIEWS["chain3"]
    (src,) = turns(spark, folder, view, (3,), "insert")
    best, worst = at(spark, src, "best"), at(spark, src, "worst")
    runs = {"eager_best": maintain.eager(view, src, best), "eager_worst": maintain.eager(view, src, worst), "recompute_best": maintain.recompute(view, src, worst, 3), "recompute_worst": maintain.recompute(view, src, best, 1)}
    return reduce(DataFrame.unionByName, [_digest(r, method=n) for n, r in runs.items()])


@query
def foreign_keys_hold(spark: SparkSession, folder: str) -> DataFrame:
    """(reference, holds): the references that the parent-insert rule may rely on."""
    from signedviews.sources.tables import check_fk

    pairs = [("lineitem", "l_orderkey", "orders", "o_orderkey"), ("orders", "o_custkey", "customer", "c_custkey"), ("events", "user_id", "customer", "c_custkey"), ("labels", "doc_id", "documents", "doc_id")]
    rows = [(f"{c}.{a}", check_fk(load(spark, folder, c).select(F.col(a).alias("_a")), "_a", load(spark, folder, p), b)) for c, a, p, b in pairs]
    return spark.createDataFrame(rows, "reference string, holds boolean")


@query
def messages_by_algo(spark: SparkSession, folder: str) -> DataFrame:
    """(algo, s, messages) on one log; s is the recomputation's period."""
    view = VIEWS["cust_orders"]
    src = source(spark, folder, view)
    sched = at(spark, src, "lag8")
    rows = [(r.algo, 0, cost.messages(r)) for r in (maintain.basic(view, src, sched), maintain.eager(view, src, sched), maintain.lazy(view, src, sched), maintain.mirror(view, src, sched), maintain.keyed(view, src, sched), maintain.local(view, src, sched))]
    rows += [("recompute", s, 2 * maintain.recompute_points(sched, s).count()) for s in (1, 10, 100)]
    return spark.createDataFrame(rows, "algo string, s bigint, messages bigint")


def _keyed(name: str, view: str, when: str) -> None:
    def run(spark: SparkSession, folder: str) -> DataFrame:
        src = source(spark, folder, VIEWS[view])
        return maintain.keyed(VIEWS[view], src, at(spark, src, when)).final.drop(MULT)

    run.__name__ = name
    QUERIES[name] = run


_keyed("keyed_cust_orders_worst", "cust_orders", "worst")
_keyed("keyed_cust_orders_lag8", "cust_orders", "lag8")
_keyed("keyed_docs_labels", "docs_labels", "lag8")
_keyed("keyed_nation_customer", "nation_customer", "worst")


@query
def keyed_cust_orders_not_waiting(spark: SparkSession, folder: str) -> DataFrame:
    """The working copy shown after each event: through states that never were, to the same end."""
    view = VIEWS["cust_orders"]
    src = source(spark, folder, view)
    return maintain.keyed(view, src, at(spark, src, "lag8"), wait=False).final.drop(MULT)


@query
def local_parent_inserts(spark: SparkSession, folder: str) -> DataFrame:
    """New customers, whom no order refers to yet, are handled without a query; checked before the rule is used."""
    view = VIEWS["balances"]
    src = source(spark, folder, view, rules=PARENTS)
    parents = {"customer": "c_custkey"} if updates.check_parent(view, src, "customer", "c_custkey", "orders", "o_custkey") else {}
    return maintain.local(view, src, at(spark, src, "lag8"), rules=(maintain.PARENT_INSERT,), parents=parents).final


@query
def cust_supp_balance_band(spark: SparkSession, folder: str) -> DataFrame:
    """(c_custkey, s_suppkey): balances that differ by at most one, by a join over cells."""
    from signedviews.functions.joins import band_join

    pairs = band_join(load(spark, folder, "customer").select("c_custkey", "c_acctbal"), load(spark, folder, "supplier").select("s_suppkey", "s_acctbal"), "c_acctbal", "s_acctbal", 1.0)
    return pairs.select("c_custkey", "s_suppkey")


@query
def keyed_unguarded_extra(spark: SparkSession, folder: str) -> DataFrame:
    """What the printed form of the keyed method keeps for good and should not: rows inserted and deleted while their query is pending."""
    view = VIEWS["cust_orders"]
    src = source(spark, folder, view)
    sched = at(spark, src, "worst")
    extra = signed.subtract(maintain.keyed(view, src, sched, guard=False).final, maintain.mirror(view, src).final)
    return extra.where("mult > 0").drop(MULT)


@query
def key_delete_only(spark: SparkSession, folder: str) -> DataFrame:
    view = VIEWS["cust_orders"]
    src = source(spark, folder, view, only="delete")
    gone = src.updates["customer"].where("sgn < 0").select("c_custkey")
    return maintain.key_delete(maintain.initial_view(view, src), view, "customer", gone).drop(MULT)


@query
def local_rule_counts(spark: SparkSession, folder: str) -> DataFrame:
    src = source(spark, folder, VIEWS["part_line"])
    return maintain.classify(VIEWS["part_line"], src).groupBy(F.coalesce("rule", F.lit("ask")).alias("rule")).agg(F.count("*").cast("bigint").alias("updates"))


@query
def supp_line_deletes(spark: SparkSession, folder: str) -> DataFrame:
    view = VIEWS["supp_line"]
    src = source(spark, folder, view, only="delete")
    return maintain.eager(view, src, at(spark, src, "worst")).final


@query
def dialog_pairs_eager(spark: SparkSession, folder: str) -> DataFrame:
    """A view with one table twice: each turn with the next one of its conversation. An update is handled once for each use."""
    view = VIEWS["dialog"]
    turns = load(spark, folder, "conversations").select("conv_id", "turn", "role", (F.col("turn") - 1).alias("before"))
    whole = Relation("conversations", ("conv_id", "turn", "role", "before"))
    log = updates.derive([(whole, turns, RULES["conversations"])])["conversations"]
    base = updates.base_of(turns, RULES["conversations"])
    logs = updates.expand_occurrences(log, list(view.relations), ["conversations"])
    src = SourceLog({r.name: r.shaped(base) for r in view.relations}, logs).cached()
    k = src.k
    return maintain.eager(view, src, schedule.batched(spark, k, 16)).final


@query
def events_props_eager(spark: SparkSession, folder: str) -> DataFrame:
    view = VIEWS["events_props"]
    src = source(spark, folder, view)
    return maintain.eager(view, src, at(spark, src, "batch64")).final


def event_log(spark: SparkSession, folder: str) -> DataFrame:
    """Sign-ups and errors as inserts and deletes in the order of their clock."""
    e = load(spark, folder, "events").where("event_type in ('signup', 'error')")
    return numbered(e, F.date_trunc("hour", "ts"), ["ts", "event_id"]).withColumn("sgn", F.when(F.col("event_type") == "signup", 1).otherwise(-1))


@query
def events_clocked_schedule(spark: SparkSession, folder: str) -> DataFrame:
    return schedule.clocked(event_log(spark, folder), "cast(round(value * 60) as bigint)").table()


@query
def monitor_update_rate(spark: SparkSession, folder: str) -> DataFrame:
    from signedviews.streaming.maintenance import update_rate

    rate = update_rate(event_log(spark, folder).withColumn("rel", F.col("event_type")), "1 hour")
    return rate.select(F.col("window_start").cast("timestamp_ntz").alias("window_start"), "rel", "updates")


@query
def snapshot_diff_log(spark: SparkSession, folder: str) -> DataFrame:
    """(op, o_orderkey): the log that two dumps of a table give."""
    orders = load(spark, folder, "orders").select("o_orderkey", "o_totalprice")
    rule = RULES["orders"]
    old, new = updates.base_of(orders, rule), orders.where(~F.expr(rule.classes()).isin(*rule.delete, *rule.both))
    return updates.from_snapshots(old, new).select(F.when(F.col("sgn") > 0, "insert").otherwise("delete").alias("op"), "o_orderkey")


@query
def agg_view_eager(spark: SparkSession, folder: str) -> DataFrame:
    """(c_custkey, n_lines, cents): totals of a view over three tables, kept from its changes alone."""
    price = ViewSpec("lines", (Relation("customer", ("c_custkey",)), ORDERS, Relation("lineitem", ("l_orderkey", "l_extendedprice"))), (("c_custkey", "o_custkey"), ("o_orderkey", "l_orderkey")), (("c_custkey", "c_custkey"), ("cents", "cast(round(l_extendedprice * 100) as bigint)")))
    src = source(spark, folder, price)
    run = maintain.eager(price, src, at(spark, src, "batch64"))
    sums = {"cents": F.col("cents")}
    before = aggregates.totals(run.initial, ["c_custkey"], sums)
    out = aggregates.maintain_totals(before, run.answers.select(*price.output, MULT), ["c_custkey"], sums)
    return out.select("c_custkey", F.col("n").alias("n_lines"), F.col("cents").cast("bigint").alias("cents"))


@query
def extremes_view_eager(spark: SparkSession, folder: str) -> DataFrame:
    """(s_suppkey, least, most): minima and maxima, with touched groups read again."""
    view = VIEWS["supp_line"]
    src = source(spark, folder, view)
    run = maintain.eager(view, src, at(spark, src, "worst"))
    before = run.initial.groupBy("s_suppkey").agg(F.min("l_quantity").alias("least"), F.max("l_quantity").alias("most"))
    return aggregates.maintain_extremes(before, run.final, run.steps, ["s_suppkey"], "l_quantity")


def _halves() -> tuple[ViewSpec, ViewSpec]:
    one = lambda name, where: ViewSpec(name, (Relation("customer", ("c_custkey", "c_nationkey"), where=where), Relation("orders", ("o_custkey", "o_orderstatus"))), (("c_custkey", "o_custkey"),), (("c_nationkey", "c_nationkey"), ("o_orderstatus", "o_orderstatus")))
    return one("low", "c_nationkey < 15"), one("high", "c_nationkey >= 10")


@query
def union_view_eager(spark: SparkSession, folder: str) -> DataFrame:
    low, high = _halves()
    src = source(spark, folder, low)
    return maintain.maintain_sum(ViewSum("both", ((1, low), (1, high))), src, at(spark, src, "lag8"))


@query
def diff_view_eager(spark: SparkSession, folder: str) -> DataFrame:
    low, high = _halves()
    src = source(spark, folder, low)
    return maintain.maintain_sum(ViewSum("rest", ((1, low), (-1, high))), src, at(spark, src, "lag8"))


@query
def sql_view_eager(spark: SparkSession, folder: str) -> DataFrame:
    """A view given as text."""
    from signedviews.plans.sqlfront import parse_view

    tables = {n: load(spark, folder, n) for n in ("customer", "orders")}
    view = parse_view("open_orders", "SELECT c_nationkey, o_orderstatus AS status FROM customer, orders WHERE c_custkey = o_custkey AND c_acctbal BETWEEN 0 AND 5000 AND o_orderstatus <> 'F'", tables)
    src = source(spark, folder, view)
    return maintain.eager(view, src, at(spark, src, "lag8")).final


@query
def many_views_eager(spark: SparkSession, folder: str) -> DataFrame:
    """(view, view_rows, copies) of two views kept over one source."""
    low, high = _halves()
    src = source(spark, folder, low)
    runs = maintain.many([low, high], src, at(spark, src, "lag8"))
    return reduce(DataFrame.unionByName, [r.final.agg(F.count("*").alias("view_rows"), F.sum(MULT).cast("bigint").alias("copies")).select(F.lit(n).alias("view"), "view_rows", "copies") for n, r in runs.items()])


# ---- figures -------------------------------------------------------------------------------------------



def measured(spark: SparkSession, folder: str) -> CostParams:
    """The closed forms' parameters where the given tables have them: C orders, and J lines for an order, rounded."""
    orders = load(spark, folder, "orders").agg(F.count("o_orderkey")).first()[0]
    lines = load(spark, folder, "lineitem").agg(F.count("l_orderkey")).first()[0]
    return CostParams(C=max(1, orders), J=max(1, (2 * lines + orders) // (2 * max(1, orders))))


FIGURES = {
    "fig_bytes_vs_cardinality": ("C", 1, 100, ["bytes_recompute_best", "bytes_recompute_worst_3", "bytes_eager_best_3", "bytes_eager_worst_3"]),
    "fig_bytes_vs_updates": ("k", 1, 120, ["bytes_recompute_best", "bytes_recompute_worst", "bytes_eager_best", "bytes_eager_worst"]),
    "fig_io_vs_updates_s1": ("k", 1, 11, ["io1_recompute_best", "io1_recompute_worst", "io1_eager_best", "io1_eager_worst"]),
    "fig_io_vs_updates_s2": ("k", 1, 11, ["io2_recompute_best", "io2_recompute_worst", "io2_eager_best", "io2_eager_worst"]),
    "fig_bytes_vs_join_factor": ("J", 1, 10, ["bytes_recompute_best", "bytes_recompute_worst_3", "bytes_eager_best_3", "bytes_eager_worst_3"]),
}
for _name, (_over, _first, _last, _measures) in FIGURES.items():

    def _figure(spark: SparkSession, folder: str, over=_over, first=_first, last=_last, measures=_measures) -> DataFrame:
        return cost.sweep(spark, over, first, last, measures, measured(spark, folder))

    _figure.__name__ = _name
    QUERIES[_name] = _figure


@query
def fig_messages_vs_period(spark: SparkSession, folder: str) -> DataFrame:
    """(x, messages of both methods): a recomputation after every x of the log's updates."""
    src = source(spark, folder, VIEWS["cust_orders"])
    k = src.k
    src.release()
    return cost.sweep(spark, "s", 1, 30, ["messages_recompute", "messages_eager"], CostParams(k=k))


@query
def fig_messages_by_method(spark: SparkSession, folder: str) -> DataFrame:
    """(k, recompute_once, recompute_each, eager, mirror): one row for each number of updates that the log goes through, methods as columns."""
    k = reduce(DataFrame.unionByName, [u.select(F.col("seq").alias("k")) for u in source(spark, folder, VIEWS["cust_orders"]).updates.values()])
    long = k.select("k", F.explode(F.map_from_arrays(F.array(*map(F.lit, METHODS)), F.array(F.lit(2).cast("bigint"), 2 * F.col("k"), 2 * F.col("k"), F.lit(0).cast("bigint")))).alias("method", "messages"))
    return long.groupBy("k").pivot("method", list(METHODS)).agg(F.sum("messages"))


METHODS = ("recompute_once", "recompute_each", "eager", "mirror")


@query
def crossovers_in_cardinality(spark: SparkSession, folder: str) -> DataFrame:
    p = measured(spark, folder)
    # with an index the curves cross at J + 2 blocks
    return cost.crossovers_in_cardinality(spark, p, max(500, 20 * (int(p.J) + 3)))


@query
def crossovers(spark: SparkSession, folder: str) -> DataFrame:
    p = measured(spark, folder)
    # a relation's rows are moved by as many updates at most
    return cost.crossovers(spark, p, max(500, int(p.C)))


# ---- the exact synthetic chain -------------------------------------------------------------------------

SYNTHETIC = ViewSpec("synthetic", (Relation("s1", ("w", "x")), Relation("s2", ("x2", "y")), Relation("s3", ("y3", "z"))), (("x", "x2"), ("y", "y3")), (("w", "w"), ("z", "z")), "w > z")


def synthetic(spark: SparkSession, folder: str, k: int, C: int = 100, J: int = 4) -> SourceLog:
    """C rows in each relation, exactly J for each join value, selectivity exactly one half; k inserts, one relation after another, that all share one pair of join values."""
    ids = load(spark, folder, "orders").where(F.col("o_orderkey") < C).select(F.col("o_orderkey").alias("i"))
    groups = C // J
    base = {
        "s1": ids.select(F.col("i").alias("w"), F.expr(f"i div {J}").alias("x")),
        "s2": ids.select(F.expr(f"i div {J}").alias("x2"), F.expr(f"i % {groups}").alias("y")),
        "s3": ids.select(F.expr(f"i % {groups}").alias("y3"), F.expr(f"if((i div {groups}) % 2 = 0, -1, 1000000)").cast("bigint").alias("z")),
    }
    seq = spark.range(1, k + 1).select(F.col("id").alias("seq"), F.lit(1).alias("sgn"))
    mine = lambda r: seq.where((F.col("seq") - 1) % 3 == r)
    logs = {
        "s1": mine(0).select("seq", "sgn", (F.col("seq") + C).alias("w"), F.lit(0).cast("bigint").alias("x")),
        "s2": mine(1).select("seq", "sgn", F.lit(0).cast("bigint").alias("x2"), F.lit(0).cast("bigint").alias("y")),
        "s3": mine(2).select("seq", "sgn", F.lit(0).cast("bigint").alias("y3"), F.when(F.expr("(seq div 3) % 2 = 1"), -1).otherwise(1000000).cast("bigint").alias("z")),
    }
    return SourceLog(base, logs)


SYNTHETIC_K, SYNTHETIC_C = (3, 9, 30, 60), (8, 12, 20, 40, 60, 100)
#: Numbers of one run's updates lie apart from the next one's.
APART = 1000


def several(spark: SparkSession, folder: str, runs: list[tuple[int, int]], J: int = 4) -> tuple[ViewSpec, SourceLog, schedule.Schedule, schedule.Schedule]:
    """Synthetic chains of (C, k) as one source: every relation has a column that tells the run, the view joins on it too, and numbers of updates are APART for each run. With the best and the worst schedule."""
    base: dict[str, list[DataFrame]] = {n: [] for n in SYNTHETIC.names}
    logs: dict[str, list[DataFrame]] = {n: [] for n in SYNTHETIC.names}
    ends = []
    for i, (C, k) in enumerate(runs):
        src = synthetic(spark, folder, k, C, J)
        for n, own in zip(SYNTHETIC.names, ("run", "run2", "run3"), strict=True):
            base[n].append(src.base[n].withColumn(own, F.lit(i)))
            logs[n].append(src.updates[n].withColumn("seq", F.col("seq") + i * APART).withColumn(own, F.lit(i)))
        ends.append((i, k))
    whole = lambda parts: {n: reduce(DataFrame.unionByName, p) for n, p in parts.items()}
    view = ViewSpec("several", tuple(Relation(r.name, (*r.columns, own)) for r, own in zip(SYNTHETIC.relations, ("run", "run2", "run3"), strict=True)), (*SYNTHETIC.joins, ("run", "run2"), ("run2", "run3")), (*SYNTHETIC.select, ("run", "run")), SYNTHETIC.where)
    last = reduce(lambda a, b: a.when(F.expr(f"seq div {APART}") == b[0], b[0] * APART + b[1]), ends, F.when(F.lit(False), 0))
    k = sum(k for _, k in runs)
    return view, SourceLog(whole(base), whole(logs)), schedule.Schedule(spark, k, lambda s: s, never_overlaps=True), schedule.Schedule(spark, k, lambda s: last)


def _synthetic_rows(spark: SparkSession, folder: str, runs: list[tuple[int, int]]) -> DataFrame:
    """(run, algo, rows): rows sent under the best and the worst schedule and for one recomputation, all runs in one plan each."""
    view, src, best, worst = several(spark, folder, runs)
    every = spark.range(len(runs)).select(F.col("id").cast("int").alias("run"))
    parts = []
    for algo, sched in (("eager_best", best), ("eager_worst", worst)):
        parts.append(maintain.all_terms(view, src, sched).where("remote").groupBy("run").agg(F.sum(F.abs(MULT)).cast("bigint").alias("rows")).withColumn("algo", F.lit(algo)))
    once = view.evaluate(src.as_of(view, len(runs) * APART)).groupBy("run").agg(F.sum(MULT).cast("bigint").alias("rows")).withColumn("algo", F.lit("recompute_once"))
    algos = every.withColumn("algo", F.explode(F.array(F.lit("eager_best"), F.lit("eager_worst"), F.lit("recompute_once"))))
    return algos.join(reduce(DataFrame.unionByName, [*parts, once]), ["run", "algo"], "left").select("run", "algo", F.coalesce("rows", F.lit(0)).cast("bigint").alias("rows"))


def _named_run(rows: DataFrame, name: str, values: tuple[int, ...]) -> DataFrame:
    of = F.element_at(F.array(*(F.lit(v).cast("bigint") for v in values)), F.col("run") + 1)
    return rows.select(of.alias(name), "algo", "rows")


@query
def synthetic_bytes_observed(spark: SparkSession, folder: str) -> DataFrame:
    """(k, algo, rows): rows that the source sends, under the best and the worst schedule and for one recomputation."""
    return _named_run(_synthetic_rows(spark, folder, [(100, k) for k in SYNTHETIC_K]), "k", SYNTHETIC_K)


@query
def synthetic_bytes_by_cardinality(spark: SparkSession, folder: str) -> DataFrame:
    """(C, algo, rows) for three updates on relations of C rows: recomputation grows with C, increments do not."""
    return _named_run(_synthetic_rows(spark, folder, [(C, 3) for C in SYNTHETIC_C]), "C", SYNTHETIC_C)


def _both_schedules(spark: SparkSession, folder: str, ks: tuple[int, ...], measure) -> DataFrame:
    parts = []
    for k in ks:
        src = synthetic(spark, folder, k)
        for when, sched in (("best", schedule.best(spark, k)), ("worst", schedule.worst(spark, k))):
            out = measure(SYNTHETIC, src, sched)
            parts.append((k, when, *out.first()))
    return spark.createDataFrame(parts, "k bigint, schedule string, " + ", ".join(f"{c} bigint" for c in out.columns))


@query
def synthetic_io_observed(spark: SparkSession, folder: str) -> DataFrame:
    """(k, schedule, io_s1, io_s2): block reads of all terms in both scenarios, with each term's matches and sizes as of its evaluation."""
    return _both_schedules(spark, folder, (3, 11), cost.block_reads)


@query
def synthetic_io_shared(spark: SparkSession, folder: str) -> DataFrame:
    """(k, schedule, probe_blocks, shared_blocks): lookups by index, and with each key of a relation looked up once a query."""
    return _both_schedules(spark, folder, (11,), cost.shared_probes)


@query
def cost_cube(spark: SparkSession, folder: str) -> DataFrame:
    """(algo, bound, rows): rows sent by method and bound relations, with all totals."""
    view = VIEWS["chain3"]
    src = source(spark, folder, view)
    sched = at(spark, src, "worst")
    rows = [r.answers.where("remote").select(F.lit(r.algo).alias("algo"), "bound") for r in (maintain.eager(view, src, sched), maintain.basic(view, src, sched))]
    cube = reduce(DataFrame.unionByName, rows).cube("algo", "bound").agg(F.count("*").cast("bigint").alias("rows"))
    return cube.select(F.coalesce("algo", F.lit("all")).alias("algo"), F.coalesce("bound", F.lit("all")).alias("bound"), "rows")


@query
def stream_chain3(spark: SparkSession, folder: str) -> DataFrame:
    """The same final view through files of notifications and micro-batches."""
    import tempfile
    import uuid

    from signedviews.streaming import maintenance

    view = VIEWS["chain3"]
    src = source(spark, folder, view)
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if not shared:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        shared = f"file://{tempfile.gettempdir()}"
    root = f"{shared.rstrip('/')}/stream-{uuid.uuid4().hex[:10]}"
    kinds = maintenance.write_notifications(src.updates, view, f"{root}/in")
    keeper = maintenance.StreamMaintainer(view, src.base, f"{root}/view")
    keeper.run(maintenance.notifications(spark, f"{root}/in", view, kinds), f"{root}/checkpoint").awaitTermination()
    return keeper.view_now().select(*view.output, MULT)
