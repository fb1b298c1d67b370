"""Algebra, schedules, logs, costs, SQL front end, aggregates, sinks and streams on small inputs."""

import contextlib
import itertools
import random
from collections import Counter

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from py4j.protocol import Py4JJavaError
from pyspark.sql import functions as F
from small import EXAMPLES, W2, W3, bag, case, random_case, updates_of

from signedviews.functions import cost, signed
from signedviews.functions.cost import CostParams
from signedviews.operators import aggregates, maintain, policy
from signedviews.plans import sqlfront
from signedviews.plans.model import Relation, ViewSpec, ViewSum, assert_unique
from signedviews.plans.refmachine import plus
from signedviews.plans.terms import Term, Update, compensated, explain_terms, split_signed, substitute
from signedviews.sources import schedule, sinks, source_log, updates


def signed_frame(spark, rows):
    return spark.createDataFrame([(a, m) for a, m in rows], "a bigint, mult bigint")


BAGS = st.dictionaries(st.integers(0, 3), st.integers(-3, 3), max_size=4).map(lambda d: Counter({(k,): v for k, v in d.items() if v}))


@settings(max_examples=60, deadline=None)
@given(BAGS, BAGS, BAGS)
def test_laws_of_the_unclamped_sum(a, b, c):
    assert plus(a, b) == plus(b, a)
    assert plus(plus(a, b), c) == plus(a, plus(b, c))


def test_signed_operators(spark):
    a, b = signed_frame(spark, [(1, 2), (2, -1), (1, -1)]), signed_frame(spark, [(2, 1), (3, 2)])
    assert bag(signed.consolidate(a)) == Counter({(1,): 1, (2,): -1})
    assert bag(signed.add(a, b)) == Counter({(1,): 1, (3,): 2})
    assert bag(signed.subtract(a, b)) == Counter({(1,): 1, (2,): -2, (3,): -2})
    assert bag(signed.pos(signed.consolidate(a))) == Counter({(1,): 1})
    assert bag(signed.neg(signed.consolidate(a))) == Counter({(2,): 1})
    product = signed.product(a.withColumnRenamed("a", "x"), b)
    assert bag(signed.consolidate(product)) == Counter({(1, 2): 1, (1, 3): 2, (2, 2): -1, (2, 3): -2})
    assert sorted(r.a for r in signed.expand(b).collect()) == [2, 3, 3]
    nulls = spark.createDataFrame([(None, 1), (None, 1), (float("nan"), 1), (float("nan"), -1)], "a double, mult bigint")
    assert signed.consolidate(nulls).count() == 1


def test_symbolic_terms():
    u1, u2, u3 = Update(1, "r1", 1, ()), Update(2, "r3", 1, ()), Update(3, "r2", -1, ())
    q1 = compensated(u1, [])
    q2 = compensated(u2, [q1])
    q3 = compensated(u3, [q1, q2])
    assert len(q1) == 1 and len(q2) == 2 and len(q3) == 4
    assert substitute(q1, Update(9, "r1", 1, ())) == []
    assert sum(t.is_local(W3) for t in q3) == 1
    up, down = split_signed(q3)
    assert len(up) + len(down) == 4 and all(t.sign() > 0 for t in up)
    text = explain_terms(W3, [u1, u2, u3], {1: 3, 2: 3, 3: 3})
    assert text[2] == ["+r1 x r2 x U2", "-U1 x r2 x U2"]
    assert Term((u1,)).negated().coef == -1


def test_one_step_identity():
    """A query before an update is the query after it less its own substitution."""
    from small import TINY

    rng = random.Random(0)
    view = TINY["w3"]
    for _ in range(40):
        rels = {n: Counter({(rng.randrange(2), rng.randrange(2)): rng.randrange(1, 3) for _ in range(rng.randrange(3))}) for n in view.names}
        u = Update(2, rng.choice(view.names), 1, (rng.randrange(2), rng.randrange(2)))
        after = {**rels, u.rel: plus(rels[u.rel], Counter({u.row: 1}))}
        first = Update(1, rng.choice(view.names), rng.choice([1, -1]), (rng.randrange(2), rng.randrange(2)))
        for term in (Term(()), Term((first,))):
            sub = term.substitute(u)
            right = view.evaluate(after, term)
            if sub is not None:
                right = plus(right, Counter({k: -v for k, v in view.evaluate(after, sub).items()}))
            assert view.evaluate(rels, term) == right


def test_schedules(spark):
    t = lambda s: [r.ev for r in s.table().orderBy("seq").collect()]
    assert t(schedule.best(spark, 4)) == [1, 2, 3, 4] and t(schedule.worst(spark, 3)) == [3, 3, 3]
    assert t(schedule.lagged(spark, 5, 2)) == [3, 4, 5, 5, 5] and t(schedule.batched(spark, 5, 2)) == [2, 2, 4, 4, 5]
    for s in (schedule.random(spark, 12, 1), schedule.lagged(spark, 9, 3)):
        schedule.validate(s)
        trace = schedule.event_trace(s)
        assert schedule.check_fifo(trace) and schedule.check_liveness(trace)
        rows = [(r.seq, r.ev) for r in s.table().collect()]
        assert {(r.seq, r.pending) for r in schedule.pending(s).collect()} == {(j, sum(i < j <= e for i, e in rows)) for j, _ in rows}
    with pytest.raises(ValueError):
        schedule.validate(schedule.from_pairs(spark, [(1, 2), (2, 1)]))


def test_installs_are_exact_states(spark):
    base, rows, ev = random_case(W3, 5)
    src, sched = case(spark, W3, base, rows, ev)
    src = src.cached()
    run = maintain.eager(W3, src, sched)
    for r in run.installs.collect():
        assert signed.same(W3.evaluate(src.as_of(W3, r.reflected)), run.at(r.step))
    assert {r.reflected for r in run.installs.collect()} == {j for j, e in enumerate(ev, 1) if e == j}


def test_affected_slices_change_nothing(spark):
    base, rows, ev = random_case(W3, 8)
    src, sched = case(spark, W3, base, rows, ev)
    cut = source_log.affected(W3, src)
    whole, sliced = maintain.eager(W3, src, sched), maintain.eager(W3, cut, sched)
    assert signed.same(signed.consolidate(whole.steps.drop("step")), signed.consolidate(sliced.steps.drop("step")))


def test_logs(spark):
    old = spark.createDataFrame([(1, "a"), (1, "a"), (2, "b")], "k bigint, v string")
    new = spark.createDataFrame([(1, "a"), (3, "c")], "k bigint, v string")
    log = updates.from_snapshots(old, new).orderBy("seq").collect()
    assert [(r.seq, r.sgn, r.k) for r in log] == [(1, -1, 1), (2, -1, 2), (3, 1, 3)]
    ops = spark.createDataFrame([(1, "insert", 5, None), (2, "modify", 6, 5), (3, "delete", None, 6)], "seq bigint, op string, v bigint, old_v bigint")
    assert [(r.seq, r.sgn, r.v) for r in updates.expand_modifications(ops, ["v"]).orderBy("seq").collect()] == [(2, 1, 5), (3, -1, 5), (4, 1, 6), (6, -1, 6)]
    df = spark.createDataFrame([(i, i * 2) for i in range(30)], "k bigint, v bigint")
    rule = updates.Rule("k", (3,), (5,), (7,), modulus=10)
    log = updates.derive([(Relation("t", ("k", "v")), df, rule)])["t"]
    assert Counter((r.sgn, r.k % 10) for r in log.collect()) == {(1, 3): 3, (-1, 5): 3, (1, 7): 3, (-1, 7): 3}
    assert {r.k % 10 for r in updates.base_of(df, rule).collect()} == set(range(10)) - {3, 7}


def test_views(spark):
    with pytest.raises(ValueError):
        ViewSpec("twice", (Relation("a", ("x",)), Relation("b", ("x",))), (), (("x", "x"),))
    with pytest.raises(ValueError):
        assert_unique(spark.createDataFrame([(1,), (1,)], "k bigint"), ("k",))
    assert W3.join_order(frozenset({"r1", "r3"})) == ["r1", "r2", "r3"] and len(W3.subsets()) == 7
    with pytest.raises(ValueError):
        ViewSum("odd", ((2, W2),))
    one = ViewSpec("one", (Relation("r1", ("w", "x"), where="x = 2"),), (), (("w", "w"),))
    src, sched = case(spark, one, {"r1": [(1, 2), (5, 3)]}, [("r1", 1, (4, 2)), ("r1", -1, (1, 2)), ("r1", 1, (9, 9))], [3, 3, 3])
    for run in (maintain.eager(one, src, sched), maintain.local(one, src, sched), maintain.lazy(one, src, sched)):
        assert bag(run.final) == Counter({(4,): 1})
    assert cost.messages(maintain.local(one, src, sched)) == 0
    product = ViewSpec("product", (Relation("r1", ("w", "x")), Relation("r2", ("x2", "y"))), (), (("w", "w"), ("y", "y")), "w < y")
    src, sched = case(spark, product, {"r1": [(1, 0)], "r2": [(0, 2)]}, [("r2", 1, (0, 1)), ("r1", 1, (0, 0))], [2, 2])
    assert bag(maintain.eager(product, src, sched).final) == Counter({(1, 2): 1, (0, 2): 1, (0, 1): 1})


def test_closed_forms(spark):
    p = CostParams()
    forms = cost.closed_form(p.columns())
    r = spark.range(1).select(*(c.alias(n) for n, c in forms.items())).first()
    assert (r.bytes_recompute_best, r.bytes_recompute_worst_3, r.bytes_eager_best_3, r.bytes_eager_worst_3) == (3200, 9600, 96, 120)
    assert (r.io1_recompute_best, r.io1_eager_best_3, r.io1_eager_worst_3) == (15, 15, 18)
    assert (r.io2_recompute_best, r.io2_eager_best_3, r.io2_eager_worst_3) == (125, 45, 60)
    assert abs(r.bytes_eager_worst - 112) < 1e-9 and abs(r.io1_eager_worst - 17) < 1e-9 and abs(r.io2_eager_worst - 55) < 1e-9
    assert {(x.metric, x.curve): x.first_k for x in cost.crossovers(spark).collect()} == {("bytes", "best"): 100, ("bytes", "worst"): 30, ("io1", "best"): 3, ("io1", "worst"): 3, ("io2", "best"): 9, ("io2", "worst"): 6}
    assert cost.choose(10, 100, 4) == "eager" and cost.choose(40, 100, 4) == "recompute"
    assert cost.general(3, 1, 100, 4, 0.5) == 8 and cost.general(4, 0, 100, 4, 0.5) == 3200


def test_observed_costs(spark):
    view, base, rows, ev, _, _ = EXAMPLES["ex4"]
    src, sched = case(spark, view, base, rows, ev)
    run = maintain.eager(view, src, sched)
    r = cost.observed(run).first()
    assert r.messages == 6 and r.bytes_moved == 4 * r.rows_moved
    assert {x.bound_size: x.terms for x in cost.term_counts(view, src, sched).collect()} == {1: 3, 2: 3, 3: 1}
    assert cost.pair_terms(view, src, sched) == 3
    base, rows, ev = random_case(W3, 21)
    src, sched = case(spark, W3, base, rows, ev)
    want = sum(1 for (i, a), (j, b) in itertools.combinations(list(enumerate(rows, 1)), 2) if a[0] != b[0] and ev[i - 1] >= j)
    assert cost.pair_terms(W3, src, sched) == want
    once = maintain.recompute(W3, src, sched, 2)
    assert cost.observed(once).first().rows_moved == sum(r["mult"] for r in once.answers.collect())
    local = cost.observed(maintain.local(W3, src, sched)).first()
    assert (local.terms, local.local_terms) == (cost.observed(maintain.eager(W3, src, sched)).first().terms, cost.observed(maintain.eager(W3, src, sched)).first().local_terms)


def brute_chains(rows, ev):
    """All chains as tuples of update numbers."""
    out, k = [], len(rows)
    grow = [(j,) for j in range(1, k + 1)]
    while grow:
        out += grow
        grow = [(*c, j) for c in grow for j in range(c[-1] + 1, min(k, ev[c[-1] - 1]) + 1) if rows[j - 1][0] not in {rows[i - 1][0] for i in c}]
    return out


@pytest.mark.parametrize("seed", [3, 22])
def test_chains_are_counted_without_a_join(spark, seed):
    base, rows, ev = random_case(W3, seed, n_updates=12)
    src, sched = case(spark, W3, base, rows, ev)
    want = Counter("+".join(sorted({rows[i - 1][0] for i in c})) for c in brute_chains(rows, ev))
    assert {r.bound: r.terms for r in cost.chain_counts(W3, src, sched).collect()} == want
    listed = Counter(r.bound for b in W3.subsets() if (c := source_log.chains(W3, src, sched, b)) is not None for r in c.collect())
    assert listed == want


def brute_reads(rows, base, ev, K):
    """Both scenarios' block reads and the lookups with and without sharing, term by term on plain lists."""
    up = lambda x, by=K: -(-x // by)
    state = [{n: Counter(base[n]) for n in ("r1", "r2", "r3")}]
    for rel, sign, row in rows:
        now = {n: Counter(c) for n, c in state[-1].items()}
        now[rel][row] += sign
        state.append({n: +c for n, c in now.items()})
    one = two = probes = shared = 0
    for last in range(1, len(rows) + 1):
        keys: dict = {}
        for c in [c for c in brute_chains(rows, ev) if c[-1] == last]:
            at, bound = state[ev[last - 1]], {rows[i - 1][0]: rows[i - 1][2] for i in c}
            size = {n: sum(x.values()) for n, x in at.items()}
            m = lambda n, col, v: sum(k for r, k in at[n].items() if r[col] == v)
            free = [n for n in at if n not in bound]
            if free:
                two += up(size[free[0]]) * (up(size[free[1]], 2 * K) if len(free) > 1 else 1)
            steps = []
            if set(bound) == {"r1"}:
                x = bound["r1"][1]
                steps = [("r2", [(("r2.x", x), up(m("r2", 0, x)), 1)])]
                hit = [(r[1], k) for r, k in at["r2"].items() if r[0] == x]
                steps.append(("r3", [(("r3.y", y), up(m("r3", 0, y)), k) for y, k in hit]))
            elif set(bound) == {"r2"}:
                x, y = bound["r2"]
                steps = [("r1", [(("r1.x", x), up(m("r1", 1, x)), 1)]), ("r3", [(("r3.y", y), up(m("r3", 0, y)), 1)])]
            elif set(bound) == {"r3"}:
                y = bound["r3"][0]
                steps = [("r2", [(("r2.y", y), m("r2", 1, y), 1)])]
                steps.append(("r1", [(("r1.x", r[0]), up(m("r1", 1, r[0])), k) for r, k in at["r2"].items() if r[1] == y]))
            elif set(bound) == {"r1", "r2"}:
                steps = [("r3", [(("r3.y", bound["r2"][1]), up(m("r3", 0, bound["r2"][1])), 1)])]
            elif set(bound) == {"r2", "r3"}:
                steps = [("r1", [(("r1.x", bound["r2"][0]), up(m("r1", 1, bound["r2"][0])), 1)])]
            elif set(bound) == {"r1", "r3"}:
                steps = [("r2", [(("r2.x", bound["r1"][1]), up(m("r2", 0, bound["r1"][1])), 1)])]
            for rel, looks in steps:
                if looks:
                    one += min(sum(b * t for _, b, t in looks), up(size[rel]))
                probes += sum(b * t for _, b, t in looks)
                for key, b, _ in looks:
                    keys[key] = max(keys.get(key, 0), b)
        shared += sum(keys.values())
    return one, two, probes, shared


@pytest.mark.parametrize("seed", [5, 24])
def test_block_reads_of_every_term(spark, seed):
    base, rows, ev = random_case(W3, seed, n_updates=8)
    src, sched = case(spark, W3, base, rows, ev)
    r, p = cost.block_reads(W3, src, sched, 2).first(), cost.shared_probes(W3, src, sched, 2).first()
    assert (r.io_s1, r.io_s2, p.probe_blocks, p.shared_blocks) == brute_reads(rows, base, ev, 2)


def test_order_helpers(spark, monkeypatch):
    """Numbers and running totals over buckets against plain lists."""
    from signedviews.sources import ordering

    rng = random.Random(4)
    rows = [(i, rng.randrange(-5, 6), rng.choice("ab")) for i in rng.sample(range(1000), 60)]
    df = spark.createDataFrame(rows, "i bigint, v bigint, g string")
    bucket, ordered = F.expr("i div 100"), sorted(rows)
    assert {r.i: r.seq for r in ordering.numbered(df, bucket, ["i"], first=5).collect()} == {x[0]: n for n, x in enumerate(ordered, 5)}
    got = {r.i: (r.total, r.top, r.before, r.next) for r in ordering.next_min(ordering.running_max(ordering.running_max(ordering.running_sum(df, bucket, ["i"], F.col("v"), "total", by=("g",)), bucket, ["i"], F.col("v"), "top"), bucket, ["i"], F.col("v"), "before", strictly=True), bucket, ["i"], F.col("v"), "next").collect()}
    for n, (i, _, g) in enumerate(ordered):
        upto = [x[1] for x in ordered[: n + 1]]
        assert got[i] == (sum(x[1] for x in ordered[: n + 1] if x[2] == g), max(upto), max(upto[:-1], default=None), min(x[1] for x in ordered[n:]))


def test_pending_sets(spark):
    s = schedule.random(spark, 10, 5)
    rows = {r.seq: r.ev for r in s.table().collect()}
    got = {(r.seq, r.at): list(r.open) for r in schedule.pending_sets(s).collect()}
    for j, e in rows.items():
        assert got[j, "W_up"] == [i for i in rows if i < j <= rows[i]]
        assert got[j, "W_ans"] == [i for i in rows if j < i <= e]


def test_band_join(spark):
    from signedviews.functions.joins import band_join

    rng = random.Random(1)
    a, b = [(i, rng.choice([None, float("nan"), rng.uniform(-3, 3)])) for i in range(40)], [(i, rng.uniform(-3, 3)) for i in range(40)]
    got = Counter((r.i, r.j) for r in band_join(spark.createDataFrame(a, "i int, x double"), spark.createDataFrame(b, "j int, y double"), "x", "y", 0.5).collect())
    assert got == Counter((i, j) for i, x in a for j, y in b if x is not None and abs(x - y) <= 0.5)


def test_round_robin_and_parents(spark):
    log = lambda *seqs: spark.createDataFrame([(s, 1, s) for s in seqs], "seq bigint, sgn int, v bigint")
    few = updates.round_robin({"a": log(1, 4, 6, 9), "b": log(2), "c": log(3, 5, 7, 8)}, 7)
    assert {n: sorted((r.seq, r.v) for r in d.collect()) for n, d in few.items()} == {"a": [(1, 1), (4, 4), (6, 6)], "b": [(2, 2)], "c": [(3, 3), (5, 5), (7, 7)]}
    for rows, want in (([("r1", 1, (9, 3)), ("r2", 1, (3, 1))], True), ([("r2", 1, (3, 1)), ("r1", 1, (9, 3))], False), ([("r1", -1, (1, 2))], False), ([("r2", -1, (2, 4)), ("r1", -1, (1, 2))], True)):
        src, _ = case(spark, W2, {"r1": [(1, 2)], "r2": [(2, 4)]}, rows, list(range(1, len(rows) + 1)))
        assert updates.check_parent(W2, src, "r1", "x", "r2", "x2") is want


def test_large_logs_are_not_broadcast(spark):
    """The limit is in bytes of the rows' own widths, long strings and arrays included."""
    wide = ViewSpec("wide", (Relation("r1", ("w", "x")), Relation("r2", ("x2", "text"))), (("x", "x2"),), (("w", "w"), ("text", "text")))
    base = {"r1": spark.createDataFrame([(1, 2)], "w bigint, x bigint"), "r2": spark.createDataFrame([(2, "a")], "x2 bigint, text string")}
    logs = {"r2": spark.createDataFrame([(1, 1, 2, "t" * 5000), (2, 1, 2, "u" * 5000)], "seq bigint, sgn int, x2 bigint, text string")}
    small, large = source_log.SourceLog(base, logs, most_broadcast=9_000), source_log.SourceLog(base, logs)
    hinted = lambda src: "ResolvedHint" in src.hinted(logs["r2"], "r2")._jdf.queryExecution().analyzed().toString()
    assert not hinted(small) and hinted(large)
    assert maintain.eager(wide, small, schedule.worst(spark, 2)).final.count() == 3
    assert logs["r2"].select(source_log.value_bytes("text", "string").alias("b")).first().b == 5000


def test_sql_front_end(spark):
    tables = {"a": spark.createDataFrame([(1, 2)], "x bigint, y bigint"), "b": spark.createDataFrame([(2, 3)], "y2 bigint, z bigint")}
    v = sqlfront.parse_view("v", "select x as first, z from a join b on y = y2 where z between 1 and 5 and x + z > 3 and x <> 7", tables)
    assert v.joins == (("y", "y2"),) and v.where == "(x + z > 3)" and v.relation("a").where == "(x <> 7)" and v.relation("b").where == "(z between 1 and 5)"
    assert bag(v.evaluate({n: t.withColumn("mult", F.lit(1)) for n, t in tables.items()})) == Counter({(1, 3): 1})
    for bad in ("select x from a group by x", "select x from a left join b on y = y2", "delete from a"):
        with pytest.raises(ValueError):
            sqlfront.parse_view("v", bad, tables)


def test_terms_as_a_table_function(spark):
    sqlfront.register_terms(spark)
    text = '{"relations": ["r1", "r2"], "updates": [["r2", 1], ["r1", -1]], "ev": [2, 2]}'
    rows = spark.sql(f"SELECT * FROM query_terms('{text}') ORDER BY seq, term").collect()
    assert [(r.seq, r.term) for r in rows] == [(1, "+r1 x U1"), (2, "+-U2 x r2"), (2, "--U2 x U1")]


def test_registered_views(spark):
    view, base, rows, ev, _, truth = EXAMPLES["ex2"]
    src, sched = case(spark, view, base, rows, ev)
    sqlfront.register(spark, maintain.eager(view, src, sched))
    assert spark.sql("SELECT sum(mult) FROM w2").first()[0] == sum(truth.values())
    assert spark.sql("SELECT count(*) FROM w2_events").first()[0] == 8


def test_staleness_and_worst_rows(spark):
    from signedviews.functions import correctness

    view, base, rows, ev, _, _ = EXAMPLES["ex4"]
    src, sched = case(spark, view, base, rows, ev)
    assert correctness.staleness_summary(maintain.eager(view, src, sched)).first().most == 3
    assert correctness.staleness_summary(maintain.mirror(view, src)).first().most == 0
    plain, truth = maintain.basic(view, src, sched).final, maintain.eager(view, src, sched).final
    assert [(r.w, r["mult"]) for r in correctness.worst_rows(plain, truth).collect()] == [(4, 2), (1, 1)]
    assert {r.kind: r.copies for r in correctness.anomaly(plain, truth).collect()} == {"spurious": 3, "missing": 0}


def test_parent_inserts_need_no_query(spark):
    """A customer that no order refers to yet: its own term is dropped, its corrections of pending queries are not."""
    view = ViewSpec("fk", (Relation("r1", ("w", "x"), key=("x",)), Relation("r2", ("x2", "y"))), (("x", "x2"),), (("w", "w"), ("y", "y")))
    src, sched = case(spark, view, {"r1": [(1, 1)], "r2": [(1, 5)]}, [("r2", 1, (1, 6)), ("r1", 1, (2, 2)), ("r2", 1, (2, 7))], [3, 3, 3])
    run = maintain.local(view, src, sched, rules=(maintain.PARENT_INSERT,), parents={"r1": "x"})
    assert bag(run.final) == Counter({(1, 5): 1, (1, 6): 1, (2, 7): 1})
    assert {r.rule for r in run.notes["kinds"].where("seq = 2").collect()} == {maintain.PARENT_INSERT}


def test_aggregates(spark):
    view = spark.createDataFrame([(1, 5, 1), (1, 7, 2), (2, 9, 1)], "g bigint, v bigint, mult bigint")
    changes = spark.createDataFrame([(1, 7, -2), (2, 9, -1), (3, 4, 1)], "g bigint, v bigint, mult bigint")
    sums = {"total": F.col("v")}
    out = aggregates.maintain_totals(aggregates.totals(view, ["g"], sums), changes, ["g"], sums)
    assert {(r.g, r.n, r.total) for r in out.collect()} == {(1, 1, 5), (3, 1, 4)}
    before = view.groupBy("g").agg(F.min("v").alias("least"), F.max("v").alias("most"))
    after = aggregates.maintain_extremes(before, signed.add(view, changes), changes, ["g"], "v")
    assert {tuple(r) for r in after.collect()} == {(1, 5, 5), (3, 4, 4)}


def test_policies(spark):
    view, base, rows, _, _, truth = EXAMPLES["ex4"]
    src, _ = case(spark, view, base, rows, [3, 3, 3])
    for run in (policy.immediate(view, src), policy.periodic(view, src, 2), policy.deferred(view, src), policy.cheapest(view, src)):
        assert bag(run.final) == Counter(truth)


def test_sinks(spark, tmp_path):
    path = f"file://{tmp_path}/view"
    one, two = signed_frame(spark, [(1, 1)]), signed_frame(spark, [(1, 1), (2, 1)])
    sinks.write_view(one, path, 1)
    sinks.write_view(two, path, 2)
    sinks.write_view(two, path, 2)
    assert bag(sinks.read_view(spark, path)) == bag(two) and sinks.current(spark, path)["epoch"] == 2
    assert sinks.pointers(spark, path) == ["pointer-000000000001.json", "pointer-000000000002.json"]
    # a crash while a pointer is written leaves the one before
    (tmp_path / "view" / "pointer-000000000003.tmp").write_text("{")
    assert sinks.current(spark, path)["epoch"] == 2
    for epoch, df in ((1, one), (2, two), (2, two)):
        sinks.append_changes(df, f"{path}-changes", epoch)
    assert bag(sinks.compact(spark, f"{path}-changes", ["a"])) == Counter({(1,): 2, (2,): 1})


def test_bucketed_views(spark, tmp_path):
    """Only touched buckets are written again; a bucket that becomes empty goes; a bucketed table keeps its rows."""
    path = f"file://{tmp_path}/buckets"
    view = signed_frame(spark, [(i, 1) for i in range(20)])
    sinks.write_in_buckets(view, path, 8, "a")
    of = {r.a: r.bucket for r in sinks.in_buckets(view, 8, "a").collect()}
    gone = [a for a, b in of.items() if b == of[0]]
    other = next(a for a, b in of.items() if b != of[0])
    untouched = next(b for b in of.values() if b not in (of[0], of[other]))
    before = sorted(p.name for p in (tmp_path / "buckets" / f"bucket={untouched}").iterdir())
    sinks.overwrite_buckets(spark, path, signed_frame(spark, [*((a, -1) for a in gone), (other, 4)]), 8, "a")
    want = Counter({(a,): 1 for a in of if a not in gone})
    want[other,] += 4
    assert bag(spark.read.parquet(path).select("a", "mult")) == want
    assert sorted(p.name for p in (tmp_path / "buckets" / f"bucket={untouched}").iterdir()) == before
    sinks.write_bucketed(view, "bucketed_view", 4, "a")
    assert bag(spark.table("bucketed_view")) == bag(view)
    spark.sql("DROP TABLE bucketed_view")


def test_monitoring_windows(spark):
    from datetime import datetime, timedelta

    from signedviews.streaming import maintenance

    start = datetime(2024, 1, 1)
    rows = [(start + timedelta(minutes=m), "r1") for m in (0, 3, 5, 40, 95, 96)]
    df = spark.createDataFrame(rows, "ts timestamp, rel string")
    assert [(r.updates) for r in maintenance.sessions(df, "10 minutes").orderBy("session_start").collect()] == [3, 1, 2]
    slid = {r.window_start: r.updates for r in maintenance.update_rate(df, "1 hour", "30 minutes").collect()}
    assert slid == {start + timedelta(minutes=m): n for m, n in ((-30, 3), (0, 4), (30, 1), (60, 2), (90, 2))}


def test_logs_in_other_formats(spark, tmp_path):
    from signedviews.sources.tables import load_log

    log = spark.createDataFrame([(1, 1, 5), (2, -1, 6)], "seq bigint, sgn int, a bigint")
    for kind in ("parquet", "orc", "json", "csv"):
        log.write.format(kind).option("header", True).save(f"file://{tmp_path}/{kind}")
        got = load_log(spark, f"file://{tmp_path}/{kind}", "seq bigint, sgn int, a bigint", kind)
        assert got.schema == log.schema and sorted(map(tuple, got.collect())) == [(1, 1, 5), (2, -1, 6)]


@pytest.mark.parametrize("fold_at", [1_000_000, 2])
def test_stream_with_gaps_and_repeats(spark, tmp_path, fold_at):
    from signedviews.streaming import maintenance

    base, rows, _ = random_case(W2, 30, n_updates=6)
    src, _ = case(spark, W2, base, rows, [len(rows)] * len(rows))
    keeper = maintenance.StreamMaintainer(W2, src.base, f"file://{tmp_path}/view", fold_at)
    keeper.start_view()
    kinds = maintenance.write_notifications(src.updates, W2, f"file://{tmp_path}/in", 1)
    assert set(kinds) == {"r1", "r2"}
    log = spark.read.parquet(f"file://{tmp_path}/in")
    first, gap = log.where("seq <= 2"), log.where("seq >= 4")
    keeper.apply(first, 0)
    keeper.apply(gap, 1)
    assert keeper.shown() == 2
    keeper.apply(log.where("seq = 3"), 2)
    assert keeper.shown() == len(rows)
    keeper.apply(log.where("seq = 3"), 2)
    # what was shown already comes once more in a later batch, behind an empty one
    keeper.apply(log.where("seq < 0"), 3)
    keeper.apply(log, 4)
    assert keeper.shown() == len(rows)
    assert bag(keeper.view_now()) == bag(W2.evaluate(src.as_of(W2, len(rows))))
    assert (keeper.now()["base"] is not None) == (fold_at == 2)


def test_oracles_cover_the_queries():
    from signedviews.plans import oracles, workloads

    assert oracles.ORACLES.keys() == workloads.QUERIES.keys()


def test_plans_have_no_cartesian_product(spark):
    from signedviews.plans.workloads import VIEWS, at, source

    view = VIEWS["chain3"]
    src = source(spark, "/root/testdata/sf0.001", view, limit=30)
    plan = maintain.eager(view, src, at(spark, src, "worst")).explain()
    best = maintain.eager(view, src, at(spark, src, "best")).explain()
    assert best.count("Scan parquet") < plan.count("Scan parquet")
    assert "Cartesian" not in plan and "BroadcastNestedLoop" not in plan and "BroadcastHashJoin" in plan
    assert "ReadSchema: struct<l_orderkey:bigint,l_quantity:double" in plan


def test_updates_of_examples():
    assert [u.seq for u in updates_of(EXAMPLES["ex4"][2])] == [1, 2, 3]


def test_event_queries_take_every_event(spark, tmp_path):
    from bisect import bisect_right
    from collections import Counter
    from datetime import datetime, timedelta

    from signedviews.plans import workloads

    start = datetime(2024, 1, 1)
    rows = [(i * 37 % 9001, start + timedelta(minutes=7 * i % 601), 1, ("signup", "error", "view")[i % 3], float(i % 11 * 5), "{}") for i in range(240)]
    spark.createDataFrame(rows, "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string").write.parquet(f"{tmp_path}/events.parquet")
    log = sorted((r[1], r[0], r[3], round(r[4] * 60)) for r in rows if r[3] != "view")
    assert any(r[1] >= 4000 for r in log)
    times, done, want = [r[0] for r in log], start, []
    for seq, (ts, _, _, late) in enumerate(log, 1):
        done = max(done, ts + timedelta(seconds=late))
        want.append((seq, max(seq, bisect_right(times, done))))
    assert sorted(tuple(r) for r in workloads.QUERIES["events_clocked_schedule"](spark, str(tmp_path)).select("seq", "ev").collect()) == want
    rate = Counter((ts.replace(minute=0), kind) for ts, _, kind, _ in log)
    assert {(r.window_start, r.rel): r.updates for r in workloads.QUERIES["monitor_update_rate"](spark, str(tmp_path)).collect()} == rate


def test_positions_of_long_logs_stay_exact(spark):
    """At three million updates positions that are split by owner are beyond 64 bits; they keep their order and give back the position."""
    k = 3_000_000
    rows = spark.createDataFrame([(k, k, 1), (k, k, 2), (k - 1, k, k), (k, k - 1, k)], "state bigint, seq bigint, owner bigint")
    at = maintain.position(F.col("state"), 1, F.col("seq"), k)
    got = rows.select("state", "seq", "owner", at.alias("at"), maintain.split_position(at, F.col("owner"), k).alias("step")).withColumn("back", maintain.divided("step", 2 * (k + 1))).collect()
    assert [r.at for r in got] == [r.back for r in got]
    assert [tuple(r)[:3] for r in sorted(got, key=lambda r: r.step)] == sorted(tuple(r)[:3] for r in got)
    assert maintain.divided("step", 1 << 70) is not None


def test_figures_take_their_parameters_from_the_tables(spark, tmp_path):
    """Forty orders of three lines each: the curves and crossings are those of C = 40 and J = 3."""
    from signedviews.plans import workloads

    spark.range(40).select(F.col("id").alias("o_orderkey"), (F.col("id") % 5).alias("o_custkey")).write.parquet(f"{tmp_path}/orders.parquet")
    spark.range(120).select((F.col("id") % 40).alias("l_orderkey")).write.parquet(f"{tmp_path}/lineitem.parquet")
    p = workloads.measured(spark, str(tmp_path))
    assert (p.C, p.J) == (40, 3)
    assert workloads.QUERIES["fig_bytes_vs_updates"](spark, str(tmp_path)).where("x = 3").first().bytes_recompute_worst == 3 * 4 * 0.5 * 40 * 9
    assert {(r.metric, r.curve): r.first_k for r in workloads.crossovers(spark, str(tmp_path)).collect()}["bytes", "best"] == 40


def test_examples_stand_on_the_orders_of_one_customer(spark):
    from signedviews.plans import examples

    orders = spark.createDataFrame([(7, 1), (8, 1), (9, 1), (30, 2), (31, 2), (35, 2), (33, 2), (33, 2), (34, 2)], "o_orderkey bigint, o_custkey bigint")
    keys = examples.keys_of(orders)
    assert keys == {2: 2, 1: 30, 3: 31, 4: 33, 5: 34}
    assert examples.on_keys({"r1": [(1, 2)]}, [("r1", -1, (4, 2))], keys) == ({"r1": [(30, 2)]}, [("r1", -1, (33, 2))])


def test_logs_that_a_driver_cannot_hold_several_times_are_not_broadcast(spark):
    """A log of 47 MB, as lines have at 60 x sf0.1, is in several broadcasts of one plan."""
    log = spark.createDataFrame([(1, 1, 2)], "seq bigint, sgn int, a bigint")
    for size, hinted in ((47 << 20, False), (1 << 20, True)):
        src = source_log.SourceLog({"r": log}, {"r": log}, _counts={"r": (1, size)})
        assert ("broadcast" in src.hinted(log, "r")._jdf.queryExecution().logical().toString().lower()) == hinted


def test_plans_do_not_carry_what_a_log_was_made_of(spark):
    """A plan names a log dozens of times; and 12 MB of it, as orders have at 60 x sf0.1, are in up to eight broadcasts of one plan."""
    rows = spark.range(300).select(F.col("id").alias("k"))
    log = updates.derive([(Relation("t", ("k",)), rows, updates.Rule("k"))])["t"]
    assert "Window" not in log._jdf.queryExecution().optimizedPlan().toString()
    assert sorted((r.sgn, r.k) for r in log.collect()) == sorted([(s, k) for k in range(300) for s in {3: [1], 5: [-1], 13: [1, -1]}.get(k % 97, [])])
    one = spark.createDataFrame([(1, 1, 2)], "seq bigint, sgn int, a bigint")
    src = source_log.SourceLog({"r": one}, {"r": one}, _counts={"r": (1, 12 << 20)})
    assert "broadcast" not in src.hinted(one, "r")._jdf.queryExecution().logical().toString().lower()


def test_observed_evaluates_answers_once(spark):
    """The view's size comes with what was sent, a local run's resets included; a round of chain counts reads its input once."""
    from small import WY_KEYED

    src, sched = case(spark, WY_KEYED, *random_case(WY_KEYED, 5, keyed=True))
    for run in (maintain.basic(WY_KEYED, src, sched), maintain.local(WY_KEYED, src, sched), maintain.recompute(WY_KEYED, src, sched, 2)):
        size = sum(r["mult"] for r in run.final.collect())
        assert cost.observed(run).first().mv_rows == size, run.algo
    src, sched = case(spark, W3, *random_case(W3, 8))
    assert cost.chain_counts(W3, src, sched)._jdf.queryExecution().optimizedPlan().collectLeaves().size() < 100


def test_recomputations_share_derivations_with_the_beginnings_of_a_log(spark):
    """What the whole log's derivations give for its first updates is what a run over those alone finds, also where points see parts of it or none."""
    base = {"r1": [(1, 2)], "r2": [(2, 3)], "r3": [(3, 4)]}
    rows = [("r2", 1, (2, 4)), ("r3", 1, (4, 0)), ("r1", 1, (5, 2)), ("r2", -1, (2, 3)), ("r1", -1, (1, 2)), ("r3", 1, (4, 1)), ("r1", 1, (1, 2))]
    ev = [2, 2, 3, 5, 5, 7, 7]
    whole, _ = case(spark, W3, base, rows, ev)
    known = maintain.update_changes(W3, whole).persist()
    assert {r.seq for r in known.collect()} == {0, 2, 3, 4, 5, 6, 7}
    for k, s, flush in ((4, 1, True), (5, 3, False), (7, 2, True)):
        src, sched = case(spark, W3, base, rows[:k], [min(e, k) for e in ev[:k]])
        own, shared = maintain.recompute(W3, src, sched, s, flush), maintain.recompute(W3, src, sched, s, flush, known)
        assert Counter(map(tuple, own.spans.collect())) == Counter(map(tuple, shared.spans.collect()))
    known.unpersist()


def test_k_updates_join_the_relations_once_for_each_kind(spark):
    """All numbers of updates take one log and one join of the whole relations: twice for two kinds, where each number had its own."""
    from signedviews.plans import workloads

    folder, sc = "/root/testdata/sf0.001", spark.sparkContext
    lines = spark.read.parquet(f"{folder}/lineitem.parquet").count()
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    sc.setJobGroup("k_updates", "")
    try:
        rows = workloads.QUERIES["chain3_k_updates_recompute"](spark, folder).collect()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)
        sc.setLocalProperty("spark.jobGroup.id", None)
    sc._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    tracker, store = sc.statusTracker(), sc._jsc.sc().statusStore()
    stages = {i for j in tracker.getJobIdsForGroup("k_updates") for i in tracker.getJobInfo(j).stageIds}
    written = []
    for i in stages:
        with contextlib.suppress(Py4JJavaError):  # skipped stages are not kept
            written.append(store.lastStageAttempt(i).shuffleWriteRecords())
    assert len(rows) == 4
    # only the lines of the join are as many as that
    assert sum(n > lines * 0.9 for n in written) == 2


def test_recomputing_without_updates_moves_nothing(spark):
    from signedviews.plans import workloads

    src, sched = case(spark, W3, {"r1": [(1, 2)], "r2": [(2, 3)], "r3": [(3, 4)]}, [], [])
    r = workloads._digest(maintain.recompute(W3, src, sched, 10), k=3).first()
    assert tuple(r) == (3, 0, 0, 1, 1)
