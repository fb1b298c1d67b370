"""The set-oriented plans against the worked examples and the event-by-event interpreter."""

import random
from collections import Counter

import pytest
from small import EX5, EXAMPLES, KEYS, STRAY, TINY, VIEW_KEYS, W2, W3, WY_KEYED, bag, case, random_case, updates_of

from signedviews.functions import correctness
from signedviews.operators import maintain
from signedviews.plans import examples
from signedviews.plans.refmachine import run as machine


@pytest.mark.parametrize("name", list(EXAMPLES))
def test_worked_examples(spark, name):
    view, base, rows, ev, plain, truth = EXAMPLES[name]
    src, sched = case(spark, view, base, rows, ev)
    assert bag(maintain.basic(view, src, sched).final) == Counter(plain)
    for options in ({}, {"factored": True}, {"signed_source": False}, {"buffer": False}, {"local_bound_terms": False}):
        assert bag(maintain.eager(view, src, sched, **options).final) == Counter(truth)
    assert bag(maintain.lazy(view, src, sched).final) == Counter(truth)
    assert bag(maintain.mirror(view, src, sched).final) == Counter(truth)
    assert bag(maintain.recompute(view, src, sched, 1).final) == Counter(truth)
    log = machine(TINY[view.name], base, updates_of(rows), dict(enumerate(ev, 1)), "eager")
    assert log.states[-1] == Counter(truth)
    assert machine(TINY[view.name], base, updates_of(rows), dict(enumerate(ev, 1)), "basic").states[-1] == Counter(plain)


def test_answers_equal_the_interpreters(spark):
    for name in ("ex4", "ex7", "ex9"):
        view, base, rows, ev, _, _ = EXAMPLES[name]
        src, sched = case(spark, view, base, rows, ev)
        got: dict[int, Counter] = {j: Counter() for j in range(1, len(rows) + 1)}
        for r in maintain.eager(view, src, sched).answers.collect():
            got[r.seq][(r.w,)] += r.mult
        log = machine(TINY[view.name], base, updates_of(rows), dict(enumerate(ev, 1)))
        assert {j: Counter({k: v for k, v in c.items() if v}) for j, c in got.items()} == log.answers


def test_chains_of_the_third_query(spark):
    """With the first query answered before the third update, the third query has three terms and not four."""
    from signedviews.sources.source_log import chains

    view, base, rows, ev, _, _ = EXAMPLES["ex7"]
    src, sched = case(spark, view, base, rows, ev)
    found = [(r.owner, r.bound) for b in view.subsets() for r in chains(view, src, sched, b).where("seq = 3").collect()]
    assert sorted(found) == [(1, "r1+r2+r3"), (2, "r2+r3"), (3, "r2")]


def test_keyed_example(spark):
    view, base, rows, ev = EX5
    src, sched = case(spark, view, base, rows, ev)
    run = maintain.keyed(view, src, sched)
    assert bag(run.final) == Counter({(3, 3): 1, (3, 4): 1})
    assert run.steps.select("step").distinct().count() == 1


def test_keyed_guard(spark):
    view, base, rows, ev = STRAY
    src, sched = case(spark, view, base, rows, ev)
    assert bag(maintain.keyed(view, src, sched).final) == Counter()
    assert bag(maintain.keyed(view, src, sched, guard=False).final) == Counter({(1, 3): 1})
    again = [*rows, ("r2", 1, (2, 3))]
    src, sched = case(spark, view, base, again, [3, 3, 3])
    assert bag(maintain.keyed(view, src, sched).final) == Counter({(1, 3): 1})
    moved = [*rows, ("r2", 1, (9, 3))]
    src, sched = case(spark, view, base, moved, [3, 3, 3])
    assert bag(maintain.keyed(view, src, sched).final) == Counter()


@pytest.mark.parametrize("seed", range(2))
def test_random_schedules(spark, seed):
    base, rows, ev = random_case(W3, seed)
    src, sched = case(spark, W3, base, rows, ev)
    src = src.cached()
    updates, when = updates_of(rows), dict(enumerate(ev, 1))
    for algo, method in (("basic", maintain.basic), ("eager", maintain.eager)):
        run, log = method(W3, src, sched), machine(TINY["w3"], base, updates, when, algo)
        assert bag(run.final) == log.states[-1]
    exact = machine(TINY["w3"], base, updates, {j: j for j in when}, "basic")
    truth = exact.source_states
    lazy = maintain.lazy(W3, src, sched)
    owned: dict[int, Counter] = {}
    for r in maintain.owner_deltas(lazy.answers, W3.output).collect():
        owned.setdefault(r.owner, Counter())[(r.w,)] = r.mult
    state = truth[0]
    for j in range(1, len(rows) + 1):
        state = _plus(state, owned.get(j, Counter()))
        assert state == truth[j]
    assert correctness.complete(lazy)
    assert correctness.strongly_consistent(maintain.eager(W3, src, sched))
    assert bag(maintain.eager(W3, src, sched, factored=True).final) == truth[-1]


def _plus(a, b):
    out = Counter(a)
    for k, v in b.items():
        out[k] += v
    return Counter({k: v for k, v in out.items() if v})


@pytest.mark.parametrize("seed", range(2))
def test_random_keyed_and_local(spark, seed):
    base, rows, ev = random_case(WY_KEYED, 100 + seed, keyed=True)
    src, sched = case(spark, WY_KEYED, base, rows, ev)
    src = src.cached()
    log = machine(TINY["wyk"], base, updates_of(rows), dict(enumerate(ev, 1)), "keyed", KEYS, VIEW_KEYS)
    run = maintain.keyed(WY_KEYED, src, sched)
    assert bag(run.final) == log.states[-1] == log.source_states[-1]
    assert correctness.strongly_consistent(run)
    local = maintain.local(WY_KEYED, src, sched)
    assert bag(local.final) == log.source_states[-1]
    assert correctness.strongly_consistent(local)


def test_levels(spark):
    view, base, rows, ev, _, _ = EXAMPLES["ex4"]
    src, sched = case(spark, view, base, rows, ev)
    src = src.cached()
    table = {r.algo: tuple(r)[1:] for r in correctness.levels([maintain.basic(view, src, sched), maintain.eager(view, src, sched), maintain.eager(view, src, sched, buffer=False), maintain.lazy(view, src, sched), maintain.mirror(view, src), maintain.recompute(view, src, sched, 2, flush=False), maintain.recompute(view, src, sched, 2)]).collect()}
    assert table["basic"] == (False, False, False, False, False)
    assert table["eager"][:4] == (True, True, True, True)
    assert table["lazy"] == (True,) * 5
    assert table["mirror"] == (True,) * 5


def test_recompute_tail(spark):
    from signedviews.sources import schedule

    view, base, rows, _, _, truth = EXAMPLES["ex2"]
    src, _ = case(spark, view, base, rows, [2, 2])
    sched = schedule.best(spark, 2)
    src3, sched3 = case(spark, view, base, [*rows, ("r2", 1, (2, 7))], [1, 2, 3])
    assert not correctness.convergent(maintain.recompute(view, src3, sched3, 2, flush=False))
    assert correctness.convergent(maintain.recompute(view, src3, sched3, 2))
    assert bag(maintain.recompute(view, src, sched, 2).final) == Counter(truth)


def test_pairwise_and_monotone_order(spark):
    """Match sets {3}, {1, 5}, {4} agree pair by pair, but not all at once; the library's fold against every assignment."""
    from itertools import product

    rng = random.Random(2)
    cases = [[[3], [1, 5], [4]], [[1], [1], [1]], [[2, 1], [1, 3], [2]]] + [[sorted(rng.sample(range(6), rng.randrange(1, 4))) for _ in range(rng.randrange(1, 6))] for _ in range(6)]
    for sets in cases:
        pairwise = all(min(a) <= max(b) for j, b in enumerate(sets) for a in sets[:j])
        want = any(list(c) == sorted(c) for c in product(*sets))
        rows = [(i, s) for i, m in enumerate(sets) for s in m]
        assert correctness.monotone(spark.createDataFrame(rows, "at bigint, _s bigint")) == want
        assert pairwise or not want
    assert not correctness.monotone(spark.createDataFrame([(i, s) for i, m in enumerate(cases[0]) for s in m], "at bigint, _s bigint"))


def test_levels_differ_by_method(spark):
    """On updates whose states differ no two families are alike: eager and recompute skip states, lazy and mirror show all."""
    table = {r.algo: tuple(r)[1:] for r in examples.level_table(spark).collect()}
    strong, whole, wrong_on_the_way = (True,) * 4 + (False,), (True,) * 5, (True, False, False, False, False)
    assert table["eager"] == table["keyed"] == table["recompute"] == strong
    assert table["lazy"] == table["local"] == table["mirror"] == table["recompute_each"] == table["eager_calm"] == whole
    assert table["eager_unbuffered"] == table["keyed_not_waiting"] == wrong_on_the_way
    assert table["basic"] == table["keyed_unguarded"] == (False,) * 5
    assert table["recompute_unflushed"] == (False, True, True, False, False)


def test_consistent_modes_on_runs(spark):
    view, base, rows = examples.LEVELS
    src, sched = case(spark, view, base, rows, [5] * 5)
    src = src.cached()
    for method, want in ((maintain.eager, True), (maintain.lazy, True), (maintain.basic, False)):
        run = method(view, src, sched)
        assert correctness.consistent(run) == correctness.consistent(run, "monotone") == want


@pytest.mark.parametrize("s", [1, 2, 3])
def test_recompute_evaluates_every_point(spark, s):
    """Each answer is the whole view as of its point, and the steps lead from one to the next."""
    base, rows, ev = random_case(W3, 40 + s)
    src, sched = case(spark, W3, base, rows, ev)
    truth = machine(TINY["w3"], base, updates_of(rows), {j: j for j in range(1, len(rows) + 1)}, "basic").source_states
    run = maintain.recompute(W3, src, sched, s)
    points = sorted({j for j in range(1, len(rows) + 1) if j % s == 0} | {len(rows)})
    got: dict[int, Counter] = {j: Counter() for j in points}
    for r in run.answers.collect():
        got[r.seq][(r.w,)] += r["mult"]
    assert got == {j: truth[ev[j - 1]] for j in points}
    assert bag(run.final) == truth[ev[points[-1] - 1]]
    for r in run.installs.collect():
        assert bag(run.at(r.step)) == truth[r.reflected]


def test_plain_queries_for_a_source_without_signs(spark):
    """Each side's answer is a bag without signs, and their difference the signed answer, term by term."""
    base, rows, ev = random_case(W3, 9)
    src, sched = case(spark, W3, base, rows, ev)
    whole = maintain.all_terms(W3, src, sched)
    by = ["seq", "owner", "bound", "w"]
    sides = [maintain.plain_answers(W3, maintain.all_terms(W3, src, sched, side=x)) for x in (1, -1)]
    for side in sides:
        assert side.where("mult < 0").isEmpty()
    net = lambda df: {tuple(r)[:4]: r.m for r in df.groupBy(*by).agg({"mult": "sum"}).toDF(*by, "m").where("m <> 0").collect()}
    assert net(whole) == net(sides[0].unionByName(sides[1].withColumn("mult", -sides[1]["mult"])))


def test_patient_installs_where_nothing_is_quiet(spark):
    base, rows, _ = random_case(W3, 12)
    k = len(rows)
    ev = [1, *(min(k, j + 2) for j in range(2, k + 1))]
    src, sched = case(spark, W3, base, rows, ev)
    src = src.cached()
    run = maintain.patient(W3, src, sched, 2)
    truth = machine(TINY["w3"], base, updates_of(rows), {j: j for j in range(1, k + 1)}, "basic").source_states
    for r in run.installs.collect():
        assert bag(run.at(r.step)) == truth[r.reflected]
    assert {r.reflected for r in run.installs.collect()} == set(range(1, k + 1)) and bag(run.final) == truth[-1]
    # an update shows once the answers of up to three queries, each two late, are in
    assert correctness.staleness(run).agg({"unreflected": "max"}).first()[0] <= 3 * 2 + 1
    calm = maintain.patient(W3, src, sched, 100)
    assert {r.reflected for r in calm.installs.collect()} == {r.reflected for r in maintain.eager(W3, src, sched).installs.collect()}
    assert bag(calm.final) == truth[-1]


def test_mirror_keeps_copies(spark):
    base, rows, ev = random_case(W3, 14)
    src, sched = case(spark, W3, base, rows, ev)
    now = {n: len(base[n]) + sum(s for r, s, _ in rows if r == n) for n in W3.names}
    run = maintain.mirror(W3, src, sched)
    assert {r.relation: (r.copies, r.bytes) for r in maintain.mirror_storage(run).collect()} == {n: (c, 16 * c) for n, c in now.items()}
    assert all(run.notes["copies"].base[n].is_cached for n in W3.names)


def test_empty_log_and_repeated_rows(spark):
    src, sched = case(spark, W2, {"r1": [(1, 2), (1, 2)], "r2": [(2, 4)]}, [("r1", -1, (1, 2))], [1])
    assert bag(maintain.eager(W2, src, sched).final) == Counter({(1,): 1})
    src, sched = case(spark, W2, {"r1": [], "r2": []}, [("r1", 1, (1, 2))], [1])
    assert bag(maintain.eager(W2, src, sched).final) == Counter()


def test_recompute_keeps_each_row_once_for_all_its_points(spark):
    """However many points there are, a row that stays has one span, and the spans' rows for each point are the shipped ones."""
    from signedviews.functions import cost

    base = {"r1": [(1, 2), (4, 2), (7, 3)], "r2": [(2, 5)]}
    rows = [("r2", 1, (3, j)) if j % 2 else ("r2", -1, (3, j - 1)) for j in range(1, 13)]
    src, sched = case(spark, examples.WY, base, rows, list(range(1, 13)))
    run = maintain.recompute(examples.WY, src, sched, 1)
    spans = sorted((r["first"], r["last"], r.w, r.y, r["mult"]) for r in run.spans.collect())
    assert spans == sorted([(0, 12, 1, 5, 1), (0, 12, 4, 5, 1), *((j, j, 7, j, 1) for j in range(1, 13, 2))])
    assert {r.seq: r.rows for r in cost.shipped(run).collect()} == {j: 2 + j % 2 for j in range(1, 13)}
    assert bag(run.final) == Counter({(1, 5): 1, (4, 5): 1})
