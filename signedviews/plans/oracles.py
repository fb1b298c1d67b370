"""SQL that must give the queries' rows: views evaluated again over final tables, without signs, chains or schedules; logs only where a result is about them."""

from __future__ import annotations

from signedviews.plans import examples
from signedviews.plans.workloads import FEW, PARENTS, RULES, SYNTHETIC_C, SYNTHETIC_K, VIEWS
from signedviews.sources.updates import PRIME, SPAN, Rule

ORACLES: dict[str, str] = {}


def _in(rule: Rule, residues) -> str:
    return f"({rule.id} % {rule.modulus}) IN ({', '.join(map(str, residues))})" if residues else "false"


def _stored(view, r, extra: str = "") -> str:
    own = dict(r.rename)
    table = "(SELECT *, turn - 1 AS before FROM conversations)" if r.stored == "conversations" else r.stored
    where = f"({r.where})" if r.where else "true"
    inner = f"SELECT {', '.join(f'{own.get(c, c)} AS {c}' for c in r.columns)} FROM {table} WHERE {extra or 'true'}"
    return f"SELECT * FROM ({inner}) WHERE {where}"


def rows_final(view, r, rules=None) -> str:
    rule = (rules or RULES).get(r.stored)
    return _stored(view, r, f"NOT {_in(rule, (*rule.delete, *rule.both))}" if rule else "")


def rows_base(view, r, rules=None) -> str:
    rule = (rules or RULES).get(r.stored)
    return _stored(view, r, f"NOT {_in(rule, (*rule.insert, *rule.both))}" if rule else "")


def body(view, frames: dict[str, str]) -> str:
    """FROM and WHERE of the view over given subqueries."""
    parts = ", ".join(f"({frames[r.name]}) AS {r.name}" for r in view.relations)
    conditions = [f"{a} = {b}" for a, b in view.joins] + ([view.where] if view.where else [])
    return f"FROM {parts} WHERE {' AND '.join(conditions) or 'true'}"


def columns(view) -> str:
    duck = {"cast(size(embedding) as bigint)": "CAST(len(embedding) AS BIGINT)", "cast(get_json_object(props, '$.k') as bigint)": "CAST(json_extract_string(props, '$.k') AS BIGINT)", "parse_url(url, 'HOST')": "nullif(regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1), '')"}
    return ", ".join(f"{duck.get(e, e)} AS {n}" for n, e in view.select)


def counted(view, frames: dict[str, str]) -> str:
    out = ", ".join(view.output)
    return f"SELECT {out}, CAST(count(*) AS BIGINT) AS mult FROM (SELECT {columns(view)} {body(view, frames)}) GROUP BY {out}"


def final_view(name: str) -> str:
    view = VIEWS[name]
    return counted(view, {r.name: rows_final(view, r) for r in view.relations})


for _q in ("eager_worst", "eager_best", "eager_lag8", "eager_batch16", "eager_factored", "eager_split_signs", "eager_local_terms_off", "eager_unbuffered", "eager_sliced", "lazy_worst", "mirror", "recompute_s10", "eager_patient"):
    ORACLES[f"chain3_{_q}"] = final_view("chain3")
ORACLES |= {"chain4_eager": final_view("chain4"), "chain5_eager": final_view("chain5"), "supp_line_mixed": final_view("supp_line"), "vec_docs_eager": final_view("vec_docs"), "local_part_line": final_view("part_line"), "dialog_pairs_eager": final_view("dialog"), "events_props_eager": final_view("events_props"), "cust_orders_recompute_s100": final_view("cust_orders"), "nation_customer_recompute_s1": final_view("nation_customer"), "status_local": final_view("status"), "pages_hosts_eager": final_view("pages_docs")}
_balances = VIEWS["balances"]
ORACLES["local_parent_inserts"] = counted(_balances, {r.name: rows_final(_balances, r, PARENTS) for r in _balances.relations})
for _q, _v in (("keyed_cust_orders_worst", "cust_orders"), ("keyed_cust_orders_lag8", "cust_orders"), ("keyed_cust_orders_not_waiting", "cust_orders"), ("keyed_docs_labels", "docs_labels"), ("keyed_nation_customer", "nation_customer")):
    ORACLES[_q] = f"SELECT DISTINCT {', '.join(VIEWS[_v].output)} FROM ({final_view(_v)})"


# ---- logs ----------------------------------------------------------------------------------------------


def log(view, rules=None, limit: int | None = None, only: str | None = None) -> str:
    """WITH log: seq, n (the relation's place), sgn and all relations' columns."""
    rules = rules or RULES
    parts = []
    for number, r in enumerate(view.relations):
        rule = rules.get(r.stored)
        if rule is None:
            continue
        ties = [f"CAST({t} AS BIGINT)" for t in rule.ties] + ["0"] * (5 - len(rule.ties))
        own = dict(r.rename)
        cells = ", ".join(f"{own.get(c, c)} AS {c}" if x.name == r.name else f"NULL AS {c}" for x in view.relations for c in x.columns)
        for residues, sgn, later in ((rule.insert, 1, 0), (rule.delete, -1, 0), (rule.both, 1, 0), (rule.both, -1, SPAN)):
            if only and not ((only == "insert" and residues == rule.insert) or (only == "delete" and residues == rule.delete)):
                continue
            parts.append(f"SELECT ({rule.id} * {PRIME}) % {SPAN} + {later} AS o, {number} AS n, {sgn} AS sgn, {rule.id} AS i, {', '.join(f'{t} AS t{x}' for x, t in enumerate(ties))}, {cells} FROM {r.stored} WHERE {_in(rule, residues)}")
    cut = f" WHERE seq <= {limit}" if limit else ""
    return f"log AS (SELECT * FROM (SELECT *, row_number() OVER (ORDER BY o, n, sgn DESC, i, t0, t1, t2, t3, t4) AS seq FROM ({' UNION ALL '.join(parts)})){cut})"


def history(view, r, number: int, rules=None, base: str | None = None) -> str:
    """Rows with their sign m and the number s of the update that made them, 0 for the base."""
    cells = ", ".join(r.columns)
    return f"SELECT {cells}, 1 AS m_{r.name}, 0 AS s_{r.name} FROM ({base or rows_base(view, r, rules)}) UNION ALL SELECT {cells}, sgn, seq FROM log WHERE n = {number} AND {r.where or 'true'}"


def _only(rules: dict, kind: str) -> dict:
    return {n: Rule(r.id, r.insert if kind == "insert" else (), r.delete if kind == "delete" else (), (), r.ties, r.modulus) for n, r in rules.items()}


def _signs(view) -> str:
    return " * ".join(f"m_{r.name}" for r in view.relations)


C3 = VIEWS["chain3"]
_single = []
for _i, _r in enumerate(C3.relations):
    _f = {x.name: (f"SELECT {', '.join(x.columns)}, sgn AS m_{x.name} FROM log WHERE n = {j}" if x is _r else f"SELECT *, 1 AS m_{x.name} FROM ({rows_final(C3, x)})") for j, x in enumerate(C3.relations)}
    _single.append(f"SELECT {columns(C3)}, {_signs(C3)} AS m {body(C3, _f)}")
_initial = f"SELECT {columns(C3)}, 1 AS m {body(C3, {r.name: rows_base(C3, r) for r in C3.relations})}"
_basic = f"SELECT w, z, CAST(sum(m) AS BIGINT) AS mult FROM ({' UNION ALL '.join([_initial, *_single])}) GROUP BY w, z HAVING sum(m) <> 0"
ORACLES["chain3_basic_worst"] = f"WITH {log(C3)} {_basic}"
ORACLES["chain3_basic_anomaly"] = f"""WITH {log(C3)}, got AS ({_basic}), truth AS ({final_view('chain3')}), d AS (SELECT coalesce(g.mult, 0) - coalesce(t.mult, 0) AS d FROM got g FULL JOIN truth t ON g.w = t.w AND g.z = t.z)
SELECT 'spurious' AS kind, count(*) FILTER (d > 0) AS view_rows, CAST(coalesce(sum(d) FILTER (d > 0), 0) AS BIGINT) AS copies FROM d UNION ALL SELECT 'missing', count(*) FILTER (d < 0), CAST(coalesce(-sum(d) FILTER (d < 0), 0) AS BIGINT) FROM d"""
_hist = f"SELECT {columns(C3)}, {_signs(C3)} AS m, greatest({', '.join(f's_{r.name}' for r in C3.relations)}) AS s {body(C3, {r.name: history(C3, r, i) for i, r in enumerate(C3.relations)})}"
ORACLES["chain3_eager_installs"] = f"""WITH {log(C3)}, h AS ({_hist}), e AS (SELECT DISTINCT least((seq + 15) // 16 * 16, (SELECT max(seq) FROM log)) AS epoch FROM log), v AS (SELECT epoch, w, z, sum(m) AS c FROM e JOIN h ON h.s <= e.epoch GROUP BY ALL HAVING sum(m) <> 0)
SELECT CAST(epoch AS BIGINT) AS epoch, count(*) AS view_rows, CAST(sum(c) AS BIGINT) AS copies FROM v GROUP BY epoch"""
ORACLES["chain3_source_states"] = f"WITH {log(C3)}, h AS (SELECT s, sum(m) AS m FROM ({_hist}) GROUP BY s), e AS (SELECT unnest(range(0, (SELECT max(seq) + 1 FROM log), 16)) AS s) SELECT CAST(e.s AS BIGINT) AS s, CAST(coalesce(sum(m), 0) AS BIGINT) AS copies FROM e LEFT JOIN h ON h.s <= e.s GROUP BY e.s"
_lag = lambda k="(SELECT max(seq) FROM log)": f"least({k}, seq + 8)"
_evs = f"l AS (SELECT seq, n, {_lag()} AS ev FROM log)"
ORACLES["eager_terms_by_size"] = f"""WITH {log(C3)}, {_evs} SELECT * FROM (SELECT 1 AS bound_size, count(*) AS terms FROM l UNION ALL
SELECT 2, count(*) FROM l a JOIN l b ON a.seq < b.seq AND a.n <> b.n AND a.ev >= b.seq UNION ALL
SELECT 3, count(*) FROM l a JOIN l b ON a.seq < b.seq AND a.n <> b.n AND a.ev >= b.seq JOIN l c ON b.seq < c.seq AND c.n NOT IN (a.n, b.n) AND b.ev >= c.seq) WHERE terms > 0"""
ORACLES["eager_pair_terms"] = f"WITH {log(C3)}, {_evs} SELECT count(*) AS pairs FROM l a JOIN l b ON a.seq < b.seq AND a.n <> b.n AND a.ev >= b.seq"
ORACLES["pending_depth"] = f"WITH {log(C3)}, {_evs} SELECT b.seq, count(a.seq) AS pending FROM l b LEFT JOIN l a ON a.seq < b.seq AND a.ev >= b.seq GROUP BY b.seq"
ORACLES["event_trace"] = f"""WITH {log(C3)}, {_evs} SELECT seq AS state, 0 AS phase, seq, 'source' AS site, 'S_up' AS kind FROM l UNION ALL SELECT seq, 1, seq, 'warehouse', 'W_up' FROM l
UNION ALL SELECT ev, 2, seq, 'source', 'S_qu' FROM l UNION ALL SELECT ev, 3, seq, 'warehouse', 'W_ans' FROM l"""
ORACLES["starved_updates"] = f"WITH {log(C3)}, {_evs}, t AS (SELECT seq, seq - coalesce(max(CASE WHEN ev = seq THEN seq END) OVER (ORDER BY seq), 0) AS since FROM l) SELECT seq, since FROM t WHERE since > 50"
_open = lambda rows, at: f"SELECT j.seq, '{at}' AS at, coalesce(string_agg(CAST(i.seq AS VARCHAR), ',' ORDER BY i.seq), '') AS open FROM l j LEFT JOIN l i ON {rows} GROUP BY j.seq"
ORACLES["pending_sets"] = f"WITH {log(C3)}, {_evs} {_open('i.seq < j.seq AND i.ev >= j.seq', 'W_up')} UNION ALL {_open('i.seq > j.seq AND i.seq <= j.ev', 'W_ans')}"

# answers before netting: for each set of bound relations, the logs' rows with the others as of the end
_ins = _only(RULES, "insert")


def terms(view, source: str = "log", rules=None) -> dict[tuple[int, ...], str]:
    """By the places of the bound relations: the derivations of all terms, with every query evaluated after the last update: seq, owner, bound, m and the view's columns."""
    out, names = {}, [r.name for r in view.relations]
    for mask in range(1, 1 << len(names)):
        bound = [j for j in range(len(names)) if mask >> j & 1]
        frames = {}
        for j, r in enumerate(view.relations):
            own = ", ".join(r.columns)
            logged = f"SELECT {own}, sgn AS m_{r.name}, seq AS q_{r.name} FROM {source} WHERE n = {j} AND {r.where or 'true'}"
            frames[r.name] = logged if j in bound else f"SELECT {own}, 1 AS m_{r.name} FROM ({rows_base(view, r, rules)}) UNION ALL SELECT {own}, sgn FROM {source} WHERE n = {j} AND {r.where or 'true'}"
        q = [f"q_{names[j]}" for j in bound]
        most, least = (f"{f}({', '.join(q)})" if len(q) > 1 else q[0] for f in ("greatest", "least"))
        sign = "-1 * " if len(bound) % 2 == 0 else ""
        out[tuple(bound)] = f"SELECT CAST({most} AS BIGINT) AS seq, CAST({least} AS BIGINT) AS owner, '{'+'.join(names[j] for j in bound)}' AS bound, {sign}{_signs(view)} AS m, {columns(view)} {body(view, frames)}"
    return out


def moved(view, parts: list[str]) -> str:
    """Rows sent for these terms, netted inside each."""
    out = ", ".join(view.output)
    return f"(SELECT coalesce(sum(abs(m)), 0) FROM (SELECT sum(m) AS m FROM ({' UNION ALL '.join(parts)}) GROUP BY seq, owner, bound, {out}))" if parts else "0"


_terms = terms(C3)
_single, _sent = [t for b, t in _terms.items() if len(b) == 1], [t for b, t in _terms.items() if len(b) < 3]
ORACLES["eager_answer_rows"] = f"WITH {log(C3)} SELECT seq, bound, count(*) AS rows FROM ({' UNION ALL '.join(_terms.values())}) GROUP BY seq, bound"
_remote = f"SELECT 'eager' AS algo, bound FROM ({' UNION ALL '.join(_sent)}) UNION ALL SELECT 'basic', bound FROM ({' UNION ALL '.join(_single)})"
ORACLES["cost_cube"] = f"WITH {log(C3)} SELECT coalesce(algo, 'all') AS algo, coalesce(bound, 'all') AS bound, count(*) AS rows FROM ({_remote}) GROUP BY CUBE (algo, bound)"

CO = VIEWS["cust_orders"]
ORACLES["messages_by_algo"] = f"""WITH {log(CO)}, k AS (SELECT count(*) AS k, count(*) FILTER (sgn > 0) AS i FROM log)
SELECT a AS algo, CAST(0 AS BIGINT) AS s, CAST(2 * k AS BIGINT) AS messages FROM k, (VALUES ('basic'), ('eager'), ('lazy')) AS t(a) UNION ALL SELECT 'mirror', 0, 0 UNION ALL SELECT 'keyed', 0, 2 * i FROM k
UNION ALL SELECT 'local', 0, 2 * i FROM k UNION ALL SELECT 'recompute', s, CAST(2 * ((k + s - 1) // s) AS BIGINT) FROM k, (VALUES (1), (10), (100)) AS t(s)"""
_both = {n: RULES[n] for n in ("customer", "orders")}
_stray = []
for _r in CO.relations:
    _rule = RULES[_r.name]
    _f = {x.name: (_stored(CO, x, _in(RULES[x.name], RULES[x.name].both)) if x is _r else rows_final(CO, x)) for x in CO.relations}
    _stray.append(f"SELECT {columns(CO)} {body(CO, _f)}")
ORACLES["keyed_unguarded_extra"] = " UNION ".join(_stray)
ORACLES["key_delete_only"] = f"SELECT {columns(CO)} {body(CO, {'customer': 'SELECT c_custkey FROM customer WHERE c_custkey % 97 <> 5', 'orders': 'SELECT o_orderkey, o_custkey, o_totalprice FROM orders'})}"
PL = VIEWS["part_line"]
ORACLES["local_rule_counts"] = f"""WITH {log(PL)} SELECT CASE WHEN n = 0 AND p_size >= 25 THEN 'irrelevant' WHEN n IN (0, 2) AND sgn < 0 THEN 'key_delete' ELSE 'ask' END AS rule, count(*) AS updates FROM log GROUP BY 1"""
SL = VIEWS["supp_line"]
ORACLES["supp_line_deletes"] = counted(SL, {r.name: _stored(SL, r, f"NOT {_in(RULES[r.stored], RULES[r.stored].delete)}") for r in SL.relations})
ORACLES["extremes_view_eager"] = f"SELECT s_suppkey, min(l_quantity) AS least, max(l_quantity) AS most FROM ({final_view('supp_line')}) GROUP BY s_suppkey"
_e = "e AS (SELECT *, row_number() OVER (ORDER BY ts, event_id) AS seq FROM events WHERE event_type IN ('signup', 'error'))"
ORACLES["events_clocked_schedule"] = f"""WITH {_e}, c AS (SELECT seq, ts, max(ts + to_seconds(CAST(round(value * 60) AS BIGINT))) OVER (ORDER BY seq) AS done FROM e)
SELECT a.seq, CAST(greatest(a.seq, count(b.seq)) AS BIGINT) AS ev FROM c a LEFT JOIN c b ON b.ts <= a.done GROUP BY a.seq"""
ORACLES["monitor_update_rate"] = f"WITH {_e} SELECT date_trunc('hour', ts) AS window_start, event_type AS rel, count(*) AS updates FROM e GROUP BY 1, 2"
ORACLES["snapshot_diff_log"] = "SELECT CASE WHEN o_orderkey % 97 = 3 THEN 'insert' ELSE 'delete' END AS op, o_orderkey FROM orders WHERE o_orderkey % 97 IN (3, 5)"
_fo = {r.name: rows_final(C3, r) for r in C3.relations}
ORACLES["agg_view_eager"] = f"""SELECT c_custkey, count(*) AS n_lines, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM ({_fo['customer']}) JOIN ({_fo['orders']}) ON c_custkey = o_custkey
JOIN (SELECT l_orderkey, l_extendedprice FROM lineitem WHERE NOT {_in(RULES['lineitem'], (11, 17))}) ON o_orderkey = l_orderkey GROUP BY c_custkey"""
_pair = lambda where: f"SELECT c_nationkey, o_orderstatus FROM customer JOIN orders ON c_custkey = o_custkey WHERE {where} AND c_custkey % 97 NOT IN (5, 13) AND o_orderkey % 97 NOT IN (5, 13)"
ORACLES["union_view_eager"] = f"SELECT c_nationkey, o_orderstatus, count(*) AS mult FROM ({_pair('c_nationkey < 15')} UNION ALL {_pair('c_nationkey >= 10')}) GROUP BY 1, 2"
ORACLES["diff_view_eager"] = f"SELECT c_nationkey, o_orderstatus, CAST(sum(m) AS BIGINT) AS mult FROM (SELECT *, 1 AS m FROM ({_pair('c_nationkey < 15')}) UNION ALL SELECT *, -1 FROM ({_pair('c_nationkey >= 10')})) GROUP BY 1, 2 HAVING sum(m) <> 0"
ORACLES["sql_view_eager"] = f"SELECT c_nationkey, o_orderstatus AS status, count(*) AS mult FROM ({_pair('c_acctbal BETWEEN 0 AND 5000')}) WHERE o_orderstatus <> 'F' GROUP BY 1, 2".replace("SELECT c_nationkey, o_orderstatus FROM customer", "SELECT c_nationkey, o_orderstatus FROM customer")
ORACLES["many_views_eager"] = " UNION ALL ".join(f"SELECT '{n}' AS \"view\", count(*) AS view_rows, CAST(sum(c) AS BIGINT) AS copies FROM (SELECT count(*) AS c FROM ({_pair(w)}) GROUP BY c_nationkey, o_orderstatus)" for n, w in (("low", "c_nationkey < 15"), ("high", "c_nationkey >= 10")))
_whole = f"SELECT {columns(C3)}, {_signs(C3)} AS m {body(C3, {r.name: history(C3, r, i) for i, r in enumerate(C3.relations)})}"
ORACLES["stream_chain3"] = f"WITH {log(C3)} SELECT w, z, CAST(sum(m) AS BIGINT) AS mult FROM ({_whole}) GROUP BY w, z HAVING sum(m) <> 0"

# ---- figures, with S = 4, sigma = 1/2, K = 20; C and J as the tables have them: b and w are blocks of one and two rows' width -----

_p = "p AS (SELECT *, ceil(c / 20) AS b, ceil(c / 40) AS w, CASE WHEN j < ceil(c / 20) THEN j + 1 ELSE ceil(c / 20) + 1 END AS probe FROM (SELECT CAST(greatest(c, 1) AS DOUBLE) AS c, CAST(greatest(1, (2 * l + c) // (2 * greatest(c, 1))) AS DOUBLE) AS j FROM (SELECT count(o_orderkey) AS c FROM orders), (SELECT count(l_orderkey) AS l FROM lineitem)))"
_x = lambda a, b: f"(SELECT CAST(range AS BIGINT) AS x, CAST(range AS DOUBLE) AS v FROM range({a}, {b + 1})), p"
# beyond 2^33 a double has no six digits left to round
_six = lambda e: f"CASE WHEN {e} < 8589934592 THEN round({e}, 6) ELSE {e} END"
_pairs = "v * (v - 1) / 3"
ORACLES["fig_bytes_vs_cardinality"] = f"WITH {_p} SELECT x, 2 * v * j * j AS bytes_recompute_best, 6 * v * j * j AS bytes_recompute_worst_3, 6 * j * j AS bytes_eager_best_3, 6 * j * (j + 1) AS bytes_eager_worst_3 FROM {_x(1, 100)}"
ORACLES["fig_bytes_vs_updates"] = f"WITH {_p} SELECT x, 2 * c * j * j AS bytes_recompute_best, 2 * v * c * j * j AS bytes_recompute_worst, 2 * v * j * j AS bytes_eager_best, {_six(f'(2 * v * j * j + {_pairs} * 2 * j)')} AS bytes_eager_worst FROM {_x(1, 120)}"
ORACLES["fig_io_vs_updates_s1"] = f"WITH {_p} SELECT x, 3 * b AS io1_recompute_best, 3 * v * b AS io1_recompute_worst, v * probe AS io1_eager_best, {_six(f'(v * probe + {_pairs})')} AS io1_eager_worst FROM {_x(1, 11)}"
ORACLES["fig_io_vs_updates_s2"] = f"WITH {_p} SELECT x, b * b * b AS io2_recompute_best, v * b * b * b AS io2_recompute_worst, v * b * w AS io2_eager_best, {_six(f'(v * b * w + b * ({_pairs}))')} AS io2_eager_worst FROM {_x(1, 11)}"
ORACLES["fig_bytes_vs_join_factor"] = f"WITH {_p} SELECT x, 2 * c * v * v AS bytes_recompute_best, 6 * c * v * v AS bytes_recompute_worst_3, 6 * v * v AS bytes_eager_best_3, 6 * v * (v + 1) AS bytes_eager_worst_3 FROM {_x(1, 10)}"
ORACLES["fig_messages_vs_period"] = f"WITH {log(CO)}, p AS (SELECT CAST(count(*) AS DOUBLE) AS k FROM log) SELECT x, 2 * ceil(k / v) AS messages_recompute, 2 * k AS messages_eager FROM {_x(1, 30)}"
_k = "(SELECT k, CAST(k AS DOUBLE) AS v FROM (SELECT range AS k FROM range(1, 501) UNION SELECT row_number() OVER () FROM orders WHERE o_orderkey IS NOT NULL))"
_curves = (("bytes", "best", "2 * v * j * j", "2 * c * j * j"), ("bytes", "worst", f"2 * v * j * j + {_pairs} * 2 * j", "2 * c * j * j"), ("io1", "best", "v * probe", "3 * b"), ("io1", "worst", f"v * probe + {_pairs}", "3 * b"), ("io2", "best", "v * b * w", "b * b * b"), ("io2", "worst", f"v * b * w + b * ({_pairs})", "b * b * b"))
ORACLES["crossovers"] = f"WITH {_p} " + " UNION ALL ".join(f"SELECT '{m}' AS metric, '{c}' AS curve, CAST(min(k) AS BIGINT) AS first_k FROM {_k}, p WHERE {f} >= {r}" for m, c, f, r in _curves)


def synthetic_rows(name: str, value: int, C: int, k: int) -> list[str]:
    """Rows that each kind of run on the synthetic chain is sent."""
    ids, seq, groups = f"SELECT o_orderkey AS i FROM orders WHERE o_orderkey < {C}", f"(SELECT range AS q FROM range(1, {k + 1}))", C // 4
    h = {
        "a": f"SELECT i AS w, i // 4 AS x, 0 AS qa FROM ({ids}) UNION ALL SELECT q + {C}, 0, q FROM {seq} WHERE (q - 1) % 3 = 0",
        "b": f"SELECT i // 4 AS x2, i % {groups} AS y, 0 AS qb FROM ({ids}) UNION ALL SELECT 0, 0, q FROM {seq} WHERE (q - 1) % 3 = 1",
        "c": f"SELECT i % {groups} AS y3, CASE WHEN (i // {groups}) % 2 = 0 THEN -1 ELSE 1000000 END AS z, 0 AS qc FROM ({ids}) UNION ALL SELECT 0, CASE WHEN (q // 3) % 2 = 1 THEN -1 ELSE 1000000 END, q FROM {seq} WHERE (q - 1) % 3 = 2",
    }
    join = f"FROM ({h['a']}) JOIN ({h['b']}) ON x = x2 JOIN ({h['c']}) ON y = y3 WHERE w > z"
    # a row with j inserts answers every term that binds one or two of them (all three are the warehouse's), and, at best, the last one's own term
    j = "((qa > 0)::INT + (qb > 0)::INT + (qc > 0)::INT)"
    return [
        f"SELECT CAST({value} AS BIGINT) AS {name}, 'eager_best' AS algo, count(*) FILTER ({j} > 0) AS rows {join}",
        f"SELECT CAST({value} AS BIGINT), 'eager_worst', CAST(coalesce(sum(CASE {j} WHEN 1 THEN 1 WHEN 2 THEN 3 WHEN 3 THEN 6 ELSE 0 END), 0) AS BIGINT) {join}",
        f"SELECT CAST({value} AS BIGINT), 'recompute_once', count(*) {join}",
    ]


ORACLES["synthetic_bytes_observed"] = " UNION ALL ".join(x for k in SYNTHETIC_K for x in synthetic_rows("k", k, 100, k))
ORACLES["synthetic_bytes_by_cardinality"] = " UNION ALL ".join(x for C in SYNTHETIC_C for x in synthetic_rows("C", C, C, 3))


def synthetic_queries(k: int, when: str) -> str:
    """WITH q: each query's number, relation, the inserts that its source has seen of each relation (c1, c2, c3) and those that were pending before it (p1, p2, p3)."""
    ev = "q" if when == "best" else str(k)
    seen = ", ".join(f"({ev} + {2 - r}) // 3 AS c{r + 1}" for r in range(3))
    before = ", ".join(f"(q - 1 + {2 - r}) // 3 AS p{r + 1}" if when == "worst" else f"0 AS p{r + 1}" for r in range(3))
    return f"WITH q AS (SELECT range AS q, (range - 1) % 3 AS n, {seen}, {before} FROM range(1, {k + 1}))"


# every join value has four rows in a base of a hundred, the inserts' own one more for each insert; a block has 20 rows
_blocks = lambda c, size=20: f"ceil((100 + {c}) / {size}.0)"
_io, _shared = [], []
for _n in (3, 11):
    for _when in ("best", "worst"):
        _s1 = f"CASE n WHEN 0 THEN 1 + least(4 + c2, {_blocks('c3')}) WHEN 1 THEN 2 ELSE least(4 + c2, {_blocks('c2')}) + least(4 + c2, {_blocks('c1')}) END + CASE n WHEN 0 THEN p2 + p3 WHEN 1 THEN p1 + p3 ELSE p1 + p2 END"
        _one = {0: (_blocks("c2"), _blocks("c3", 40)), 1: (_blocks("c1"), _blocks("c3", 40)), 2: (_blocks("c1"), _blocks("c2", 40))}
        _s2 = "CASE n " + " ".join(f"WHEN {n} THEN {a} * {b} + " + " + ".join(f"p{o + 1} * {_blocks(f'c{6 - n - o - 2}')}" for o in range(3) if o != n) for n, (a, b) in _one.items()) + " END"
        _io.append(f"SELECT CAST({_n} AS BIGINT) AS k, '{_when}' AS schedule, CAST(sum({_s1}) AS BIGINT) AS io_s1, CAST(sum({_s2}) AS BIGINT) AS io_s2 FROM ({synthetic_queries(_n, _when)} SELECT * FROM q)")
        _all = "CASE n WHEN 0 THEN 1 + 4 + c2 + p2 + p3 WHEN 1 THEN 2 + p1 + p3 ELSE 4 + c2 + 4 + c2 + p1 + p2 END"
        _few = "CASE n WHEN 0 THEN 1 + 4 WHEN 1 THEN 2 ELSE 4 + c2 + 4 + (p1 > 0)::INT END"
        if _n != 3:
            _shared.append(f"SELECT CAST({_n} AS BIGINT) AS k, '{_when}' AS schedule, CAST(sum({_all}) AS BIGINT) AS probe_blocks, CAST(sum({_few}) AS BIGINT) AS shared_blocks FROM ({synthetic_queries(_n, _when)} SELECT * FROM q)")
ORACLES["synthetic_io_observed"], ORACLES["synthetic_io_shared"] = " UNION ALL ".join(_io), " UNION ALL ".join(_shared)

# all queries see the last state, so pairs and triples are those of updates on different relations
_many = "k AS (SELECT count(*) AS k, count(*) FILTER (n = 0) AS a, count(*) FILTER (n = 1) AS b, count(*) FILTER (n = 2) AS c FROM log)"
_final = f"(SELECT coalesce(sum(mult), 0) FROM ({final_view('chain3')}))"
_plain = f"(SELECT sum(mult) FROM ({_basic}))"
_copies = " + ".join(f"(SELECT count(*) FROM ({rows_final(C3, r)}))" for r in C3.relations)
_cost = lambda algo, messages, terms, own, rows, size, copies="0": f"SELECT '{algo}' AS algo, CAST({messages} AS BIGINT) AS messages, CAST({terms} AS BIGINT) AS terms, CAST({own} AS BIGINT) AS local_terms, CAST({rows} AS BIGINT) AS rows_moved, CAST(4 * {rows} AS BIGINT) AS bytes_moved, CAST({size} AS BIGINT) AS mv_rows, CAST({copies} AS BIGINT) AS mirror_rows FROM k"
_period = "greatest(1, k // 4)"
ORACLES["observed_costs"] = f"WITH {log(C3)}, {_many} " + " UNION ALL ".join(
    [
        _cost("basic", "2 * k", "k", "0", moved(C3, _single), _plain),
        _cost("eager", "2 * k", "k + a * b + a * c + b * c", "a * b * c", moved(C3, _sent), _final),
        _cost("local", "2 * k", "k + a * b + a * c + b * c", "a * b * c", moved(C3, _sent), _final),
        _cost("mirror", "0", "0", "k", "0", _final, _copies),
        _cost("recompute", f"2 * ((k + {_period} - 1) // {_period})", f"(k + {_period} - 1) // {_period}", "0", f"((k + {_period} - 1) // {_period}) * {_final}", _final),
    ]
)
_bytes = {"customer": "8", "orders": "24"}
ORACLES["mirror_storage"] = " UNION ALL ".join(f"SELECT '{r.name}' AS relation, count(*) AS copies, CAST({_bytes[r.name]} * count(*) AS BIGINT) AS bytes FROM ({rows_final(CO, r)})" for r in CO.relations)


def turns(view, k: int, only: str | None) -> str:
    """WITH log and few: the first k updates when relations take turns."""
    rules = _only(RULES, only) if only else RULES
    return f"{log(view, rules)}, turn AS (SELECT *, row_number() OVER (PARTITION BY n ORDER BY seq) AS turn FROM log), few AS (SELECT * EXCLUDE (seq, turn), row_number() OVER (ORDER BY turn, n) AS seq FROM turn QUALIFY row_number() OVER (ORDER BY turn, n) <= {k})"


def after(view, only: str | None, singles: bool = False) -> str:
    """The view after the few updates, or with their own terms alone added to the first one."""
    rules, out = (_only(RULES, only) if only else RULES), ", ".join(view.output)
    hist = {r.name: f"SELECT {', '.join(r.columns)}, 1 AS m_{r.name} FROM ({rows_base(view, r, rules)}) UNION ALL SELECT {', '.join(r.columns)}, sgn FROM few WHERE n = {i}" for i, r in enumerate(view.relations)}
    rows = f"SELECT {columns(view)}, {_signs(view)} AS m {body(view, hist)}"
    if singles:
        first = f"SELECT {columns(view)}, 1 AS m {body(view, {r.name: rows_base(view, r, rules) for r in view.relations})}"
        rows = " UNION ALL ".join([first, *(f"SELECT {out}, m FROM ({t})" for b, t in terms(view, "few", rules).items() if len(b) == 1)])
    return f"SELECT {out}, sum(m) AS mult FROM ({rows}) GROUP BY {out} HAVING sum(m) <> 0"


def digest(view, k: int, only: str | None, head: str, messages: str, rows: str, singles: bool = False) -> str:
    return f"SELECT * FROM (WITH {turns(view, k, only)} SELECT {head}, CAST({messages} AS BIGINT) AS messages, CAST({rows} AS BIGINT) AS rows_moved, count(*) AS view_rows, CAST(coalesce(sum(mult), 0) AS BIGINT) AS copies FROM ({after(view, only, singles)}))"


def k_updates(algo: str, view) -> str:
    parts, own = [], ", ".join(view.output)
    for kind, only in (("inserts", "insert"), ("mixed", None)):
        rules = _only(RULES, only) if only else RULES
        t = terms(view, "few", rules)
        sent = [x for b, x in t.items() if len(b) < len(view.relations)]
        one = [x for b, x in t.items() if len(b) == 1]
        for k in FEW:
            head, number = f"'{kind}' AS kind, CAST({k} AS BIGINT) AS k", "(SELECT count(*) FROM few)"
            whole = f"(SELECT coalesce(sum(mult), 0) FROM ({after(view, only)}))"
            if algo == "basic":
                parts.append(digest(view, k, only, head, f"2 * {number}", moved(view, one), True))
            elif algo == "recompute":
                points = f"(({number} + 9) // 10)"
                parts.append(digest(view, k, only, head, f"2 * {points}", f"{points} * {whole}"))
            elif algo == "keyed":
                asked = moved(view, [f"SELECT * FROM ({x}) AS t SEMI JOIN (SELECT seq FROM few WHERE sgn > 0) AS i ON t.seq = i.seq" for x in one])
                parts.append(digest(view, k, only, head, "2 * (SELECT count(*) FROM few WHERE sgn > 0)", asked))
            else:
                parts.append(digest(view, k, only, head, f"2 * {number}", moved(view, sent)))
    return " UNION ALL ".join(parts)


for _q in ("basic", "eager", "lazy", "local", "recompute"):
    ORACLES[f"chain3_k_updates_{_q}"] = k_updates(_q, C3)
ORACLES["cust_orders_k_updates_keyed"] = k_updates("keyed", CO)
_t3 = terms(C3, "few", _ins)
# without overlap an update's own term sees the updates before it only
_best3 = []
for _i, _r in enumerate(C3.relations):
    _f = {x.name: (f"SELECT {', '.join(x.columns)}, sgn AS m_{x.name} FROM few WHERE n = {j}" if j == _i else f"SELECT {', '.join(x.columns)}, 1 AS m_{x.name} FROM ({rows_base(C3, x, _ins)})" + (f" UNION ALL SELECT {', '.join(x.columns)}, sgn FROM few WHERE n = {j}" if j < _i else "")) for j, x in enumerate(C3.relations)}
    _best3.append(f"SELECT {_i} AS seq, 0 AS owner, '' AS bound, {_signs(C3)} AS m, {columns(C3)} {body(C3, _f)}")
_at3 = lambda upto: f"(SELECT coalesce(sum(m), 0) FROM (SELECT {_signs(C3)} AS m {body(C3, {r.name: f'SELECT *, 1 AS m_{r.name} FROM ({rows_base(C3, r, _ins)})' + (f' UNION ALL SELECT {chr(44).join(r.columns)}, sgn FROM few WHERE n = {i}' if i < upto else '') for i, r in enumerate(C3.relations)})}))"
ORACLES["chain3_three_updates"] = " UNION ALL ".join(
    digest(C3, 3, "insert", f"'{n}' AS method", m, rows)
    for n, m, rows in (
        ("eager_best", "6", moved(C3, _best3)),
        ("eager_worst", "6", moved(C3, [x for b, x in _t3.items() if len(b) < 3])),
        ("recompute_best", "2", _at3(3)),
        ("recompute_worst", "6", f"{_at3(1)} + {_at3(2)} + {_at3(3)}"),
    )
)
ORACLES["cust_supp_balance_band"] = "SELECT c_custkey, s_suppkey FROM customer JOIN supplier ON abs(c_acctbal - s_acctbal) <= 1"
ORACLES["fig_messages_by_method"] = f"WITH {log(CO)} SELECT CAST(seq AS BIGINT) AS k, CAST(2 AS BIGINT) AS recompute_once, CAST(2 * seq AS BIGINT) AS recompute_each, CAST(2 * seq AS BIGINT) AS eager, CAST(0 AS BIGINT) AS mirror FROM log"
_c = "(SELECT n AS c, ceil(n / 20.0) AS i, ceil(n / 40.0) AS i2, j FROM (SELECT unnest(range(1, CAST(greatest(500, 20 * (j + 3)) AS BIGINT) + 1)) AS n, j FROM p))"
ORACLES["crossovers_in_cardinality"] = f"WITH {_p} " + " UNION ALL ".join(f"SELECT '{m}' AS metric, '{c}' AS curve, CAST(min(c) AS BIGINT) AS first_c FROM {_c} WHERE {f} <= {r}" for m, c, f, r in (("bytes", "best", "6 * j * j", "2 * c * j * j"), ("bytes", "worst", "6 * j * (j + 1)", "2 * c * j * j"), ("io1", "best", "3 * least(i, j) + 3", "3 * i"), ("io1", "worst", "3 * least(i, j) + 6", "3 * i"), ("io2", "best", "3 * i * i2", "i * i * i"), ("io2", "worst", "3 * i * (i2 + 1)", "i * i * i")))
# epochs of a lag end with the log; an update shows alone once the two queries that may correct it, one after the other, are answered
ORACLES["staleness_by_algo"] = f"WITH {log(SL)}, k AS (SELECT count(*) AS k FROM log) SELECT a AS algo, CAST(least(k, m) AS BIGINT) AS most FROM k, (VALUES ('eager', 1000000000), ('mirror', 0), ('recompute', 50), ('lazy', 17), ('local', 17), ('patient', 17)) AS t(a, m)"
_refs = (("lineitem", "l_orderkey", "orders", "o_orderkey"), ("orders", "o_custkey", "customer", "c_custkey"), ("events", "user_id", "customer", "c_custkey"), ("labels", "doc_id", "documents", "doc_id"))
ORACLES["foreign_keys_hold"] = " UNION ALL ".join(f"SELECT '{c}.{a}' AS reference, NOT EXISTS (SELECT 1 FROM {c} WHERE {a} IS NOT NULL AND {a} NOT IN (SELECT {b} FROM {p})) AS holds" for c, a, p, b in _refs)
ORACLES |= {"example_suite": examples.suite_sql(), "levels": examples.level_sql()}
