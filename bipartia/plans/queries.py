"""Registered queries over the given tables, and the same answers in DuckDB's SQL."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from bipartia.operators import applications as apps
from bipartia.operators import baselines, cost, grouped, layer, order, reduce, temporal, twohop, uncertain, vertex
from bipartia.sources.registry import GRAPHS, duck_edges, knn_graph, load

Query = Callable[[SparkSession, str], DataFrame]
COUNT = "DECIMAL(38,0)"


def choose_sql(n: str, k: int) -> str:
    """C(n, k) in SQL, in 128-bit integers; 0 if n < k."""
    out = f"CAST({n} AS HUGEINT)"
    for i in range(1, k):  # every quotient is a binomial, so the division is exact
        out = f"({out} * greatest({n} - {i}, 0) // {i + 1})"
    return out


def tuples_sql(p: int, of: str = "u", by: str = "v") -> str:
    """Ordered p-tuples of one side around each vertex of the other, over a table e."""
    joins = " ".join(f"JOIN e e{k} ON e{k}.{by} = e1.{by} AND e{k - 1}.{of} < e{k}.{of}" for k in range(2, p + 1))
    names = ", ".join(f"e{k}.{of} AS l{k}" for k in range(1, p + 1))
    keys = ", ".join(f"e{k}.{of}" for k in range(1, p + 1))
    return f"SELECT {names}, count(*) AS c FROM e e1 {joins} GROUP BY {keys}"


def count_sql(graph: str, p: int, q: int, weights: str | None = None) -> str:
    """The count, from tuples of the side with fewer vertices."""
    own, other, of, by = (p, q, "u", "v") if p <= q else (q, p, "v", "u")
    return f"WITH e AS ({duck_edges(graph)}), t AS ({tuples_sql(own, of, by)}) SELECT CAST(coalesce(sum({choose_sql('c', other)}), 0) AS {COUNT}) AS n FROM t"


def list_sql(graph: str, p: int, q: int, weights: str | None = None) -> str:
    """All bicliques ``l1.., r1..`` with, for weighted edges, the product of probabilities ``prob``."""
    frm, first = ["e a11"], True
    conds = []
    for i in range(1, p + 1):
        for j in range(1, q + 1):
            if first:
                first = False
                continue
            on = []
            on.append(f"a{i}{j}.u = a{i}1.u" if j > 1 else f"a{i}1.u > a{i - 1}1.u")
            on.append(f"a{i}{j}.v = a1{j}.v" if i > 1 else f"a1{j}.v > a1{j - 1}.v")
            frm.append(f"JOIN e a{i}{j} ON " + " AND ".join(on))
    cols = ", ".join([f"a{i}1.u AS l{i}" for i in range(1, p + 1)] + [f"a1{j}.v AS r{j}" for j in range(1, q + 1)])
    prob = " * ".join(f"a{i}{j}.pr" for i in range(1, p + 1) for j in range(1, q + 1))
    return f"WITH e AS ({duck_edges(graph, weights)}) SELECT {cols}{f', {prob} AS prob' if weights else ''} FROM {' '.join(frm)} {' '.join(conds)}"


def core_sql(graph: str, alpha: int, beta: int, rounds: int = 10) -> str:
    steps = [f"e0 AS ({duck_edges(graph)})"]
    for k in range(rounds):
        steps.append(f"e{k + 1} AS MATERIALIZED (SELECT * FROM e{k} WHERE u IN (SELECT u FROM e{k} GROUP BY u HAVING count(*) >= {alpha}) AND v IN (SELECT v FROM e{k} GROUP BY v HAVING count(*) >= {beta}))")
    return f"WITH {', '.join(steps)} SELECT u, v FROM e{rounds}"


_queries: dict[str, Query] = {}
_oracles: dict[str, str] = {}


def _add(name: str, query: Query, sql: str | None = None) -> None:
    _queries[name] = query
    if sql:
        _oracles[name] = sql


def _graph(name: str, weights: str | None = None) -> Callable[[SparkSession, str], object]:
    return lambda s, d: load(s, d, name, weights)


# --- graphs and building blocks -----------------------------------------------------------------------------------------

for _g in GRAPHS:
    _add(f"graph_{_g}", lambda s, d, g=_g: load(s, d, g).edges, duck_edges(_g))
for _g in ("user_prop", "supp_part", "doc_line"):
    _add(f"describe_{_g}", lambda s, d, g=_g: load(s, d, g).describe(), f"WITH e AS ({duck_edges(_g)}), n AS (SELECT count(DISTINCT u) AS n_u, count(DISTINCT v) AS n_v, count(*) AS m FROM e) SELECT *, round(2 * m / (n_u + n_v), 6) AS avg_degree FROM n")
for _s in ("u", "v"):
    _add(f"degrees_{_s}", lambda s, d, side=_s: load(s, d, "cust_part").degrees(side), f"SELECT {_s} AS id, count(*) AS deg FROM ({duck_edges('cust_part')}) GROUP BY {_s}")
_add("adjacency_u", lambda s, d: load(s, d, "user_type").adjacency("u").select("id", F.array_join("nbrs", ",").alias("nbrs"), "deg"), f"SELECT u AS id, string_agg(v, ',' ORDER BY v) AS nbrs, count(*) AS deg FROM ({duck_edges('user_type')}) GROUP BY u")
_pairs = "SELECT a.{o} AS a, b.{o} AS b, count(*) AS common FROM e a JOIN e b ON a.{m} = b.{m} AND a.{o} < b.{o} GROUP BY a.{o}, b.{o} HAVING count(*) >= {t}"
_add("two_hop_u", lambda s, d: twohop.two_hop_pairs(load(s, d, "cust_part"), "u", 2), f"WITH e AS ({duck_edges('cust_part')}) " + _pairs.format(o="u", m="v", t=2))
_add("two_hop_v", lambda s, d: twohop.two_hop_pairs(load(s, d, "vec_dim"), "v", 3), f"WITH e AS ({duck_edges('vec_dim')}) " + _pairs.format(o="v", m="u", t=3))
_add("two_hop_both", lambda s, d: twohop.two_hop_both(load(s, d, "user_hour"), 3, 4), f"WITH e AS ({duck_edges('user_hour')}) SELECT 'u' AS side, a::VARCHAR AS a, b::VARCHAR AS b, common FROM ({_pairs.format(o='u', m='v', t=4)}) UNION ALL SELECT 'v' AS side, a::VARCHAR AS a, b::VARCHAR AS b, common FROM ({_pairs.format(o='v', m='u', t=3)})")
_add("two_hop_degree", lambda s, d: twohop.two_hop_degree(load(s, d, "cust_part"), "u", 2), f"WITH e AS ({duck_edges('cust_part')}), p AS (SELECT a.u AS id, b.u AS o FROM e a JOIN e b ON a.v = b.v AND a.u <> b.u GROUP BY a.u, b.u HAVING count(*) >= 2) SELECT i.id, count(o) AS d2 FROM (SELECT DISTINCT u AS id FROM e) i LEFT JOIN p ON p.id = i.id GROUP BY i.id")
_add("common_neighbors", lambda s, d: twohop.common_neighbors(load(s, d, "user_prop"), [1, 2]), f"WITH e AS ({duck_edges('user_prop')}) SELECT v FROM e WHERE u IN (1, 2) GROUP BY v HAVING count(*) = 2")
_add("rank_degree", lambda s, d: order.rank_vertices(load(s, d, "cust_part"), "u"), f"SELECT u AS id, -count(*) AS r FROM ({duck_edges('cust_part')}) GROUP BY u")
_add("rank_random", lambda s, d: order.rank_vertices(load(s, d, "cust_part"), "u", "random", seed="7"), f"SELECT id, ('0x' || substr(md5('7|' || id::VARCHAR), 1, 15))::BIGINT AS r FROM (SELECT DISTINCT u AS id FROM ({duck_edges('cust_part')}))")


def core_numbers_sql(graph: str, rounds: int = 40) -> str:
    """Core numbers by peeling: k grows when no vertex is below it; each step drops one round of vertices."""
    steps = [f"a AS MATERIALIZED (SELECT 'u' AS side, u::VARCHAR AS id, 'v' AS t, v::VARCHAR AS near FROM ({duck_edges(graph)}) UNION ALL SELECT 'v', v::VARCHAR, 'u', u::VARCHAR FROM ({duck_edges(graph)}))"]
    steps.append("c0 AS MATERIALIZED (SELECT side, id, count(*) AS core FROM a GROUP BY side, id)")
    for k in range(rounds):
        held = f"SELECT a.side, a.id, c.core AS x, row_number() OVER (PARTITION BY a.side, a.id ORDER BY c.core DESC) AS r FROM a JOIN c{k} c ON c.side = a.t AND c.id = a.near"
        steps.append(f"c{k + 1} AS MATERIALIZED (SELECT side, id, max(least(x, r)) AS core FROM ({held}) GROUP BY side, id)")
    return f"WITH {', '.join(steps)} SELECT side, id, CAST(core AS BIGINT) AS core FROM c{rounds}"


_add("core_rank", lambda s, d: order.core_numbers(load(s, d, "page_link")), core_numbers_sql("page_link"))
_add("oriented_edges", lambda s, d: order.orient(twohop.two_hop_pairs(load(s, d, "user_hour"), "u", 4), order.rank_vertices(load(s, d, "user_hour"), "u")), f"WITH e AS ({duck_edges('user_hour')}), d AS (SELECT u, count(*) AS d FROM e GROUP BY u), p AS ({_pairs.format(o='u', m='v', t=4)}) SELECT CASE WHEN x.d > y.d OR (x.d = y.d AND a < b) THEN a ELSE b END AS a, CASE WHEN x.d > y.d OR (x.d = y.d AND a < b) THEN b ELSE a END AS b, common FROM p JOIN d x ON x.u = a JOIN d y ON y.u = b")
for _g, _a, _b in (("doc_line", 3, 3), ("page_link", 4, 4), ("doc_token", 4, 4)):
    _add(f"core_{_g}_{_a}_{_b}", lambda s, d, g=_g, a=_a, b=_b: reduce.ab_core(load(s, d, g), a, b)[0].edges, core_sql(_g, _a, _b))
_add("edge_sample_20", lambda s, d: load(s, d, "cust_part").sample_edges(20, "x").edges, f"SELECT * FROM ({duck_edges('cust_part')}) WHERE ('0x' || substr(md5('x|' || u::VARCHAR || '|' || v::VARCHAR), 1, 8))::BIGINT % 100 < 20")

# --- counts and lists ---------------------------------------------------------------------------------------------------

for _g, _p, _q in (("cust_part", 2, 2), ("cust_part", 3, 3), ("user_hour", 2, 6), ("user_hour", 3, 3), ("user_prop", 2, 6), ("page_link", 3, 3), ("page_link", 4, 4), ("doc_line", 2, 6), ("doc_token", 2, 2), ("order_part", 2, 2), ("vec_dim", 6, 2), ("nation_brandtype", 2, 2)):
    _add(f"count_{_g}_{_p}_{_q}", lambda s, d, g=_g, p=_p, q=_q: layer.layer_walk(load(s, d, g), p, q), count_sql(_g, _p, _q))
# counts past 38 digits, as text
_add("count_user_type_20_2", lambda s, d: layer.layer_walk(load(s, d, "user_type"), 20, 2, wide=True), f"SELECT CAST(n AS VARCHAR) AS n FROM ({count_sql('user_type', 20, 2)})")
# the default setting and the grid p + q = 8 on the default graphs; ordered tuples of the larger ones are beyond SQL
for _g in ("user_hour", "doc_token", "user_prop", "order_part"):
    for _p in range(2, 7):
        if f"count_{_g}_{_p}_{8 - _p}" not in _queries:
            _add(f"count_{_g}_{_p}_{8 - _p}", lambda s, d, g=_g, p=_p: layer.layer_walk(load(s, d, g), p, 8 - p), count_sql(_g, _p, 8 - _p) if _g == "user_hour" or min(_p, 8 - _p) == 2 else None)


def workload(name: str, **how) -> Query:
    """The settings and results of an experiment's runs; seconds are left out, as they differ from run to run."""
    from bipartia.plans import workloads

    return lambda s, d: workloads.as_table(s, workloads.WORKLOADS[name](s, d, **how), "seconds")


def workload_sql(columns: str, rows: list[tuple[str, str]]) -> str:
    """A row of settings, given as words, for each count."""
    cell = lambda c, v: ("NULL" if v == "-" else f"'{v}'") + f' AS "{c}"'
    named = [(", ".join(cell(c, v) for c, v in zip(columns.split(), values.split())), sql) for values, sql in rows]
    return " UNION ALL ".join(f"SELECT {settings}, CAST((SELECT n FROM ({sql})) AS VARCHAR) AS n" for settings, sql in named)


def sampled_sql(graph: str, percent: int, p: int, q: int) -> str:
    return count_sql(graph, p, q).replace(f"({duck_edges(graph)})", f"(SELECT * FROM ({duck_edges(graph)}) WHERE ('0x' || substr(md5('|' || u::VARCHAR || '|' || v::VARCHAR), 1, 8))::BIGINT % 100 < {percent})", 1)


_l33, _two = count_sql("page_link", 3, 3), ("user_hour", "user_prop")
_orders = [f"page_link layer_walk {o}" for o in order.ORDERS] + [f"page_link vertex_walk {o}" for o in order.ORDERS[:3]]
_add("workload_orderings", workload("orderings", graphs=("page_link",), p=3, q=3), workload_sql("graph method order", [(x, _l33) for x in _orders]))
_methods = [(f"{g} {p} {q} {m}", count_sql(g, p, q)) for g in ("page_link",) for p, q in ((2, 4), (3, 3), (4, 2)) for m in ("layer_walk", "vertex_walk", "maximal_expand")]
_add("workload_methods", workload("methods", graphs=("page_link",), grid=((2, 4), (3, 3), (4, 2))), workload_sql("graph p q method", _methods))
_add("workload_edge_scaling", workload("edge_scaling", graphs=("user_hour",)), workload_sql("graph percent", [(f"user_hour {k}", sampled_sql("user_hour", k, 4, 4)) for k in (20, 40, 60, 80, 100)]))
_add("workload_partitions", workload("partitions", graphs=_two, tasks=(1, 4)), workload_sql("graph tasks", [(f"{g} {k}", count_sql(g, 2, 2)) for g in _two for k in (1, 4)]))
_add("workload_butterflies", workload("butterflies", graphs=_two), workload_sql("graph method", [(f"{g} {m}", count_sql(g, 2, 2)) for g in _two for m in ("layer_walk", "wedge", "wedge_priority")]))
_add("workload_pattern_sizes", workload("pattern_sizes"), workload_sql("graph p q", [(f"user_prop {p} {q}", count_sql("user_prop", p, q)) for p, q in ((2, 2), (6, 2), (2, 6))]))
_add("workload_reduction", workload("reduction", graphs=("page_link",), p=3, q=3))
_add("workload_cohesion", workload("cohesion"))
_likely = [(f"page_link 2 2 backbone -", count_sql("page_link", 2, 2))] + [(f"page_link 2 2 {m} {t}", f"SELECT count(*) AS n FROM ({list_sql('page_link', 2, 2, 'uniform')}) WHERE prob >= {t}") for t in (0.01, 0.1) for m in ("prob_prune", "prob_verify")]
_add("workload_uncertain_sizes", workload("uncertain_sizes", graphs=("page_link",), grid=((2, 2),), thresholds=(0.01, 0.1)), workload_sql("graph p q method t", _likely))


def expression_groups(s: SparkSession, d: str) -> DataFrame:
    """The likeliest groups of vectors and dimensions, weighted by measured level."""
    from bipartia.plans import workloads

    return layer.flat(workloads.expression_groups(s, d, p=2, q=2, t=0.1), 2, 2).withColumn("prob", F.round("prob", 9))


_add("workload_expression_groups", expression_groups)
_variants: dict[str, dict] = {"fixed_u": {"layer": "u"}, "fixed_v": {"layer": "v"}, "noreduce": {"reduce": False}, "exactcost": {"exact_cost": True}, "sqlengine": {"engine": "sql"}, "edgesplit": {"split": "edge"}, "adaptivesplit": {"split": "adaptive", "heavy": 3}, "order_random": {"order": "random"}, "order_core": {"order": "core"}, "order_twohop": {"order": "two_hop_degree"}}
for _n, _how in _variants.items():
    _add(f"{_n}_page_link_3_3", lambda s, d, how=_how: layer.layer_walk(load(s, d, "page_link"), 3, 3, **how), count_sql("page_link", 3, 3))
for _n, _how in {"vwalk": {}, "vwalk_random": {"order": "random"}, "vwalk_noreduce": {"reduce": False}}.items():
    _add(f"{_n}_page_link_2_2", lambda s, d, how=_how: vertex.vertex_walk(load(s, d, "page_link"), 2, 2, **how), count_sql("page_link", 2, 2))
_add("vwalk_stats_page_link_2_2", lambda s, d: vertex.vertex_walk(load(s, d, "page_link"), 2, 2, stats=True))
_add("grouped_user_hour_3_3", lambda s, d: grouped.grouped_count(load(s, d, "user_hour"), 3, 3), count_sql("user_hour", 3, 3))
_add("brute_bench_token_2_2", lambda s, d: grouped.brute_force(reduce.reduce_graph(load(s, d, "bench_token"), 2, 2), 2, 2), count_sql("bench_token", 2, 2))
for _g, _p, _q in (("page_link", 2, 2), ("page_link", 3, 3), ("cust_part", 3, 3)):
    _add(f"list_{_g}_{_p}_{_q}", lambda s, d, g=_g, p=_p, q=_q: layer.flat(layer.layer_walk(load(s, d, g), p, q, "list"), p, q), list_sql(_g, _p, _q))
_add("maximal_expand_page_link_3_3", lambda s, d: baselines.maximal_expand(load(s, d, "page_link"), 3, 3), count_sql("page_link", 3, 3))
_add("maximal_page_link", lambda s, d: baselines.maximal_bicliques(load(s, d, "page_link"), 2, 2))
for _g in ("cust_part", "user_hour", "doc_line", "user_prop"):
    _add(f"butterfly_{_g}", lambda s, d, g=_g: baselines.wedge_butterfly(load(s, d, g)), count_sql(_g, 2, 2))
for _g in ("user_hour", "page_link"):
    _add(f"butterfly_priority_{_g}", lambda s, d, g=_g: baselines.wedge_butterfly_priority(load(s, d, g)), count_sql(_g, 2, 2))
_add("clustering_user_hour", lambda s, d: apps.clustering_coefficient(load(s, d, "user_hour")), f"WITH e AS ({duck_edges('user_hour')}), b AS ({count_sql('user_hour', 2, 2)}), w AS (SELECT sum((du - 1) * (dv - 1)) AS w FROM e JOIN (SELECT u, count(*) AS du FROM e GROUP BY u) USING (u) JOIN (SELECT v, count(*) AS dv FROM e GROUP BY v) USING (v)) SELECT round(4 * n::DOUBLE / w, 9) AS coefficient FROM b, w")

# --- cost model ---------------------------------------------------------------------------------------------------------

_add("exact_d_u", lambda s, d: cost.exact_two_hop_degree(load(s, d, "cust_part"), "u", 2), f"WITH e AS ({duck_edges('cust_part')}), p AS (SELECT a.u AS id, b.u AS o FROM e a JOIN e b ON a.v = b.v AND a.u <> b.u GROUP BY a.u, b.u HAVING count(*) >= 2), x AS (SELECT i.id, count(o) AS d2 FROM (SELECT DISTINCT u AS id FROM e) i LEFT JOIN p ON p.id = i.id GROUP BY i.id) SELECT 'u' AS layer, count(*) AS n, CAST(sum(d2) AS BIGINT) AS d, CAST(count(*) * sum(d2 * d2) - sum(d2) * sum(d2) AS BIGINT) AS variance FROM x")
_add("estimate_d_u", lambda s, d: cost.estimate_two_hop_degree(load(s, d, "cust_part"), "u", 2), f"WITH e AS ({duck_edges('cust_part')}), i AS (SELECT DISTINCT u AS id FROM e), n AS (SELECT count(*) AS n, CAST(ceil(0.01 * count(*)) AS BIGINT) AS r FROM i), k AS (SELECT id FROM (SELECT id, row_number() OVER (ORDER BY md5('|' || id::VARCHAR), id) AS w FROM i), n WHERE w <= r), p AS (SELECT a.u AS id, b.u AS o FROM e a JOIN k ON a.u = k.id JOIN e b ON a.v = b.v AND a.u <> b.u GROUP BY a.u, b.u HAVING count(*) >= 2), x AS (SELECT k.id, count(o) AS d2 FROM k LEFT JOIN p ON p.id = k.id GROUP BY k.id) SELECT 'u' AS layer, n, r, round((SELECT avg(d2) FROM x) * n, 6) AS d_hat FROM n")


def costs_sql(graph: str, p: int, q: int) -> str:
    """Both layers' summed two-hop degrees and the cost they foretell."""
    one = []
    for side, other, own, tau in (("u", "v", p, q), ("v", "u", q, p)):
        near = f"SELECT a.{side} AS id, b.{side} AS o FROM e a JOIN e b ON a.{other} = b.{other} AND a.{side} <> b.{side} GROUP BY a.{side}, b.{side} HAVING count(*) >= {tau}"
        one.append(f"SELECT '{side}' AS layer, {own} AS own, (SELECT count(*) FROM ({near}))::DOUBLE AS d, (SELECT count(DISTINCT {side}) FROM e) AS n, (SELECT max(c) FROM (SELECT count(*) AS c FROM e GROUP BY {side})) AS d_max")
    return f"WITH e AS ({duck_edges(graph)}), t AS ({' UNION ALL '.join(one)}) SELECT layer, {p}::INTEGER AS p, {q}::INTEGER AS q, d, round(d / n, 6) AS avg_degree, d_max, round(pow(d / n, greatest(own - 2, 0)) * d * d_max, 3) AS cost FROM t"


for _p, _q in ((2, 2), (4, 4), (2, 6), (6, 2)):
    _add(f"cost_model_{_p}_{_q}", lambda s, d, p=_p, q=_q: cost.layer_costs(load(s, d, "user_hour"), p, q, exact=True).withColumn("cost", F.round("cost", 3)), costs_sql("user_hour", _p, _q))
_add("estimate_with_replacement", lambda s, d: cost.estimate_with_replacement(load(s, d, "cust_part"), "u", 2, 50))


# --- uncertain graphs ---------------------------------------------------------------------------------------------------

_add("prob_edges_user_prop", lambda s, d: load(s, d, "user_prop", "uniform").edges.withColumn("pr", F.round("pr", 9)), f"SELECT u, v, round(pr, 9) AS pr FROM ({duck_edges('user_prop', 'uniform')})")
_add("prob_edges_rating", lambda s, d: load(s, d, "cust_part", "rating").edges, duck_edges("cust_part", "rating"))
for _n, _f in (("prune", uncertain.prob_prune), ("verify", uncertain.prob_verify)):
    _add(f"prob_{_n}_count_cust_part_2_2", lambda s, d, f=_f: f(load(s, d, "cust_part", "uniform"), 2, 2, 0.1), f"SELECT CAST(count(*) AS {COUNT}) AS n FROM ({list_sql('cust_part', 2, 2, 'uniform')}) WHERE prob >= 0.1")
    _add(f"prob_{_n}_count_page_link_2_2", lambda s, d, f=_f: f(load(s, d, "page_link", "uniform"), 2, 2, 0.01), f"SELECT CAST(count(*) AS {COUNT}) AS n FROM ({list_sql('page_link', 2, 2, 'uniform')}) WHERE prob >= 0.01")
    _add(f"prob_{_n}_list_page_link_3_3", lambda s, d, f=_f: layer.flat(f(load(s, d, "page_link", "uniform"), 3, 3, 0.01, "list"), 3, 3).withColumn("prob", F.round("prob", 9)), f"SELECT * REPLACE (round(prob, 9) AS prob) FROM ({list_sql('page_link', 3, 3, 'uniform')}) WHERE prob >= 0.01")
_add("result_sizes_page_link_2_2", lambda s, d: uncertain.result_sizes(load(s, d, "page_link", "uniform"), 2, 2, [1e-3, 1e-2, 1e-1]), f"WITH l AS ({list_sql('page_link', 2, 2, 'uniform')}) SELECT t, CAST((SELECT count(*) FROM l WHERE prob >= t) AS {COUNT}) AS n FROM (VALUES (0.001::DOUBLE), (0.01::DOUBLE), (0.1::DOUBLE)) x(t)")
_add("expected_count_page_link_2_2", lambda s, d: uncertain.expected_count(load(s, d, "page_link", "uniform"), 2, 2).select(F.round("expected", 6).alias("expected")), f"SELECT round(sum(prob), 6) AS expected FROM ({list_sql('page_link', 2, 2, 'uniform')})")
_add("top_uncertain_page_link", lambda s, d: layer.flat(uncertain.top_uncertain(load(s, d, "page_link", "uniform"), 2, 2, 0.1, 10), 2, 2).withColumn("prob", F.round("prob", 9)), f"SELECT * REPLACE (round(prob, 9) AS prob) FROM ({list_sql('page_link', 2, 2, 'uniform')}) WHERE prob >= 0.1 ORDER BY prob DESC LIMIT 10")

# --- applications -------------------------------------------------------------------------------------------------------

_l22 = f"({list_sql('page_link', 2, 2)})"
_add("participation_u", lambda s, d: apps.participation(load(s, d, "page_link"), 2, 2, "u"), f"SELECT id, CAST(count(*) AS {COUNT}) AS n FROM (SELECT unnest([l1, l2]) AS id FROM {_l22}) GROUP BY id")
_add("participation_v", lambda s, d: apps.participation(load(s, d, "page_link"), 2, 2, "v"), f"SELECT id, CAST(count(*) AS {COUNT}) AS n FROM (SELECT unnest([r1, r2]) AS id FROM {_l22}) GROUP BY id")
_add("edge_support", lambda s, d: apps.edge_participation(load(s, d, "page_link"), 2, 2), f"SELECT u, v, CAST(count(*) AS {COUNT}) AS n FROM (SELECT unnest([l1, l1, l2, l2]) AS u, unnest([r1, r2, r1, r2]) AS v FROM {_l22}) GROUP BY u, v")
_add("cohesive_pairs", lambda s, d: apps.cohesive_groups(load(s, d, "page_link"), 2, 2), f"SELECT l1 AS a, l2 AS b, CAST(count(*) AS {COUNT}) AS n FROM {_l22} GROUP BY l1, l2")
_add("outsiders", lambda s, d: apps.outsiders(load(s, d, "order_part"), 2, 2), f"SELECT DISTINCT u AS id FROM ({duck_edges('order_part')}) WHERE u NOT IN (SELECT unnest([l1, l2]) FROM ({list_sql('order_part', 2, 2)}))")
_add("density_page_link_2_2", lambda s, d: apps.biclique_density(load(s, d, "page_link"), 2, 2), f"WITH e AS ({duck_edges('page_link')}) SELECT (SELECT n FROM ({count_sql('page_link', 2, 2)}))::DOUBLE / (count(DISTINCT u) + count(DISTINCT v)) AS density FROM e")
# 10 neighbours and itself for each of n vectors, so 11 n edges into n targets
_add("gnn_naive", lambda s, d: apps.naive_sums(knn_graph(s, d)), "SELECT CAST(10 * count(*) AS BIGINT) AS sums FROM embeddings")
_add("gnn_bicliques", lambda s, d: apps.aggregation_sums(g := knn_graph(s, d), apps.greedy_disjoint(apps.merged_bicliques(g, 3, 3))))
_add("gnn_pair_hierarchy", lambda s, d: apps.pair_hierarchy(knn_graph(s, d)))

# --- surroundings -------------------------------------------------------------------------------------------------------


def heaviest(s: SparkSession, d: str) -> DataFrame:
    """The three customers with most parts in each market segment, and their share of its edges."""
    deg = load(s, d, "cust_part").degrees("u")
    c = s.read.parquet(f"{d}/customer.parquet").select("c_custkey", "c_mktsegment")
    t = deg.join(c, deg["id"] == c["c_custkey"])
    w = Window.partitionBy("c_mktsegment")
    ranked = t.select("c_mktsegment", "id", "deg", F.row_number().over(w.orderBy(F.desc("deg"), "id")).alias("r"), F.round(F.col("deg") / F.sum("deg").over(w), 9).alias("share"))
    return ranked.where("r <= 3")


def profile(s: SparkSession, d: str) -> DataFrame:
    """Edges by region and segment with all subtotals."""
    e = load(s, d, "cust_part").edges
    c, n, r = (s.read.parquet(f"{d}/{t}.parquet") for t in ("customer", "nation", "region"))
    t = e.join(c, e["u"] == c["c_custkey"]).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return t.cube("r_name", "c_mktsegment").agg(F.grouping_id().alias("level"), F.count("*").alias("edges"))


_add("heaviest_customers", heaviest, f"WITH t AS (SELECT c_mktsegment, u AS id, count(*) AS deg FROM ({duck_edges('cust_part')}) JOIN customer ON u = c_custkey GROUP BY ALL) SELECT * FROM (SELECT c_mktsegment, id, deg, row_number() OVER (PARTITION BY c_mktsegment ORDER BY deg DESC, id) AS r, round(deg / sum(deg) OVER (PARTITION BY c_mktsegment), 9) AS share FROM t) WHERE r <= 3")
_add("edge_profile_cube", profile, f"SELECT r_name, c_mktsegment, grouping(r_name, c_mktsegment) AS level, count(*) AS edges FROM ({duck_edges('cust_part')}) JOIN customer ON u = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, c_mktsegment)")


def stream_edges(s: SparkSession, d: str) -> DataFrame:
    from bipartia.streaming.edges import edge_stream, whole_windows, windowed_edges

    day = windowed_edges(edge_stream(s, f"{d}/events.parquet"), "1 day")
    return whole_windows(day).groupBy("window_start").agg(F.count("*").alias("edges"), F.sum("n").alias("events"))


_add("stream_window_edges", stream_edges, "SELECT window_start, count(*) AS edges, CAST(sum(n) AS BIGINT) AS events FROM (SELECT date_trunc('day', ts)::TIMESTAMP AS window_start, user_id, event_type, count(*) AS n FROM events WHERE user_id IS NOT NULL AND event_type IS NOT NULL AND ts IS NOT NULL GROUP BY ALL) GROUP BY window_start")


def stream_counts(s: SparkSession, d: str) -> DataFrame:
    from bipartia.streaming.edges import edge_stream, windowed_biclique_count

    return windowed_biclique_count(edge_stream(s, f"{d}/events.parquet"), 2, 2)


_add("stream_window_bicliques", stream_counts, f"WITH e AS (SELECT DISTINCT time_bucket(INTERVAL '7 days', ts, TIMESTAMP '1970-01-01') AS w, user_id AS u, event_type AS v FROM events WHERE user_id IS NOT NULL AND event_type IS NOT NULL AND ts IS NOT NULL), t AS (SELECT a.w, count(*) AS c FROM e a JOIN e b ON a.w = b.w AND a.u = b.u AND a.v < b.v GROUP BY a.w, a.v, b.v) SELECT x.w AS window_start, CAST(coalesce(sum({choose_sql('c', 2)}), 0) AS {COUNT}) AS n FROM (SELECT DISTINCT w FROM e) x LEFT JOIN t ON t.w = x.w GROUP BY x.w")


def shipped_prices(s: SparkSession, d: str) -> DataFrame:
    """The total of the customer's last order up to the day that each line was shipped."""
    o = s.read.parquet(f"{d}/orders.parquet").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", F.col("o_orderdate").alias("day"), F.col("o_totalprice").alias("price"))
    lines = s.read.parquet(f"{d}/lineitem.parquet").select("l_orderkey", "l_linenumber", F.col("l_shipdate").alias("day"))
    lines = lines.join(o.select("l_orderkey", "o_custkey"), "l_orderkey")
    return temporal.as_of(lines, o, "o_custkey", "day", "price").select("l_orderkey", "l_linenumber", "price")


_add("shipped_prices_as_of", shipped_prices, "WITH o AS (SELECT o_custkey, o_orderdate AS day, max(o_totalprice) AS price FROM orders GROUP BY ALL), l AS (SELECT l_orderkey, l_linenumber, l_shipdate AS day, o_custkey FROM lineitem JOIN orders ON o_orderkey = l_orderkey) SELECT l_orderkey, l_linenumber, price FROM l ASOF LEFT JOIN o ON l.o_custkey = o.o_custkey AND l.day >= o.day")
_add("co_occurring_events", lambda s, d: temporal.co_occurrences(s.read.parquet(f"{d}/events.parquet"), "event_type", "ts", "event_id", 300), "SELECT a.event_type AS key, a.event_id AS one, b.event_id AS two FROM events a JOIN events b ON a.event_type = b.event_type AND b.ts - a.ts <= INTERVAL 300 SECONDS AND (a.ts < b.ts OR (a.ts = b.ts AND a.event_id < b.event_id))")
_add("degree_curve_cust_part", lambda s, d: temporal.degree_curve(load(s, d, "cust_part").degrees("u")), f"WITH t AS (SELECT deg, count(*) AS n FROM (SELECT u, count(*) AS deg FROM ({duck_edges('cust_part')}) GROUP BY u) GROUP BY deg) SELECT deg, n, CAST(sum(deg * n) OVER w AS BIGINT) AS edges, round(sum(deg * n) OVER w / sum(deg * n) OVER (), 9) AS share, lag(deg) OVER w AS lower, lead(deg) OVER w AS higher FROM t WINDOW w AS (ORDER BY deg)")
_add("quarter_day_pivot", lambda s, d: s.read.parquet(f"{d}/events.parquet").withColumn("quarter", F.expr("concat('q', floor(hour(ts) / 6))")).groupBy("event_type").pivot("quarter", ["q0", "q1", "q2", "q3"]).count().na.fill(0), "SELECT event_type, " + ", ".join(f"count(*) FILTER (hour(ts) // 6 = {k}) AS q{k}" for k in range(4)) + " FROM events GROUP BY event_type")


def stream_of(use: str) -> Query:
    """A stream over events, run to the end of what is there."""

    def run(s: SparkSession, d: str) -> DataFrame:
        from bipartia.streaming import edges

        stream = edges.edge_stream(s, f"{d}/events.parquet")
        if use == "first":
            return edges.drained(edges.first_edges(stream))
        if use == "followed":
            return edges.drained(edges.followed(stream, "click", "error", 3600))
        buyers = s.read.parquet(f"{d}/customer.parquet").select("c_custkey", "c_mktsegment")
        return edges.drained(edges.enriched(stream, buyers, "c_custkey")).groupBy("c_mktsegment", "v").agg(F.count("*").alias("n"))

    return run


_add("stream_first_edges", stream_of("first"), "SELECT DISTINCT date_trunc('day', ts)::TIMESTAMP AS window_start, user_id AS u, event_type AS v FROM events WHERE user_id IS NOT NULL AND event_type IS NOT NULL AND ts IS NOT NULL")
_add("stream_followed", stream_of("followed"), "SELECT a.user_id AS u, a.ts AS t1, b.ts AS t2 FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'error' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 3600 SECONDS")
_add("stream_enriched", stream_of("enriched"), "SELECT c_mktsegment, event_type AS v, count(*) AS n FROM events JOIN customer ON c_custkey = user_id WHERE event_type IS NOT NULL AND ts IS NOT NULL GROUP BY ALL")


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_oracles)
