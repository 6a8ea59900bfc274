"""Methods against each other, brute force and worked examples."""

import hashlib
import itertools
import math
import random

import pytest
from pyspark.sql import functions as F

from bipartia.model import BipartiteGraph
from bipartia.operators import applications as apps
from bipartia.operators import baselines, cost, grouped, layer, reduce, twohop, uncertain, vertex
from bipartia.operators.layer import walk_root

RUNNING = {0: [2], 1: [1, 2, 3], 2: [0, 1, 2, 3, 4], 3: [2, 3, 4, 5], 4: [4, 5]}
TRAP = [(0, 0), (0, 1), (1, 2), (2, 0), (2, 1), (2, 2), (3, 0), (3, 1)]


def graph(spark, edges):
    return BipartiteGraph(spark.createDataFrame(edges, "u long, v long"))


@pytest.fixture(scope="module")
def running(spark):
    return graph(spark, [(u, v) for u, vs in RUNNING.items() for v in vs])


def brute(edges, p, q):
    e = set(edges)
    us, vs = sorted({u for u, _ in e}), sorted({v for _, v in e})
    return {(a, b) for a in itertools.combinations(us, p) for b in itertools.combinations(vs, q) if all((x, y) in e for x in a for y in b)}


def n(df):
    return int(df.first()["n"])


def listed(df):
    return sorted((tuple(r["left"]), tuple(r["right"])) for r in df.collect())


@pytest.mark.parametrize("p,q,want", [(1, 2, 20), (2, 2, 8), (2, 3, 2), (3, 2, 1), (3, 1, 6), (3, 3, 0)])
def test_layer_walk_counts(running, p, q, want):
    assert n(layer.layer_walk(running, p, q)) == want


def test_layer_walk_variants_agree(running):
    for how in ({"layer": "u"}, {"layer": "v"}, {"reduce": False, "layer": "u"}, {"engine": "sql", "layer": "u"}, {"split": "edge", "layer": "u"}, {"order": "random", "layer": "u"}):
        assert n(layer.layer_walk(running, 3, 2, **how)) == 1, how


def test_a_split_root_is_searched_through_its_triangles(spark):
    r = random.Random(11)
    edges = {(u, v) for u in range(9) for v in range(9) if r.random() < 0.6}
    g = graph(spark, edges)
    for p, q in ((3, 2), (4, 2), (4, 3)):
        want = len(brute(edges, p, q))
        for how in ({"split": "adaptive", "heavy": 3}, {"split": "edge"}, {"split": "root"}, {"engine": "sql"}):
            assert n(layer.layer_walk(g, p, q, layer="u", **how)) == want, (p, q, how)
    pairs = layer.two_hop_pairs(g, "u", 2)
    ends = {(x.a, x.b) for x in pairs.collect()}
    triangles = sum({(a, b), (a, c), (b, c)} <= ends for a, b, c in itertools.combinations(range(9), 3))
    assert layer.by_edge(pairs.select("a", "b")).count() == len(ends) + triangles
    weights = {x: round(0.3 + 0.7 * r.random(), 3) for x in sorted(edges)}
    w = BipartiteGraph(spark.createDataFrame([(u, v, x) for (u, v), x in weights.items()], "u long, v long, pr double"))
    want = sum(math.prod(weights[x, y] for x in a for y in b) >= 0.05 for a, b in brute(edges, 3, 2))
    assert want > 0
    for heavy in (0, 3, 1000):
        assert n(uncertain.prob_prune(w, 3, 2, 0.05, layer="u", heavy=heavy)) == want


def test_lists_are_the_worked_example(running):
    want = [((1, 2), (1, 2, 3)), ((2, 3), (2, 3, 4))]
    assert listed(layer.layer_walk(running, 2, 3, "list")) == want
    assert listed(vertex.vertex_walk(running, 2, 3, "list")) == want


def test_two_sided_walk_has_no_duplicates(spark, running):
    assert n(vertex.vertex_walk(graph(spark, TRAP), 2, 2)) == 3
    assert n(vertex.vertex_walk(running, 2, 2)) == 8


def test_walk_root_against_brute_force():
    for seed in range(200):
        r = random.Random(seed)
        edges = {(u, v) for u in range(6) for v in range(6) if r.random() < 0.5}
        for p, q in ((2, 2), (3, 2), (4, 1), (3, 3)):
            total = 0
            for root in range(6):
                own = {v for u, v in edges if u == root}
                masks = [sum(1 << v for u, v in edges if u == w and v in own) for w in range(root + 1, 6)]
                total += sum(math.comb(m.bit_count(), q) for _, m in walk_root([m for m in masks if m.bit_count() >= q], p, q))
            assert total == len(brute(edges, p, q))


def test_baselines(running):
    assert n(baselines.wedge_butterfly(running)) == n(baselines.wedge_butterfly_priority(running)) == 8
    assert n(baselines.maximal_expand(running, 2, 2)) == n(grouped.grouped_count(running, 2, 2)) == n(grouped.brute_force(running, 2, 2)) == 8


def test_core_and_two_hop(running):
    core, rounds = reduce.ab_core(running, 2, 3)
    assert {r["u"] for r in core.edges.collect()} == {1, 2, 3} and rounds >= 1
    assert {(r["a"], r["b"]) for r in twohop.two_hop_pairs(running, "u", 3).collect()} == {(1, 2), (2, 3)}
    assert {r["id"]: r["d2"] for r in twohop.two_hop_degree(running, "u", 3).collect()} == {0: 0, 1: 1, 2: 2, 3: 1, 4: 0}


def test_estimator_is_unbiased_over_all_draws(running):
    told = cost.exact_two_hop_degree(running, "u", 3).first()
    assert (told["d"], told["variance"]) == (4, 14)
    assert cost.runs_needed(20, 38, 38 * 38, 0.5, 0.1) >= 1
    assert cost.choose_layer(running, 2, 3, exact=True) == "u"


def test_uncertain_rules_never_change_results(spark):
    r = random.Random(5)
    rows = [(u, v, round(0.3 + 0.7 * r.random(), 3)) for u in range(7) for v in range(7) if r.random() < 0.6]
    g = BipartiteGraph(spark.createDataFrame(rows, "u long, v long, pr double"))
    pr = {(u, v): x for u, v, x in rows}
    want = sum(math.prod(pr[x, y] for x in a for y in b) >= 0.1 for a, b in brute(pr, 2, 2))
    for rules in (frozenset(), {"star"}, {"terminate"}, {"refine"}, uncertain.RULES):
        assert n(uncertain.prob_prune(g, 2, 2, 0.1, rules=frozenset(rules))) == want
    assert n(uncertain.prob_verify(g, 2, 2, 0.1)) == want
    total = math.fsum(math.prod(pr[x, y] for x in a for y in b) for a, b in brute(pr, 2, 2))
    assert uncertain.expected_count(g, 2, 2).first()[0] == pytest.approx(total)


def test_pruning_state_of_the_worked_example():
    stars = {0: 0.63, 1: 0.56, 2: 0.5, 3: 0.3}
    assert uncertain.prune(dict(stars), 2, 0.4, uncertain.RULES) is None
    assert set(uncertain.prune(dict(stars), 2, 0.3, uncertain.RULES)) == {0, 1, 2}


def merged_one_by_one(edges):
    """Additions when the pair of operands that most targets share is merged, one at a time, until none is shared."""
    held, sums = {}, 0
    for u, v in edges:
        held.setdefault(v, set()).add((1, str(u)))
    while True:
        shared = {}
        for own in held.values():
            for pair in itertools.combinations(sorted(own), 2):
                shared[pair] = shared.get(pair, 0) + 1
        keys = ((-n, a[0] + b[0], hashlib.md5(f"{a[1]}+{b[1]}".encode()).hexdigest(), a, b) for (a, b), n in shared.items() if n > 1)
        n, _, _, a, b = min(keys, default=(0, 0, "", None, None))
        if not n:
            return sums + sum(len(own) - 1 for own in held.values())
        sums += 1
        for own in held.values():
            if {a, b} <= own:
                own -= {a, b}
                own.add((a[0] + b[0], f"({a[1]}+{b[1]})"))


@pytest.mark.parametrize("edges", [
    sorted({(random.Random(f"{k}{v}").randrange(14), v) for v in range(24) for k in range(9)}),
    [(u, v) for v in (0, 1) for u in range(300, 420)],
], ids=["random", "two targets of 120 sources"])
def test_pair_hierarchy_is_that_of_single_merges(spark, edges):
    got = apps.pair_hierarchy(BipartiteGraph(spark.createDataFrame(edges, "u int, v int"))).first()[0]
    assert got == merged_one_by_one(edges)


def test_aggregation_example(spark):
    edges = [(a, b) for b, xs in {"A": "ABC", "B": "ABCD", "C": "ABC", "D": "BD"}.items() for a in xs]
    g = BipartiteGraph(spark.createDataFrame(edges, "u string, v string"))
    chosen = apps.greedy_disjoint(apps.merged_bicliques(g, 3, 3))
    assert apps.naive_sums(g).first()[0] == 8
    assert apps.aggregation_sums(g, chosen).first()[0] == 4
    assert apps.pair_hierarchy(g).first()[0] <= 5
    feats = spark.createDataFrame([("A", 1.0), ("B", 2.0), ("C", 4.0), ("D", 8.0)], "u string, x double")
    got = {r["v"]: r["x"] for r in apps.aggregate_features(g, chosen, feats).collect()}
    assert got == {"A": 7.0, "B": 15.0, "C": 7.0, "D": 10.0}


def test_participation_sums_to_the_count(running):
    per_u = apps.participation(running, 2, 2, "u").agg(F.sum("n")).first()[0]
    per_edge = apps.edge_participation(running, 2, 2).agg(F.sum("n")).first()[0]
    assert (per_u, per_edge) == (16, 32)


def test_degenerate_graphs(spark):
    empty = graph(spark, [])
    assert n(layer.layer_walk(empty, 2, 2)) == 0
    assert n(layer.layer_walk(graph(spark, [(1, 1)]), 1, 1)) == 1
    assert n(layer.layer_walk(graph(spark, [(1, k) for k in range(5)]), 2, 2)) == 0
    doubled = BipartiteGraph.from_table(spark.createDataFrame([(1, 1), (1, 1), (None, 2)], "a long, b long"), "a", "b")
    assert doubled.edges.count() == 1
    for p, q in ((0, 1), (1, 0)):
        with pytest.raises(ValueError):
            layer.layer_walk(empty, p, q)


def test_counts_beyond_64_bits(spark):
    g = graph(spark, [(u, v) for u in range(60) for v in range(4)])
    assert n(layer.layer_walk(g, 30, 2, layer="v")) == math.comb(60, 30) * 6


@pytest.mark.parametrize("name", ["stream_window_edges", "stream_window_bicliques"])
def test_streams_hold_no_window_back(spark, name):
    import duckdb

    from bipartia.plans.queries import oracle_sql, queries

    data = "/root/testdata/sf0.001"
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{data}/events.parquet'")
    got = sorted(tuple(r) for r in queries()[name](spark, data).withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd HH:mm:ss")).collect())
    want = con.execute(f"SELECT * REPLACE (strftime(window_start, '%Y-%m-%d %H:%M:%S') AS window_start) FROM ({oracle_sql()[name]})").fetchall()
    assert got == sorted(want) and got[-1][0] >= "2024-01-25"


@pytest.mark.parametrize("name, weights", [("vec_dim", "level"), ("user_hour", "level"), ("user_prop", "normal")])
def test_weights_by_level_and_normal(spark, name, weights):
    from bipartia.sources.registry import load

    e = load(spark, "/root/testdata/sf0.001", name, weights).edges
    least, top, mean, n, m = e.agg(F.min("pr"), F.max("pr"), F.mean("pr"), F.count("*"), F.count_distinct("u", "v")).first()
    assert n == m > 0 and 0 < least < top <= 1
    assert top == 1 if weights == "level" else abs(mean - 0.6) < 0.05
