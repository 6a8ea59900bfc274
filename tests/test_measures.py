"""Measures and searches on the running example."""

import itertools
import math
import random
from collections import Counter

import pytest
from pyspark.sql import functions as F

from bipartia.functions import combinatorics
from bipartia.model import BipartiteGraph
from bipartia.operators import cost, layer, reduce, search, uncertain
from bipartia.operators.order import core_numbers
from bipartia.plans import measures

RUNNING = {0: [2], 1: [1, 2, 3], 2: [0, 1, 2, 3, 4], 3: [2, 3, 4, 5], 4: [4, 5]}


def test_measures_and_searches(spark):
    g = BipartiteGraph(spark.createDataFrame([(u, v) for u, vs in RUNNING.items() for v in vs], "u long, v long"))
    profile = {r["layer"]: (r["pairs"], r["d"]) for r in measures.graph_profile(g, 2, 3).collect()}
    assert profile == {"u": (2, 4), "v": (6, 12)}
    told = measures.reduction_report(g, 2, 3)
    assert (told["m_before"], told["m_after"]) == (15, 10)
    assert measures.density_bounds(g)["degeneracy"] == 2
    assert int(search.bicliques_containing(g, 2, 3, 2).first()["n"]) == 2
    drawn = search.sample_bicliques(g, 2, 2, 3).collect()
    assert len(drawn) == 3 and all(v in RUNNING[u] for r in drawn for u in r["left"] for v in r["right"])
    search.register_functions(spark)
    assert spark.sql("SELECT * FROM biclique_subsets(array('a', 'b', 'c'), 2)").count() == 3


def test_bitriangles_of_complete_graphs(spark):
    g = BipartiteGraph(spark.createDataFrame([(u, v) for u in range(3) for v in range(3)], "u long, v long"))
    assert int(search.bitriangle_count(g).first()["n"]) == 6


def test_counts_beyond_38_digits(spark):
    sizes = spark.createDataFrame([(1500, 10, "a"), (400, 3, "a"), (30, 1, "b"), (5, 7, "b")], "size long, n long, k string")
    want = {"a": 10 * math.comb(1500, 20) + 3 * math.comb(400, 20), "b": math.comb(30, 20)}
    got = {r["k"]: r["n"] for r in combinatorics.binomial_sum(sizes, 20, ["k"], wide=True).collect()}
    assert got == {k: str(v) for k, v in want.items()}
    assert combinatorics.binomial_sum(sizes.drop("k"), 20, wide=True).first()[0] == str(sum(want.values()))
    assert combinatorics.binomial_sum(sizes.limit(0), 20, wide=True).first()[0] == "0"
    with pytest.raises(Exception, match="38 digits"):
        combinatorics.binomial_sum(sizes, 20).collect()


@pytest.mark.parametrize("k", (0, 1, 2, 5, 30))
def test_binomials_are_exact(spark, k):
    got = spark.range(0, 60).select("id", combinatorics.choose(F.col("id"), k, 59).alias("c")).collect()
    assert [int(r["c"]) for r in got] == [math.comb(r["id"], k) for r in got]


def test_core_numbers_of_random_graphs(spark):
    for seed in range(3):
        r = random.Random(seed)
        edges = {(r.randrange(20), r.randrange(15)) for _ in range(110)}
        left, core, k = set(edges), {}, 0
        while left:
            deg = Counter(x for u, v in left for x in (("u", u), ("v", v)))
            low = {x for x, n in deg.items() if n < k + 1}
            if not low:
                k += 1
                continue
            core |= {x: k for x in low}
            left = {(u, v) for u, v in left if ("u", u) not in low and ("v", v) not in low}
            core |= {x: k for x in deg if x not in core and not any(x in (("u", u), ("v", v)) for u, v in left)}
        got = core_numbers(BipartiteGraph(spark.createDataFrame(sorted(edges), "u long, v long"))).collect()
        assert {(x["side"], x["id"]): x["core"] for x in got} == core


def test_dictionaries_and_worlds(spark):
    g = BipartiteGraph(spark.createDataFrame([("b", 7), ("a", 9), ("c", 7)], "u string, v long"))
    coded, u, v = g.encoded()
    assert sorted(map(tuple, u.collect())) == [(0, "a"), (1, "b"), (2, "c")] and sorted(map(tuple, v.collect())) == [(0, 7), (1, 9)]
    assert sorted(map(tuple, coded.edges.collect())) == [(0, 1), (1, 0), (2, 0)]
    p = BipartiteGraph(g.edges.withColumn("pr", F.lit(0.5)))
    worlds = uncertain.sample_worlds(p, 200)
    assert 200 < worlds.count() < 400
    one = worlds.where("world = 1")
    assert uncertain.world_log_probability(p, one).first()[0] == pytest.approx(3 * math.log(0.5))


def test_draws_needed_and_their_interval(spark):
    g = BipartiteGraph(spark.createDataFrame([(u, v) for u, vs in RUNNING.items() for v in vs], "u long, v long"))
    # degrees (0, 1, 2, 1, 0): D = 4, variance 14, so 14 / (0.1 * 0.25 * 16) = 35
    assert cost.runs_needed(5, 4, 6, 0.5, 0.1) == 35
    inside = sum(r["low"] <= 4 <= r["high"] for k in range(5) for r in cost.estimate_with_replacement(g, "u", 3, 60, 0.1, str(k)).collect())
    assert inside >= 4


def test_one_hop_more_of_reduction_loses_nothing(spark):
    g = BipartiteGraph(spark.createDataFrame([(u, v) for u, vs in RUNNING.items() for v in vs], "u long, v long"))
    for gain in (0.0, 0.5, 1.1):
        h = reduce.reduce_graph(g, 3, 2, gain)
        assert layer.layer_walk(h, 3, 2, reduce=False).first()[0] == 1


def test_orders_share_one_reduction(spark, monkeypatch):
    from bipartia.operators import layer, vertex
    from bipartia.plans import workloads

    g = BipartiteGraph(spark.createDataFrame([(u, v) for u in range(5) for v in range(4) if (u + v) % 4], "u int, v int"))
    monkeypatch.setattr(workloads, "load", lambda *a: g)
    monkeypatch.setattr(workloads, "ORDERS", ("degree",))
    for module in (layer, vertex):
        monkeypatch.setattr(module, "reduce_graph", None)
    near = {u: {v for v in range(4) if (u + v) % 4} for u in range(5)}
    want = sum(math.comb(len(near[a] & near[b]), 2) for a, b in itertools.combinations(near, 2))
    assert [r["n"] for r in workloads.orderings(spark, "", graphs=("any",), p=2, q=2)] == [str(want)] * 2


def test_runs_of_the_reduction_read_the_table_once(spark, monkeypatch):
    from bipartia.model import BipartiteGraph
    from bipartia.operators import layer, vertex
    from bipartia.plans import workloads

    read = spark.sparkContext.accumulator(0)
    edges = [(u, v) for u in range(6) for v in range(5) if (u + v) % 4]
    rows = spark.sparkContext.parallelize(edges, 1).map(lambda e: (read.add(1), e)[1])
    monkeypatch.setattr(workloads, "load", lambda *a: BipartiteGraph(spark.createDataFrame(rows, "u int, v int")))
    for module, walk in ((layer, "layer_walk"), (vertex, "vertex_walk")):
        monkeypatch.setattr(module, walk, lambda g, p, q, reduce: g.edges.selectExpr("count(*) as n"))
    out = workloads.reduction(spark, "", graphs=("any",), p=2, q=2)
    assert [(r["edges"], r["n"]) for r in out] == [(len(edges), str(len(edges)))] * 4
    assert read.value == len(edges)
