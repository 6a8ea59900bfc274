"""Classes of vertices with equal neighbours, and counts by blocks that make no row a wedge."""

import itertools
import math
import random

import pytest
from pyspark.sql import functions as F

from bipartia.model import BipartiteGraph
from bipartia.operators import blocks, layer, twohop
from bipartia.session import cut


def graph(spark, seed=3, n_u=24, n_v=9, density=0.5):
    """A random graph in which some left vertices repeat the neighbours of others."""
    r = random.Random(seed)
    lists = [{v for v in range(n_v) if r.random() < density} for _ in range(n_u // 2)]
    lists += [set(r.choice(lists)) for _ in range(n_u - len(lists))]
    near = {f"u{k}": s for k, s in enumerate(lists) if s}
    rows = [(u, v) for u, s in near.items() for v in s]
    return BipartiteGraph(spark.createDataFrame(rows, "u string, v int")), near


@pytest.mark.parametrize("split, heavy", [("root", 0), ("edge", 0), ("adaptive", 4), ("adaptive", 2000)])
def test_sets_over_classes_equal_every_combination(spark, split, heavy):
    g, near = graph(spark)
    for p, q in ((2, 2), (3, 2), (4, 1), (5, 3)):
        shared = (len(set.intersection(*(near[u] for u in c))) for c in itertools.combinations(near, p))
        want = sum(math.comb(s, q) for s in shared if s >= q)
        assert layer.layer_walk(g, p, q, layer="u", split=split, heavy=heavy).first()[0] == want


@pytest.mark.parametrize("cells, step", [(1, 1), (1 << 24, 16)])
def test_search_without_dense_matrices_and_in_small_steps(spark, monkeypatch, cells, step):
    g, near = graph(spark, 5)
    monkeypatch.setattr(blocks, "CELLS", cells)
    monkeypatch.setattr(blocks, "STEP", step)
    table = blocks.twin_classes(g, rank=g.degrees("u").withColumnRenamed("deg", "r")).toArrow()
    for p in (2, 3, 4):
        search = blocks.Search(table, 2)
        for k in range(table.num_rows):
            search.root(k, p)
        want: dict[int, int] = {}
        for c in itertools.combinations(near, p):
            s = len(set.intersection(*(near[u] for u in c)))
            if s >= 2:
                want[s] = want.get(s, 0) + 1
        assert search.sizes == want


def test_many_equal_vertices_are_counted_without_their_sets(spark):
    rows = spark.range(2000).selectExpr("id as u", "explode(array(1, 2, 3, 4)) as v")
    assert layer.layer_walk(BipartiteGraph(rows), 4, 3, layer="u").first()[0] == math.comb(2000, 4) * 4


@pytest.mark.parametrize("parts", [1, 3, 40])
def test_two_hop_degrees_and_pairs_over_blocks(spark, monkeypatch, parts):
    monkeypatch.setattr(blocks, "blocks_of", lambda classes: parts)
    g, near = graph(spark, 7)
    common = {(a, b): len(near[a] & near[b]) for a in near for b in near if a != b}
    want = {a: sum(common[a, b] >= 3 for b in near if a != b) for a in near}
    assert {r["id"]: r["d2"] for r in twohop.two_hop_degree(g, "u", 3).collect()} == want
    some = spark.createDataFrame([("u1",), ("u5",), ("u13",)], "id string")
    assert {r["id"]: r["d2"] for r in twohop.two_hop_degree(g, "u", 3, some).collect()} == {k: want[k] for k in ("u1", "u5", "u13") if k in want}
    pairs = {(r["a"], r["b"]): r["common"] for r in blocks.pair_rows(g, "u", 3).collect()}
    assert pairs == {k: n for k, n in common.items() if k[0] < k[1] and n >= 3}
    assert sum(int(r["n"]) for r in blocks.pair_sizes(g, "u", 3).collect()) == len(pairs)


def test_two_sided_walk_over_classes(spark):
    from bipartia.operators.vertex import vertex_walk

    g, near = graph(spark, 11, 14, 7)
    for p, q in ((1, 2), (2, 2), (3, 2), (2, 3)):
        shared = (len(set.intersection(*(near[u] for u in c))) for c in itertools.combinations(near, p))
        want = sum(math.comb(s, q) for s in shared if s >= q)
        for how in ({}, {"order": "random"}, {"prune": frozenset()}):
            assert vertex_walk(g, p, q, **how).first()[0] == want
        assert vertex_walk(g, p, q, "list").count() == want


def test_two_sided_walk_counts_equal_vertices_at_once(spark):
    from bipartia.operators.vertex import vertex_walk

    rows = spark.range(1500).selectExpr("id as u", "explode(array(1, 2, 3)) as v")
    assert vertex_walk(BipartiteGraph(rows), 3, 2, order="random").first()[0] == math.comb(1500, 3) * 3


def test_variance_of_large_two_hop_degrees_is_exact(spark, monkeypatch):
    from bipartia.operators import cost

    big = spark.createDataFrame([(1, 3_000_000_000), (2, 3_000_000_001)], "id long, d2 long")
    monkeypatch.setattr(cost, "two_hop_degree", lambda *a: big)
    assert cost.exact_two_hop_degree(BipartiteGraph(big)).first()["variance"] == 1


def test_maximal_bicliques_over_classes(spark):
    from bipartia.operators.baselines import maximal_bicliques

    g, near = graph(spark, 13, 12, 6)
    want = set()
    for n in range(1, len(near) + 1):
        for c in itertools.combinations(sorted(near), n):
            shared = set.intersection(*(near[u] for u in c))
            if len(c) >= 2 and len(shared) >= 2 and {u for u in near if near[u] >= shared} == set(c):
                want.add((c, tuple(sorted(shared))))
    got = [(tuple(r["left"]), tuple(r["right"])) for r in maximal_bicliques(g, 2, 2).collect()]
    assert len(got) == len(set(got)) and set(got) == want


def test_pairs_of_equal_vertices_shuffle_no_wedge(spark):
    from bipartia.operators.applications import cohesive_groups

    rows = spark.range(300).selectExpr("id as u", "explode(array(1, 2, 3)) as v")
    pairs = cohesive_groups(BipartiteGraph(rows), 2, 2)
    assert "HashAggregate" not in pairs._jdf.queryExecution().executedPlan().toString()
    assert {(r["n"]) for r in pairs.collect()} == {3} and pairs.where("a < b").distinct().count() == math.comb(300, 2)


@pytest.mark.parametrize("cells, step", [(1, 1), (1 << 24, 16)])
def test_search_over_weighed_neighbours(spark, monkeypatch, cells, step):
    monkeypatch.setattr(blocks, "CELLS", cells)
    monkeypatch.setattr(blocks, "STEP", step)
    g, near = graph(spark, 17, 16, 6)
    near = {u: {(v, k) for v in s for k in range(v + 1)} for u, s in near.items()}  # v + 1 neighbours alike for each v
    copied = BipartiteGraph(spark.createDataFrame([(u, f"{v}-{k}") for u, s in near.items() for v, k in s], "u string, v string"))
    table = layer.searched(copied, "degree", 3).toArrow()
    assert max(len(x) for x in table.column("nbrs").to_pylist()) <= 6
    for p in (1, 2, 3, 4):
        search = blocks.Search(table, 3)
        for k in range(table.num_rows):
            search.root(k, p)
        want: dict[int, int] = {}
        for c in itertools.combinations(near, p):
            s = len(set.intersection(*(near[u] for u in c)))
            if s >= 3:
                want[s] = want.get(s, 0) + 1
        assert search.sizes == want


def test_a_count_takes_the_layer_whose_search_over_classes_is_smaller(spark):
    # 40 different left vertices, 50 copies of each: over vertices the right layer looks cheaper, over classes the left one
    r = random.Random(2)
    lists = [r.sample(range(60), 6) for _ in range(40)]
    rows = [(50 * i + k, v) for i, s in enumerate(lists) for k in range(50) for v in s]
    g = BipartiteGraph(spark.createDataFrame(rows, "u int, v int"))
    side, sizes = layer._cheaper(g, 4, 4, "degree", "adaptive", 2000)
    assert side == "u"
    shared = {}
    for c in itertools.combinations_with_replacement(range(40), 4):
        s = len(set.intersection(*(set(lists[i]) for i in c)))
        if s >= 4:
            shared[s] = shared.get(s, 0) + math.prod(math.comb(50, c.count(i)) for i in set(c))
    got: dict[int, int] = {}
    for x in sizes.collect():
        got[x["size"]] = got.get(x["size"], 0) + int(x["n"])
    assert got == shared


def test_likely_pairs_are_counted_without_listing_them(spark, monkeypatch):
    from bipartia.operators import uncertain

    r = random.Random(4)
    for n in (2, 3, 40):
        stars = {k: r.choice([0.5, 0.25, 0.1, r.random()]) for k in range(n)}
        for t in (0.05, 0.125, 0.25, 0.3):
            want = sum(1 for _ in uncertain.likely_subsets(stars, 2, t))
            with monkeypatch.context() as m:
                m.setattr(uncertain, "likely_subsets", None)
                assert uncertain.count_likely(stars, 2, t) == want


def test_result_sizes_list_no_biclique(spark, monkeypatch):
    from bipartia.operators import uncertain

    g = BipartiteGraph(spark.range(40).selectExpr("id as u", "explode(array(1, 2, 3)) as v").selectExpr("u", "v", "0.5D as pr"))
    monkeypatch.setattr(uncertain, "prob_prune", None)
    got = {x["t"]: int(x["n"]) for x in uncertain.result_sizes(g, 2, 2, [0.05, 0.0625, 0.07]).collect()}
    assert got == {0.05: math.comb(40, 2) * 3, 0.0625: math.comb(40, 2) * 3, 0.07: 0}


@pytest.mark.parametrize("fast", [0, 1 << 40])
def test_common_middles_of_blocks_by_wedges_and_by_products(monkeypatch, fast):
    import numpy as np
    import pyarrow as pa

    monkeypatch.setattr(blocks, "FAST", fast)
    monkeypatch.setattr(blocks, "STEP", 64)
    r = random.Random(9)
    weight = {y: r.choice([1, 2, 1 << 30]) for y in range(12)}

    def block(n, weighed):
        lists = [sorted(y for y in range(12) if r.random() < 0.6) for _ in range(n)]
        own = {"w": [[weight[y] for y in s] for s in lists]} if weighed else {}
        return lists, blocks.Block(pa.table({"k": list(range(n)), "m": [1] * n, "nbrs": pa.array(lists, pa.list_(pa.int32())), **own}))

    for weighed in (False, True):
        (la, a), (lb, b) = block(17, weighed), block(23, weighed)
        size = lambda x, y: sum(weight[m] if weighed else 1 for m in set(x) & set(y))  # noqa: E731, B023
        for two, lists, same in ((b, lb, False), (a, la, True)):
            got = {(i, j): n for x in blocks.overlaps(a, two, 4, same) for i, j, n in zip(*map(np.ndarray.tolist, x))}
            assert got == {(i, j): n for i in range(17) for j in range(i + 1 if same else 0, len(lists)) if (n := size(la[i], lists[j])) >= 4}


@pytest.mark.parametrize("parts", [1, 5])
def test_wedges_by_priority_are_counted_over_classes(spark, monkeypatch, parts):
    from bipartia.operators import baselines

    monkeypatch.setattr(blocks, "blocks_of", lambda classes: parts)
    for seed, n_u, n_v in ((3, 24, 9), (4, 8, 14)):
        g, near = graph(spark, seed, n_u, n_v)
        assert baselines.wedge_butterfly_priority(g).first()[0] == sum(math.comb(len(near[a] & near[b]), 2) for a, b in itertools.combinations(near, 2))


def test_priority_wedges_of_many_equal_vertices_are_no_rows(spark):
    from bipartia.operators import baselines

    plans, kept = {}, baselines.cut

    def cut(df, label):
        plans[label] = df._jdf.queryExecution().executedPlan().toString()
        return kept(df, label)

    g = BipartiteGraph(spark.range(400).selectExpr("id as u", "explode(array(1, 2, 3)) as v"))
    with pytest.MonkeyPatch.context() as m:
        m.setattr(baselines, "cut", cut)
        assert baselines.wedge_butterfly_priority(g).first()[0] == math.comb(400, 2) * 3
    assert "Join" not in plans["sizes"]


def test_a_block_meets_itself_in_one_order_of_rows(spark):
    import pyarrow as pa

    classes = blocks.twin_classes(graph(spark)[0])
    found = lambda a, b, same: pa.table({"same": [same], "one": [a is b]})
    got = blocks.by_blocks(classes, "same boolean, one boolean", found, 3, []).collect()
    assert any(r["same"] for r in got) and all(r["same"] == r["one"] for r in got)


def test_every_task_of_a_search_reads_the_classes_and_shuffles_no_copy(spark, monkeypatch):
    plans, was = [], blocks.for_every_task

    def kept(rows, tasks):
        out = was(rows, tasks)
        plans.append(out._jdf.queryExecution().executedPlan().toString())
        assert {(r["task"], r["n"]) for r in out.groupBy("task").agg(F.count("*").alias("n")).collect()} == {(t, rows.count()) for t in range(tasks)}
        assert out.rdd.getNumPartitions() == tasks
        return out

    monkeypatch.setattr(blocks, "for_every_task", kept)
    g, near = graph(spark, 11)
    want = sum(math.comb(len(set.intersection(*(near[u] for u in c))), 3) for c in itertools.combinations(near, 3))
    assert layer.layer_walk(g, 3, 3).first()[0] == want
    assert len(plans) == 3 and not any("Exchange" in x for x in plans)


def test_orders_of_one_graph_share_its_classes(spark, monkeypatch):
    from bipartia.operators import order, vertex

    made, was = [], order.twin_classes
    monkeypatch.setattr(order, "twin_classes", lambda *a, **b: made.append(a[1]) or was(*a, **b))
    monkeypatch.setattr(layer, "twin_classes", None)  # no walk makes its own
    g, near = graph(spark, 19, 30, 12)
    g = BipartiteGraph(cut(g.edges))
    want = sum(math.comb(len(set.intersection(*(near[u] for u in c))), 3) for c in itertools.combinations(near, 3))
    both = order.Common(g)
    for o in ("core", "two_hop_degree"):
        assert layer.layer_walk(g, 3, 3, order=o, reduce=False, common=both).first()[0] == want
        one, two = ({str(r["id"]): r["r"] for r in x.collect()} for x in (both.rank("v", o, 2), order.rank_vertices(g, "v", o, tau=2)))
        assert one == two and one
    assert vertex.vertex_walk(g, 3, 3, order="core", reduce=False, common=both).first()[0] == want
    assert sorted(made) == ["u", "v"]


@pytest.mark.parametrize("weights", [False, True])
@pytest.mark.parametrize("cells, keys, key", [(1 << 24, 1 << 22, 12.0), (1 << 24, 20, 12.0), (1, 1, 12.0), (1 << 24, 1 << 22, 2e4)])
def test_candidates_that_share_little_are_counted_by_subsets(monkeypatch, weights, cells, keys, key):
    import pyarrow as pa

    for name, x in (("CELLS", cells), ("KEYS", keys), ("KEY", key), ("PASS", 0.0), ("MANY", 2), ("FIND", 1e5)):
        monkeypatch.setattr(blocks, name, x)
    r = random.Random(6)
    w = [r.choice([1, 1, 2, 3]) if weights else 1 for _ in range(14)]
    lists = sorted({tuple(sorted(y for y in range(14) if r.random() < (0.9 if k % 5 == 0 else 0.4))) for k in range(22)})
    m = [r.choice([1, 1, 2, 4]) if weights else 1 for _ in lists]
    table = pa.table({"k": range(len(lists)), "m": m, "nbrs": pa.array(lists, pa.list_(pa.int32())), "w": [[w[y] for y in s] for s in lists]})
    copies = [set(s) for s, n in zip(lists, m) for _ in range(n)]
    used, was = [], blocks.Search.by_subsets
    monkeypatch.setattr(blocks.Search, "by_subsets", lambda self, *a: used.append(a) or was(self, *a))
    for p, q in ((2, 3), (3, 2), (3, 4), (4, 3)):
        used.clear()
        found = {}
        for shares in (1, 3):
            search = blocks.Search(table, q, subsets=True)
            for i in range(table.num_rows):
                for k in range(shares):
                    search.root(i, p, (k, shares) if shares > 1 else None)
            found[shares] = sum(n * math.comb(size, q) for size, n in search.sizes.items())
        sums = (sum(w[y] for y in set.intersection(*c)) for c in itertools.combinations(copies, p))
        want = sum(math.comb(size, q) for size in sums)
        assert found == {1: want, 3: want} and want and (used or p == 2)


def test_a_root_of_many_users_with_few_common_hours_takes_no_product_of_all_pairs(spark, monkeypatch):
    # 600 users of 20 of 200 hours: two share 2 hours, and (3, 3) is counted by their subsets
    sizes, was = [], blocks.Search.dense
    monkeypatch.setattr(blocks.Search, "dense", lambda self, matrix, *a: sizes.append(a[-1]) or was(self, matrix, *a))
    r = random.Random(8)
    lists = [set(r.sample(range(200), 20)) for _ in range(600)]
    g = BipartiteGraph(spark.createDataFrame([(u, v) for u, s in enumerate(lists) for v in s], "u int, v int"))
    table = layer.searched(g, "degree", 3).toArrow()
    search = blocks.Search(table, 1, subsets=True)
    for i in range(100):
        search.root(i, 3)
    assert sum(n * size for size, n in search.sizes.items()) == sum(len(lists[a] & lists[b] & lists[c]) for a, b, c in first_roots(table, lists, 100))
    assert not sizes


def first_roots(table, lists, n):
    """Triples that begin with one of the first n users of a search."""
    at = table.sort_by([("r", "ascending"), ("at", "ascending")]).column("at").to_pylist()
    return ((at[i], at[j], at[k]) for i in range(n) for j in range(i + 1, len(at)) for k in range(j + 1, len(at)) if lists[at[i]] & lists[at[j]] & lists[at[k]])


def test_a_graph_of_34_million_edges_is_searched_and_joins_no_wedges(spark, monkeypatch):
    monkeypatch.setattr(layer, "edges_of", lambda classes: 34_000_000)
    monkeypatch.setattr(layer, "two_hop_pairs", None)
    g, near = graph(spark, 23, 16, 8)
    want = sum(math.comb(len(set.intersection(*(near[u] for u in c))), 4) for c in itertools.combinations(near, 3))
    assert layer.layer_walk(g, 3, 4).first()[0] == want


def test_a_search_holds_32_bits_for_an_end_of_an_edge(spark):
    table = layer.searched(graph(spark, 23)[0], "degree", 2).toArrow()
    one, two = blocks.Search(table, 2), blocks.Search(iter(table.to_batches(max_chunksize=5)), 2)
    assert one.at.dtype == one.rows.dtype == "int32" and len(one.at) == len(one.rows)
    assert (one.at == two.at).all() and (one.rows == two.rows).all() and (one.ends == two.ends).all() and (one.mult == two.mult).all()
