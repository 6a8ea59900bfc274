"""The experiment workloads, re-expressed on the given tables: each returns rows of settings and measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from bipartia.model import BipartiteGraph
from bipartia.operators import applications as apps
from bipartia.operators import baselines, cost, layer, reduce, uncertain, vertex
from bipartia.operators.order import ORDERS, Common
from bipartia.session import cut
from bipartia.sources.registry import knn_graph, load

DEFAULTS = ("user_hour", "doc_token", "user_prop", "order_part")
GRID = tuple((p, 8 - p) for p in range(2, 7))
RATIOS = tuple((p, q) for s in (6, 9, 12) for p, q in ((s // 3, 2 * s // 3), (2 * s // 3, s // 3)))
THRESHOLDS = (1e-5, 1e-4, 1e-3, 1e-2, 1e-1)

Row = dict


def timed(what: Callable[[], DataFrame]) -> tuple[object, float]:
    """The first value of a one-row result, and the seconds it took."""
    began = time.time()
    value = what().first()[0]
    return value, round(time.time() - began, 3)


def _run(label: Row, what: Callable[[], DataFrame]) -> Row:
    n, s = timed(what)
    return label | {"n": str(n), "seconds": s}


def as_table(spark: SparkSession, rows: list[Row], *without: str) -> DataFrame:
    """Rows of settings and measures as a DataFrame; each value as text, nulls where a row has none."""
    names = [c for c in dict.fromkeys(c for r in rows for c in r) if c not in without]
    schema = ", ".join(f"`{c}` string" for c in names)
    return spark.createDataFrame([tuple(None if r.get(c) is None else str(r[c]) for c in names) for r in rows], schema)


def orderings(spark: SparkSession, sf_dir: str, graphs=DEFAULTS, p: int = 4, q: int = 4) -> list[Row]:
    """Vertex orders in both walks, on one reduced graph and its classes, as no order changes them."""
    out = []
    for name in graphs:
        g = reduce.reduce_graph(load(spark, sf_dir, name), p, q)
        both = Common(g)
        out += [_run({"graph": name, "method": "layer_walk", "order": o}, lambda g=g, o=o, both=both: layer.layer_walk(g, p, q, order=o, reduce=False, common=both)) for o in ORDERS]
        out += [_run({"graph": name, "method": "vertex_walk", "order": o}, lambda g=g, o=o, both=both: vertex.vertex_walk(g, p, q, order=o, reduce=False, common=both)) for o in ORDERS[:3]]
    return out


def layer_choice(spark: SparkSession, sf_dir: str, graphs=DEFAULTS, grid=GRID) -> list[Row]:
    """The cost model against a fixed layer, with the costs of both layers."""
    out = []
    for name in graphs:
        g = load(spark, sf_dir, name)
        for p, q in grid:
            costs = {r["layer"]: r["cost"] for r in cost.layer_costs(g, p, q).collect()}
            for how in ("auto", "u", "v"):
                out.append(_run({"graph": name, "p": p, "q": q, "layer": how, "cost_u": costs["u"], "cost_v": costs["v"]}, lambda g=g, p=p, q=q, how=how: layer.layer_walk(g, p, q, layer=how)))
    return out


def reduction(spark: SparkSession, sf_dir: str, graphs=DEFAULTS, p: int = 4, q: int = 4) -> list[Row]:
    """With and without the core, with the edges kept and the rounds."""
    out = []
    for name in graphs:
        g = BipartiteGraph(cut(load(spark, sf_dir, name).edges, "edges"))  # every run reads the edges, none the table again
        core, rounds = reduce.ab_core(g, q, p)
        kept = {"graph": name, "edges": g.edges.count(), "kept": core.edges.count(), "rounds": rounds}
        for on in (True, False):
            out.append(_run(kept | {"method": "layer_walk", "reduce": on}, lambda g=g, on=on: layer.layer_walk(g, p, q, reduce=on)))
            out.append(_run(kept | {"method": "vertex_walk", "reduce": on}, lambda g=g, on=on: vertex.vertex_walk(g, p, q, reduce=on)))
    return out


def methods(spark: SparkSession, sf_dir: str, graphs=DEFAULTS, grid=((4, 4),)) -> list[Row]:
    """The three methods; W5 takes ``GRID`` and ``RATIOS``."""
    known = {"layer_walk": layer.layer_walk, "vertex_walk": vertex.vertex_walk, "maximal_expand": baselines.maximal_expand}
    return [_run({"graph": name, "p": p, "q": q, "method": m}, lambda g=load(spark, sf_dir, name), f=f, p=p, q=q: f(g, p, q)) for name in graphs for p, q in grid for m, f in known.items()]


def edge_scaling(spark: SparkSession, sf_dir: str, graphs=DEFAULTS, p: int = 4, q: int = 4) -> list[Row]:
    """Shares of the edges, drawn by hash."""
    return [_run({"graph": name, "percent": k}, lambda g=load(spark, sf_dir, name), k=k: layer.layer_walk(g.sample_edges(k), p, q)) for name in graphs for k in (20, 40, 60, 80, 100)]


def butterflies(spark: SparkSession, sf_dir: str, graphs=DEFAULTS) -> list[Row]:
    """The layer walk against two dedicated counters."""
    known = {"layer_walk": lambda g: layer.layer_walk(g, 2, 2), "wedge": baselines.wedge_butterfly, "wedge_priority": baselines.wedge_butterfly_priority}
    return [_run({"graph": name, "method": m}, lambda g=load(spark, sf_dir, name), f=f: f(g)) for name in graphs for m, f in known.items()]


def aggregation(spark: SparkSession, sf_dir: str, k: int = 10, grid=((2, 2), (3, 3), (4, 4), (5, 5))) -> list[Row]:
    """Additions for neighbourhood sums."""
    g = knn_graph(spark, sf_dir, k)
    out = [_run({"method": "naive"}, lambda: apps.naive_sums(g)), _run({"method": "pair_hierarchy"}, lambda: apps.pair_hierarchy(g))]
    return out + [_run({"method": "bicliques", "p": p, "q": q}, lambda p=p, q=q: apps.aggregation_sums(g, apps.greedy_disjoint(apps.merged_bicliques(g, p, q)))) for p, q in grid]


def partitions(spark: SparkSession, sf_dir: str, graphs=("supp_part", "user_prop", "vec_dim", "doc_token"), p: int = 2, q: int = 2, tasks=(1, 2, 4, 8)) -> list[Row]:
    """The same work in more parallel tasks of one session; cores of a session are fixed, its shuffle tasks are not."""
    out, key = [], "spark.sql.shuffle.partitions"
    had = spark.conf.get(key)
    try:
        for name in graphs:
            for k in tasks:
                spark.conf.set(key, str(k))
                out.append(_run({"graph": name, "tasks": k}, lambda name=name: layer.layer_walk(load(spark, sf_dir, name), p, q)))
    finally:
        spark.conf.set(key, had)
    return out


def expression_groups(spark: SparkSession, sf_dir: str, name: str = "vec_dim", p: int = 3, q: int = 3, t: float = 0.001, k: int = 10) -> DataFrame:
    """The likeliest groups of a graph whose weights are measured levels: ``left, right, prob``."""
    return uncertain.top_uncertain(load(spark, sf_dir, name, "level"), p, q, t, k)


def uncertain_sizes(spark: SparkSession, sf_dir: str, graphs=("user_hour", "cust_part", "user_prop", "vec_dim"), grid=((2, 2), (3, 3), (4, 4)), thresholds=THRESHOLDS) -> list[Row]:
    """W10 and, with all ``GRAPHS`` at (4, 4) and 0.01, W11: pruning against verification, and result sizes."""
    out = []
    for name in graphs:
        g = load(spark, sf_dir, name, "uniform")
        for p, q in grid:
            out.append(_run({"graph": name, "p": p, "q": q, "method": "backbone"}, lambda g=g, p=p, q=q: layer.layer_walk(g, p, q)))
            for t in thresholds:
                for m, f in (("prob_prune", uncertain.prob_prune), ("prob_verify", uncertain.prob_verify)):
                    out.append(_run({"graph": name, "p": p, "q": q, "t": t, "method": m}, lambda g=g, p=p, q=q, t=t, f=f: f(g, p, q, t)))
    return out


def pattern_sizes(spark: SparkSession, sf_dir: str, name: str = "user_prop") -> list[Row]:
    """Small patterns of one graph."""
    g = load(spark, sf_dir, name)
    return [_run({"graph": name, "p": p, "q": q}, lambda p=p, q=q: layer.layer_walk(g, p, q)) for p, q in ((2, 2), (6, 2), (2, 6))]


def cohesion(spark: SparkSession, sf_dir: str, name: str = "user_hour") -> list[Row]:
    """Pairs that share (3, 3)-bicliques, and vertices in none."""
    g: BipartiteGraph = load(spark, sf_dir, name)
    return [{"graph": name, "pairs": apps.cohesive_groups(g, 3, 3).count(), "outsiders": apps.outsiders(g, 3, 3).count()}]


WORKLOADS = {f.__name__: f for f in (orderings, layer_choice, reduction, methods, edge_scaling, partitions, butterflies, aggregation, uncertain_sizes, pattern_sizes, cohesion)}
