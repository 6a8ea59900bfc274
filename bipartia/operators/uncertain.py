"""Bicliques of uncertain graphs: those whose edges all exist with a probability of at least t."""

from __future__ import annotations

import math
from collections.abc import Iterator
from decimal import Decimal

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.functions.combinatorics import COUNT
from bipartia.model import BipartiteGraph
from bipartia.operators.cost import choose_layer
from bipartia.operators.layer import HEAVY, by_edge, heavy_roots, layer_walk
from bipartia.operators.order import rank_vertices
from bipartia.operators.reduce import reduce_graph
from bipartia.session import cut, frame_of, ship_package

RULES = frozenset({"star", "terminate", "refine"})
#: Pruning compares with a slightly smaller threshold, so rounding loses nothing; the last test is exact.
SLACK = 1 - 1e-12


def _checked(g: BipartiteGraph, t: float) -> None:
    if not g.uncertain:
        raise ValueError("the graph has no probabilities")
    if not 0 < t <= 1:
        raise ValueError("a threshold is in (0, 1]")


def prune(stars: dict[int, float], q: int, t: float, rules: frozenset[str]) -> dict[int, float] | None:
    """What is left of the common neighbours with their star probabilities; None ends the branch."""
    least = t * SLACK
    if "star" in rules:
        stars = {v: s for v, s in stars.items() if s >= least}
    if len(stars) < q:
        return None
    if rules & {"terminate", "refine"}:
        top = sorted(stars.values(), reverse=True)[:q]
        if "terminate" in rules and math.prod(top) < least:
            return None
        if "refine" in rules:
            others = math.prod(top[: q - 1])
            stars = {v: s for v, s in stars.items() if s * others >= least}
            if len(stars) < q:
                return None
    return stars


def walk_root(
    rows: list[dict[int, tuple[float, float]]], p: int, q: int, t: float, rules: frozenset[str], led: bool = False
) -> Iterator[tuple[tuple[int, ...], dict[int, float]]]:
    """Cliques below a root, as positions in ``rows``, and their star probabilities.

    A row maps the neighbours it shares with the root to (probability at the root, its own). ``led`` leaves only the
    cliques that hold the first row.
    """
    first = []
    for r in rows:
        first.append(prune({v: a * b for v, (a, b) in r.items()}, q, t, rules))
    alive = [k for k, s in enumerate(first) if s is not None]
    stack = [((k,), first[k], alive[i + 1 :]) for i, k in enumerate(alive) if k == 0 or not led]
    while stack:
        chosen, stars, open_ = stack.pop()
        if len(chosen) == p - 1:
            yield chosen, stars
            continue
        for i, k in enumerate(open_):
            if len(open_) - i < p - 1 - len(chosen):
                break
            row = rows[k]
            both = prune({v: s * row[v][1] for v, s in stars.items() if v in row}, q, t, rules)
            if both is not None:
                stack.append((chosen + (k,), both, open_[i + 1 :]))


def likely_subsets(stars: dict[int, float], q: int, t: float) -> Iterator[tuple[tuple[int, ...], float]]:
    """q-subsets whose stars multiply to ``t`` at least, the strongest stars first; a hopeless prefix is cut."""
    order = sorted(stars.items(), key=lambda x: -x[1])

    def grow(at: int, chosen: tuple[int, ...], prod: float) -> Iterator[tuple[tuple[int, ...], float]]:
        if len(chosen) == q:
            if prod >= t:
                yield chosen, prod
            return
        need = q - len(chosen)
        for k in range(at, len(order) - need + 1):
            best = prod
            for x in order[k : k + need]:
                best *= x[1]
            if best < t * SLACK:
                break
            yield from grow(k + 1, (*chosen, order[k][0]), prod * order[k][1])

    return grow(0, (), 1.0)


def count_likely(stars: dict[int, float], q: int, t: float) -> int:
    """How many there are; in closed form if the weakest q still reach the threshold."""
    weakest = sorted(stars.values())[:q]
    if len(weakest) == q and math.prod(weakest) * SLACK >= t:
        return math.comb(len(stars), q)
    if q == 2:  # a star's partners begin in order at t over it; products next to t are tested one by one
        x = np.sort(np.fromiter(stars.values(), float, len(stars)))
        sure, maybe = (np.maximum(np.searchsorted(x, t * c / x), np.arange(1, len(x) + 1)) for c in (1 / SLACK, SLACK))
        near = sum(int((x[k + 1 :][maybe[k] - k - 1 : sure[k] - k - 1] * x[k] >= t).sum()) for k in np.flatnonzero(maybe < sure).tolist())
        return int((len(x) - sure).sum()) + near
    return sum(1 for _ in likely_subsets(stars, q, t))


def elementary(values: list[float], q: int) -> float:
    """The elementary symmetric polynomial of degree q."""
    e = [1.0] + [0.0] * q
    for x in values:
        for k in range(q, 0, -1):
            e[k] += x * e[k - 1]
    return e[q]


def _walk(g: BipartiteGraph, p: int, q: int, t: float, mode: str, rules: frozenset[str], layer: str, reduce: bool, heavy: int = HEAVY, levels: tuple[float, ...] = ()) -> DataFrame:
    spark = g.edges.sparkSession
    ship_package(spark)
    own = BipartiteGraph(g.edges.where(F.col("pr") >= t))
    if reduce:
        own = reduce_graph(own, p, q)
    anchor = choose_layer(own.backbone(), p, q) if layer == "auto" else layer
    side = own.side(anchor)
    a, b = (p, q) if anchor == "u" else (q, p)
    e = side.edges.select("u", "v", "pr")
    kinds = dict(e.dtypes)
    if a == 1:
        pairs = e.groupBy(F.col("u").alias("a")).agg(F.collect_list(F.struct("v", F.col("pr").alias("x"), F.lit(1.0).alias("y"))).alias("shared")).withColumn("b", F.col("a"))
    else:
        r = e.join(rank_vertices(side, "u").toDF("u", "r"), "u")
        one, two = r.toDF("a", "v", "x", "ra"), r.toDF("b", "v", "y", "rb")
        w = one.join(two, "v").where("ra < rb or (ra = rb and a < b)")
        if "star" in rules:
            w = w.where(F.col("x") * F.col("y") >= t * SLACK)  # before the shuffle
        pairs = w.groupBy("a", "b").agg(F.collect_list(F.struct("v", "x", "y")).alias("shared")).where(F.size("shared") >= b)

    def of(pdf: pd.DataFrame) -> pd.DataFrame:
        led = "first" in pdf
        if led:
            pdf = pdf.sort_values("first", ascending=False, kind="stable")  # the lead comes first
        rows, names, at = [], [], {}
        for s in pdf["shared"]:
            row = {}
            for c in s:
                k = at.setdefault(c["v"], len(at))
                if k == len(names):
                    names.append(c["v"])
                row[k] = (c["x"], c["y"])
            rows.append(row)
        root, others = pdf["a"].iloc[0], pdf["b"].tolist()
        if a == 1:
            only = prune({v: x for v, (x, _) in rows[0].items()}, b, t, rules)
            found = iter([] if only is None else [((), only)])
        else:
            found = walk_root(rows, a, b, t, rules, led)
        if mode == "count":
            return frame_of(n=[Decimal(sum(count_likely(s, b, t) for _, s in found))])
        if mode == "sizes":
            stars = [s for _, s in found]
            return frame_of(t=list(levels), n=[Decimal(sum(count_likely(s, b, x) for s in stars)) for x in levels])
        if mode == "expected":
            return frame_of(n=[math.fsum(elementary(list(s.values()), b) for _, s in found)])
        out = [([root, *(others[k] for k in c)], [names[v] for v in vs], pr) for c, s in found for vs, pr in likely_subsets(s, b, t)]
        return frame_of(one=[x for x, _, _ in out], two=[y for _, y, _ in out], prob=[z for _, _, z in out])

    pairs = pairs.select("a", "b", "shared")
    big = None
    if a > 2:  # with two members a root has no search below its pairs
        pairs = cut(pairs, "pairs")
        big = heavy_roots(pairs, heavy)

    def walked(schema: str) -> DataFrame:
        light = pairs if big is None else pairs.join(big, "a", "left_anti")
        whole = light.groupBy("a").applyInPandas(of, schema)
        return whole if big is None else whole.unionByName(by_edge(pairs, big).groupBy("a", "lead").applyInPandas(of, schema))

    if mode == "count":
        return walked("n decimal(38,0)").agg(F.coalesce(F.sum("n").cast(COUNT), F.lit(0)).cast(COUNT).alias("n"))
    if mode == "sizes":
        return walked("t double, n decimal(38,0)").groupBy("t").agg(F.sum("n").cast(COUNT).alias("n"))
    if mode == "expected":
        return walked("n double").agg(F.coalesce(F.sum("n"), F.lit(0.0)).alias("expected"))
    listed = walked(f"one array<{kinds['u']}>, two array<{kinds['v']}>, prob double")
    listed = listed.select(F.array_sort("one").alias("one"), F.array_sort("two").alias("two"), "prob")
    names = ("left", "right") if anchor == "u" else ("right", "left")
    return listed.toDF(*names, "prob").select("left", "right", "prob")


def prob_prune(g: BipartiteGraph, p: int, q: int, t: float, mode: str = "count", *, rules: frozenset[str] = RULES, layer: str = "auto", reduce: bool = True, heavy: int = HEAVY) -> DataFrame:
    """``n``, or ``left, right, prob``: the walk with stars pruned at every step. Rules switch off one by one.

    A root with more than ``heavy`` later neighbours is searched edge by edge.
    """
    _checked(g, t)
    return _walk(g, p, q, t, mode, frozenset(rules), layer, reduce, heavy)


def prob_verify(g: BipartiteGraph, p: int, q: int, t: float, mode: str = "count", *, layer: str = "auto", reduce: bool = True) -> DataFrame:
    """The baseline: weak edges go, the backbone is listed in full, each biclique's product of edges is tested last."""
    _checked(g, t)
    e = cut(g.edges.where(F.col("pr") >= t), "strong")
    listed = layer_walk(BipartiteGraph(e), p, q, "list", layer=layer, reduce=reduce)
    cells = listed.select("left", "right", F.posexplode("left").alias("i", "u")).select("left", "right", "i", "u", F.posexplode("right").alias("j", "v"))
    known = cells.join(e, ["u", "v"]).groupBy("left", "right").agg(F.array_sort(F.collect_list(F.struct("i", "j", "pr"))).alias("cells"))  # p * q of them
    prob = F.aggregate("cells", F.lit(1.0), lambda acc, c: acc * c["pr"])
    likely = known.select("left", "right", prob.alias("prob")).where(F.col("prob") >= t)
    return likely.agg(F.count("*").cast(COUNT).alias("n")) if mode == "count" else likely


def expected_count(g: BipartiteGraph, p: int, q: int, *, layer: str = "auto") -> DataFrame:
    """``expected``: the sum of all bicliques' probabilities."""
    _checked(g, 1.0)
    tiny = 5e-324
    return _walk(g, p, q, tiny, "expected", frozenset(), layer, True)


def result_sizes(g: BipartiteGraph, p: int, q: int, thresholds: list[float]) -> DataFrame:
    """``t, n``: one walk at the smallest threshold, in which each is counted; no biclique is a row."""
    _checked(g, min(thresholds))
    levels = tuple(dict.fromkeys(float(t) for t in thresholds))
    told = _walk(g, p, q, min(levels), "sizes", RULES, "auto", True, levels=levels)
    every = g.edges.sparkSession.createDataFrame([(float(t),) for t in thresholds], "t double")
    return every.join(told, "t", "left").select("t", F.coalesce("n", F.lit(0)).cast(COUNT).alias("n"))


def top_uncertain(g: BipartiteGraph, p: int, q: int, t: float, k: int) -> DataFrame:
    """The k likeliest bicliques."""
    return prob_prune(g, p, q, t, "list").orderBy(F.desc("prob"), "left", "right").limit(k)


def sample_worlds(g: BipartiteGraph, k: int, seed: str = "world") -> DataFrame:
    """``world, u, v``: k sampled graphs; an edge is in a world if its hash falls below its probability."""
    h = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(seed), F.col("world").cast("string"), F.col("u").cast("string"), F.col("v").cast("string"))), 1, 8), 16, 10).cast("double") / 4294967296.0
    return g.edges.withColumn("world", F.explode(F.sequence(F.lit(1), F.lit(k)))).where(h < F.col("pr")).select("world", "u", "v")


def world_log_probability(g: BipartiteGraph, world: DataFrame) -> DataFrame:
    """``log_prob`` of one world: its edges exist and all others don't."""
    here = world.select("u", "v").distinct().withColumn("here", F.lit(True))
    t = g.edges.join(here, ["u", "v"], "left")
    return t.agg(F.sum(F.when(F.col("here"), F.log("pr")).otherwise(F.log(1 - F.col("pr")))).alias("log_prob"))
