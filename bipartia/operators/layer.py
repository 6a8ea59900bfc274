"""The layer walk: bicliques as cliques of the two-hop graph of one layer, with their common neighbours."""

from __future__ import annotations

import math
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.functions.combinatorics import COUNT, binomial_sum, subsets
from bipartia.model import BipartiteGraph
from bipartia.operators.blocks import WHOLE, edges_of, ordered, pair_sizes, search_costs, set_sizes, twin_classes
from bipartia.operators.cost import choose_layer
from bipartia.operators.order import Common, rank_vertices
from bipartia.operators.reduce import reduce_graph
from bipartia.operators.twohop import two_hop_pairs
from bipartia.session import cut, frame_of, ship_package

ENGINES = ("sql", "local")
SPLITS = ("root", "edge", "adaptive")
#: Later two-hop neighbours from which a root is split in adaptive runs.
HEAVY = 2000


def walk_root(masks: list[int], p: int, q: int, led: bool = False) -> Iterator[tuple[tuple[int, ...], int]]:
    """Cliques of a root with p - 1 further members: positions in ``masks``, and the bits of the common neighbours.

    ``masks`` holds what each later two-hop neighbour shares with the root, as bits. The intersection of two of them
    decides whether they go together, so the two-hop graph itself isn't needed below a root. ``led`` leaves only the
    cliques that hold the first of them.
    """
    stack: list[tuple[tuple[int, ...], int, list[int]]] = [((), -1, list(range(len(masks))))]
    while stack:
        chosen, common, open_ = stack.pop()
        need = p - 1 - len(chosen)
        for k, i in enumerate(open_[:1] if led and not chosen else open_):
            if len(open_) - k < need:
                break
            both = masks[i] & common
            if both.bit_count() < q:
                continue
            if need == 1:
                yield chosen + (i,), both
                continue
            rest = [j for j in open_[k + 1 :] if (masks[j] & both).bit_count() >= q]
            if len(rest) >= need - 1:
                stack.append((chosen + (i,), both, rest))


def heavy_roots(pairs: DataFrame, heavy: int) -> DataFrame | None:
    """``a`` of the roots with more than ``heavy`` later neighbours, stored; None if there are none."""
    big = cut(pairs.groupBy("a").agg(F.count("*").alias("n")).where(F.col("n") > heavy).select("a"), "heavy")
    return None if big.isEmpty() else big


def by_edge(pairs: DataFrame, roots: DataFrame | None = None) -> DataFrame:
    """``a, lead, first`` and the columns of ``pairs (a, b, ..)``: the rows of each edge (a, lead), for ``roots`` or all.

    An edge has its own row, the ``first``, and those of the neighbours that follow both its ends, found by two joins on
    ends of pairs. A row of a root is copied once a triangle it is in, not once an edge of the root.
    """
    whole = pairs if roots is None else pairs.join(roots, "a", "left_semi")
    arms = whole.select("a", F.col("b").alias("lead")).join(pairs.select(F.col("a").alias("lead"), "b"), "lead")
    rest = arms.join(whole, ["a", "b"]).withColumn("first", F.lit(False))
    return whole.withColumn("lead", F.col("b")).withColumn("first", F.lit(True)).unionByName(rest)


def _states(pairs: DataFrame, p: int, q: int, split: str, count: bool, heavy: int = HEAVY) -> DataFrame:
    """Runs :func:`walk_root` for each root, or for each first edge of a root if ``split`` says so.

    ``adaptive`` splits the roots with more than ``heavy`` later neighbours and leaves the others whole.
    """
    if split not in SPLITS:
        raise ValueError(f"a split is one of {SPLITS}, not {split}")
    big = heavy_roots(pairs, heavy) if split == "adaptive" else None
    ship_package(pairs.sparkSession)
    kind = dict(pairs.dtypes)
    v_kind = kind["shared"]

    def of(pdf: pd.DataFrame) -> pd.DataFrame:
        led = "first" in pdf
        if led:
            pdf = pdf.sort_values("first", ascending=False, kind="stable")  # the lead comes first
        bits: dict = {}
        masks = [sum(1 << bits.setdefault(v, len(bits)) for v in s) for s in pdf["shared"].tolist()]
        root, others = pdf["a"].iloc[0], pdf["b"].tolist()
        found = walk_root(masks, p, q, led)
        if count:
            sizes: dict[int, int] = {}
            for _, m in found:
                sizes[m.bit_count()] = sizes.get(m.bit_count(), 0) + 1
            return frame_of(size=list(sizes), n=list(sizes.values()))
        names = list(bits)
        out = [([root, *(others[k] for k in c)], [names[k] for k in range(len(names)) if m >> k & 1]) for c, m in found]
        return frame_of(clique=[c for c, _ in out], shared=[s for _, s in out])

    schema = "size long, n long" if count else f"clique array<{kind['a']}>, shared {v_kind}"
    rows = pairs.select("a", "b", "shared")
    if split == "edge" or big is not None:
        edges = by_edge(rows, big).groupBy("a", "lead").applyInPandas(of, schema)
    if split == "edge":
        return edges
    light = rows if big is None else rows.join(big, "a", "left_anti")
    whole = light.groupBy("a").applyInPandas(of, schema)
    return whole if big is None else whole.unionByName(edges)


def _sql_states(pairs: DataFrame, p: int, q: int) -> DataFrame:
    """``clique, shared`` by joins alone: a state grows by the later neighbours of its last member that are its root's.

    Both joins are on ends of pairs, so a root with many neighbours is met only through triangles.
    """
    state = pairs.select("a", F.array("a", "b").alias("clique"), F.col("b").alias("last"), "shared")
    after = pairs.select(F.col("a").alias("last"), F.col("b").alias("next"))
    more = pairs.select("a", F.col("b").alias("next"), F.col("shared").alias("with"))
    for _ in range(p - 2):
        grown = state.join(after, "last").join(more, ["a", "next"])
        grown = grown.withColumn("both", F.array_intersect("shared", "with")).where(F.size("both") >= q)
        clique = F.array_append("clique", F.col("next")).alias("clique")
        state = grown.select("a", clique, F.col("next").alias("last"), F.col("both").alias("shared"))
    return state.select("clique", "shared")


def cliques(g: BipartiteGraph, p: int, q: int, *, order: str = "degree", engine: str = "local", split: str = "adaptive", heavy: int = HEAVY, count: bool = False) -> DataFrame:
    """p-sets of the left layer with at least q common neighbours: ``clique, shared``, or ``size, n`` if only counted."""
    if engine not in ENGINES:
        raise ValueError(f"an engine is one of {ENGINES}, not {engine}")
    if p == 1:
        if count:
            return g.degrees("u").where(F.col("deg") >= q).select(F.col("deg").alias("size"), F.lit(1).cast("long").alias("n"))
        return g.adjacency("u").where(F.col("deg") >= q).select(F.array("id").alias("clique"), F.col("nbrs").alias("shared"))
    if p == 2 and count:
        return pair_sizes(g, "u", q)
    rank = rank_vertices(g, "u", order, tau=q)
    if count and engine == "local":
        classes = searched(g, order, q, rank)
        if edges_of(classes) <= WHOLE:
            return set_sizes(classes, p, q, _wide(split, heavy))
    pairs = two_hop_pairs(g, "u", q, shared=True, rank=rank).select("a", "b", "shared")
    if p == 2:
        return pairs.select(F.array("a", "b").alias("clique"), "shared")
    pairs = cut(pairs, "pairs")
    if engine == "sql":
        states = _sql_states(pairs, p, q)
        return states.select(F.size("shared").cast("long").alias("size"), F.lit(1).cast("long").alias("n")) if count else states
    # the walk takes later neighbours in the order of the rows, whatever it is: a set is met once in any fixed order
    return _states(pairs, p, q, split, count, heavy)


def searched(g: BipartiteGraph, order: str, q: int, rank: DataFrame | None = None, side: str = "u", common: Common | None = None) -> DataFrame:
    """Weighed classes of a layer for a search from the end of the order to its start.

    The vertices an order puts first (those with most neighbours) have most candidates, so they come last and meet only
    each other.
    """
    if rank is None:
        rank = common.rank(side, order, q) if common else rank_vertices(g, side, order, tau=q)
    rank = rank.select("id", (-F.col("r")).alias("r"))
    return ordered(common.classes[side], rank) if common else twin_classes(g, side, rank=rank, weigh=True)


def _wide(split: str, heavy: int) -> float:
    if split not in SPLITS:
        raise ValueError(f"a split is one of {SPLITS}, not {split}")
    return {"root": math.inf, "edge": 0, "adaptive": heavy}[split]


def _cheaper(g: BipartiteGraph, p: int, q: int, order: str, split: str, heavy: int, common: Common | None = None) -> tuple[str, DataFrame] | None:
    """The layer whose search over classes costs less, and its sizes; None if a task can't hold the graph."""
    known = {"u": (searched(g, order, q, common=common), p, q)}
    if edges_of(known["u"][0]) > WHOLE:
        return None
    known["v"] = (searched(g, order, p, side="v", common=common), q, p)
    cost = search_costs(known)
    side = "u" if cost["u"] <= cost["v"] else "v"
    return side, set_sizes(*known[side], _wide(split, heavy))


def layer_walk(g: BipartiteGraph, p: int, q: int, mode: str = "count", *, layer: str = "auto", order: str = "degree", reduce: bool = True, engine: str = "local", split: str = "adaptive", heavy: int = HEAVY, limit: int | None = None, exact_cost: bool = False, wide: bool = False, common: Common | None = None) -> DataFrame:
    """Counts (``n``) or lists (``left, right`` sorted arrays) all (p, q)-bicliques.

    ``layer``: the one to anchor on; ``auto`` asks the cost model, ``u`` or ``v`` is its ablation. A count of three and
    more on both sides instead asks what its search over classes would cost, unless ``exact_cost`` is set. ``split``: a task's
    group is a root of the two-hop graph, an edge of it (``edge``), or an edge of roots with more than ``heavy`` later
    neighbours and a root of the others (``adaptive``). Listing with ``limit``
    stops before subsets of common neighbours are made. ``wide`` counts in text, for counts beyond 38 digits.
    ``common``, of this graph as it is, saves a count without reduction work that no order changes.
    """
    if p < 1 or q < 1:
        raise ValueError("p and q are 1 at least")
    if mode not in ("count", "list"):
        raise ValueError(f"a mode is count or list, not {mode}")
    g = g.backbone()
    if reduce:
        g = reduce_graph(g, p, q)
    over = _cheaper(g, p, q, order, split, heavy, None if reduce else common) if mode == "count" and engine == "local" and layer == "auto" and min(p, q) > 2 and not exact_cost else None
    if over:
        return binomial_sum(cut(over[1], "sizes"), q if over[0] == "u" else p, wide=wide)
    anchor = choose_layer(g, p, q, exact=exact_cost) if layer == "auto" else layer
    own, other = (p, q) if anchor == "u" else (q, p)
    found = cliques(g.side(anchor), own, other, order=order, engine=engine, split=split, heavy=heavy, count=mode == "count")
    if mode == "count":
        return binomial_sum(cut(found, "sizes"), other, wide=wide)
    found = found if limit is None else found.limit(limit)
    names = [f"__s{k}" for k in range(other)]
    out = subsets(found, "shared", other, names)
    out = out.select(F.array_sort("clique").alias("one"), F.array_sort(F.array(*names)).alias("two"))
    out = out.toDF("left", "right") if anchor == "u" else out.select(F.col("two").alias("left"), F.col("one").alias("right"))
    return out if limit is None else out.limit(limit)


def flat(listed: DataFrame, p: int, q: int) -> DataFrame:
    """``l1 .. lp, r1 .. rq`` from ``left, right``."""
    return listed.select(*(F.col("left")[k].alias(f"l{k + 1}") for k in range(p)), *(F.col("right")[k].alias(f"r{k + 1}") for k in range(q)), *[c for c in listed.columns if c not in ("left", "right")])


def biclique_bound(n_u: int, n_v: int, p: int, q: int) -> int:
    """How many there are in a complete graph; none has more."""
    return math.comb(n_u, p) * math.comb(n_v, q)


__all__ = ["COUNT", "ENGINES", "HEAVY", "SPLITS", "biclique_bound", "by_edge", "cliques", "flat", "heavy_roots", "layer_walk", "walk_root"]
