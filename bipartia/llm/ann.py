"""Approximate nearest neighbours by low-dimensional stable projections, kd-trees and a chi-square stopping test.

For unit vectors x, y and Gaussian projections, |p(x) - p(y)|^2 / |x - y|^2 follows a chi-square law. So once the next
projected neighbour is at distance d and the k-th best verified one at distance r, a nearer vector is still unseen with
a chance below 1 - confidence if d^2 / r^2 is over the law's quantile. A kd-tree of projected vectors, fitted to a
bounded sample, deals all vectors to leaves; each leaf has a kd-tree of its own. A query searches its own leaf, then
the leaves that the test leaves open.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.session import cut, ship_package

DIMS, CONFIDENCE = 8, 0.99
#: Aimed-at vectors of a leaf, the most leaves, and the rows that the upper tree is fitted to for each leaf.
LEAF_ROWS, MAX_LEAVES, SAMPLE_PER_LEAF = 4096, 4096, 16
BUCKET_ROWS = 64
#: Queries that search one leaf together; more are dealt in blocks.
QUERY_BLOCK = 4096


def chi_square_quantile(p: float, dims: int) -> float:
    """Quantile of the chi-square law with an even number of degrees of freedom."""
    below = lambda x: 1 - math.exp(-x / 2) * sum((x / 2) ** i / math.factorial(i) for i in range(dims // 2))
    lo, hi = 0.0, 1e4
    for _ in range(200):
        mid = (lo + hi) / 2
        lo, hi = (mid, hi) if below(mid) < p else (lo, mid)
    return hi


def projection(width: int, dims: int, seed: int = 7) -> np.ndarray:
    return np.random.default_rng(seed).standard_normal((width, dims))


class Tree:
    """A kd-tree with median cuts along the widest side; leaves are boxes of points."""

    def __init__(self, points: np.ndarray, most: int):
        self.cuts: list[tuple[int, float, int, int]] = []  # axis, value, left, right; leaves are negative numbers
        self.leaves: list[np.ndarray] = []
        self.root = self._grow(points, np.arange(len(points)), most)

    def _grow(self, points: np.ndarray, own: np.ndarray, most: int) -> int:
        box = points[own]
        wide = box.max(axis=0) - box.min(axis=0) if len(own) else np.zeros(1)
        if len(own) <= most or wide.max() == 0:
            self.leaves.append(own)
            return -len(self.leaves)
        axis = int(wide.argmax())
        value = float(np.median(box[:, axis]))
        right = box[:, axis] >= value
        if right.all():  # more than half share the smallest value
            value = float(box[box[:, axis] > value, axis].min())
            right = box[:, axis] >= value
        k = len(self.cuts)
        self.cuts.append((axis, value, 0, 0))
        self.cuts[k] = axis, value, self._grow(points, own[~right], most), self._grow(points, own[right], most)
        return k

    def route(self, points: np.ndarray) -> np.ndarray:
        """The leaf of each point."""
        out = np.zeros(len(points), np.int32)
        todo = [(self.root, np.arange(len(points)))]
        while todo:
            k, own = todo.pop()
            if k < 0:
                out[own] = -k - 1
            elif len(own):
                axis, value, left, right = self.cuts[k]
                over = points[own, axis] >= value
                todo += [(left, own[~over]), (right, own[over])]
        return out

    def regions(self, dims: int) -> tuple[np.ndarray, np.ndarray]:
        """Lower and upper corners of the leaves' parts of space."""
        lo, hi = np.full((len(self.leaves), dims), -np.inf), np.full((len(self.leaves), dims), np.inf)
        todo = [(self.root, np.full(dims, -np.inf), np.full(dims, np.inf))]
        while todo:
            k, a, b = todo.pop()
            if k < 0:
                lo[-k - 1], hi[-k - 1] = a, b
            else:
                axis, value, left, right = self.cuts[k]
                mid_b, mid_a = b.copy(), a.copy()
                mid_b[axis] = mid_a[axis] = value
                todo += [(left, a, mid_b), (right, mid_a, b)]
        return lo, hi


def box_distances(points: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    """Squared distances of points to boxes."""
    out = np.zeros((len(points), len(lo)))
    for d in range(points.shape[1]):
        x = points[:, d : d + 1]
        gap = np.maximum(np.maximum(lo[:, d] - x, x - hi[:, d]), 0.0)
        out += gap * gap
    return out


def cosines(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Cosines along the last axis in double precision; equal vectors give equal values."""
    return (a * b).sum(axis=-1) / (np.sqrt((a * a).sum(axis=-1)) * np.sqrt((b * b).sum(axis=-1)))


def search(ids: np.ndarray, vectors: np.ndarray, q_ids: np.ndarray, q_vectors: np.ndarray, bound: np.ndarray, g: np.ndarray, k: int, quantile: float) -> tuple[np.ndarray, np.ndarray]:
    """The k best (ids, scores) per query among the vectors; -1 where there are fewer. ``bound``: scores known before.

    Buckets of the leaf's tree come in order of projected distance and are verified until the stopping test holds.
    """
    unit = vectors / np.sqrt((vectors * vectors).sum(axis=1, keepdims=True))
    q_unit = q_vectors / np.sqrt((q_vectors * q_vectors).sum(axis=1, keepdims=True))
    points = unit @ g
    tree = Tree(points, BUCKET_ROWS)
    lo, hi = (np.array([f(points[x], axis=0) for x in tree.leaves]) for f in (np.min, np.max))
    rows = max(len(x) for x in tree.leaves)
    members = np.full((len(tree.leaves), rows), -1)
    for n, x in enumerate(tree.leaves):
        members[n, : len(x)] = x
    top_i, top_s = np.full((len(q_ids), k), np.iinfo(np.int64).max), np.full((len(q_ids), k), -np.inf)
    step = max(1, 4_000_000 // (rows * vectors.shape[1]))
    for at in range(0, len(q_ids), step):
        own = slice(at, at + step)
        away = box_distances(q_unit[own] @ g, lo, hi)
        order = np.argsort(away, axis=1, kind="stable")
        best_i, best_s, known = top_i[own], top_s[own], bound[own]
        for r in range(order.shape[1]):
            worst = np.maximum(best_s[:, -1], known)
            reach = quantile * np.maximum(2 - 2 * worst, 0) + 1e-9  # 2 - 2cos: the squared distance of unit vectors
            active = np.flatnonzero(away[np.arange(len(order)), order[:, r]] <= np.where(np.isinf(worst), np.inf, reach))
            if not len(active):
                break
            m = members[order[active, r]]
            score = cosines(q_vectors[own][active][:, None, :], vectors[np.maximum(m, 0)])
            gone = (m < 0) | (ids[np.maximum(m, 0)] == q_ids[own][active][:, None])
            both_s = np.concatenate([best_s[active], np.where(gone, -np.inf, score)], axis=1)
            both_i = np.concatenate([best_i[active], np.where(gone, np.iinfo(np.int64).max, ids[np.maximum(m, 0)])], axis=1)
            by_id = np.argsort(both_i, axis=1, kind="stable")
            both_s, both_i = np.take_along_axis(both_s, by_id, 1), np.take_along_axis(both_i, by_id, 1)
            by_score = np.argsort(-both_s, axis=1, kind="stable")[:, :k]
            best_s[active], best_i[active] = np.take_along_axis(both_s, by_score, 1), np.take_along_axis(both_i, by_score, 1)
    return np.where(np.isinf(top_s), -1, top_i), top_s


def usable(vectors: DataFrame, id_col: str, vector_col: str, keep: int) -> DataFrame:
    """``vec_id, v`` (doubles) of vectors that aren't null or zero and hold finite numbers only.

    A batch keeps the ``keep`` smallest ids of equal vectors, as no more of them can be among the nearest of a query.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            seen: dict[bytes, list[int]] = {}
            for i, v in zip(b.column(0).to_pylist(), b.column(1)):
                if i is None or not v.is_valid or len(v.values) == 0 or v.values.null_count:
                    continue
                x = v.values.to_numpy()
                if np.isfinite(x).all() and x.any():
                    seen.setdefault(x.tobytes(), []).append(i)
            own = [(i, x) for x, i_s in seen.items() for i in sorted(set(i_s))[:keep]]
            out = pa.array([np.frombuffer(x, np.float64) for _, x in own], pa.list_(pa.float64()))
            yield pa.RecordBatch.from_arrays([pa.array([i for i, _ in own], pa.int64()), out], names=["vec_id", "v"])

    return vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("v")).mapInArrow(run, "vec_id long, v array<double>")


def matrix(column: pd.Series) -> np.ndarray:
    return np.stack([np.asarray(x, np.float64) for x in column]) if len(column) else np.zeros((0, 1))


def nearest(vectors: DataFrame, queries: DataFrame, *, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", dims: int = DIMS, confidence: float = CONFIDENCE, leaf_rows: int = LEAF_ROWS, seed: int = 7) -> DataFrame:
    """``query_id, rank, vec_id, score``: the ``k`` vectors found with the largest cosine for every row of ``queries``.

    A query's own id is no candidate; ties go to smaller ids. Vectors that are null, empty or zero, or hold null or
    non-finite components, take no part, nor do those of another width than most. Repeated ids count once, with the
    best of their vectors. Fewer than ``k`` candidates are all returned. Without vectors the result is empty.

    The upper tree is fitted to at most ``SAMPLE_PER_LEAF`` rows a leaf. Every vector is indexed. Leaves that many
    queries visit are searched by blocks of queries, and leaves of more than four times ``leaf_rows`` in parts by hash, so
    no task's group grows with the table.
    """
    spark = vectors.sparkSession
    ship_package(spark)
    shape = "query_id long, vec_id long, score double"
    data = cut(usable(vectors, id_col, vector_col, k + 1), "vectors")
    asked = cut(usable(queries, id_col, vector_col, 1 << 62), "queries")
    widths = data.groupBy(F.size("v").alias("w")).count().orderBy(F.desc("count"), "w").first()
    if widths is None:
        return spark.createDataFrame([], shape).select("query_id", F.lit(1).alias("rank"), "vec_id", "score")
    width, n = widths
    data, asked = data.where(F.size("v") == width), asked.where(F.size("v") == width)
    leaves = min(MAX_LEAVES, max(1, -(-n // leaf_rows)))
    taken = data.where(F.pmod(F.xxhash64("vec_id"), F.lit(1 << 30)) < min(1 << 30, math.ceil(2 * SAMPLE_PER_LEAF * leaves / n * (1 << 30)))).orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE_PER_LEAF * leaves)
    fitted = matrix(taken.select("v").toPandas()["v"])
    g = projection(width, dims, seed)
    quantile = chi_square_quantile(confidence, dims)
    unit = lambda x: x / np.sqrt((x * x).sum(axis=1, keepdims=True))
    upper = Tree(unit(fitted) @ g if len(fitted) else np.zeros((0, dims)), SAMPLE_PER_LEAF if leaves > 1 else 1 << 60)
    lo, hi = upper.regions(dims)

    def route(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pdf.assign(leaf=upper.route(unit(matrix(pdf["v"])) @ g) if len(pdf) else np.zeros(0, np.int32))

    def open_leaves(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            if not len(pdf):
                continue
            away = box_distances(unit(matrix(pdf["v"])) @ g, lo, hi)
            reach = quantile * np.maximum(2 - 2 * pdf["bound"].to_numpy(), 0) + 1e-9
            at, leaf = np.nonzero(away <= np.where(np.isinf(pdf["bound"].to_numpy()), np.inf, reach)[:, None])
            other = leaf != pdf["leaf"].to_numpy()[at]
            got = pdf.iloc[at[other]]
            yield pd.DataFrame({"vec_id": got["vec_id"].to_numpy(), "v": got["v"].to_numpy(), "bound": got["bound"].to_numpy(), "leaf": leaf[other].astype(np.int32)})

    def in_leaf(own: pd.DataFrame, ask: pd.DataFrame) -> pd.DataFrame:
        if not len(own) or not len(ask):
            return pd.DataFrame({"query_id": [], "vec_id": [], "score": []})
        q = ask["vec_id"].to_numpy(np.int64)
        ids, scores = search(own["vec_id"].to_numpy(np.int64), matrix(own["v"]), q, matrix(ask["v"]), ask["bound"].to_numpy(np.float64), g, k, quantile)
        some = ids >= 0
        return pd.DataFrame({"query_id": np.repeat(q, k).reshape(-1, k)[some], "vec_id": ids[some], "score": scores[some]})

    def searched(ask: DataFrame) -> DataFrame:
        counts = ask.groupBy("leaf").agg(F.ceil(F.count("*") / QUERY_BLOCK).cast("int").alias("blocks"))
        counts = cut(counts, "blocks")  # a row per leaf, at most MAX_LEAVES or so
        held = F.broadcast(counts.join(parts, "leaf"))
        dealt = routed.join(held, "leaf").withColumn("part", F.pmod(F.xxhash64("vec_id"), F.col("parts")).cast("int"))
        dealt = dealt.select("leaf", "part", "vec_id", "v", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"))
        asks = ask.join(held, "leaf").withColumn("block", F.pmod(F.xxhash64("vec_id"), F.col("blocks")).cast("int"))
        asks = asks.select("leaf", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), "vec_id", "v", "bound", "block")
        keys = "leaf", "part", "block"
        return dealt.groupBy(*keys).cogroup(asks.groupBy(*keys)).applyInPandas(in_leaf, shape)

    routed = cut(data.mapInPandas(route, "vec_id long, v array<double>, leaf int"), "routed")
    parts = cut(routed.groupBy("leaf").agg(F.ceil(F.count("*") / (4 * leaf_rows)).cast("int").alias("parts")), "parts")
    home = cut(asked.mapInPandas(route, "vec_id long, v array<double>, leaf int").withColumn("bound", F.lit(float("-inf"))), "home")
    first = cut(searched(home), "found")
    full = first.groupBy("query_id").agg(F.count("*").alias("n"), F.try_element_at(F.sort_array(F.collect_list("score"), False), F.lit(k)).alias("s"))
    bounded = home.drop("bound").join(full, home["vec_id"] == full["query_id"], "left").select("vec_id", "v", "leaf", F.when(F.col("n") >= k, F.col("s")).otherwise(F.lit(float("-inf"))).alias("bound"))
    rest = cut(bounded.mapInPandas(open_leaves, "vec_id long, v array<double>, bound double, leaf int"), "open")
    every = first.unionByName(searched(rest)).groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    ranked = F.sort_array(F.collect_list(F.struct((-F.col("score")).alias("m"), "vec_id")))  # k rows a leaf at most
    best = every.groupBy("query_id").agg(F.slice(ranked, 1, k).alias("b"))
    out = best.select("query_id", F.posexplode("b").alias("rank", "x"))
    return out.select("query_id", (F.col("rank") + 1).alias("rank"), F.col("x.vec_id").alias("vec_id"), (-F.col("x.m")).alias("score"))
