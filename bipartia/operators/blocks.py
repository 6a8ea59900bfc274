"""Vertices with equal neighbours as one class, and searches on blocks of classes that make no row a wedge.

A wedge join writes a row for every two neighbours of a vertex before it counts them. Here a task gets two blocks of
neighbour lists, or all lists for a share of the roots, and counts in memory; only what passes the bounds leaves it.
"""

from __future__ import annotations

import copy
import itertools
import math
from collections.abc import Iterator
from decimal import Decimal
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from bipartia.functions.combinatorics import COUNT
from bipartia.model import BipartiteGraph, dictionary, numbered
from bipartia.session import cut, ship_package

#: Edges of a block; a task holds two. Graphs of more than ``SMALL`` edges have ``BLOCKS`` blocks at least.
BLOCK, SMALL, BLOCKS = 1 << 22, 100_000, 8
#: Classes of a block whose pairs are rows of the result, which a task holds for two blocks at once.
PAIR_ROWS = 1000
#: Wedges counted at once, and cells of a dense matrix.
STEP, CELLS = 1 << 22, 1 << 24
#: Cells that a product of matrices passes in the time of one wedge.
FAST = 100
#: Edges of a graph that a task of a search holds in full.
WHOLE = 5 << 23
#: Paths that an estimate of a search follows in each of so many tasks.
PROBES, PROBE_TASKS = 250, 4
#: Nanoseconds that a search takes for a subset of middles, a cell of a matrix in a product, a row or result, a state and a pass over
#: subsets; subsets held at once; candidates from which a state below a matrix is worth a choice.
KEY, CELL, FIND, OWN, PASS, KEYS, MANY = 25.0, 0.04, 8.0, 100_000.0, 300_000.0, 1 << 22, 64
#: Columns of classes that a search takes.
SEARCHED = ("k", "m", "nbrs", "w", "r", "at")


def twin_classes(g: BipartiteGraph, side: str = "u", *, rank: DataFrame | None = None, members: bool = False, start: DataFrame | None = None, weigh: bool = False) -> DataFrame:
    """``k, m, nbrs[, ids][, start][, w][, r, at]``, stored: classes of ``m`` vertices of a layer with the same neighbours, as numbers.

    With ``rank (id, r)`` classes stand in order of ``r, at``, the rank and name of their first vertex. ``start (id)`` marks the classes
    with a vertex of it. With ``weigh`` a neighbour also stands for all like it, and ``w`` says for how many each does.
    """
    e = cut(g.side(side).edges.select("u", "v"), "edges")
    if weigh:
        alike = numbered_middles(e)
        near = e.join(alike, "v")
        both = F.sort_array(F.collect_list(F.struct(F.col("y").cast("int").alias("y"), "w")))
        own = near.groupBy("u").agg(both.alias("both")).select("u", F.col("both.y").alias("nbrs"), F.col("both.w").alias("w"))
    else:
        near = e.join(dictionary(e.select(F.col("v").alias("key"))).toDF("y", "v"), "v")
        own = near.groupBy("u").agg(F.sort_array(F.collect_list(F.col("y").cast("int"))).alias("nbrs"))
    more = [F.collect_list("u").alias("ids")] if members else []
    if weigh:
        more.append(F.first("w").alias("w"))
    if start is not None:
        own = own.join(start.select(F.col("id").alias("u"), F.lit(True).alias("start")).distinct(), "u", "left")
        more.append(F.coalesce(F.max("start"), F.lit(False)).alias("start"))
    if rank is not None:
        own = own.join(rank.toDF("u", "r"), "u")
        more.append(F.min(F.struct("r", "u")).alias("first"))
    found = own.groupBy("nbrs").agg(F.count("*").alias("m"), *more)
    if rank is not None:
        found = found.select("*", F.col("first.r").alias("r"), F.col("first.u").alias("at")).drop("first")
    return cut(found.withColumn("k", F.monotonically_increasing_id()), "classes")


def ordered(classes: DataFrame, rank: DataFrame) -> DataFrame:
    """Stored classes with ``ids`` as :func:`twin_classes` gives them with ``rank (id, r)``."""
    first = classes.select("k", F.explode("ids").alias("id")).join(rank.toDF("id", "r"), "id").groupBy("k").agg(F.min(F.struct("r", "id")).alias("first"))
    return cut(classes.drop("ids").join(first, "k").select("*", F.col("first.r").alias("r"), F.col("first.id").alias("at")).drop("first"), "classes")


def numbered_middles(e: DataFrame) -> DataFrame:
    """``v, y, w``: the first vertex of each class of right vertices, its number and how many it stands for."""
    known = e.join(dictionary(e.select(F.col("u").alias("key"))).toDF("x", "u"), "u")
    lists = known.groupBy("v").agg(F.sort_array(F.collect_list(F.col("x").cast("int"))).alias("own"))
    return numbered(lists.groupBy("own").agg(F.min("v").alias("v"), F.count("*").alias("w")).select("v", "w"), ["v"], "y")


def representatives(g: BipartiteGraph, classes: dict[str, DataFrame] | None = None) -> DataFrame:
    """``side, id, m``: the first vertex of each class of both layers, as text, and how many it stands for."""
    of = lambda s: (classes[s] if classes else twin_classes(g, s, members=True)).select(F.lit(s).alias("side"), F.array_min("ids").cast("string").alias("id"), "m")
    return of("u").unionByName(of("v"))


def for_every_task(rows: DataFrame, tasks: int) -> DataFrame:
    """Stored ``rows`` in full for each ``task``, a partition each: a task reads the table itself, no copy is shuffled."""
    ids = rows.sparkSession.range(0, tasks, 1, tasks).select(F.col("id").cast("int").alias("task"))
    return rows.coalesce(1).hint("shuffle_replicate_nl").crossJoin(ids)


def edges_of(classes: DataFrame) -> int:
    return classes.agg(F.sum(F.size("nbrs").cast("long"))).first()[0] or 0


def values(table: pa.Table, column: str) -> np.ndarray:
    """The elements of a column of lists, one list after the other."""
    lists = table.column(column).combine_chunks()
    if isinstance(lists, pa.ChunkedArray):
        lists = pa.concat_arrays(lists.chunks) if lists.num_chunks else pa.array([], lists.type)
    return lists.flatten().to_numpy(zero_copy_only=False)


class Block:
    """Neighbour lists of the rows of a table: ``flat`` middles of ``row``, one after the other."""

    def __init__(self, table: pa.Table):
        lists = table.column("nbrs").combine_chunks()
        if isinstance(lists, pa.ChunkedArray):
            lists = pa.concat_arrays(lists.chunks) if lists.num_chunks else pa.array([], lists.type)
        self.n = len(lists)
        self.sizes = np.diff(lists.offsets.to_numpy()).astype(np.int64)
        self.flat = lists.flatten().to_numpy(zero_copy_only=False)
        self.row = np.repeat(np.arange(self.n), self.sizes)
        self.k, self.m = (table.column(c).to_numpy().astype(np.int64) for c in ("k", "m"))
        self.w = values(table, "w") if "w" in table.column_names else None

    def only(self, some: np.ndarray) -> Block:
        """The block with ``some`` of its middles."""
        out = copy.copy(self)
        out.flat, out.row, out.w = self.flat[some], self.row[some], None if self.w is None else self.w[some]
        out.sizes = np.bincount(out.row, minlength=self.n)
        return out

    def by_middle(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Middles in order, where the rows of each begin, and the rows."""
        order = np.argsort(self.flat, kind="stable")
        mids, begin = np.unique(self.flat[order], return_index=True)
        return mids, np.append(begin, len(order)), self.row[order]


def gathered(begin: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Positions of all rows of the middles ``at``, one middle after the other."""
    sizes = begin[at + 1] - begin[at]
    ends = np.cumsum(sizes)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(begin[at] - ends + sizes, sizes)


def overlaps(one: Block, two: Block, tau: int, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Rows of both blocks with ``tau`` common middles, and how many; each two once if the blocks are the ``same``.

    Middles of the first block count by their weights. Where lists are long for the number of middles, common ones come
    from products of matrices instead of wedges.
    """
    mids, begin, cols = two.by_middle()
    if not len(mids) or not one.n:
        return
    at = np.minimum(np.searchsorted(mids, one.flat), len(mids) - 1)
    hit = mids[at] == one.flat
    at, row, w = at[hit], one.row[hit], None if one.w is None else one.w[hit]
    first = np.searchsorted(row, np.arange(one.n + 1))
    work = np.concatenate([[0], np.cumsum(begin[at + 1] - begin[at])])[first]  # wedges before each row
    if one.n * two.n * len(mids) <= FAST * work[-1] and len(mids) <= STEP:
        yield from products(first, at, w, one.n, two, mids, tau, same)
        return
    low = 0
    while low < one.n:
        high = max(low + 1, int(np.searchsorted(work, work[low] + STEP, "right")) - 1)
        own = slice(first[low], first[high])
        where, times = gathered(begin, at[own]), begin[at[own] + 1] - begin[at[own]]
        col, r = cols[where], np.repeat(row[own] - low, times)
        each = None if w is None else np.repeat(w[own], times)
        if same:
            later = col > r + low
            col, r, each = col[later], r[later], None if w is None else each[later]
        key = r * two.n + col
        if (high - low) * two.n <= max(8 * len(key), 1 << 16):
            count = np.bincount(key, each)
            key = np.flatnonzero(count >= tau)
            count = count[key]
        else:
            key, inverse, count = np.unique(key, return_inverse=True, return_counts=True)
            count = count if each is None else np.bincount(inverse, each, len(key))
            key, count = key[count >= tau], count[count >= tau]
        yield key // two.n + low, key % two.n, count.astype(np.int64)
        low = high


def products(first: np.ndarray, at: np.ndarray, w: np.ndarray | None, n: int, two: Block, mids: np.ndarray, tau: int, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """The same for ``n`` rows whose middles, by number, are ``at`` from ``first``; a matrix of weights meets one of ones, part by part."""
    exact = np.float32 if (len(mids) if w is None else np.bincount(at, w).sum()) < 1 << 24 else np.float64  # whole numbers below 2^24, or 2^53
    place, wide = np.searchsorted(mids, two.flat), max(1, STEP // len(mids))
    ends = np.append(0, np.cumsum(two.sizes))
    for left in range(0, two.n, wide):
        right = min(left + wide, two.n)
        ones = np.zeros((right - left, len(mids)), exact)
        ones[two.row[ends[left] : ends[right]] - left, place[ends[left] : ends[right]]] = 1
        step = max(1, min(wide, STEP // (right - left)))
        for low in range(0, min(n, right) if same else n, step):
            high = min(low + step, n)
            own = slice(first[low], first[high])
            part = np.zeros((high - low, len(mids)), exact)
            part[np.repeat(np.arange(high - low), np.diff(first[low : high + 1])), at[own]] = 1 if w is None else w[own]
            part = part @ ones.T
            good = part >= tau
            if same:
                good &= np.arange(left, right) > np.arange(low, high)[:, None]
            r, c = np.nonzero(good)
            yield r + low, c + left, part[good].astype(np.int64)


def by_blocks(classes: DataFrame, schema: str, found, blocks: int, columns: list[str], one_sided: bool = False) -> DataFrame:
    """``found(one, two, same)`` of the tables of every two blocks, or of every starting block and block if ``one_sided``."""
    ship_package(classes.sparkSession)
    rows = classes.select("k", "m", "nbrs", *columns, F.pmod(F.xxhash64("k"), F.lit(blocks)).alias("__own"))
    every = F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))
    left, right = rows, rows
    if one_sided:
        left = rows.where("start").withColumn("i", F.col("__own")).withColumn("j", F.explode(every))
        right = rows.withColumn("j", F.col("__own")).withColumn("i", F.explode(every))
    else:
        left = rows.withColumn("i", F.col("__own")).withColumn("j", F.explode(F.sequence("__own", F.lit(blocks - 1).cast("long"))))
        right = rows.withColumn("j", F.col("__own")).withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.col("__own"))))
    tasks = min(blocks * (blocks + 1) // 2, 2000)
    left, right = (t.drop("__own").repartition(tasks, "i", "j") for t in (left, right))

    nothing = to_arrow_schema(T.StructType.fromDDL(schema)).empty_table()

    def of(key: tuple, a: pa.Table, b: pa.Table) -> pa.Table:
        if not a.num_rows or not b.num_rows:  # a missing side has no columns
            return nothing
        same = not one_sided and key[0].as_py() == key[1].as_py()
        return found(a, a if same else b, same)  # both sides hold the same rows, but each in the order its shuffle gave

    return left.groupBy("i", "j").cogroup(right.groupBy("i", "j")).applyInArrow(of, schema)


def blocks_of(classes: DataFrame) -> int:
    n = edges_of(classes)
    return max(math.ceil(n / BLOCK), BLOCKS if n > SMALL else 1)


def weighed(into: dict[int, int], size: np.ndarray, weight: np.ndarray | None, times: int = 1) -> None:
    """Adds how often, or with what weight, each size occurs."""
    if not len(size):
        return
    if weight is None:
        n = np.bincount(size)
    else:
        n = np.zeros(int(size.max()) + 1, np.int64)
        np.add.at(n, size, weight)
    for s in np.flatnonzero(n).tolist():
        into[s] = into.get(s, 0) + times * int(n[s])


def sizes_table(sizes: dict[int, int]) -> pa.Table:
    if any(n >= 10**38 for n in sizes.values()):
        raise OverflowError("so many sets have one size that 38 digits don't hold it")
    return pa.table({"size": pa.array(list(sizes), pa.int64()), "n": pa.array([Decimal(n) for n in sizes.values()], pa.decimal128(38, 0))})


def pair_sizes(g: BipartiteGraph, side: str = "u", tau: int = 1) -> DataFrame:
    """``size, n``: how many pairs of a layer have ``size`` common neighbours, ``tau`` at least."""
    classes = twin_classes(g, side)

    def found(a: pa.Table, b: pa.Table, same: bool) -> pa.Table:
        one, two, sizes = Block(a), Block(b), {}
        alone = bool((one.m == 1).all() and (two.m == 1).all())
        for r, c, n in overlaps(one, two, tau, same):
            weighed(sizes, n, None if alone else one.m[r] * two.m[c])
        return sizes_table(sizes)

    between = by_blocks(classes, "size long, n decimal(38,0)", found, blocks_of(classes), [])
    within = classes.where((F.col("m") > 1) & (F.size("nbrs") >= tau)).select(F.size("nbrs").cast("long").alias("size"), (F.col("m") * (F.col("m") - 1) / 2).cast(COUNT).alias("n"))
    return between.unionByName(within)


def ranked_pair_sizes(g: BipartiteGraph, side: str = "u") -> DataFrame:
    """``size, n``: how many pairs of a layer have ``size`` common neighbours, 2 at least, that the greater of the two outranks.

    Vertices of both layers stand in order of degree, then layer, then id. Equal vertices have one degree, and so outrank
    the same vertices of the other layer; of two with one degree either may lead, so classes decide like their members.
    """
    e = cut(g.side(side).edges.select("u", "v"), "edges")
    du, dv = (e.groupBy(c).agg(F.count("*").alias(f"d{c}")) for c in ("u", "v"))
    near = e.join(numbered_middles(e).join(dv, "v"), "v").join(du, "u")
    low = F.col("dv") < F.col("du") if side == "u" else F.col("dv") <= F.col("du")
    both = F.sort_array(F.collect_list(F.struct(F.col("y").cast("int").alias("y"), "w", low.alias("low"))))
    own = near.groupBy("u").agg(both.alias("both"), F.first("du").alias("d")).select("d", F.col("both.y").alias("nbrs"), F.col("both.w").alias("w"), F.col("both.low").alias("low"))
    found = own.groupBy("nbrs").agg(F.count("*").alias("m"), *(F.first(c).alias(c) for c in ("w", "low", "d")))
    classes = cut(found.withColumn("k", F.monotonically_increasing_id()), "classes")

    def of(a: pa.Table, b: pa.Table, same: bool) -> pa.Table:
        one, two = Block(a), Block(b)
        d1, d2 = (t.column("d").to_numpy() for t in (a, b))
        sizes: dict[int, int] = {}
        for r, c, n in overlaps(one.only(values(a, "low")), two, 2, False):
            leads = (d1[r] > d2[c]) | (d1[r] == d2[c]) & (r < c if same else True)
            weighed(sizes, n[leads], (one.m[r] * two.m[c])[leads])
        for r, c, n in () if same else overlaps(two.only(values(b, "low")), one, 2, False):
            leads = d2[r] > d1[c]
            weighed(sizes, n[leads], (two.m[r] * one.m[c])[leads])
        return sizes_table(sizes)

    between = by_blocks(classes, "size long, n decimal(38,0)", of, blocks_of(classes), ["w", "low", "d"])
    size = F.aggregate(F.arrays_zip("w", "low"), F.lit(0).cast("long"), lambda n, x: n + F.when(x["low"], x["w"]).otherwise(0))
    within = classes.where("m > 1").select(size.alias("size"), (F.col("m") * (F.col("m") - 1) / 2).cast(COUNT).alias("n"))
    return between.unionByName(within.where("size >= 2"))


def near_counts(g: BipartiteGraph, side: str = "u", tau: int = 1, ids: DataFrame | None = None, classes: DataFrame | None = None) -> DataFrame:
    """``id, d2``: how many vertices share ``tau`` neighbours with each vertex (of ``ids (id)``, if given).

    ``classes`` of all vertices, with members and maybe weights, may be given.
    """
    classes = twin_classes(g, side, members=True, start=ids) if classes is None else classes
    weights = ["w"] if "w" in classes.columns else []
    size = F.aggregate("w", F.lit(0).cast("long"), lambda n, w: n + w) if weights else F.size("nbrs")
    some = ids is not None

    def found(a: pa.Table, b: pa.Table, same: bool) -> pa.Table:
        one, two = Block(a), Block(b)
        d1, d2 = np.zeros(one.n, np.int64), np.zeros(two.n, np.int64)
        for r, c, _ in overlaps(one, two, tau, same):
            if some:
                other = one.k[r] != two.k[c]
                r, c = r[other], c[other]
            np.add.at(d1, r, two.m[c])
            np.add.at(d2, c, one.m[r])
        if some:
            return pa.table({"k": one.k, "d": d1})
        return pa.table({"k": np.concatenate([one.k, two.k]), "d": np.concatenate([d1, d2])})

    near = by_blocks(classes, "k long, d long", found, blocks_of(classes), weights, some).groupBy("k").agg(F.sum("d").alias("d"))
    every = classes if ids is None else classes.where("start")
    d2 = F.coalesce("d", F.lit(0)) + F.when(size >= tau, F.col("m") - 1).otherwise(0)
    out = every.join(near, "k", "left").select(F.explode("ids").alias("id"), d2.cast("long").alias("d2"))
    return out if ids is None else out.join(ids.select("id").distinct(), "id", "left_semi")


def pair_rows(g: BipartiteGraph, side: str = "u", tau: int = 1) -> DataFrame:
    """``a, b, common``: the pairs themselves, a < b. Members of two classes meet as the rows are read."""
    classes = twin_classes(g, side, members=True)
    kind = dict(classes.dtypes)["ids"]

    def found(a: pa.Table, b: pa.Table, same: bool) -> pa.Table:
        one, two = Block(a), Block(b)
        got = [*overlaps(one, two, tau, same)]
        r, c, n = (np.concatenate([x[i] for x in got]) if got else np.zeros(0, np.int64) for i in range(3))
        return pa.Table.from_arrays([a.column("ids").take(pa.array(r)), b.column("ids").take(pa.array(c)), pa.array(n, pa.int64())], names=["x", "y", "common"])

    blocks = max(blocks_of(classes), math.ceil(classes.count() / PAIR_ROWS))
    near = by_blocks(classes, f"x {kind}, y {kind}, common long", found, blocks, ["ids"])
    near = near.select(F.explode("x").alias("x"), "y", "common").select("x", F.explode("y").alias("y"), "common")
    own = classes.where((F.col("m") > 1) & (F.size("nbrs") >= tau)).select("ids", F.size("nbrs").cast("long").alias("common"))
    own = own.select(F.explode("ids").alias("x"), "ids", "common").select("x", F.explode("ids").alias("y"), "common").where("x < y")
    return near.unionByName(own).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "common")


def pieces(ends: np.ndarray) -> Iterator[tuple[int, int]]:
    """Ranges of lists, which end at ``ends[1:]``, of about ``STEP`` elements or one list."""
    low = 0
    while low < len(ends) - 1:
        high = max(low + 1, int(np.searchsorted(ends, ends[low] + STEP, "right")) - 1)
        yield low, high
        low = high


@lru_cache(256)
def combinations(n: int, k: int) -> np.ndarray:
    """A row for each k of n positions, in ascending order."""
    return np.array(list(itertools.combinations(range(n), k)), np.int64).reshape(-1, k)


@lru_cache(64)
def binomials(n: int, k: int, kind: type) -> np.ndarray:
    """C(x, k) of x below n: the sums over positions, the k-th lowest with k, number the subsets."""
    return np.array([math.comb(x, k) for x in range(n)], kind)


class Search:
    """Counts sets of p vertices with q common neighbours by their number, over classes in order.

    Neighbours count by their weights if the rows have ``w``. With ``subsets``, candidates that share few neighbours with a state are counted
    by q-subsets of these (:meth:`by_subsets`): they stand as sets of size ``q``, a set once for each subset.
    """

    def __init__(self, rows: pa.Table | Iterator[pa.RecordBatch], q: int, subsets: bool = False):
        self.subsets = subsets
        flat, sizes, heads, self.w = [], [], [], np.ones(0, np.int64)
        for b in rows.to_batches() if isinstance(rows, pa.Table) else rows:
            lists = b.column("nbrs")
            mids = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int32)
            if len(mids) and mids.max() >= len(self.w):
                self.w = np.append(self.w, np.ones(int(mids.max()) + 1 - len(self.w), np.int64))
            if "w" in b.schema.names:
                self.w[mids] = b.column("w").flatten().to_numpy(zero_copy_only=False)
            flat.append(mids)
            sizes.append(np.diff(lists.offsets.to_numpy()))
            head = b.select([c for c in ("k", "m", "r", "at") if c in b.schema.names])
            heads.append(head.take(pa.array(np.arange(len(head)))))  # without the memory of the lists
        head = pa.Table.from_batches(heads)
        order = pc.sort_indices(head, sort_keys=[(c, "ascending") for c in (("r", "at") if "r" in head.column_names else ("k",))]).to_numpy()
        self.q, self.sizes, self.k, self.mult = q, {}, *(head.column(c).to_numpy()[order].astype(np.int64) for c in ("k", "m"))
        self.m, self.alone, self.plain = self.mult.tolist(), bool((self.mult == 1).all()), bool((self.w == 1).all())
        sizes, flat = np.concatenate(sizes).astype(np.int64), np.concatenate(flat)
        begin, self.ends = np.append(0, np.cumsum(sizes)), np.append(0, np.cumsum(sizes[order]))
        self.at = np.empty(len(flat), np.int32)
        for low, high in pieces(self.ends):
            own = order[low:high]
            self.at[self.ends[low] : self.ends[high]] = flat[np.arange(self.ends[low], self.ends[high]) + np.repeat(begin[own] - self.ends[low:high], sizes[own])]
        del flat
        self.begin = np.append(0, np.cumsum(np.bincount(self.at, minlength=len(self.w))))
        self.rows = np.empty(len(self.at), np.int32)
        for low, high in pieces(self.begin):
            some = np.flatnonzero((self.at >= low) & (self.at < high))
            some = some[np.argsort(self.at[some], kind="stable")]
            self.rows[self.begin[low] : self.begin[high]] = np.searchsorted(self.ends, some, "right") - 1
        self.new = np.full(len(self.k), -1, np.int32)

    def add(self, size: int, weight: int) -> None:
        self.sizes[size] = self.sizes.get(size, 0) + weight

    def root(self, i: int, p: int, share: tuple[int, int] | None = None) -> None:
        """All sets whose first class is ``i``, or only those whose second one falls into a ``share``."""
        cols = self.at[self.ends[i] : self.ends[i + 1]]
        size = int(self.w[cols].sum())
        if size < self.q:
            return
        names, row, col = self.later(cols, i) if p > 1 else (cols[:0],) * 3
        for k in range(1, min(self.m[i], p) + 1):
            if k < p:
                self.grow(row, col, self.w[cols], self.mult[names], p - k, math.comb(self.m[i], k), share)
            elif share is None or not share[0]:
                self.add(size, math.comb(self.m[i], p))

    def later(self, cols: np.ndarray, last: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Classes after ``last`` with q of the middles ``cols``; rows, in no order, and columns of their matrix."""
        held = []
        for c in cols.tolist():
            own = self.rows[self.begin[c] : self.begin[c + 1]]
            held.append(own[own.searchsorted(last, "right") :])
        row, lengths = np.concatenate(held) if held else self.rows[:0], [len(x) for x in held]
        weights = None if self.plain else np.repeat(self.w[cols], lengths)
        good = np.flatnonzero(np.bincount(row - np.int32(last + 1), weights) >= self.q) + (last + 1)
        self.new[good] = np.arange(len(good))
        row = self.new[row]
        self.new[good] = -1
        keep = row >= 0
        return good, row[keep], np.repeat(np.arange(len(cols), dtype=np.int32), lengths)[keep]

    def plan(self, size: np.ndarray, cols: int, need: int) -> tuple[np.ndarray, float]:
        """Which candidates, by what they share with a state, to count by subsets; the foretold time of the state without what its other candidates' own states take."""
        n, each = len(size), np.ones(len(size))
        for k in range(self.q):
            each *= (size - k) / (k + 1)
        each *= KEY
        alone = n * (cols * CELL + FIND) / 2 if need == 2 else OWN + n * cols * CELL
        light = each <= alone
        light &= self.subsets and bool((alone - each[light]).sum() > PASS)
        return light, float(each[light].sum() + (PASS if light.any() else 0) + alone * np.count_nonzero(~light))

    def grow(self, row: np.ndarray, col: np.ndarray, w: np.ndarray, m: np.ndarray, need: int, weight: int, share: tuple[int, int] | None = None) -> None:
        """Sets of ``need`` candidates, ``m`` alike each, of a state whose middles weigh ``w``; ``row, col`` say who has which."""
        n = len(m)
        if not n:
            return
        size = np.bincount(row, w[col], n).astype(np.int64)
        lead = n
        if need > 1:
            light = self.plan(size, len(w), need)[0]
            if light.any() and weight * math.comb(int(m.sum()), need) * math.comb(int(w.sum()), self.q) < 10**37:
                if share is None or not share[0]:
                    some = light[row]
                    self.by_subsets(row[some], col[some], w, m, need, weight)
                order = np.argsort(light, kind="stable")  # sets with others begin with those
                place = np.empty(n, np.int64)
                place[order] = np.arange(n)
                row, size, m, lead = place[row], size[order], m[order], n - np.count_nonzero(light)
        if not lead:
            return
        if n * len(w) <= CELLS:
            exact = np.float32 if w.sum() < 1 << 24 else np.float64  # sums of weights are whole numbers below 2^24, or 2^53
            matrix = np.zeros((n, len(w)), exact)
            matrix[row, col] = 1
            return self.dense(matrix, w.astype(exact), m, need, weight, share, lead)
        if need == 1 and share is None:
            return weighed(self.sizes, size, None if self.alone else m, weight)
        order = np.argsort(row, kind="stable")
        row, col = row[order], col[order]
        begin = np.searchsorted(row, np.arange(n + 1))
        for j in range(lead):
            if share is None or j % share[1] == share[0]:
                own = col[begin[j] : begin[j + 1]]
                after = self.below(row[begin[j + 1] :] - (j + 1), col[begin[j + 1] :], own, w, n - j - 1) if need > 1 else None
                for k in range(1, min(int(m[j]), need) + 1):
                    more = weight * math.comb(int(m[j]), k)
                    if k == need:
                        self.add(int(size[j]), more)
                    else:
                        names, r, c = after
                        self.grow(r, c, w[own], m[names + j + 1], need - k, more)

    def below(self, row: np.ndarray, col: np.ndarray, own: np.ndarray, w: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Of ``n`` candidates those with q of the columns ``own``, and their matrix."""
        at = np.full(len(w), -1, np.int32)
        at[own] = np.arange(len(own))
        c = at[col]
        row, c = row[c >= 0], c[c >= 0]
        good = np.bincount(row, w[own][c], n) >= self.q
        keep = good[row]
        return np.flatnonzero(good), (np.cumsum(good) - 1)[row[keep]], c[keep]

    def by_subsets(self, row: np.ndarray, col: np.ndarray, w: np.ndarray, m: np.ndarray, need: int, weight: int) -> None:
        """Sets of ``need`` of the candidates ``row``, once for each q middles that they share: each q middles are held by some number of candidates, and any ``need`` of those go together."""
        row = row.astype(np.int64) * len(w) + col
        row.sort()
        row, col = np.divmod(row, len(w))
        if (w > 1).any():  # a middle for each that it stands for
            first, times = np.cumsum(w) - w, w[col]
            row, col = np.repeat(row, times), np.arange(times.sum()) + np.repeat(first[col] - np.cumsum(times) + times, times)
        held: dict[int, int] = {}
        self.tally(row, col, int(w.sum()), m, self.q, need, held)
        total = sum(n * math.comb(c, need) for c, n in held.items())
        if total:
            self.add(self.q, weight * total)

    def tally(self, row: np.ndarray, col: np.ndarray, cols: int, m: np.ndarray, q: int, need: int, held: dict[int, int]) -> None:
        """How many sets of q columns are held by how many candidates, ``need`` at least; ``row`` and, within it, ``col`` ascend."""
        if not len(row):
            return
        begin = np.append(0, np.flatnonzero(row[1:] != row[:-1]) + 1)
        sizes = np.diff(np.append(begin, len(row)))
        begin, sizes, mult = begin[sizes >= q], sizes[sizes >= q], m[row[begin]][sizes >= q]
        if int(mult.sum()) < need:
            return
        alone = bool((mult == 1).all())
        each = [(s, np.flatnonzero(sizes == s)) for s in np.unique(sizes).tolist()]
        keys = sum(math.comb(s, q) * len(x) for s, x in each)
        space = math.comb(cols, q)
        if q > 1 and (keys > KEYS or space >> 62):
            for c in np.unique(col).tolist():  # its last column, so that fewer are held at once
                has, before = np.zeros(int(row[-1]) + 1, bool), col < c
                has[row[col == c]] = True
                before &= has[row]
                if q > 2 or before.any():
                    self.tally(row[before], col[before], c, m, q - 1, need, held)
            return
        kind = np.int32 if space < 1 << 31 else np.int64
        steps, got = [binomials(cols, k + 1, kind) for k in range(q)], np.empty(keys, kind)
        times, at = None if alone else np.empty(keys, np.int64), 0
        for s, x in each:
            which = combinations(s, q)
            wide = max(1, STEP // len(which))
            for low in range(0, len(x), wide):
                some = x[low : low + wide]
                mine = col[begin[some] + np.arange(s)[:, None]]
                part = got[at : at + len(which) * len(some)].reshape(len(which), len(some))
                np.take(steps[0][mine], which[:, 0], 0, out=part, mode="clip")
                for k in range(1, q):
                    part += steps[k][mine].take(which[:, k], 0)
                if times is not None:
                    times[at : at + part.size] = np.tile(mult[some], len(which))
                at += part.size
        if space <= 4 * keys:
            count = np.bincount(got, times, space)
        elif times is None:
            got.sort()
            count = np.diff(np.flatnonzero(np.concatenate([[True], got[1:] != got[:-1], [True]])))
        else:
            bits = int(mult.max()).bit_length()
            if space.bit_length() + bits < 63:  # one number holds both
                got = got.astype(np.int64) << bits | times
                got.sort()
                got, times = got >> bits, got & (1 << bits) - 1
            else:
                order = np.argsort(got)
                got, times = got[order], times[order]
            count = np.add.reduceat(times, np.flatnonzero(np.concatenate([[True], got[1:] != got[:-1]])))
        weighed(held, count[count >= need].astype(np.int64), None)

    def dense(self, matrix: np.ndarray, w: np.ndarray, m: np.ndarray, need: int, weight: int, share: tuple[int, int] | None = None, lead: int | None = None) -> None:
        """The same for a state whose candidates fit a matrix of ones; the last two members come from its products.

        Sets begin with one of the first ``lead`` candidates, if given.
        """
        first = slice(None, lead) if share is None else slice(share[0], lead, share[1])
        rows, size = np.arange(len(matrix))[first], (matrix @ w).astype(np.int64)
        if need == 1:
            return weighed(self.sizes, size[rows], None if self.alone else m[rows], weight)
        heavy = matrix if self.plain else matrix * w
        step = max(1, min(STEP // len(matrix), 256 if share is None else STEP))
        if need == 2 and not self.alone:
            twice = rows[m[rows] > 1]
            weighed(self.sizes, size[twice], (m * (m - 1) // 2)[twice], weight)
        for at in range(0, len(rows), step):
            own = rows[at : at + step]
            low = int(own[0])
            part = (heavy[low : low + len(own)] if share is None else heavy[own]) @ matrix[low:].T
            end = int(own[-1]) + 1
            part[:, : end - low][np.arange(low, end) <= own[:, None]] = 0
            if need == 2:
                r, c = np.divmod(np.flatnonzero(part >= self.q), part.shape[1])
                weighed(self.sizes, part[r, c].astype(np.int64), None if self.alone else m[own[r]] * m[low + c], weight)
                continue
            for i, j in enumerate(own.tolist()):
                after = np.flatnonzero(part[i] >= self.q) + low
                cols = np.flatnonzero(matrix[j])
                rest = matrix[after[:, None], cols] if len(after) else None
                for k in range(1, min(int(m[j]), need) + 1):
                    more = weight * math.comb(int(m[j]), k)
                    if k == need:
                        self.add(int(size[j]), more)
                    elif rest is not None and need - k > 1 and len(rest) >= MANY:
                        self.grow(*np.nonzero(rest), w[cols].astype(np.int64), m[after], need - k, more)
                    elif rest is not None:
                        self.dense(rest, w[cols], m[after], need - k, more)

    def wide(self, heavy: float, tasks: int) -> np.ndarray:
        """Which classes have more than ``heavy`` later candidates and more than their part of the work, or any if ``heavy`` is 0.

        A candidate takes wedges of weights of q.
        """
        near = (self.begin[1:] - self.begin[:-1]) * self.w
        bound = np.zeros(len(self.k), np.int64)
        for low, high in pieces(self.ends):
            sums = np.append(0, np.cumsum(near[self.at[self.ends[low] : self.ends[high]]]))
            bound[low:high] = np.diff(sums[self.ends[low : high + 1] - self.ends[low]]) // self.q
        bound = np.minimum(bound, len(self.k) - 1 - np.arange(len(self.k)))
        work = bound.astype(float) ** 2
        wide = (bound > heavy) & (work * 8 * tasks > work.sum() if heavy else True)
        for i in np.flatnonzero(wide).tolist():
            wide[i] = len(self.later(self.at[self.ends[i] : self.ends[i + 1]], i)[0]) > heavy
        return wide

    def probe(self, p: int, at: int, step: int) -> float:
        """Foretold time of the whole search, the mean over paths that start at every ``step``-th class from ``at``.

        A path takes one candidate at random of those that have states of their own at every step, and stands for as many as there were to take.
        """
        n, told, paths, draw = len(self.k), 0.0, 0, np.random.default_rng(at)
        for i in range(at, n, step):
            cols, many = self.at[self.ends[i] : self.ends[i + 1]], float(n)
            names, row, col = self.later(cols, i)
            w = self.w[cols]
            paths += 1
            for need in range(p - 1, 0, -1):
                told += many * (OWN + len(row) * FIND)
                if need == 1 or not len(names):
                    break
                light, cost = self.plan(np.bincount(row, w[col], len(names)), len(w), need)
                told += many * cost
                left = np.flatnonzero(~light)
                if need == 2 or not len(left):
                    break
                many *= len(left)
                j = int(left[draw.integers(len(left))])
                own = np.sort(col[row == j])
                later = (row > j) | light[row]
                names, row, col = self.below(row[later], col[later], own, w, len(names))
                w = w[own]
        return told / max(paths, 1)


def search_costs(classes: dict[str, tuple[DataFrame, int, int]]) -> dict[str, float]:
    """Foretold operations of :func:`set_sizes` for each layer's (classes, p, q), from paths of a few roots."""
    every = None
    for side, (rows, p, q) in classes.items():
        own = for_every_task(rows.select(F.lit(side).alias("side"), F.lit(p).alias("p"), F.lit(q).alias("q"), *SEARCHED[:-1], F.col("at").cast("string").alias("at")), PROBE_TASKS)  # names of both layers as text
        every = own if every is None else every.unionByName(own)
    ship_package(every.sparkSession)

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = whole(batches)
        if batches is not None:
            first = next(batches)
            side, p, q, task = (first.column(c)[0].as_py() for c in ("side", "p", "q", "task"))
            search = Search(itertools.chain([first], batches), q, subsets=True)
            step = max(PROBE_TASKS, len(search.k) // PROBES)
            yield from pa.table({"side": [side], "cost": [search.probe(p, task * step // PROBE_TASKS, step)]}).to_batches()

    told: dict[str, list[float]] = {side: [] for side in classes}
    for r in every.mapInArrow(of, "side string, cost double").collect():
        told[r["side"]].append(r["cost"])
    return {side: math.fsum(x) / max(len(x), 1) for side, x in told.items()}


def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch] | None:
    """The batches of a task that have rows; None if there are none."""
    held = (b for b in batches if b.num_rows)
    first = next(held, None)
    return None if first is None else itertools.chain([first], held)


def set_sizes(classes: DataFrame, p: int, q: int, heavy: float) -> DataFrame:
    """``size, n``: how many p-sets of a layer have ``size`` common neighbours, q at least; some of them once for each q they share, as ``q``.

    The sum of n * C(size, q) is that of all sets. ``classes`` are stored. A task reads them all and takes its share of the roots; a root with more than
    ``heavy`` later neighbours and more than its part of the work is searched by all tasks, each with its share of the second members. For three members a
    root is one product of matrices and is left whole, unless ``heavy`` is 0.
    """
    ship_package(classes.sparkSession)
    tasks = max(classes.sparkSession.sparkContext.defaultParallelism, min(64, (1 << 25) // max(1, edges_of(classes))))  # each takes seconds to read a large graph
    rows = for_every_task(classes.select(*(c for c in SEARCHED if c in classes.columns)), tasks)

    def of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = whole(batches)
        if batches is None:
            return
        first = next(batches)
        own, search = first.column("task")[0].as_py(), Search(itertools.chain([first], batches), q, subsets=True)
        n = len(search.k)
        wide = search.wide(heavy if p > 3 or not heavy else math.inf, tasks)
        for i in np.flatnonzero(wide | (np.arange(n) % tasks == own)).tolist():
            search.root(i, p, (own, tasks) if wide[i] else None)
        yield from sizes_table(search.sizes).to_batches()

    return rows.mapInArrow(of, "size long, n decimal(38,0)")
