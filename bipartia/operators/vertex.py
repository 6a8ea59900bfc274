"""The two-sided walk: bicliques grown vertex by vertex on either side, all states of a depth at once."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bipartia.functions.combinatorics import COUNT, binomial_sum, choose, subsets
from bipartia.model import BipartiteGraph, numbered
from bipartia.operators.blocks import representatives
from bipartia.operators.order import Common, core_numbers
from bipartia.operators.reduce import reduce_graph
from bipartia.session import cut

PRUNES = frozenset({"one_hop", "two_hop", "size"})
#: The low bits of a rank.
MANY = (1 << 31) - 1


def _many(rank: str | Column) -> Column:
    """For how many vertices a rank stands."""
    return (F.col(rank) if isinstance(rank, str) else rank).bitwiseAND(F.lit(MANY))


def _total(ranks: str | Column) -> Column:
    return F.aggregate(ranks, F.lit(0).cast("long"), lambda n, z: n + _many(z))


def _numbered(g: BipartiteGraph, order: str, seed: str, stands: DataFrame | None = None, core: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Edges ``x, y`` of ranks over both layers, and the dictionaries ``x, u`` and ``y, v``.

    A rank's low bits say for how many vertices it stands: 1, or ``m`` of ``stands (side, id, m)``, whose vertices alone
    are left.
    """
    e = g.edges.select("u", "v")
    ids = [e.groupBy(F.col(c).cast("string").alias("id")).agg(F.count("*").alias("deg")).withColumn("side", F.lit(c)) for c in ("u", "v")]
    both = ids[0].unionByName(ids[1])
    if order == "random":
        both = both.withColumn("r", F.md5(F.concat_ws("|", F.lit(seed), "side", "id")))
    elif order == "core":
        if core is None:
            core = core_numbers(BipartiteGraph(e.select(F.col("u").cast("string").alias("u"), F.col("v").cast("string").alias("v"))))
        both = both.join(core.withColumn("id", F.col("id").cast("string")), ["side", "id"], "left").withColumn("r", -F.coalesce("core", F.lit(0)))
    else:
        both = both.withColumn("r", -F.col("deg"))
    both = both.withColumn("m", F.lit(1)) if stands is None else both.join(stands, ["side", "id"])
    both = cut(numbered(both, ["r", "side", "id"], "k").withColumn("k", F.col("k") * (MANY + 1) + F.col("m")), "ranks")
    u, v = (both.where(F.col("side") == c).select(F.col("k").alias(n), "id") for c, n in (("u", "x"), ("v", "y")))
    known = e.select(F.col("u").cast("string").alias("su"), F.col("v").cast("string").alias("sv"))
    ranked = known.join(u.toDF("x", "su"), "su").join(v.toDF("y", "sv"), "sv").select("x", "y")
    back = [e.select(c).distinct().withColumn("s", F.col(c).cast("string")).join(d.toDF(n, "s"), "s").select(n, c) for c, n, d in (("u", "x", u), ("v", "y", v))]
    return ranked, back[0], back[1]


def _neighbours(e: DataFrame, p: int, q: int, prune: frozenset[str]) -> DataFrame:
    """``k, isl, across, along``: whether a vertex is a left one, its neighbours and later-ranked two-hop neighbours, as sorted arrays."""
    parts = []
    for one, two, tau in (("x", "y", q), ("y", "x", p)):
        across = e.groupBy(F.col(one).alias("k")).agg(F.sort_array(F.collect_list(two)).alias("across"))
        w = e.toDF(*(("k", "m") if one == "x" else ("m", "k"))).join(e.toDF(*(("o", "m") if one == "x" else ("m", "o"))), "m").where("k < o")
        near = w.groupBy("k", "o").agg(F.sum(_many("m")).alias("n")).where(F.col("n") >= (tau if "two_hop" in prune else 1))
        along = near.groupBy("k").agg(F.sort_array(F.collect_list("o")).alias("along"))
        parts.append(across.join(along, "k", "left").select("k", F.lit(one == "x").alias("isl"), "across", F.coalesce("along", F.array().cast("array<bigint>")).alias("along")))
    return parts[0].unionByName(parts[1])


def vertex_walk(g: BipartiteGraph, p: int, q: int, mode: str = "count", *, order: str = "degree", reduce: bool = True, prune: frozenset[str] = PRUNES, seed: str = "", stats: bool = False, common: Common | None = None) -> DataFrame:
    """Counts (``n``), lists (``left, right``) or, with ``stats``, counts search states (``depth, kind, n``).

    A state is ``L, R`` and the candidates that may follow in rank order, so every biclique is met along the one path
    of its vertices by rank. With one side complete, the rest of the other side is any subset of its candidates; the
    vertices already fixed stay, which keeps answers distinct. Depth is below p + q. A count walks over classes of
    vertices with equal neighbours: a step takes some of a class, in as many ways as it has such subsets. ``common``, of
    this graph as it is, saves a count without reduction work that no order changes.
    """
    if p < 1 or q < 1:
        raise ValueError("p and q are 1 at least")
    g = g.backbone()
    if reduce:
        g = reduce_graph(g, p, q)
    classes = mode == "count" and not stats
    common = common if classes and not reduce else None
    stands = cut(representatives(g, common.classes if common else None), "classes") if classes else None
    e, u, v = _numbered(g, order, seed, stands, common.core if common and order == "core" else None)
    e = cut(e, "edges")
    near = cut(_neighbours(e, p, q, prune), "near")
    empty = F.array().cast("array<bigint>")
    held = [] if mode == "count" or stats else ["L", "R"]  # counts take no names
    later = lambda c: F.filter(c, lambda z: z > F.col("k"))
    top = near.agg(F.max(_many("k"))).first()[0] or 1

    def taken(rows: DataFrame, left: Column, right: Column) -> DataFrame:
        """Rows for every number of vertices that a step may take of the class ``k``, and in how many ways."""
        room = F.when(F.col("isl"), p - left).otherwise(q - right)
        rows = rows.withColumn("c", F.explode(F.sequence(F.lit(1), F.least(_many("k"), room).cast("int"))))
        ways = _many("k").cast(COUNT)
        for c in range(2, min(max(p, q), top) + 1):
            ways = F.when(F.col("c") == c, choose(_many("k"), c, top)).otherwise(ways)
        return rows.withColumn("ways", ways)

    names = [F.when(F.col("isl"), F.array("k")).otherwise(empty).alias("L"), F.when(F.col("isl"), empty).otherwise(F.array("k")).alias("R")] if held else []
    state = taken(near, F.lit(0), F.lit(0)).select(
        F.when(F.col("isl"), F.col("c")).otherwise(0).alias("nl"), F.when(F.col("isl"), 0).otherwise(F.col("c")).alias("nr"), F.col("ways").alias("w"), *names,
        F.when(F.col("isl"), F.col("along")).otherwise(later(F.col("across"))).alias("CL"), F.when(F.col("isl"), later(F.col("across"))).otherwise(F.col("along")).alias("CR"),
    )
    answers, seen = [], []
    for depth in range(1, p + q):
        if "size" in prune:
            state = state.where((F.col("nl") + _total("CL") >= p) & (F.col("nr") + _total("CR") >= q))
        state = cut(state, "states")
        done = (F.col("nl") == p) | (F.col("nr") == q)
        answers.append(state.where(done))
        if stats:
            seen.append(state.select(F.lit(depth).alias("depth"), F.when(done, "answer").otherwise("open").alias("kind")))
        state = state.where(~done)
        if state.isEmpty():
            break
        # one_hop off: candidates across are cut by rank alone, and adjacency is tested on the answers
        child = state.select("nl", "nr", "w", *held, "CL", "CR", F.explode(F.concat(F.transform("CL", lambda c: F.struct(c.alias("k"), F.lit(True).alias("isl"))), F.transform("CR", lambda c: F.struct(c.alias("k"), F.lit(False).alias("isl"))))).alias("c"))
        # stored arrays take far more memory than their files, so they are not to be broadcast
        child = taken(child.select("nl", "nr", "w", *held, "CL", "CR", "c.k", "c.isl"), F.col("nl"), F.col("nr")).join(near.drop("isl").hint("merge"), "k")
        later_l, later_r = (F.filter(c, lambda z: z > F.col("k")) for c in ("CL", "CR"))
        names = [F.when(F.col("isl"), F.array_append("L", F.col("k"))).otherwise(F.col("L")).alias("L"), F.when(F.col("isl"), F.col("R")).otherwise(F.array_append("R", F.col("k"))).alias("R")] if held else []
        state = child.select(
            F.when(F.col("isl"), F.col("nl") + F.col("c")).otherwise(F.col("nl")).alias("nl"), F.when(F.col("isl"), F.col("nr")).otherwise(F.col("nr") + F.col("c")).alias("nr"), (F.col("w") * F.col("ways")).cast(COUNT).alias("w"), *names,
            F.array_intersect(later_l, F.when(F.col("isl"), F.col("along")).otherwise(F.col("across"))).alias("CL"), F.array_intersect(later_r, F.when(F.col("isl"), F.col("across")).otherwise(F.col("along"))).alias("CR"),
        )
    every = answers[0]
    for a in answers[1:]:
        every = every.unionByName(a)
    if stats:
        out = seen[0]
        for s in seen[1:]:
            out = out.unionByName(s)
        return out.groupBy("depth", "kind").agg(F.count("*").alias("n"))
    # with both sides complete there is one biclique: C(size, 0)
    full = F.col("nl") == p
    rest = every.select("w", *held, F.when(full, q - F.col("nr")).otherwise(p - F.col("nl")).alias("need"), F.when(full, F.col("CR")).otherwise(F.col("CL")).alias("free"))
    if mode == "count":
        # the answers are read once, and each number of missing vertices takes its few sizes from a stored table
        sizes = cut(rest.groupBy("need", _total("free").alias("size")).agg(F.sum("w").cast(COUNT).alias("n")), "sizes")
        total = None
        for need in sorted(r["need"] for r in sizes.select("need").distinct().collect()) or [0]:
            one = binomial_sum(sizes.where(F.col("need") == need).select("size", "n"), need)
            total = one if total is None else total.unionByName(one)
        return total.agg(F.sum("n").cast(COUNT).alias("n"))
    listed = None
    for need in range(max(p, q) + 1):
        names = [f"__s{k}" for k in range(need)]
        one = subsets(rest.where(F.col("need") == need), "free", need, names)
        more = F.array(*names) if names else empty
        one = one.select(F.when(F.size("L") == p, F.col("L")).otherwise(F.concat("L", more)).alias("L"), F.when(F.size("L") == p, F.concat("R", more)).otherwise(F.col("R")).alias("R"))
        listed = one if listed is None else listed.unionByName(one)
    listed = listed.withColumn("id", F.monotonically_increasing_id())
    listed = cut(listed, "listed")
    left = listed.select("id", F.explode("L").alias("x")).join(u, "x").groupBy("id").agg(F.sort_array(F.collect_list("u")).alias("left"))
    right = listed.select("id", F.explode("R").alias("y")).join(v, "y").groupBy("id").agg(F.sort_array(F.collect_list("v")).alias("right"))
    return left.join(right, "id").select("left", "right")
