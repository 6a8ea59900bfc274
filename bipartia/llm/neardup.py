"""Near-duplicates of word-shingle sets with HyperMinHash sketches.

A sketch divides the 64-bit shingle hashes over 256 buckets and keeps, per bucket, the number of leading zeros and the
next ten bits of the smallest hash. Bands of registers give candidates; the collision-corrected Jaccard estimate drops
those that cannot reach the threshold; full shingle sets confirm the rest.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.llm.components import components
from bipartia.llm.idfilter import among
from bipartia.session import cut, ship_package, workspace

BUCKETS, MANTISSA = 256, 10
BAND = 5
BANDS = BUCKETS // BAND
#: Rows of one group that are compared with each other inside a task, and the shingles that they have, on average.
BLOCK, BLOCK_SHINGLES = 1024, 1 << 20
#: Sets of up to so many shingles are folded to 16 bits a shingle, larger ones to 32.
NARROW = 4096
SIGMAS = 6.0
CACHE_WORDS = 500_000

_ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F], np.uint64)
_LENGTH = 0xD1B54A32D192ED03


# --- shingles and sketches --------------------------------------------------------------------------------------------


class WordHashes(dict):
    """64-bit hashes of words; holds at most ``CACHE_WORDS`` words."""

    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) >= CACHE_WORDS:
            self.clear()
        found = self[word] = xxhash.xxh3_64_intdigest(word)
        return found


_words = WordHashes()


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def shingle_sets(texts: list[bytes | None], width: int = 5) -> list[np.ndarray]:
    """Sorted distinct shingle hashes of each text; ASCII letters in lower case, ASCII white space divides words.

    Fewer words than ``width`` make one shingle of the whole text; null and empty texts have none.
    """
    words = [(t or b"").lower().split() for t in texts]
    counts = np.array([len(w) for w in words], np.int64)
    ends = np.cumsum(counts)
    h = np.fromiter((x for w in words for x in map(_words.__getitem__, w)), np.uint64, int(ends[-1]) if len(ends) else 0)
    odd = _ODD if width <= len(_ODD) else mixed(np.arange(1, width + 1, dtype=np.uint64)) | np.uint64(1)
    n = max(0, len(h) - width + 1)
    rolled = np.full(n, width * _LENGTH % 2**64, np.uint64)
    for k in range(width):
        rolled += h[k : k + n] * odd[k]
    rolled = mixed(rolled)
    out = []
    for end, c in zip(ends.tolist(), counts.tolist()):
        if c >= width:
            out.append(np.unique(rolled[end - c : end - width + 1]))
        elif c:
            own = h[end - c : end]
            out.append(mixed(np.atleast_1d((own * odd[:c]).sum(dtype=np.uint64)) + np.array([c * _LENGTH % 2**64], np.uint64)))
        else:
            out.append(np.empty(0, np.uint64))
    return out


def registers(shingles: np.ndarray) -> np.ndarray:
    """The sketch of one sorted set: 256 unsigned 16-bit registers, 0 where a bucket is empty."""
    out = np.zeros(BUCKETS, "<u2")
    if len(shingles):
        bucket = (shingles >> np.uint64(56)).astype(np.int64)
        first = np.flatnonzero(np.diff(bucket, prepend=-1))
        x = ((shingles[first] & np.uint64((1 << 56) - 1)) >> np.uint64(3)).astype(np.int64)  # 53 bits, exact as a double
        e = np.frexp(x.astype(np.float64))[1].astype(np.int64)
        below = np.where(x > 0, x - (np.int64(1) << np.maximum(e - 1, 0)), 0)
        shift = e - 1 - MANTISSA
        mantissa = np.where(shift >= 0, below >> np.maximum(shift, 0), below << np.maximum(-shift, 0))
        out[bucket[first]] = ((54 - e) << MANTISSA) | np.where(x > 0, mantissa, 0)
    return out


def identity(shingles: np.ndarray) -> tuple[int, int]:
    """128 bits that stand for the set."""
    total = int(shingles.sum(dtype=np.uint64)) if len(shingles) else 0
    folded = int(np.bitwise_xor.reduce(mixed(shingles + _ODD[2]))) if len(shingles) else 0
    signed = np.array([total, folded], np.uint64).view(np.int64)
    return int(signed[0]), int(signed[1])


def collision_rate(n_a: np.ndarray, n_b: np.ndarray) -> np.ndarray:
    """Chance that registers of disjoint sets of these sizes agree: equal leading zeros and equal mantissa bits."""
    a, b = np.maximum(n_a, 1) / BUCKETS, np.maximum(n_b, 1) / BUCKETS
    s, rate = a + b, 0.0
    for zeros in range(54):
        width = 2.0 ** -(zeros + 1 + MANTISSA)
        rate = rate + width * a * b / s * (np.exp(-s * 2.0 ** -(zeros + 1)) - np.exp(-s * 2.0**-zeros))
    return np.minimum(rate, 0.5)


def estimate(a: np.ndarray, b: np.ndarray, n_a: np.ndarray, n_b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Collision-corrected Jaccard estimates of pairs of sketches (rows), and the registers that speak for each."""
    used = ((a | b) != 0).sum(axis=1)
    same = ((a == b) & (a != 0)).sum(axis=1)
    chance = collision_rate(n_a, n_b)
    return np.clip((same / np.maximum(used, 1) - chance) / (1 - chance), 0, 1), used


def plausible(a: np.ndarray, b: np.ndarray, n_a: np.ndarray, n_b: np.ndarray, percent: int) -> np.ndarray:
    """Pairs that may reach the threshold: sizes allow it, and the estimate is within six deviations of it."""
    j = percent / 100
    sizes = 100 * np.minimum(n_a, n_b) >= percent * np.maximum(n_a, n_b)
    found, used = estimate(a, b, n_a, n_b)
    return sizes & (found >= j - SIGMAS * np.sqrt(j * (1 - j) / np.maximum(used, 1)))


# --- the join -----------------------------------------------------------------------------------------------------------


def sketches(docs: DataFrame, width: int = 5) -> DataFrame:
    """``doc_id, n, lo, hi, regs`` of ``docs (doc_id, text as binary)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 500):
                part = b.slice(at, 500)
                sets = shingle_sets(part.column(1).to_pylist(), width)
                ids = [identity(s) for s in sets]
                regs = [registers(s).tobytes() for s in sets]
                cols = [part.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array([x for x, _ in ids], pa.int64()), pa.array([y for _, y in ids], pa.int64()), pa.array(regs, pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, names=["doc_id", "n", "lo", "hi", "regs"])

    return docs.mapInArrow(run, "doc_id long, n long, lo long, hi long, regs binary")


def full_sets(docs: DataFrame, width: int = 5) -> DataFrame:
    """``doc_id, shingles`` of ``docs (doc_id, text as binary)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 500):
                part = b.slice(at, 500)
                sets = shingle_sets(part.column(1).to_pylist(), width)
                ends = np.cumsum([0] + [len(s) for s in sets]).astype(np.int32)
                flat = np.concatenate(sets).view(np.int64) if sets else np.empty(0, np.int64)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))], names=["doc_id", "shingles"])

    return docs.mapInArrow(run, "doc_id long, shingles array<long>")


#: For each bucket, the order in which others lend it a register.
_LENDERS = np.argsort(mixed(np.arange(BUCKETS * BUCKETS, dtype=np.uint64).reshape(BUCKETS, BUCKETS) + _ODD[3]), axis=1)


def densified(regs: np.ndarray) -> np.ndarray:
    """Sketches (rows) whose empty registers are lent by the first full bucket in an order of their own.

    Registers of two sets then agree with a chance of their Jaccard similarity, however small the sets are.
    """
    out = regs.copy()
    for row, own in zip(out, regs):
        empty = np.flatnonzero(own == 0)
        if 0 < len(empty) < BUCKETS:
            lent = own[_LENDERS[empty, :16]]
            first = (lent != 0).argmax(axis=1)
            got = lent[np.arange(len(empty)), first]
            more = np.flatnonzero(got == 0)
            if len(more):
                lent = own[_LENDERS[empty[more]]]
                got[more] = lent[np.arange(len(more)), (lent != 0).argmax(axis=1)]
            row[empty] = got
    return out


def band_hashes(regs: np.ndarray) -> np.ndarray:
    """64-bit keys of the bands of sketches (rows)."""
    bands = densified(regs)[:, : BANDS * BAND].reshape(len(regs), BANDS, BAND).astype(np.uint64)
    h = mixed(np.arange(BANDS, dtype=np.uint64) + _ODD[1])[None, :] + np.zeros((len(regs), 1), np.uint64)
    for k in range(BAND):
        h = mixed(h * _ODD[0] + bands[:, :, k])
    return h


def band_keys(classes: DataFrame) -> DataFrame:
    """``key, rep``: a row for each band of each sketch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for at in range(0, b.num_rows, 1000):
                p = b.slice(at, 1000)
                keys = band_hashes(np.frombuffer(b"".join(p.column(1).to_pylist()), "<u2").reshape(p.num_rows, BUCKETS)).view(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(keys.ravel()), pa.array(np.repeat(p.column(0).to_numpy(), BANDS))], names=["key", "rep"])

    return classes.select("rep", "regs").mapInArrow(run, "key long, rep long")


def estimated(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """The pairs ``(a, b)`` whose sketches leave the threshold possible."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            n = b.num_rows
            x, y = (np.frombuffer(b"".join(b.column(k).to_pylist()), "<u2").reshape(n, BUCKETS) for k in (2, 4))
            keep = plausible(x, y, b.column(3).to_numpy(), b.column(5).to_numpy(), percent)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], names=["a", "b"]).filter(pa.array(keep))

    named = pairs.select(F.explode(F.array("a", "b")).alias("rep")).distinct()
    own = among(classes.select("rep", "regs", "n"), "rep", named)
    left = own.toDF("a", "regs_a", "n_a")
    right = own.toDF("b", "regs_b", "n_b")
    sized = pairs.join(left, "a").join(right, "b").where(f"100 * least(n_a, n_b) >= {percent} * greatest(n_a, n_b)")
    return sized.select("a", "b", "regs_a", "n_a", "regs_b", "n_b").mapInArrow(run, "a long, b long").distinct()


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs whose full shingle sets reach the threshold."""
    both = pairs.join(sets.toDF("a", "sa"), "a").join(sets.toDF("b", "sb"), "b")
    shared = both.withColumn("i", F.size(F.array_intersect("sa", "sb")).cast("long"))
    union = F.size("sa") + F.size("sb") - F.col("i")
    return shared.where(100 * F.col("i") >= percent * union).select("a", "b").distinct()


def small_sketches(classes: DataFrame) -> DataFrame:
    """``rep, n, mini``: the low byte of every fourth register, 0 where it is empty; 64 bytes a class."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            regs = np.frombuffer(b"".join(b.column(2).to_pylist()), "<u2").reshape(b.num_rows, BUCKETS)[:, ::4]
            mini = np.where(regs == 0, 0, np.maximum(regs & 0xFF, 1)).astype(np.uint8)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([m.tobytes() for m in mini], pa.binary())], names=["rep", "n", "mini"])

    return classes.select("rep", "n", "regs").mapInArrow(run, "rep long, n long, mini binary")


def promising(rows: list[dict], percent: int) -> list[int]:
    """Members of a block that may link to one of another component, by small sketches and sizes alone."""
    root, n = (np.array([r[c] for r in rows], np.int64) for c in ("root", "n"))
    mini = np.frombuffer(b"".join(r["mini"] for r in rows), np.uint8).reshape(len(rows), -1)
    outside = np.array([r["outside"] for r in rows], bool)
    every, hit, j = np.flatnonzero(~outside), np.zeros(len(rows), bool), percent / 100
    for i in np.flatnonzero(outside):
        other = every[(root[every] != root[i]) & (100 * np.minimum(n[every], n[i]) >= percent * np.maximum(n[every], n[i]))]
        if len(other):
            used = ((mini[other] | mini[i]) != 0).sum(axis=1)
            same = ((mini[other] == mini[i]) & (mini[other] != 0)).sum(axis=1)
            ok = same >= used * j - SIGMAS * np.sqrt(used * j * (1 - j))
            hit[other[ok]] = True
            hit[i] |= bool(ok.any())
    return np.flatnonzero(hit).tolist()


def folded(shingles: np.ndarray) -> bytes:
    """The low bits of each shingle of a set: 16 in sets of up to ``NARROW`` shingles, else 32."""
    return shingles.astype("<u2" if len(shingles) <= NARROW else "<u4").tobytes()


def folded_sets(sets: DataFrame) -> DataFrame:
    """``rep, m, folded`` of ``sets (doc_id, shingles)``: how many shingles a set has, and their low bits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own = [x.values.to_numpy().view(np.uint64) for x in b.column(1)]
            cols = [b.column(0), pa.array([len(x) for x in own], pa.int64()), pa.array([folded(x) for x in own], pa.binary())]
            yield pa.RecordBatch.from_arrays(cols, names=["rep", "m", "folded"])

    return sets.select("doc_id", "shingles").mapInArrow(run, "rep long, m long, folded binary")


def reaching(rows: list[dict], percent: int) -> list[int]:
    """Members of a block that may link to one of another component, by an upper bound of their intersections.

    The bound counts shingles of one set whose low bits occur in the other: never less than what both share, and more
    by chance matches alone, so no link is lost and hardly a pair below the threshold passes.
    """
    root, n = (np.array([r[c] for r in rows], np.int64) for c in ("root", "m"))
    narrow, outside = n <= NARROW, np.array([r["outside"] for r in rows], bool)
    sets = [np.frombuffer(r["folded"], "<u2" if small else "<u4").astype(np.uint32) for r, small in zip(rows, narrow)]
    hit = np.zeros(len(rows), bool)
    for small in (True, False):
        others = np.flatnonzero(~outside & (narrow == small))
        if not len(others):
            continue
        flat = np.concatenate([sets[j] for j in others])
        starts = np.cumsum([0] + [len(sets[j]) for j in others[:-1]])
        for i in np.flatnonzero(outside):
            fits = (root[others] != root[i]) & (100 * np.minimum(n[others], n[i]) >= percent * np.maximum(n[others], n[i]))
            if fits.any():
                mask = np.uint32((1 << (16 if small or narrow[i] else 22)) - 1)
                seen = np.zeros(int(mask) + 1, bool)
                seen[sets[i] & mask] = True
                shared = np.add.reduceat(seen[flat & mask].astype(np.int64), starts)
                ok = others[fits & (100 * shared >= percent * (n[others] + n[i] - shared))]
                hit[ok] = True
                hit[i] |= len(ok) > 0
    return np.flatnonzero(hit).tolist()


def group_links(rows: list[dict], percent: int) -> list[tuple[int, int]]:
    """Links that join components inside one block of a group, confirmed on full sets.

    Pairs of different components come in order of their estimates, the likeliest first. A pair whose components were
    joined by an earlier link is passed over, as it can't change a component.
    """
    rep, root, n = (np.array([r[c] for r in rows], np.int64) for c in ("rep", "root", "n"))
    regs = np.frombuffer(b"".join(r["regs"] for r in rows), "<u2").reshape(len(rows), BUCKETS)
    outside = np.array([r["outside"] for r in rows], bool)
    every = np.flatnonzero(~outside)
    found: list[tuple[float, int, int]] = []
    for i in np.flatnonzero(outside):
        other = every[root[every] != root[i]]
        if len(other):
            own, n_own = np.broadcast_to(regs[i], (len(other), BUCKETS)), np.full(len(other), n[i])
            ok = plausible(own, regs[other], n_own, n[other], percent)
            if ok.any():
                near, _ = estimate(own[ok], regs[other[ok]], n_own[ok], n[other[ok]])
                found += zip((-near).tolist(), [int(i)] * int(ok.sum()), other[ok].tolist())
    up: dict[int, int] = {}

    def top(x: int) -> int:
        while x in up:
            x = up[x]
        return x

    sets: dict[int, np.ndarray] = {}
    links = []
    for _, i, j in sorted(found):
        a, b = top(int(root[i])), top(int(root[j]))
        if a != b:
            x, y = (sets.setdefault(k, np.array(rows[k]["shingles"], np.int64)) for k in (i, j))
            shared = len(np.intersect1d(x, y, assume_unique=True))
            if 100 * shared >= percent * (len(x) + len(y) - shared):
                up[max(a, b)] = min(a, b)
                links.append((int(min(rep[i], rep[j])), int(max(rep[i], rep[j]))))
    return links


def sifted(blocks: DataFrame, keep: Callable[[list[dict], int], list[int]], percent: int) -> DataFrame:
    """``block, rep, root, outside`` of the members that ``keep`` picks from ``blocks (block, rows)``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple] = []
            for block, rows in zip(b.column(0).to_pylist(), b.column(1)):
                own = rows.as_py()
                out += [(block, own[k]["rep"], own[k]["root"], own[k]["outside"]) for k in keep(own, percent)]
            cols = zip((pa.int64(), pa.int64(), pa.int64(), pa.bool_()), zip(*out) if out else ((),) * 4)
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for k, c in cols], names=["block", "rep", "root", "outside"])

    return blocks.mapInArrow(run, "block long, rep long, root long, outside boolean")


def mixed_groups(members: DataFrame, roots: DataFrame, classes: DataFrame, sets: DataFrame, percent: int, cut: Callable[[DataFrame, str], DataFrame] = cut) -> DataFrame:
    """Links inside band groups that still hold several components.

    Groups with the same members have the same pairs, and one of them stands for all. In a group every member outside
    its hub's component meets every member of another component, in blocks of bounded size: ``key`` and the numbers of
    two blocks name a task's group. Three steps move ever larger rows of ever fewer members: small sketches, folded
    sets, and sketches with full sets, which alone confirm a link. Only links leave a group, and of those no more than
    join components.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for rows in b.column(0):
                links = group_links(rows.as_py(), percent)
                yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in links], pa.int64()), pa.array([y for _, y in links], pa.int64())], names=["a", "b"])

    def grouped(rows: DataFrame, *more: str) -> DataFrame:
        return rows.groupBy("block").agg(F.collect_list(F.struct("rep", "root", "outside", *more)).alias("rows"))

    sizes = classes.groupBy("rep").agg(F.max("n").alias("n"))
    named = members.join(roots.toDF("rep", "root"), "rep", "left").withColumn("root", F.coalesce("root", "rep")).join(sizes, "rep")
    hub_roots = roots.toDF("hub", "hub_root")
    named = named.join(hub_roots, "hub", "left").withColumn("outside", F.col("root") != F.coalesce("hub_root", "hub"))
    named = cut(named.select("key", "rep", "root", "n", "outside", F.xxhash64("rep").alias("h"), F.xxhash64("rep", "root").alias("g")), "members")
    odd = F.col("outside").cast("long")
    counted = named.groupBy("key").agg(
        F.count("*").alias("all"), F.sum("n").alias("all_n"), F.sum(odd).alias("odd"), F.sum(odd * F.col("n")).alias("odd_n"),
        F.bit_xor("h").alias("h"), F.bit_xor("g").alias("g"),
    ).where("odd > 0")
    first = counted.groupBy("all", "all_n", "odd", "odd_n", "h", "g").agg(F.min("key").alias("key"))
    size = lambda c: F.ceil(F.greatest(F.col(c) / BLOCK, F.col(f"{c}_n") / BLOCK_SHINGLES)).cast("int")
    blocks = first.select("key", size("all").alias("na"), size("odd").alias("no"))
    rows = cut(named.drop("n", "g").join(blocks, "key"), "mixed")
    own = lambda c: F.pmod("h", F.col(c)).cast("int")
    every = rows.select("key", "rep", "root", F.lit(False).alias("outside"), own("na").alias("ab"), F.explode(F.sequence(F.lit(0), F.col("no") - 1)).alias("ob"))
    odd = rows.where("outside").select("key", "rep", "root", "outside", F.explode(F.sequence(F.lit(0), F.col("na") - 1)).alias("ab"), own("no").alias("ob"))
    dealt = every.unionByName(odd).withColumn("block", F.xxhash64("key", "ab", "ob")).select("block", "rep", "root", "outside")
    near = cut(among(classes.select("rep", "n", "regs"), "rep", rows.select("rep").distinct()), "near")
    left = cut(sifted(grouped(dealt.join(small_sketches(near), "rep"), "n", "mini"), promising, percent), "sifted")
    left = cut(sifted(grouped(left.join(folded_sets(sets), "rep"), "m", "folded"), reaching, percent), "sifted")
    last = left.join(near, "rep").join(sets.toDF("rep", "shingles"), "rep")
    return grouped(last, "n", "regs", "shingles").select("rows").mapInArrow(run, "a long, b long").distinct()


def central_hubs(members: DataFrame) -> DataFrame:
    """``key, rep, hub``: each group's hub is the member with the most company over all its groups, ties to smaller ids.

    Near copies of one original differ from each other more than from it; it has the most company.
    """
    company = members.groupBy("rep").agg(F.sum("size").alias("company"))
    known = members.select("key", "rep").join(company, "rep")
    hubs = known.groupBy("key").agg(F.max(F.struct("company", (-F.col("rep")).alias("m"))).alias("best"))
    return members.select("key", "rep").join(hubs.select("key", (-F.col("best.m")).alias("hub")), "key")


def class_roots(docs: DataFrame, classes: DataFrame, percent: int, width: int, cut: Callable[[DataFrame, str], DataFrame]) -> DataFrame:
    """``v, root`` of the classes that links join to others. ``cut`` stores tables that may go when the result is stored."""
    keys = band_keys(classes)
    groups = cut(keys.groupBy("key").agg(F.count("*").alias("size"), F.min("rep").alias("a"), F.max("rep").alias("b")).where("size > 1"), "groups")
    members = cut(keys.join(groups.where("size > 2").select("key", "size"), "key"), "members")
    members = cut(central_hubs(members), "members")
    stars = members.where("rep <> hub").select(F.least("rep", "hub").alias("a"), F.greatest("rep", "hub").alias("b"))
    stars = cut(groups.where("size = 2").select("a", "b").unionByName(stars).distinct(), "stars")
    pairs = cut(estimated(stars, classes, percent), "pairs")
    named = cut(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).unionByName(members.select(F.col("rep").alias("doc_id"))).distinct(), "named")
    sets = cut(full_sets(among(docs, "doc_id", named), width).join(named, "doc_id"), "sets")
    links = cut(confirmed(pairs, sets, percent), "links")
    roots = cut(components(links, cut), "roots")
    more = cut(mixed_groups(members, roots, classes, sets, percent, cut), "links")
    return roots if more.isEmpty() else cut(components(links.unionByName(more), cut), "roots")


def near_duplicates(docs: DataFrame, *, percent: int = 75, width: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, n_shingles, component_id, kept`` for every document.

    Documents are linked where 100 * intersection >= ``percent`` * union of their shingle sets. ``component_id`` is the
    smallest id that links reach. One document of each component is kept, the smallest.

    Documents of one set form a class, which its smallest id stands for. In each band group every class is compared
    with the group's hub; groups that hold several components after that are compared in full, so no pair that shares
    a band is left out. A pair at exactly 0.75 shares none of its 51 bands with a chance of about 1e-6.

    Null or empty texts have no shingles and no links. A row with a null id is never linked: its component is null
    and it is kept. Rows that share an id are one document for linking and one row each in the result. An empty table
    gives an empty result. Other columns are ignored.
    """
    spark = docs.sparkSession
    ship_package(spark)
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").cast("binary").alias("text"))
    with workspace(spark, "near") as keep:
        sketched = keep(sketches(docs, width), "sketches")
        linkable = sketched.where("n > 0 and doc_id is not null")
        classes = keep(linkable.groupBy("n", "lo", "hi").agg(F.min("doc_id").alias("rep"), F.min_by("regs", "doc_id").alias("regs")), "classes")
        roots = class_roots(docs, classes, percent, width, keep)
        named = classes.select("n", "lo", "hi", "rep").join(roots.toDF("rep", "root"), "rep", "left")
        named = named.select("n", "lo", "hi", F.coalesce("root", "rep").alias("component_id"))
        out = sketched.select("doc_id", "n", "lo", "hi").join(named, ["n", "lo", "hi"], "left")
        component = F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id"))
        component = F.when(F.col("doc_id").isNotNull(), component)
        out = out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(component == F.col("doc_id"), F.lit(True)).alias("kept"))
        return cut(out, "near_duplicates")
