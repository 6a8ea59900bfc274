"""Best-fit packing of token pieces into fixed-length sequences, with swap-based local search.

Pieces of one length can stand in for one another, so a packing is a bounded table of bin patterns with
multiplicities, whatever the number of documents. The driver sees the histogram of piece lengths only (at most
``seq_len`` times ``MAX_BUCKETS`` counts); executors number the pieces of each length and look up their places.
"""

from __future__ import annotations

import re
import sys
import zlib
from array import array
from bisect import bisect_left
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bipartia.session import cut, ship_package

EOS_ID = 2
MAX_BUCKETS = 256
ROWS_PER_BUCKET = 200_000
CACHE_CHUNKS = 400_000

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


# --- tokens -------------------------------------------------------------------------------------------------------


# Fixed value: the pre-tokenizer pattern of the byte-level vocabulary.
BYTE_LEVEL_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


def byte_ranks(vocabulary: dict[str, int]) -> dict[bytes, int]:
    """Byte strings of a byte-level vocabulary, whose tokens spell each byte as one printable character."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spelled = {chr(b): b for b in printable} | {chr(256 + k): b for k, b in enumerate(b for b in range(256) if b not in printable)}
    return {bytes(spelled[c] for c in token): i for token, i in vocabulary.items() if all(c in spelled for c in token)}


class ChunkIds(dict):
    """Token ids (little-endian unsigned 32-bit) of space-led chunks; holds at most ``CACHE_CHUNKS`` chunks.

    The ids are those of the tokenizer file. Where it is a byte-level BPE whose ids are its merge ranks, a second
    library encodes with that file's own vocabulary, about four times as fast, to the same ids.
    """

    def __init__(self, path: str):
        import json

        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.ids_of = lambda text: self.tokenizer.encode(text, add_special_tokens=False).ids
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        special = {t["content"] for t in spec.get("added_tokens", ())}
        self.marks = re.compile("|".join(map(re.escape, sorted(special, key=len, reverse=True)))) if special else None
        if spec["model"]["type"] == "BPE" and (spec.get("pre_tokenizer") or {}).get("type") == "ByteLevel" and not spec["pre_tokenizer"].get("add_prefix_space") and not spec.get("normalizer"):
            import tiktoken

            vocabulary = {t: i for t, i in spec["model"]["vocab"].items() if t not in special}
            self.ids_of = tiktoken.Encoding("own", pat_str=BYTE_LEVEL_PATTERN, mergeable_ranks=byte_ranks(vocabulary), special_tokens={}).encode_ordinary

    def encode(self, text: str) -> bytes:
        return self.packed(self.ids_of(text))

    def encode_marked(self, text: str) -> bytes:
        """A text that holds the string of an added token, which the tokenizer file gives that token's id."""
        return self.packed(self.tokenizer.encode(text, add_special_tokens=False).ids)

    @staticmethod
    def packed(ids: list[int]) -> bytes:
        return array("I", ids).tobytes() if sys.byteorder == "little" else b"".join(i.to_bytes(4, "little") for i in ids)

    def __missing__(self, chunk: str) -> bytes:
        if len(self) >= CACHE_CHUNKS:
            self.clear()
        found = self[chunk] = self.encode(" " + chunk)
        return found


_caches: dict[str, ChunkIds] = {}


def token_bytes(text: str | None, path: str) -> bytes:
    """Ids of one whole text, without the end-of-document id.

    The vocabulary's pre-tokenizer never joins a non-space character with a following space, and a space before a
    non-space character always starts a token, so texts are cut before single spaces and each chunk is encoded once.
    Where white space stands next to white space in another way, or the text holds an added token's string, which
    becomes that token's id as the tokenizer file has it, the text is encoded as a whole.
    """
    if not text:
        return b""
    cache = _caches.get(path)
    if cache is None:
        cache = _caches[path] = ChunkIds(path)
    if cache.marks and cache.marks.search(text):
        return cache.encode_marked(text)
    if not splits_at_spaces(text):
        return cache.encode(text)
    head, *rest = text.split(" ")
    return (cache.encode(head) if head else b"") + b"".join(map(cache.__getitem__, rest))


def splits_at_spaces(text: str) -> bool:
    return re.search(r"\s (?:\s|$)", text) is None


def piece_bounds(n_ids: int, seq_len: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of a document of ``n_ids`` ids: full pieces, the first takes the remainder."""
    first = n_ids % seq_len or min(n_ids, seq_len)
    return [(0, first)] + [(s, seq_len) for s in range(first, n_ids, seq_len)]


def pieces(docs: DataFrame, tokenizer_path: str, seq_len: int = 1024, eos_id: int = EOS_ID, with_ids: bool = False) -> DataFrame:
    """One row per piece of every document; ``with_ids`` adds the piece's ids as binary."""
    eos = eos_id.to_bytes(4, "little")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[list] = [[] for _ in range(6)]
            for doc, text in zip(b.column(0).to_pylist(), b.column(1)):
                ids = token_bytes(text.as_py(), tokenizer_path) + eos
                for k, (start, length) in enumerate(piece_bounds(len(ids) // 4, seq_len)):
                    own = ids[4 * start : 4 * (start + length)]
                    for c, v in zip(out, (doc, k, start, length, zlib.crc32(own), own)):
                        c.append(v)
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary())
            names = ("doc_id", "piece", "start", "length", "ids_crc32", "ids")
            n = 6 if with_ids else 5
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out[:n], kinds)], names=list(names[:n]))

    return docs.mapInArrow(run, PIECES + (", ids binary" if with_ids else ""))


# --- the packing over a histogram -----------------------------------------------------------------------------------


class Bins:
    """Bins as patterns (sorted tuples of lengths, longest first) with multiplicities, found by free room."""

    def __init__(self, room: int):
        self.size = room
        self.by_free: dict[int, dict[tuple[int, ...], int]] = defaultdict(dict)
        self.frees: list[int] = []  # sorted keys of by_free

    def add(self, pattern: tuple[int, ...], n: int) -> None:
        if not n:
            return
        free = self.size - sum(pattern)
        own = self.by_free[free]
        if not own:
            self.frees.insert(bisect_left(self.frees, free), free)
        own[pattern] = own.get(pattern, 0) + n

    def take(self, free: int, pattern: tuple[int, ...], n: int) -> None:
        own = self.by_free[free]
        own[pattern] -= n
        if not own[pattern]:
            del own[pattern]
        if not own:
            del self.by_free[free]
            del self.frees[bisect_left(self.frees, free)]

    def tightest(self, least: int) -> int | None:
        k = bisect_left(self.frees, least)
        return self.frees[k] if k < len(self.frees) else None

    def rows(self) -> list[tuple[tuple[int, ...], int]]:
        return sorted(((p, n) for own in self.by_free.values() for p, n in own.items()), reverse=True)

    def count(self) -> int:
        return sum(n for own in self.by_free.values() for n in own.values())


def best_fit(counts: dict[int, int], size: int) -> Bins:
    """Best-fit decreasing; the bins of one pattern are filled together."""
    bins = Bins(size)
    for length in sorted(counts, reverse=True):
        left = counts[length]
        while left:
            free = bins.tightest(length)
            if free is None:
                each = size // length
                whole, rest = divmod(left, each)
                bins.add((length,) * each, whole)
                bins.add((length,) * rest, 1 if rest else 0)
                break
            pattern, n = max(bins.by_free[free].items())
            each = min(free // length, left)
            n = min(n, left // each)
            bins.take(free, pattern, n)
            bins.add(pattern + (length,) * each, n)
            left -= n * each
    return bins


def offers(pattern: tuple[int, ...]) -> dict[int, tuple[int, ...]]:
    """Sums of no, one or two pieces of a bin, and pieces that make each sum."""
    own = sorted(set(pattern), reverse=True)
    out: dict[int, tuple[int, ...]] = {0: ()} | {a: (a,) for a in own}
    for i, a in enumerate(own):
        for b in own[i if pattern.count(a) > 1 else i + 1 :]:
            out.setdefault(a + b, (a, b))
    return out


class Targets:
    """Bins found by their free room and by what they can give back; patterns keep their multiplicities."""

    def __init__(self, bins: Bins):
        self.size = bins.size
        self.n: dict[tuple[int, ...], int] = {}
        self.holders: dict[tuple[int, int], dict[tuple[int, ...], tuple[int, ...]]] = defaultdict(dict)  # by (free, sum)
        self.slot: dict[int, int] = {}  # row of a free room in ``least``
        self.least = np.empty((16, self.size + 2), np.int32)  # the least sum of at least x that a bin of that room gives
        self.frees: list[int] = []  # sorted rooms of ``slot``
        self.changed: list[int] = []  # the clock when such a room last gained a choice
        self.clock = 0
        self.total = 0
        for pattern, n in bins.rows():
            self.add(pattern, n)

    def add(self, pattern: tuple[int, ...], n: int) -> None:
        had = self.n.get(pattern, 0)
        self.n[pattern] = had + n
        self.total += n
        if not had:
            self.show(pattern)
        if had < 2 <= had + n:  # from two bins on, a pattern is its own target
            self.mark(self.size - sum(pattern))

    def take(self, pattern: tuple[int, ...], n: int) -> None:
        self.total -= n
        self.n[pattern] -= n
        if not self.n[pattern]:
            del self.n[pattern]
            self.hide(pattern)

    def mark(self, free: int) -> None:
        self.clock += 1
        self.changed[bisect_left(self.frees, free)] = self.clock

    def show(self, pattern: tuple[int, ...], new: bool = True) -> None:
        free = self.size - sum(pattern)
        k = self.slot.get(free)
        if k is None:
            k = self.slot[free] = len(self.slot)
            if k == len(self.least):
                self.least = np.concatenate([self.least, np.empty_like(self.least)])
            self.least[k] = self.size + 1
            at = bisect_left(self.frees, free)
            self.frees.insert(at, free)
            self.changed.insert(at, 0)
        row, fresh = self.least[k], False
        for s, own in offers(pattern).items():
            held = self.holders[free, s]
            if not held:
                fresh = True
                np.minimum(row[: s + 1], s, out=row[: s + 1])
            held[pattern] = own
        if new and fresh:
            self.mark(free)

    def hide(self, pattern: tuple[int, ...]) -> None:
        free = self.size - sum(pattern)
        row = self.least[self.slot[free]]
        for s in offers(pattern):
            held = self.holders[free, s]
            del held[pattern]
            if not held:
                del self.holders[free, s]
                head = row[: s + 1]
                head[head == s] = row[s + 1]

    def exchange(self, source: tuple[int, ...], since: int = -1) -> tuple[tuple[int, ...], tuple[int, ...], tuple[int, ...]] | None:
        """The target, what it gets from the source and what it gives back, so that a bin at least as full gains the most.

        Up to two pieces go for up to two. Of rooms that changed after ``since`` only. None if nothing gains.
        """
        top = self.size - sum(source)
        frees = [(f, self.slot[f]) for f, c in zip(self.frees, self.changed) if 0 < f <= top and c > since]
        if not frees:
            return None
        own = offers(source)
        sums = np.fromiter(own, np.int32)
        room, rows = np.array(frees, np.int32).T
        alone = self.n[source] == 1 and frees[-1][0] == top
        if alone:
            self.hide(source)
        back = self.least[rows[:, None], np.maximum(sums[None, :] - room[:, None], 0)]
        gain = sums[None, :] - back
        i, j = divmod(int(gain.argmax()), len(sums))
        found = None
        if gain[i, j] > 0:
            target, gets = next(iter(self.holders[int(room[i]), int(back[i, j])].items()))
            found = target, own[int(sums[j])], gets
        if alone:
            self.show(source, new=False)
        return found


def without(pattern: tuple[int, ...], gone: tuple[int, ...], more: tuple[int, ...]) -> tuple[int, ...]:
    rest = list(pattern)
    for x in gone:
        rest.remove(x)
    return tuple(sorted(rest + list(more), reverse=True))


def local_search(bins: Bins, lower: int) -> tuple[Bins, int]:
    """Empty the less filled bins into fuller ones until the lower bound or until no exchange of two bins gains.

    An exchange is made in as many bins as the rarer of both patterns has, so the steps grow far slower than the rows.
    Each raises the sum of squared fills, since the fuller bin gains what the emptier one loses, so the search ends.
    A source without an exchange is passed over until a target gains a choice. Returns the bins and the steps.
    """
    targets, steps, moved = Targets(bins), 0, True
    tried: dict[tuple[int, ...], int] = {}
    while moved and targets.total > lower:
        moved = False
        for start in sorted(targets.n, key=lambda p: (sum(p), p)):
            todo = [start]
            while todo and targets.total > lower:
                source = todo[-1]
                n = targets.n.get(source, 0)
                now = targets.clock
                found = targets.exchange(source, tried.get(source, -1)) if n else None
                if found is None:
                    todo.pop()
                    if n:
                        tried[source] = now
                    continue
                target, gives, gets = found
                n = n // 2 if target == source else min(n, targets.n[target])
                left = without(source, gives, gets)
                targets.take(source, n)
                targets.take(target, n)
                targets.add(without(target, gets, gives), n)
                if left:
                    targets.add(left, n)
                    todo.append(left)
                steps += 1
                moved = True
    out = Bins(bins.size)
    for pattern, n in targets.n.items():
        out.add(pattern, n)
    return out, steps


def plan_bins(counts: dict[int, int], size: int) -> tuple[list[tuple[int, int, int, int, int, int]], dict[str, int]]:
    """Intervals (length, lo, hi, first sequence, copies in a bin, offset) that place every rank of every length."""
    full = counts.get(size, 0)
    rest = {k: n for k, n in counts.items() if k < size}
    lower = -(-sum(k * n for k, n in rest.items()) // size)
    bins = best_fit(rest, size)
    first = bins.count()
    bins, steps = local_search(bins, lower)
    bins.add((size,), full)
    used: dict[int, int] = defaultdict(int)
    out, base = [], 0
    for pattern, n in bins.rows():
        offset = 0
        for length in sorted(set(pattern), reverse=True):
            each = pattern.count(length)
            out.append((length, used[length], used[length] + n * each, base, each, offset))
            used[length] += n * each
            offset += each * length
        base += n
    return out, {"sequences": base, "lower_bound": lower + full, "best_fit": first + full, "steps": steps}


def pack(docs: DataFrame, tokenizer_path: str, *, seq_len: int = 1024, eos_id: int = EOS_ID, id_col: str = "doc_id", text_col: str = "text", report: dict | None = None) -> DataFrame:
    """Pack every document into sequences of at most ``seq_len`` tokens.

    Returns ``doc_id, piece, start, length, ids_crc32, sequence_id, offset``, a row per piece. Null and empty texts
    are one piece that holds the end id alone. A null id stays null. Repeated rows are packed once each; which of
    two equal rows gets which place is open. An empty table gives an empty result. Other columns are ignored.
    ``report`` receives the number of sequences, the lower bound and the steps of the local search.
    """
    spark = docs.sparkSession
    ship_package(spark)
    rows = cut(pieces(docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")), tokenizer_path, seq_len, eos_id), "pieces")
    n = rows.count()
    buckets = max(1, min(MAX_BUCKETS, -(-n // ROWS_PER_BUCKET) * 4))
    rows = rows.withColumn("bucket", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(buckets)).cast("int"))
    counted = sorted(tuple(r) for r in rows.groupBy("length", "bucket").count().collect())
    counts: dict[int, int] = defaultdict(int)
    before = []
    for length, bucket, k in counted:
        before.append((length, bucket, counts[length]))
        counts[length] += k
    places, said = plan_bins(dict(counts), seq_len)
    if report is not None:
        report.update(said)
    before_df = F.broadcast(spark.createDataFrame(before, "length long, bucket int, ranked long"))
    places_df = F.broadcast(spark.createDataFrame(places, "length long, lo long, hi long, base long, each long, at long"))
    order = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "start")
    ranked = rows.withColumn("r", F.row_number().over(order)).join(before_df, ["length", "bucket"])
    ranked = ranked.withColumn("r", F.col("ranked") + F.col("r") - 1).drop("ranked", "bucket").alias("p")
    q = places_df.alias("q")
    placed = ranked.join(q, (F.col("p.length") == F.col("q.length")) & (F.col("p.r") >= F.col("q.lo")) & (F.col("p.r") < F.col("q.hi")))
    k = F.col("p.r") - F.col("q.lo")
    return placed.select(
        "p.doc_id", "p.piece", "p.start", "p.length", "p.ids_crc32",
        (F.col("q.base") + (k / F.col("q.each")).cast("long")).alias("sequence_id"),
        (F.col("q.at") + F.pmod(k, F.col("q.each")) * F.col("p.length")).alias("offset"),
    )


def sequences(docs: DataFrame, placed: DataFrame, tokenizer_path: str, *, seq_len: int = 1024, eos_id: int = EOS_ID, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The packed sequences themselves: ``sequence_id, ids`` (little-endian unsigned 32-bit); ids must be unique."""
    own = pieces(docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")), tokenizer_path, seq_len, eos_id, with_ids=True)
    held = own.select("doc_id", "piece", "ids").join(placed.select("doc_id", "piece", "sequence_id", "offset"), ["doc_id", "piece"])
    parts = F.array_sort(F.collect_list(F.struct("offset", "ids")))
    return held.groupBy("sequence_id").agg(parts.alias("parts")).select("sequence_id", F.expr("aggregate(parts, cast('' as binary), (a, x) -> concat(a, x.ids))").alias("ids"))
