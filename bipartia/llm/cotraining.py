"""A quality classifier by co-training: a view of the words and a view of the page's metadata teach each other."""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.session import cut, ship_package, workspace

#: Bounds of what is fitted to: labelled documents, and those that a view labels for the other one in a round.
LABELLED_ROWS, TAUGHT_ROWS = 3000, 300
#: Rounds, the share of all unlabelled documents that a view is sure of, and the rank error of its quantiles.
ROUNDS, EXCHANGED, QUANTILE_ERROR = 4, 0.05, 1e-3
KEEP = 0.5
WORD_DIMS, SHAPE_DIMS = 1 << 14, 1 << 10
META_DIMS = 1 << 12
CACHE_WORDS = 300_000

Sparse = tuple[np.ndarray, np.ndarray, np.ndarray]  # row ends, columns, values


def stable_hash(text: str, dims: int) -> int:
    import xxhash

    return xxhash.xxh3_64_intdigest(text.encode("utf-8", "surrogatepass")) % dims


class WordFeatures(dict):
    """Two columns of each word: its own and its shape's; holds at most ``CACHE_WORDS`` words."""

    def __missing__(self, word: str) -> tuple[int, int]:
        if len(self) >= CACHE_WORDS:
            self.clear()
        shape = re.sub(r"(.)\1+", r"\1", re.sub(r"[^\W\d_]", lambda m: "A" if m[0].isupper() else "a", re.sub(r"\d", "0", word)))
        found = self[word] = (stable_hash(word, WORD_DIMS), WORD_DIMS + stable_hash(shape, SHAPE_DIMS))
        return found


_words = WordFeatures()


def text_features(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Columns of the content view and how often each occurs."""
    if not words:
        return np.zeros(0, np.int16), np.zeros(0, np.uint32)
    flat = np.fromiter((x for w in words for x in _words[w]), np.int16, 2 * len(words))
    cols, counts = np.unique(flat, return_counts=True)
    return cols, counts.astype(np.uint32)


def meta_features(lang: str | None, source: str | None, text: str, words: list[str]) -> np.ndarray:
    """Columns of the metadata view: language, source, size and layout of the page, in steps.

    No word of the text is a column here. The table's own metadata alone can't teach: language, source and size say
    nothing of its labels (with them alone 28 % of labelled bad documents of check_s were kept, against 8 %).
    """
    n, lines = len(text), text.count("\n") + 1
    share = lambda x, of: round(20 * x / of) if of else -1
    upper = sum(map(str.isupper, words))
    marks = sum(text.count(c) for c in "#*$%&|<>{}\\!")
    named = (
        f"lang {lang}", f"source {source}", f"chars {round(2 * math.log1p(n))}", f"lines {round(2 * math.log1p(lines))}",
        f"words a line {round(2 * math.log1p(len(words) / lines))}", f"distinct {share(len(set(words)), len(words))}",
        f"upper {share(upper, len(words))}", f"marks {share(marks, len(words))}", f"word length {round(n / (len(words) + 1))}",
    )
    return np.array([stable_hash(x, META_DIMS) for x in named], np.int16)


def unpacked(cols: list[bytes], counts: list[bytes], meta: list[bytes]) -> tuple[Sparse, Sparse]:
    """Both views of stored rows: log counts at unit length, and the metadata's columns at equal weight."""
    ends = np.cumsum([len(c) // 2 for c in cols], dtype=np.int64)
    values = np.log1p(np.frombuffer(b"".join(counts), np.uint32))
    squares = np.concatenate([[0.0], np.cumsum(values * values)])
    starts = np.concatenate([[0], ends[:-1]]) if len(ends) else ends
    norms = np.sqrt(squares[ends] - squares[starts])
    values = (values / np.repeat(norms, ends - starts)).astype(np.float32)
    own = np.frombuffer(b"".join(meta), np.int16)
    return (ends, np.frombuffer(b"".join(cols), np.int16), values), (np.cumsum([len(m) // 2 for m in meta], dtype=np.int64), own, np.full(len(own), 1 / 3, np.float32))


def joined(xs: list[Sparse]) -> Sparse:
    lengths = np.concatenate([np.diff(x[0], prepend=0) for x in xs])
    return np.cumsum(lengths, dtype=np.int64), np.concatenate([x[1] for x in xs]), np.concatenate([x[2] for x in xs])


def taken(x: Sparse, rows: np.ndarray) -> Sparse:
    starts = np.concatenate([[0], x[0][:-1]])
    at = [np.arange(starts[r], x[0][r]) for r in rows]
    every = np.concatenate(at) if at else np.zeros(0, np.int64)
    return np.cumsum([len(k) for k in at], dtype=np.int64), x[1][every], x[2][every]


def products(x: Sparse, w: np.ndarray) -> np.ndarray:
    each = np.concatenate([[0.0], np.cumsum(x[2] * w[x[1]], dtype=np.float64)])
    return each[x[0]] - each[np.concatenate([[0], x[0][:-1]]) if len(x[0]) else x[0]]


@dataclass
class Logistic:
    """Logistic regression on sparse rows by full-batch adaptive steps; the last weight is the bias."""

    w: np.ndarray
    slope: float = 1.0
    shift: float = 0.0

    @classmethod
    def of(cls, dims: int) -> Logistic:
        return cls(np.zeros(dims + 1))

    def raw(self, x: Sparse) -> np.ndarray:
        return products(x, self.w) + self.w[-1]

    def calibrated(self, x: Sparse) -> np.ndarray:
        return self.slope * self.raw(x) + self.shift

    def fit(self, x: Sparse, y: np.ndarray, steps: int, ridge: float = 1e-4, rate: float = 0.5) -> None:
        rows = np.repeat(np.arange(len(y)), np.diff(x[0], prepend=0))
        squares = np.full(len(self.w), 1e-8)
        for _ in range(steps):
            gone = (sigmoid(self.raw(x)) - y) / max(1, len(y))
            grad = np.bincount(x[1], x[2] * gone[rows], len(self.w)) + ridge * self.w
            grad[-1] = gone.sum()
            squares += grad * grad
            self.w -= rate * grad / np.sqrt(squares)

    def calibrate(self, x: Sparse, y: np.ndarray) -> None:
        """Fits slope and shift of the log odds to labelled rows that the weights weren't fitted to."""
        z = self.raw(x)
        scale = z.std() or 1.0
        a, b = 1.0, 0.0
        for _ in range(300):
            gone = sigmoid(a * z / scale + b) - y
            a -= 0.5 * float((gone * z / scale).mean() + 1e-3 * (a - 1))
            b -= 0.5 * float(gone.mean() + 1e-3 * b)
        self.slope, self.shift = max(a, 1e-3) / scale, b


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def featured(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", source_col: str = "source") -> DataFrame:
    """``doc_id, h, cols, counts, meta``: both views of every document, packed; rows with equal ``h`` are alike."""
    ship_package(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        for b in batches:
            for at in range(0, b.num_rows, 256):
                p = b.slice(at, 256)
                out: list[tuple[int, bytes, bytes, bytes]] = []
                for k, text, lang, source in zip(*(p.column(c).to_pylist() for c in range(4))):
                    words = (text or "").split()
                    cols, counts = text_features(words)
                    parts = cols.tobytes(), counts.tobytes(), meta_features(lang, source, text or "", words).tobytes()
                    out.append((xxhash.xxh3_64_intdigest(f"{k}|{len(cols)}|".encode() + b"".join(parts)) >> 1, *parts))
                packed = [pa.array([r[0] for r in out], pa.int64()), *(pa.array([r[c] for r in out], pa.binary()) for c in (1, 2, 3))]
                yield pa.RecordBatch.from_arrays([p.column(0), *packed], names=["doc_id", "h", "cols", "counts", "meta"])

    rows = docs.select(F.col(id_col).cast("long"), *(F.col(c).cast("string") for c in (text_col, lang_col, source_col)))
    return rows.mapInArrow(run, "doc_id long, h long, cols binary, counts binary, meta binary")


def viewed(feats: DataFrame, models: tuple[Logistic, Logistic] | None) -> DataFrame:
    """``doc_id, h, z0, z1``: every row's raw and calibrated log odds in each view; 0 without models."""
    ship_package(feats.sparkSession)
    shared = feats.sparkSession.sparkContext.broadcast(models)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ms = shared.value
        for b in batches:
            for at in range(0, b.num_rows, 256):
                p = b.slice(at, 256)
                z = np.zeros((2, p.num_rows)) if ms is None else np.stack([m.calibrated(v) for m, v in zip(ms, unpacked(*(p.column(c).to_pylist() for c in (2, 3, 4))))])
                yield pa.RecordBatch.from_arrays([p.column(0), p.column(1), pa.array(z[0]), pa.array(z[1])], names=["doc_id", "h", "z0", "z1"])

    return feats.select("doc_id", "h", "cols", "counts", "meta").mapInArrow(run, "doc_id long, h long, z0 double, z1 double")


def fetched(feats: DataFrame, hs: list[int]) -> tuple[Sparse, Sparse]:
    """Both views of a bounded list of rows, in its order; equal rows come once."""
    wanted = feats.sparkSession.createDataFrame([(h,) for h in hs], "h long")
    one = feats.join(F.broadcast(wanted), "h").groupBy("h").agg(*(F.first(c).alias(c) for c in ("cols", "counts", "meta")))
    got = {r["h"]: r for r in one.collect()}
    return unpacked(*([bytes(got[h][c]) for h in hs] for c in ("cols", "counts", "meta")))


def confident(scored: DataFrame, v: int, edges: tuple[float, float], taught: list[int], want: tuple[int, int]) -> DataFrame:
    """``h, v, y``: rows of which view ``v`` is sure, a bounded draw by hash on each side; equal rows count once."""
    free = scored.where(~F.col("h").isin(taught)) if taught else scored
    sides = [free.where(F.col(f"z{v}") <= edges[0]), free.where(F.col(f"z{v}") >= edges[1])]
    draws = [s.select("h", F.lit(v).alias("v"), F.lit(float(y)).alias("y")).distinct().orderBy("h").limit(want[y]) for y, s in enumerate(sides)]
    return draws[0].unionByName(draws[1])


def co_train(feats: DataFrame, known: DataFrame, *, rounds: int = ROUNDS, labelled_rows: int = LABELLED_ROWS, taught_rows: int = TAUGHT_ROWS) -> tuple[Logistic, Logistic] | None:
    """Two classifiers of stored rows; None unless both labels occur among ``known (__id, __y)``.

    In each round both score every unlabelled row. The rows beyond a view's quantiles, over all of them, in the
    proportion of the labels, are those it is sure of, and a bounded draw of these teaches the other view. Every fifth
    labelled row is held back for calibration.
    """
    labelled = feats.select("h", F.col("doc_id").alias("__id")).join(known, "__id").select("h", "__y").distinct().orderBy("h").limit(labelled_rows).collect()
    y = np.array([r["__y"] for r in labelled], np.float64)
    if len(set(y.tolist())) < 2:
        return None
    views = fetched(feats, [r["h"] for r in labelled])
    held = np.arange(len(y)) % 5 == 4
    own, back = np.flatnonzero(~held), np.flatnonzero(held)
    models = Logistic.of(WORD_DIMS + SHAPE_DIMS), Logistic.of(META_DIMS)
    good = float(y[own].mean())
    lessons: tuple[list[tuple[Sparse, np.ndarray]], ...] = ([], [])
    taught: tuple[list[int], ...] = ([], [])
    for r in range(rounds + 1):
        for v, m in enumerate(models):
            x = joined([taken(views[v], own), *(a for a, _ in lessons[v])])
            m.fit(x, np.concatenate([y[own], *(b for _, b in lessons[v])]), 60 if r == 0 else 20)
        if r == rounds:
            break
        with workspace(feats.sparkSession, "cotrain") as store:
            free = viewed(feats, models).join(known, F.col("doc_id") == F.col("__id"), "left_anti")
            scored = store(free.select("h", "z0", "z1"), "scored")
            edges = scored.approxQuantile(["z0", "z1"], [EXCHANGED * (1 - good), 1 - EXCHANGED * good], QUANTILE_ERROR)
            want = taught_rows - round(taught_rows * good), round(taught_rows * good)
            draws = [confident(scored, v, tuple(e), taught[1 - v], want) for v, e in enumerate(edges) if e and e[0] < e[1]]
            named = sorted(tuple(x) for x in reduce(DataFrame.unionByName, draws).collect()) if draws else []
        if not named:
            continue
        hs = sorted({h for h, _, _ in named})
        found = fetched(feats, hs)
        for v in (0, 1):
            told = [(hs.index(h), t) for h, w, t in named if w == 1 - v]
            if told:
                lessons[v].append((taken(found[v], np.array([k for k, _ in told])), np.array([t for _, t in told])))
                taught[v].extend(hs[k] for k, _ in told)
    for v, m in enumerate(models):
        m.calibrate(taken(views[v], back if len(back) > 10 else own), y[back if len(back) > 10 else own])
    return models


def known_labels(labels: DataFrame, label_col: str = "quality") -> DataFrame:
    """``__id, __y``: one label an id; conflicting ones count as 0."""
    named = labels.where(f"doc_id is not null and `{label_col}` is not null")
    return named.groupBy(F.col("doc_id").cast("long").alias("__id")).agg(F.min(label_col).cast("double").alias("__y"))


def classify(docs: DataFrame, labels: DataFrame, *, label_col: str = "quality", keep: float = KEEP, **how) -> DataFrame:
    """``doc_id, score, kept, text_score, meta_score`` of every document, from whole texts.

    The classifiers are fitted to bounded samples of labelled and of pseudo-labelled rows; pseudo-labels are chosen
    among all documents without a label, and every document is scored. ``score`` is the logistic of the mean of both
    views' calibrated log odds. Null texts count as empty, null metadata as a value of their own. Without models (a
    label is missing in the training rows) every score is 0.5 and all are kept. Null and repeated ids pass, ties at a
    quantile are all candidates, further columns are not read, and an empty table gives an empty result.
    """
    cols = {k: how.pop(k) for k in ("id_col", "text_col", "lang_col", "source_col") if k in how}
    feats = cut(featured(docs, **cols), "features")
    rows = viewed(feats, co_train(feats, known_labels(labels, label_col), **how))
    odds = lambda z: 1 / (1 + F.exp(-F.greatest(F.lit(-40.0), F.least(F.lit(40.0), z))))
    score = odds((F.col("z0") + F.col("z1")) / 2)
    return rows.select("doc_id", score.alias("score"), (score >= keep).alias("kept"), odds(F.col("z0")).alias("text_score"), odds(F.col("z1")).alias("meta_score"))
