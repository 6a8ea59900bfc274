"""Language identification by unigrams over a fixed vocabulary, summed over all segmentations of every word."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bipartia.session import ship_package

#: Documents of one language that a model is fitted to, at most about so many, taken in order of a hash.
SAMPLE_DOCS = 300
ROUNDS = 3
#: Words of more characters are fitted in logarithms, as their probabilities can underflow.
LONG_WORD = 40
START = "▁"
CACHE_WORDS = 100_000
UNKNOWN = "und"
MIN_SCORE = 0.5

_BASE = np.uint64(0x100000001B3)


def vocabulary(path: str) -> list[str]:
    """Lower-case pieces of letters of a public vocabulary file, with or without a word start."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path)
    named = {model.id_to_piece(i) for i in range(model.get_piece_size())}
    return sorted(p for p in named if p == p.lower() and (p == START or p.removeprefix(START).isalpha()))


class Segments:
    """Finds vocabulary pieces inside words; row ``n`` of a probability table is a miss, row ``n + 1`` a new character."""

    def __init__(self, pieces: list[str]):
        self.n = len(pieces)
        self.by_length: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for length in sorted({len(p) for p in pieces}):
            own = [k for k, p in enumerate(pieces) if len(p) == length]
            h = self.hashes(self.codes([pieces[k] for k in own]), length)[:, 0]
            order = np.argsort(h)
            self.by_length[length] = h[order], np.array(own, np.int64)[order]

    @staticmethod
    def codes(words: list[str]) -> np.ndarray:
        return np.frombuffer("".join(words).encode("utf-32-le"), "<u4").reshape(len(words), -1).astype(np.uint64)

    @staticmethod
    def hashes(codes: np.ndarray, length: int) -> np.ndarray:
        t = codes.shape[1] - length + 1
        h = np.zeros((codes.shape[0], t), np.uint64)
        for k in range(length):
            h = h * _BASE + codes[:, k : k + t] + np.uint64(1)
        return h

    def find(self, codes: np.ndarray) -> dict[int, np.ndarray]:
        """Piece numbers by length, for every start."""
        out = {}
        for length, (known, ids) in self.by_length.items():
            if length > codes.shape[1]:
                break
            h = self.hashes(codes, length)
            at = np.minimum(np.searchsorted(known, h), len(known) - 1)
            out[length] = np.where(known[at] == h, ids[at], self.n + (length == 1))
        return out


def by_length(words: list[str]) -> Iterator[tuple[np.ndarray, list[str]]]:
    """Word positions in groups of equal length, of bounded size."""
    if not words:
        return
    sizes = np.array([len(w) for w in words], np.int64)
    order = np.argsort(sizes, kind="stable")
    cuts = np.flatnonzero(np.diff(sizes[order])) + 1
    for group in np.split(order, cuts):
        step = max(1, 400_000 // max(1, int(sizes[group[0]])))
        for k in range(0, len(group), step):
            part = group[k : k + step]
            yield part, [words[i] for i in part]


def forward(found: dict[int, np.ndarray], table: np.ndarray, length: int) -> tuple[list[np.ndarray], np.ndarray]:
    """Scaled forward sums at every end, and the log probability of each word for each language."""
    n = len(next(iter(found.values())))
    sums: list[np.ndarray] = [np.ones((n, table.shape[1]))]
    total = np.zeros((n, table.shape[1]))
    for end in range(1, length + 1):
        s = 0.0
        for size, ids in found.items():
            if size <= end:
                s = s + sums[end - size] * table[ids[:, end - size]]
        if length > LONG_WORD:
            total += np.log(s)
            for k in range(max(0, end - max(found)), end):
                sums[k] = sums[k] / s
            s = np.ones_like(s)
        sums.append(s)
    return sums, total + np.log(sums[-1])


def fit(words: list[str], counts: np.ndarray, pieces: list[str], rounds: int = ROUNDS) -> np.ndarray:
    """Piece probabilities per language by expectation-maximisation over all segmentations of the counted words."""
    seg = Segments(pieces)
    n, langs = seg.n, counts.shape[1]
    table = np.full((n + 2, langs), 1.0 / (n + 1))
    table[n] = 0.0
    groups = [(part, seg.find(seg.codes(own)), len(own[0])) for part, own in by_length(words)]
    for _ in range(rounds):
        expected = np.full((n + 2, langs), 0.05)
        for part, found, length in groups:
            if length > LONG_WORD:
                add_long(expected, found, table, length, counts[part])
                continue
            sums, _ = forward(found, table, length)
            back: list[np.ndarray] = [np.ones_like(sums[0])] * (length + 1)
            for start in range(length - 1, -1, -1):
                b = 0.0
                for size, ids in found.items():
                    if start + size <= length:
                        b = b + table[ids[:, start]] * back[start + size]
                back[start] = b
            scale = counts[part] / sums[-1]
            for size, ids in found.items():
                for start in range(length - size + 1):
                    gain = sums[start] * table[ids[:, start]] * back[start + size] * scale
                    for k in range(langs):
                        expected[:, k] += np.bincount(ids[:, start], gain[:, k], n + 2)
        expected[n] = 0.0
        table = expected / expected.sum(axis=0)
    return table


def add_long(expected: np.ndarray, found: dict[int, np.ndarray], table: np.ndarray, length: int, counts: np.ndarray) -> None:
    """Adds the expected pieces of long words of one length, by forward and backward sums in logarithms."""
    with np.errstate(divide="ignore"):
        logs = np.log(table)
    n, langs = counts.shape
    ahead, back = (np.full((length + 1, n, langs), -np.inf) for _ in range(2))
    ahead[0] = back[length] = 0.0
    for end in range(1, length + 1):
        for size, ids in found.items():
            if size <= end:
                ahead[end] = np.logaddexp(ahead[end], ahead[end - size] + logs[ids[:, end - size]])
    for start in range(length - 1, -1, -1):
        for size, ids in found.items():
            if start + size <= length:
                back[start] = np.logaddexp(back[start], logs[ids[:, start]] + back[start + size])
    for size, ids in found.items():
        for start in range(length - size + 1):
            gain = np.exp(ahead[start] + logs[ids[:, start]] + back[start + size] - ahead[length]) * counts
            for k in range(langs):
                expected[:, k] += np.bincount(ids[:, start], gain[:, k], len(expected))


def letters(word: str) -> str:
    low = word.lower()
    return low if low.isalpha() else "".join(c for c in low if c.isalpha())


class Scorer:
    """Log probabilities of words, kept for at most ``CACHE_WORDS`` words."""

    def __init__(self, pieces: list[str], table: np.ndarray):
        self.seg, self.table, self.langs = Segments(pieces), table, table.shape[1]
        self.rows: dict[str, int] = {}
        self.store = np.zeros((0, self.langs + 1))

    def learn(self, new: list[str]) -> None:
        bare = [letters(w) for w in new]
        out = np.zeros((len(new), self.langs + 1))
        out[:, -1] = [len(b) for b in bare]
        some = [k for k, b in enumerate(bare) if b]
        own = [START + bare[k] for k in some]
        for part, group in by_length(own):
            _, logp = forward(self.seg.find(self.seg.codes(group)), self.table, len(group[0]))
            out[np.array(some)[part], : self.langs] = logp
        at = len(self.store)
        self.store = np.concatenate([self.store, out])
        self.rows.update(zip(new, range(at, at + len(new))))

    def texts(self, texts: list[str | None]) -> np.ndarray:
        """Per text: summed log probabilities of its words by language, and its letters."""
        words = [(t or "").split() for t in texts]
        every = {w for own in words for w in own}
        missing = every.difference(self.rows)
        if len(self.rows) + len(missing) > CACHE_WORDS:
            self.rows, self.store, missing = {}, np.zeros((0, self.langs + 1)), every
        self.learn(sorted(missing))
        sizes = np.array([len(w) for w in words], np.int64)
        flat = np.fromiter((i for own in words for i in map(self.rows.__getitem__, own)), np.int64, int(sizes.sum()))
        out = np.zeros((len(texts), self.langs + 1))
        some = np.flatnonzero(sizes)
        if len(some):
            out[some] = np.add.reduceat(self.store[flat], np.cumsum(sizes)[some] - sizes[some], axis=0)
        return out


def train(docs: DataFrame, learnable: Column, vocabulary_path: str, *, sample_docs: int = SAMPLE_DOCS, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> tuple[list[str], list[str], np.ndarray]:
    """Languages in order, pieces, and their table of probabilities.

    Fitted to a bounded sample: of each language, rows whose id hash is below the share that gives ``sample_docs``.
    The driver gets the sample's distinct words with their counts.
    """
    known = docs.where(learnable & F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    share = {r[0]: min(1.0, sample_docs / r[1]) for r in known.groupBy(lang_col).count().collect()}
    langs, pieces = sorted(share), vocabulary(vocabulary_path)
    if not langs:
        return [], pieces, np.zeros((len(pieces) + 2, 0))
    told = F.broadcast(docs.sparkSession.createDataFrame([(k, math.ceil(v * (1 << 30))) for k, v in share.items()], "__lang string, __below long"))
    rows = known.select(F.col(lang_col).alias("__lang"), F.col(text_col).alias("__text"), F.pmod(F.xxhash64(id_col), F.lit(1 << 30)).alias("__h"))
    rows = rows.join(told, "__lang").where("__h < __below")
    counted = rows.select("__lang", F.explode(F.split(F.lower("__text"), r"\s+")).alias("w")).groupBy("__lang", "w").count().collect()
    at: dict[str, int] = {}
    cells: dict[tuple[int, int], int] = {}
    for lang, w, c in counted:
        if bare := letters(w):
            k = at.setdefault(START + bare, len(at)), langs.index(lang)
            cells[k] = cells.get(k, 0) + c
    counts = np.zeros((len(at), len(langs)))
    for (i, j), c in cells.items():
        counts[i, j] = c
    return langs, pieces, fit(list(at), counts, pieces)


def identify(docs: DataFrame, model: tuple[list[str], list[str], np.ndarray], *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, lang_pred, score`` from the text alone: the likeliest language and its posterior at equal priors.

    White space divides words, case and all but letters are ignored, and a word's probability sums all its
    segmentations. Null texts and texts without a letter get ``und`` and 0; so does everything if no language was
    learned. Equal likelihoods go to the language that is first in code-point order. Null and repeated ids pass.
    """
    spark = docs.sparkSession
    ship_package(spark)
    langs = model[0]
    shared = spark.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, pieces, table = shared.value
        scorer = Scorer(pieces, table) if langs else None
        for b in batches:
            for at in range(0, b.num_rows, 500):
                part = b.slice(at, 500)
                n = part.num_rows
                pred, score = [UNKNOWN] * n, np.zeros(n)
                if scorer is not None:
                    got = scorer.texts(part.column(1).to_pylist())
                    logp = got[:, :-1] - got[:, :-1].max(axis=1, keepdims=True)
                    post = np.exp(logp) / np.exp(logp).sum(axis=1, keepdims=True)
                    best = post.argmax(axis=1)
                    seen = got[:, -1] > 0
                    score = np.where(seen, post[np.arange(n), best], 0.0)
                    pred = [langs[k] if s else UNKNOWN for k, s in zip(best.tolist(), seen.tolist())]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(pred), pa.array(score)], names=["doc_id", "lang_pred", "score"])

    return docs.select(F.col(id_col).cast("long"), F.col(text_col).cast("string")).mapInArrow(run, "doc_id long, lang_pred string, score double")


def keep_identified(docs: DataFrame, model: tuple[list[str], list[str], np.ndarray], *, min_score: float = MIN_SCORE, text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, all columns, whose language was found with a posterior of at least ``min_score``.

    Batches are filtered as they pass, so nothing is shuffled. Texts that are null or have no letter go.
    """
    spark = docs.sparkSession
    ship_package(spark)
    shared = spark.sparkContext.broadcast(model)
    at_text = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        langs, pieces, table = shared.value
        scorer = Scorer(pieces, table) if langs else None
        for b in batches:
            for at in range(0, b.num_rows if scorer else 0, 500):
                part = b.slice(at, 500)
                got = scorer.texts(part.column(at_text).to_pylist())
                logp = got[:, :-1] - got[:, :-1].max(axis=1, keepdims=True)
                best = 1 / np.exp(logp).sum(axis=1)
                yield part.filter(pa.array((got[:, -1] > 0) & (best >= min_score)))

    return docs.mapInArrow(run, docs.schema)


def held_out(id_col: str = "doc_id") -> Column:
    """Every fifth document by the CRC of its id as text; a null id is not held out."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def language_id(docs: DataFrame, vocabulary_path: str, **how) -> DataFrame:
    """``doc_id, held_out, lang_pred, score``, learned from the rows that aren't held out."""
    id_col = how.get("id_col", "doc_id")
    model = train(docs, ~held_out(id_col), vocabulary_path, **how)
    out = identify(docs, model, id_col=id_col, text_col=how.get("text_col", "text"))
    return out.select("doc_id", held_out("doc_id").alias("held_out"), "lang_pred", "score")
