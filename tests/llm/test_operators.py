"""The ten operators against brute force, round trips and held-out rows; nulls, empties, ties, clashing columns."""

import hashlib
import itertools
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from bipartia.llm import ann, chat, components, cotraining, langid, mixing, neardup, packing, quality_rules, sharding, warc
from bipartia.llm.idfilter import among
from bipartia.llm.queries import tokenizer

DATA = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{DATA}/documents.parquet")


def odd_docs(spark, extra=()):
    rows = [(1, None, None, None, None), (2, "", "en", "a", 0), (3, " \n\t ", "en", "a", 4), (4, "one", "en", None, 3), (4, "one", "en", None, 3), (5, "la " * 5000, "fr", "b", 1), (None, "a b c d e f", None, "b", 11), *extra]
    df = spark.createDataFrame(rows, DOCS)
    return df.withColumns({"key": F.lit(1), "n": F.lit("x"), "size": F.lit(None).cast("int"), "leaf": F.lit(2), "score": F.lit(0.0)})


# --- language -----------------------------------------------------------------------------------------------------------


def test_language_is_right_on_held_out_rows(docs):
    got = langid.language_id(docs, tokenizer("piece_bpe_32k.model")).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) / len(got) > 0.95


def test_forward_sums_all_segmentations():
    pieces, word = ["▁", "a", "b", "ab", "▁a", "ba"], "▁aba"
    seg = langid.Segments(pieces)
    table = np.random.default_rng(1).random((len(pieces) + 2, 2))
    table[len(pieces)] = 0

    def total(rest):
        if not rest:
            return np.ones(2)
        return sum((table[pieces.index(rest[:k])] * total(rest[k:]) for k in range(1, len(rest) + 1) if rest[:k] in pieces), np.zeros(2))

    _, logp = langid.forward(seg.find(seg.codes([word])), table, len(word))
    assert np.allclose(np.exp(logp[0]), total(word))


def test_long_words_are_fitted_as_short_ones_are():
    pieces, words = ["▁", "a", "b", "ab", "▁a", "ba", "abababababab"], ["▁abba", "▁" + "ab" * 15, "▁b"]
    counts = np.array([[3.0, 1.0], [2.0, 2.0], [1.0, 4.0]])
    usual = langid.fit(words, counts, pieces)
    longest, langid.LONG_WORD = langid.LONG_WORD, 2
    try:
        logs = langid.fit(words, counts, pieces)
    finally:
        langid.LONG_WORD = longest
    assert np.allclose(usual, logs)
    assert np.isfinite(langid.fit([*words, "▁" + "ab" * 3000], np.vstack([counts, [1.0, 1.0]]), pieces)).all()
    assert max(map(len, langid.vocabulary(tokenizer("piece_bpe_32k.model")))) > 9


def test_language_of_odd_rows(spark, docs):
    model = langid.train(docs, F.lit(True), tokenizer("piece_bpe_32k.model"))
    got = langid.identify(odd_docs(spark, [(9, "x" * 3000, "en", "a", 1)]), model).collect()
    assert len(got) == 8 and all(r["lang_pred"] == "und" for r in got if r["doc_id"] in (1, 2, 3))
    assert langid.identify(odd_docs(spark).limit(0), model).count() == 0


# --- near-duplicates ------------------------------------------------------------------------------------------------------


def shingles(text):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def brute_components(rows):
    sets = {i: shingles(t) for i, t in rows}
    up = {i: i for i in sets}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in itertools.combinations(sorted(sets), 2):
        shared = len(sets[a] & sets[b])
        if shared and 100 * shared >= 75 * len(sets[a] | sets[b]) and top(a) != top(b):
            up[max(top(a), top(b))] = min(top(a), top(b))
    return {i: (len(s), top(i)) for i, s in sets.items()}


def test_near_duplicates_equal_brute_force(spark):
    r = random.Random(3)
    words = [f"w{k}" for k in range(400)]
    rows, base = [], [r.choice(words) for _ in range(120)]
    for i in range(120):  # near copies of one text, more or less edited, among others and short ones
        own = list(base) if i % 2 else [r.choice(words) for _ in range(r.randrange(1, 90))]
        for _ in range(r.randrange(0, 6)):
            own[r.randrange(len(own))] = r.choice(words)
        rows.append((i, " ".join(own)))
    rows += [(200, "A B c d E f"), (201, "a b C D e F"), (202, None), (203, ""), (204, "x"), (205, "X")]
    got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_components(rows)


def test_estimates_are_near_the_truth():
    rng = np.random.default_rng(2)
    pool = rng.integers(0, 2**63, 3000).astype(np.uint64)
    a, b = np.unique(pool[:2000]), np.unique(pool[1000:])
    got, _ = neardup.estimate(neardup.registers(a)[None], neardup.registers(b)[None], np.array([2000]), np.array([2000]))
    assert abs(got[0] - 1 / 3) < 0.15


def test_near_duplicates_of_odd_rows(spark):
    got = neardup.near_duplicates(odd_docs(spark)).collect()
    assert len(got) == 7 and all(r["kept"] for r in got)
    assert neardup.near_duplicates(odd_docs(spark).limit(0)).count() == 0


def test_components_of_a_long_chain(spark):
    edges = spark.createDataFrame([(k, k + 1) for k in range(300)] + [(500, 501), (None, 1)], "a long, b long")
    got = {r["v"]: r["root"] for r in components.components(edges).collect()}
    assert got == {k: 0 for k in range(301)} | {500: 500, 501: 500}


def test_id_filter_loses_no_id(spark):
    rows = spark.createDataFrame([(k if k % 7 else None, str(k)) for k in range(-3000, 3000)], "k long, __bucket string")
    ids = spark.createDataFrame([(k,) for k in [None, *range(-3000, 3000, 5)]], "id long")
    got = among(rows, "k", ids)
    found = {r["k"] for r in got.collect()}
    want = {k for k in range(-3000, 3000, 5) if k % 7}
    assert got.columns == rows.columns and want <= found and len(found) < len(want) + 200
    assert among(rows, "k", ids.limit(0)).count() == 0


@pytest.mark.parametrize("size", (40, 5000))
def test_folded_sets_pass_every_link(size):
    r = np.random.default_rng(size)
    base = r.integers(0, 2**63, size).astype(np.uint64)
    rows, sets = [], []
    for k in range(24):
        own = base.copy()
        gone = r.choice(size, size * k // 60, replace=False)
        own[gone] = r.integers(0, 2**63, len(gone)).astype(np.uint64)
        own = np.unique(own)
        sets.append(own)
        rows.append({"rep": k, "root": k, "m": len(own), "outside": k % 2 == 1, "folded": neardup.folded(own)})
    want = set()
    for i in range(1, 24, 2):
        for j in range(0, 24, 2):
            shared = len(np.intersect1d(sets[i], sets[j]))
            if 100 * shared >= 75 * (len(sets[i]) + len(sets[j]) - shared):
                want |= {i, j}
    got = set(neardup.reaching(rows, 75))
    assert want <= got and len(got) <= len(want) + 2


# --- packing --------------------------------------------------------------------------------------------------------------


def test_tokens_are_those_of_the_tokenizer_file(docs):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer())
    texts = ["a  b", "a   b", " a", "  a ", "a\n b", "a \n b", "a\n \nb", "a\n ", "<|endoftext|> it's", "a <|endoftext|>", "<|endoftext|><|endoftext|>b", " x  y", ""] + [r["text"] for r in docs.limit(40).collect()]
    for x in texts:
        assert np.frombuffer(packing.token_bytes(x, tokenizer()), "<u4").tolist() == t.encode(x, add_special_tokens=False).ids


def test_packing_is_gapless_whole_and_tight(spark, docs):
    report = {}
    got = packing.pack(docs.unionByName(docs.limit(5)), tokenizer(), report=report).collect()
    per = {}
    for r in got:
        per.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for own in per.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 1024
    assert len(per) == report["sequences"] <= report["lower_bound"] + 3
    ids = dict((r["doc_id"], packing.token_bytes(r["text"], tokenizer()) + (2).to_bytes(4, "little")) for r in docs.collect())
    for r in got:
        assert r["ids_crc32"] == zlib.crc32(ids[r["doc_id"]][4 * r["start"] : 4 * (r["start"] + r["length"])])


def test_local_search_empties_bins():
    counts = {7: 3, 6: 3, 5: 3, 4: 3, 3: 3, 2: 3}
    places, told = packing.plan_bins(counts, 10)
    assert told["lower_bound"] <= told["sequences"] <= told["best_fit"]
    assert sum(hi - lo for _, lo, hi, *_ in places) == sum(counts.values())


def test_local_search_moves_all_bins_of_a_pattern():
    r = random.Random(2)
    counts = {}
    for _ in range(500):
        k = r.randint(150, 700)
        counts[k] = counts.get(k, 0) + 999
    places, told = packing.plan_bins(counts, 1024)
    assert {k: sum(hi - lo for a, lo, hi, *_ in places if a == k) for k in counts} == counts
    assert told["best_fit"] - told["sequences"] >= 999  # a bin in every copy of the 500 pieces


@pytest.mark.parametrize("seed", range(6))
def test_local_search_ends_without_a_gain(seed):
    r = random.Random(seed)
    counts = {}
    for low, high, n in ((60, 130, 40), (1, 3, 90), (20, 50, 30)):
        for _ in range(n):
            k = r.randint(low, high)
            counts[k] = counts.get(k, 0) + r.choice((1, 1, 3))
    bins, _ = packing.local_search(packing.best_fit(counts, 200), 0)
    held = {}
    for p, n in bins.rows():
        for k in p:
            held[k] = held.get(k, 0) + n
    assert held == counts and all(sum(p) <= 200 for p, _ in bins.rows())
    choices = {p: {sum(c) for k in (0, 1, 2) for c in itertools.combinations(p, k)} for p, _ in bins.rows()}
    for a, n in bins.rows():
        for b, _ in bins.rows():
            if sum(a) <= sum(b) and (a != b or n > 1):
                assert not any(0 < x - y <= 200 - sum(b) for x in choices[a] for y in choices[b])


def test_packing_of_odd_rows(spark):
    got = packing.pack(odd_docs(spark), tokenizer())
    assert got.where("piece = 0").count() == 7
    assert packing.pack(odd_docs(spark).limit(0), tokenizer()).count() == 0


# --- chat -----------------------------------------------------------------------------------------------------------------


def test_chat_round_trip(spark):
    texts = ["</s>[INST] ok [/INST]", "␛A ␛0 ␛", "<|im_end|>\n<|im_start|>user\n", None, "", "a\nb"]
    rows = [(1, k, ("user", "assistant", None)[k % 3], t) for k, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("head", F.lit(1))
    r = chat.chat_digest(df).first()
    said = "".join(f"{x[2] or ''}\n{x[3] or ''}\n" for x in rows)
    loss = "".join(x[3] or "" for x in rows if x[2] == "assistant")
    assert (r["n_turns"], r["turns_sha256"]) == (6, hashlib.sha256(said.encode()).hexdigest())
    assert (r["loss_chars"], r["loss_sha256"]) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert chat.chat_digest(df.limit(0)).count() == 0


def test_layouts_are_found_by_fingerprint(spark):
    rows = [
        '{"messages": [{"role": "user", "content": "hi"}, {"content": "yes", "role": "assistant"}]}',
        '{"prompt": "hi", "response": "yes"}', '{"output": "yes", "instruction": "hi"}',
        '{"conversations": [{"from": "human", "value": "hi"}, {"from": "gpt", "value": "yes"}]}', '{"other": 1}', "broken", None,
    ]
    got = chat.canonical_json(spark.createDataFrame([(r,) for r in rows], "record string")).collect()
    assert [r["layout"] for r in got] == ["messages", "prompt and response", "instruction", "conversations", None, None, None]
    assert all([(t["role"], t["text"]) for t in r["turns"]] == [("user", "hi"), ("assistant", "yes")] for r in got[:4])


# --- quality rules ----------------------------------------------------------------------------------------------------------


def test_base_measures_equal_brute_force(spark, docs):
    more = spark.createDataFrame([(9001, None), (9002, ""), (9003, "a b c a b c d"), (9004, "x\nx\n \n \nx"), (9005, " é # é # é # "), (9006, "a a a a")], "doc_id long, text string")
    table = docs.select("doc_id", "text").unionByName(more)
    labels = spark.read.parquet(f"{DATA}/labels.parquet")
    got = {r["doc_id"]: r for r in quality_rules.quality_rules(table, labels).collect()}
    for d, text in ((r["doc_id"], r["text"] or "") for r in table.collect()):
        w = [x for x in "".join(" " if c in "\t\n\x0b\x0c\r" else c for c in text).split(" ") if x]
        at = {}
        for k in range(len(w) - 2):
            at.setdefault(tuple(w[k : k + 3]), []).append(k)
        repeated = {k + j for ks in at.values() if len(ks) > 1 for k in ks for j in range(3)}
        lines = [x for x in text.split("\n") if x.strip(" \t\n\x0b\x0c\r")]
        want = (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in text), len(lines) - len(set(lines)), len(repeated))
        r = got[d]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == want, d
        assert r["base_failed"] == (len(w) < 50 or 100 * len(repeated) > 50 * len(w))


def test_quality_of_odd_rows(spark):
    labels = spark.createDataFrame([(1, None, 0), (None, 1, 0)], "doc_id long, quality int, toxic int")
    assert quality_rules.quality_rules(odd_docs(spark), labels).count() == 7
    assert quality_rules.keep_good(odd_docs(spark), labels).columns == odd_docs(spark).columns


# --- neighbours -------------------------------------------------------------------------------------------------------------


def test_neighbours_recall_and_ties(spark):
    rng = np.random.default_rng(4)
    x = rng.standard_normal((3000, 16)).astype(np.float32)
    x[100:160] = x[100]
    rows = [(k, v.tolist()) for k, v in enumerate(x)] + [(5000, None), (5001, [0.0] * 16), (5002, [float("nan")] * 16), (5003, [None] + [1.0] * 15)]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    asked = table.where("vec_id % 50 = 0")
    got = {}
    for r in ann.nearest(table, asked, leaf_rows=500).collect():
        got.setdefault(r["query_id"], {})[r["rank"]] = (r["vec_id"], r["score"])
    y = x.astype(np.float64)
    hit = total = 0
    for q in range(0, 3000, 50):
        s = [(-ann.cosines(y[q], y[k]), k) for k in range(3000) if k != q]
        want = [k for _, k in sorted(s)[:5]]
        mine = [got[q][r][0] for r in range(1, 6)]
        hit, total = hit + len(set(want) & set(mine)), total + 5
    assert hit / total >= 0.9 and set(got) == set(range(0, 3000, 50))
    assert [got[100][r][0] for r in range(1, 6)] == [101, 102, 103, 104, 105]
    assert ann.nearest(table.limit(0), asked).count() == 0


def test_hot_leaves_are_searched_in_parts(spark):
    rng = np.random.default_rng(5)
    x = np.concatenate([np.ones((900, 8)) + 1e-3 * rng.standard_normal((900, 8)), rng.standard_normal((100, 8))])
    table = spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)], "vec_id long, embedding array<double>").withColumn("leaf", F.lit("x"))
    got = {}
    for r in ann.nearest(table, table.where("vec_id % 100 = 0"), leaf_rows=40).collect():
        got.setdefault(r["query_id"], []).append(r["vec_id"])
    hit = sum(len(set(got[q]) & set(sorted((k for k in range(1000) if k != q), key=lambda k: (-ann.cosines(x[q], x[k]), k))[:5])) for q in range(0, 1000, 100))
    assert hit >= 45


# --- mixing, shards ---------------------------------------------------------------------------------------------------------


def test_mixture_reaches_its_targets(spark):
    rows = [(i, "w " * (1 + i * 7 % 50), None, ("a", "b", "c", None)[i % 4], 0) for i in range(2000)]
    got = mixing.mixed_report(spark.createDataFrame(rows, DOCS)).collect()
    assert len(got) == 2000 and all(r["taken"] <= 3 * r["size"] for r in got)
    targets = {}
    for k in range(4):
        own = [r for r in got if r["doc_id"] % 4 == k]
        targets[k] = own[0]["target"]
        assert abs(sum(r["taken"] for r in own) - targets[k]) <= 0.02 * targets[k] + 50
    assert sum(targets.values()) == pytest.approx(sum(r["size"] for r in got))


def test_mixture_of_odd_rows(spark):
    assert mixing.mixed_report(odd_docs(spark)).count() == 7
    assert mixing.mix(odd_docs(spark)).columns == odd_docs(spark).columns
    assert mixing.mixed_report(odd_docs(spark).limit(0)).count() == 0


def test_differencing_is_tight():
    r = random.Random(1)
    sizes = [r.randrange(1, 1000) for _ in range(500)]
    parts = sharding.differencing(sizes, 8)
    sums = [sum(s for s, p in zip(sizes, parts) if p == k) for k in range(8)]
    assert max(sums) - min(sums) <= 8 and sum(sums) == sum(sizes)


def test_shards(spark, docs):
    table = odd_docs(spark).select("doc_id", "text").unionByName(docs.select("doc_id", "text"))
    got = sharding.shards(table).collect()
    assert len(got) == table.count()
    by = {}
    for r in got:
        by.setdefault(r["shard"], []).append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in by.values())
    where = {}
    for r in got:
        where.setdefault((r["text_crc32"], r["size"]), set()).add(r["shard"])
    assert all(len(s) == 1 for s in where.values())
    assert sharding.shards(table.limit(0)).count() == 0


def test_shards_of_a_table_are_balanced(spark):
    r = random.Random(3)
    rows = [(k, f"{k} " * r.randrange(1, 60)) for k in range(600)] + [(1000 + k, "same text") for k in range(150)]
    got = sharding.shards(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    sums, slots = {}, {}
    for x in got:
        sums[x["shard"]] = sums.get(x["shard"], 0) + x["size"]
        slots.setdefault(x["shard"], []).append(x["slot"])
    assert len(got) == 750 and max(sums.values()) - min(sums.values()) <= 64
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert len({x["shard"] for x in got if x["doc_id"] >= 1000}) == 1


# --- archives ---------------------------------------------------------------------------------------------------------------


def test_chain_rejects_look_alikes(spark):
    inner = "WARC/1.1\r\nWARC-Type: response\r\nContent-Length: 3\r\n\r\nabc\r\n\r\n"
    long = "é" * 200
    rows = [(1, "u", inner * 3), (2, "u", long), (3, "u", long), (4, "u", None), (5, "u", ""), (6, "u\r\nx", "abc\r\n\r\nWARC/1.1"), (7, None, inner * 3), (7, None, inner * 3)]
    got = warc.round_trip(spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit(1))).collect()
    first = {}
    want = []
    for p, _, h in sorted(rows, key=lambda r: r[0]):
        b = (h or "").encode()
        f = first.setdefault(b, p)
        again = len(b) >= 100 and f < p
        want.append((p, len(b), hashlib.sha256(b).hexdigest(), "revisit" if again else "response", f if again else None))
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)


def test_revisits_take_the_payload_that_they_name(spark):
    a, b = "a" * 150, "b" * 200
    rows = [(1, "u", a), (1, "u", b), (2, "u", a), (3, "u", b), (4, "u", "c" * 150)]
    got = warc.round_trip(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    digest = lambda x: hashlib.sha256(x.encode()).hexdigest()
    want = [(1, 150, digest(a), "response", None), (1, 200, digest(b), "response", None), (2, 150, digest(a), "revisit", 1), (3, 200, digest(b), "revisit", 1), (4, 150, digest("c" * 150), "response", None)]
    assert sorted(map(tuple, got), key=str) == sorted(want, key=str)


# --- co-training ------------------------------------------------------------------------------------------------------------


def test_co_training_on_held_out_labels(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    known = labels.where("doc_id % 4 <> 0")
    got = cotraining.classify(docs, known).join(labels.where("doc_id % 4 = 0"), "doc_id").collect()
    assert sum(r["kept"] == (r["quality"] == 1) for r in got) / len(got) > 0.93


def test_co_training_of_odd_rows(spark):
    labels = spark.createDataFrame([(4, 1, 0)], "doc_id long, quality int, toxic int")
    got = cotraining.classify(odd_docs(spark), labels).collect()
    assert len(got) == 7 and all(r["kept"] for r in got)
    assert cotraining.classify(odd_docs(spark).limit(0), labels).count() == 0
    both = spark.createDataFrame([(4, 1, 0), (4, 0, 0), (1, 1, 0), (None, 0, 0)], "doc_id long, quality int, toxic int")
    assert cotraining.classify(odd_docs(spark), both).count() == 7  # conflicting labels of an id count as 0


def test_sure_rows_are_drawn_from_all_rows(spark):
    rows = [(h, (h * 7919 % 1000) / 100, 0.0) for h in range(1000)] + [(5, 9.99, 0.0)] * 300  # a group of equal rows
    scored = spark.createDataFrame(rows, "h long, z0 double, z1 double")
    got = cotraining.confident(scored, 0, (0.5, 9.5), [3], (20, 10)).collect()
    free = {(h, z) for h, z, _ in rows if h != 3}
    low, high = sorted({h for h, z in free if z <= 0.5})[:20], sorted({h for h, z in free if z >= 9.5})[:10]
    assert sorted((r["h"], r["v"], r["y"]) for r in got) == sorted([(h, 0, 0.0) for h in low] + [(h, 0, 1.0) for h in high])


def test_views_survive_packing(spark):
    texts = ["one two two", None, "", "x" * 50_000 + " " + "y z " * 3000]
    docs = spark.createDataFrame([(k, t, None, "s", "clash") for k, t in enumerate(texts)], "doc_id long, text string, lang string, source string, h string")
    feats = cotraining.featured(docs).orderBy("doc_id").collect()
    words, meta = cotraining.unpacked(*([bytes(r[c]) for r in feats] for c in ("cols", "counts", "meta")))
    for k, t in enumerate(texts):
        cols, counts = cotraining.text_features((t or "").split())
        values = np.log1p(counts.astype(float))
        at = slice(words[0][k - 1] if k else 0, words[0][k])
        assert words[1][at].tolist() == cols.tolist()
        assert np.allclose(words[2][at], values / (np.sqrt((values**2).sum()) or 1))
        assert meta[1][9 * k : 9 * k + 9].tolist() == cotraining.meta_features(None, "s", t or "", (t or "").split()).tolist()
    assert len({r["h"] for r in feats}) == 4


def test_archives_are_split_by_bytes(spark, tmp_path):
    rows = [(k, f"http://a/{k}", f"{k} " * (40 + 7 * k)) for k in range(300)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1)
    warc.write_archives(pages, f"{tmp_path}/w", file_bytes=20_000)
    sizes = [f.stat().st_size for f in (tmp_path / "w").rglob("*.txt")]
    longest = max(len(h) for _, _, h in rows) + 1000
    assert len(sizes) > 10 and max(sizes) < 20_000 + longest
    got = {r["page_id"]: r["payload_bytes"] for r in warc.read_archives(spark, f"{tmp_path}/w").collect()}
    assert got == {k: len(h) for k, _, h in rows}
    assert warc.round_trip(pages.limit(0)).count() == 0


def test_language_scores_survive_a_full_word_cache():
    import numpy as np

    from bipartia.llm import langid

    pieces = [langid.START, *"abcdefghij"]
    table = np.full((len(pieces) + 2, 2), 0.05)
    words = ["".join("abcdefghij"[int(d)] for d in f"{k:06d}") for k in range(150_000)]
    scorer = langid.Scorer(pieces, table)
    first = scorer.texts([" ".join(words[:75_000])])
    scorer.texts([" ".join(words[75_000:])])
    assert len(scorer.rows) <= 100_000
    assert np.allclose(scorer.texts([" ".join(words[:75_000])]), first)
