"""Operators against brute force, round trips and held-out accuracy."""

import random
import re
import zlib
from collections import Counter, defaultdict
from itertools import combinations
from pathlib import Path

import numpy as np
from refmonitor import _tokenizer_assets
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from refmonitor.llm import minhash, mixing, mixlm, packing, pieces, quality, queries, spans, tokenfile
from refmonitor.llm.components import components

BLANK = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def docs_of(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet").toPandas()


def components_by_hand(nodes, links):
    up = {n: n for n in nodes}

    def top(n):
        while up[n] != n:
            n = up[n]
        return n

    for a, b in links:
        x, y = sorted((top(a), top(b)))
        up[y] = x
    return {n: top(n) for n in nodes}


def test_quality_signals(spark, sf_dir):
    got = queries.op1_quality_rules(spark, sf_dir).toPandas().set_index("doc_id")
    for doc_id, text in docs_of(spark, sf_dir)[["doc_id", "text"]].itertuples(index=False):
        w = BLANK.findall(text)
        grams = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
        seen, marked = Counter(grams), set()
        for i, g in enumerate(grams):
            if seen[g] > 1:
                marked |= {i, i + 1, i + 2}
        lines = [x for x in text.split("\n") if BLANK.search(x)]
        r = got.loc[doc_id]
        assert (r.n_words, r.word_chars, r.n_repeat_words, r.n_dup_lines) == (len(w), sum(map(len, w)), len(marked), len(lines) - len(set(lines)))
        assert r.n_symbols == sum(c in "#*$%&|<>" for c in text)
        assert r.base_failed == (len(w) < 50 or 100 * len(marked) > 50 * len(w)) and not (r.base_failed and r.kept)


def _votes_by_hand(r):
    """The nine rules on a row's counted signals."""
    letters = r["word_chars"] - r["n_marks"] - r["n_digits"]
    n, chars = r["n_words"], r["word_chars"]
    rules = [
        (n >= 200, n < 50), (3 * n <= chars <= 10 * n, chars < 2 * n or chars > 16 * n or n == 0), (r["n_symbols"] * 100 <= n, r["n_symbols"] * 10 > n),
        (False, r["n_dup_lines"] * 100 > 30 * r["n_lines"]), (False, r["n_repeat_words"] * 100 > 20 * n), (r["n_ends"] * 30 >= n, r["n_ends"] * 100 < n),
        (letters * 100 >= 92 * chars, letters * 100 < 84 * chars), (False, r["n_digits"] * 5 > chars), (False, r["n_capitals"] * 2 > letters),
    ]
    return [-1 if bad else 1 if good else 0 for good, bad in rules]


def test_verdicts_equal_plain_expectation_maximisation(spark, sf_dir):
    """Votes row by row, and EM over rows instead of patterns: full posteriors, every vote and abstention counting."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    signals = [(r["doc_id"], r["signals"].asDict()) for r in quality.with_signals(docs).collect()]
    v = np.array([_votes_by_hand(s) for _, s in signals]) + 1
    n, k = v.shape
    start = np.array([[0.03, 0.4], [0.4, 0.4], [0.57, 0.2]])
    prior, rates = 0.85, np.stack([start] * k)
    for _ in range(50):
        like = np.log([prior, 1 - prior]) + sum(np.log(rates[j][v[:, j]]) for j in range(k))
        p = 1 / (1 + np.exp(like[:, 1] - like[:, 0]))
        for j in range(k):
            for vote in range(3):
                at = v[:, j] == vote
                rates[j][vote] = ((p[at].sum() + 5 * start[vote, 0]) / (p.sum() + 5), ((1 - p)[at].sum() + 5 * start[vote, 1]) / ((1 - p).sum() + 5))
        prior = (p.sum() + 1) / (n + 2)
    like = np.log([prior, 1 - prior]) + sum(np.log(rates[j][v[:, j]]) for j in range(k))
    p = 1 / (1 + np.exp(like[:, 1] - like[:, 0]))
    got = queries.op1_quality_rules(spark, sf_dir).toPandas().set_index("doc_id")
    for (doc_id, _), x in zip(signals, p, strict=True):
        assert abs(got.posterior[doc_id] - x) < 1e-6
        assert got.kept[doc_id] == (not got.base_failed[doc_id] and x >= 0.5)


def test_mostly_bad_rows_are_said_to_be_bad():
    rng = random.Random(4)
    patterns = Counter(tuple((-1 if rng.random() < 0.7 else 0) if i % 10 else (1 if rng.random() < 0.8 else 0) for _ in quality.RULES) for i in range(4000))
    assert abs(quality.fit_counts(list(patterns.items())).prior - 0.1) < 0.03


def test_label_model_separates():
    rng = random.Random(3)
    patterns = Counter()
    truth = defaultdict(Counter)
    for _ in range(5000):
        good = rng.random() < 0.8
        ballot = tuple(rng.choice((-1, -1, 0) if not good else (1, 1, 1, 0)) if rng.random() < 0.8 else 0 for _ in quality.RULES)
        patterns[ballot] += 1
        truth[ballot][good] += 1
    model = quality.fit_counts(list(patterns.items()))
    assert abs(model.prior - 0.8) < 0.05
    weights = model.weights()
    right = sum(truth[b][sum(w[v + 1] for v, w in zip(b, weights)) + 1.38 >= 0] for b in patterns)
    assert right > 4900


def test_labelled_documents(spark):
    """On labelled rows the verdict agrees with the quality label."""
    got = queries.op1_quality_rules(spark, "/root/testdata/sf0.01")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    n, right, lost = got.join(labels, "doc_id").where("not base_failed").agg(F.count(F.lit(1)), F.count_if(F.col("kept") == (F.col("quality") == 1)), F.count_if(~F.col("kept") & (F.col("quality") == 1))).first()
    assert right >= 0.95 * n and lost <= 0.02 * n


def test_rank_coding_round_trip():
    rng = np.random.default_rng(5)
    for n in (0, 1, 3, 4, 5, 1000):
        v = (rng.integers(0, 1 << 32, n, dtype=np.uint64) >> rng.integers(0, 32, n, dtype=np.uint64)).astype("<u4")
        assert (tokenfile.decode_ranks(*tokenfile.encode_ranks(v), n) == v).all()


def test_encoder_is_the_library():
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    enc, lib = tokenfile.TextEncoder(path, memo=500), Tokenizer.from_file(path)
    rng = random.Random(1)
    parts = [" ", "  ", "\n", " \n", "\n ", "\t", "a", "Bc", "'s", "n't", "42", "é", "!", "...", "_", "ß", "  \n\n ", "²", "日本", "x y", "<|endoftext|>", "«", "º", "’", "—"]
    texts = [None, "", *["".join(rng.choices(parts, k=rng.randint(0, 14))) for _ in range(3000)]]
    for at in range(0, len(texts), 500):
        ids, lengths = enc.column(pa.array(texts[at : at + 503], pa.string()).slice(3))
        ends = np.cumsum(lengths)
        for text, s, e in zip(texts[at : at + 503][3:], ends - lengths, ends):
            assert ids[s:e].tolist() == lib.encode(text or "", add_special_tokens=False).ids


def test_token_file(spark, sf_dir):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    got = queries.op2_token_file(spark, sf_dir).toPandas().sort_values("doc_id")
    start = 0
    for (doc_id, text), r in zip(docs_of(spark, sf_dir).sort_values("doc_id")[["doc_id", "text"]].itertuples(index=False), got.itertuples()):
        ids = [*lib.encode(text, add_special_tokens=False).ids, 2]
        assert (r.doc_id, r.start, r.n_tokens, r.ids_crc32) == (doc_id, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)


def test_piece_counts_are_the_library():
    from tokenizers import Tokenizer, models

    found = pieces.read_pieces(_tokenizer_assets.path("piece_bpe_32k.model"))
    low = min(s for _, s in found)
    vocab = [("<unk>", low), *found, *[(f"<0x{i:02X}>", low) for i in range(256)]]
    lib = Tokenizer(models.Unigram(vocab, 0, byte_fallback=True))
    counter = pieces.PieceCounter(found, memo=50)
    rng = random.Random(2)
    parts = [" ", "  ", "the", "Straße", "\n", "x", "tion", "日", "🙂", "▁", "ing", "\t", "é", ".,", "12"]
    for _ in range(1500):
        text = "".join(rng.choices(parts, k=rng.randint(1, 20)))
        assert counter.text(text) == len(lib.encode("▁" + text.replace(" ", "▁")).ids), text


def _spans_by_hand(rows, cut, every=False):
    """rows: (doc_id, text) in order of ids; cut gives a text's units. Texts after all runs of 2 units and 20 words are looked at."""
    first, found = {}, {}
    for doc_id, text in rows:
        parts = cut(text)
        words = [re.findall(r"[^\x20\x09-\x0D]+", p.translate(LOWER)) for p in parts]
        runs = set()
        n = len(parts)
        for s in range(n):
            for e in range(s + 2, n + 1):
                if sum(map(len, words[s:e])) >= 20:
                    runs.add((s, e))
                    if not every:
                        break
        for e in range(2, n + 1) if not every else ():
            for s in range(e - 2, -1, -1):
                if sum(map(len, words[s:e])) >= 20:
                    runs.add((s, e))
                    break
        keyed = [(s, e, tuple(w for part in words[s:e] for w in part)) for s, e in sorted(runs)]
        for s, e, key in keyed:
            first.setdefault(key, (doc_id, s))
        found[doc_id] = (parts, keyed)
    out = {}
    for doc_id, (parts, keyed) in found.items():
        gone = {k for s, e, key in keyed if first[key] < (doc_id, s) for k in range(s, e)}
        out[doc_id] = "".join(p for k, p in enumerate(parts) if k not in gone)
    return out


def test_spans(spark):
    d = "/root/testdata/sf0.01"
    got = queries.op4_sentence_spans(spark, d).toPandas().set_index("doc_id")
    docs = docs_of(spark, d).sort_values("doc_id")
    want = _spans_by_hand(docs[["doc_id", "text"]].itertuples(index=False), spans.units)
    for doc_id, text in docs[["doc_id", "text"]].itertuples(index=False):
        assert "".join(spans.units(text)) == text
        assert got.text[doc_id] == want[doc_id]


def test_spans_equal_every_run_of_short_sentences(spark):
    """Sentences of at most twelve words: units by a pattern of their own, and every run, not the shortest alone."""
    rng = random.Random(12)
    pool = [" ".join(f"w{rng.randint(0, 400)}" for _ in range(rng.randint(3, 12))) + rng.choice(".!?") for _ in range(60)]
    rows = []
    for i in range(80):
        text = "".join(rng.choice(pool) + rng.choice([" ", "  ", "\n", "\t"]) for _ in range(rng.randint(1, 14)))
        at = rng.randint(0, 50)
        rows.append((i, text + "".join(p + " " for p in pool[at : at + rng.randint(0, 5)]) + ("\n" if i % 3 else "tail")))
    cut = lambda text: re.findall(r"[^\x20\x09-\x0D][^.!?\n]*[.!?]*[\x20\x09-\x0D]*", text)
    got = {r["doc_id"]: r["text"] for r in spans.dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == _spans_by_hand(rows, cut, every=True)
    assert sum(got[i] != t for i, t in rows) > 30


def test_texts_under_one_id_are_documents_of_their_own(spark):
    repeated = " ".join(f"Line {i} of a passage that several documents share." for i in range(6))
    own = " ".join(f"Sentence {i} that nobody else has written at all." for i in range(6))
    rows = [(1, repeated), (2, repeated), (2, own), (2, own)]
    got = sorted(r["text"] for r in spans.dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == sorted([repeated, "", own, own])


def test_planted_passage_is_removed(spark):
    passage = " ".join(f"Sentence number {i} of a passage that many documents share word for word." for i in range(6))
    rows = [(i, f"Opening words {i} stand alone here. {passage} Closing words {i * 7} follow and end it.") for i in range(20)]
    got = {r["doc_id"]: r["text"] for r in spans.dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert passage in got[0]
    for i in range(1, 20):
        assert "passage" not in got[i] and f"Opening words {i}" in got[i] and f"Closing words {i * 7}" in got[i]


def test_targets_and_rounding(spark):
    rows = [(i, " ".join(["w"] * (1 + i * 37 % 400)), f"s{i % 5}" if i % 11 else None) for i in range(3000)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string"))
    again = mixing.mix(spark.createDataFrame(rows[::-1], "doc_id long, text string, source string"))
    a, b = got.toPandas().sort_values("doc_id"), again.toPandas().sort_values("doc_id")
    assert a.taken.tolist() == b.taken.tolist()
    sizes = Counter()
    for _, text, source in rows:
        sizes[source or "~"] += len(text.split())
    weights = {s: i % 3 + 1 for i, s in enumerate(sorted(sizes))}
    target, capped = {}, set()
    while True:
        left = sum(sizes.values()) - sum(3 * sizes[s] for s in capped)
        share = left / sum(weights[s] for s in sizes if s not in capped)
        over = {s for s in sizes if s not in capped and share * weights[s] > 3 * sizes[s]}
        if not over:
            break
        capped |= over
    for s in sizes:
        target[s] = 3 * sizes[s] if s in capped else share * weights[s]
    for s, g in a.groupby(a.source.fillna("~")):
        assert abs(g.target.iloc[0] - target[s]) < 1e-6 * target[s]
        assert abs(g.taken.sum() - target[s]) <= 400
        assert (g.taken <= 3 * g["size"]).all()


def test_leaves_draw_apart(spark):
    """Documents of one size in two sources: copies differ from leaf to leaf, and every document has its chance."""
    rows = [(i, "w w w w", "ab"[i % 2]) for i in range(4096)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string").cache()
    taken = np.zeros((12, 4096))
    for seed in range(12):
        got = mixing.mix(docs, seed=seed).toPandas().sort_values("doc_id")
        taken[seed] = got.copies.to_numpy()
    rate = got.rate.to_numpy()
    leaf = docs.select(F.pmod(F.xxhash64(F.lit(0), "doc_id", F.lit(4).cast("long")), F.lit(16)).alias("leaf")).toPandas().leaf.to_numpy()
    patterns = [tuple(taken[0][(leaf == k) & (np.arange(4096) % 2 == 0)][:90].tolist()) for k in range(16)]
    assert len(set(patterns)) == len(patterns)
    same = [np.mean(np.array(a) == np.array(b)) for a, b in combinations(patterns, 2)]
    part = rate[0] - np.floor(rate[0])
    chance = part**2 + (1 - part) ** 2  # of two independent documents of the source
    assert abs(np.mean(same) - chance) < 0.05
    # frequencies: 12 draws a document, 2,048 documents a source
    for source in (0, 1):
        up = taken[:, source::2] - np.floor(rate[source])
        part = rate[source] - np.floor(rate[source])
        assert abs(up.mean() - part) < 0.01
        assert abs(up.mean(axis=0).std() - np.sqrt(part * (1 - part) / 12)) < 0.02


def test_rows_alike_share_their_copies(spark):
    rows = [(7, "a b c", "s")] * 900 + [(i, "a b c d", "s" if i % 2 else "t") for i in range(300)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string")).toPandas()
    alike = got[(got.doc_id == 7) & (got["size"] == 3)]
    assert len(got) == 1200 and len(alike) == 900 and alike.copies.max() - alike.copies.min() <= 1
    assert all(abs(g.taken.sum() - g.target.iloc[0]) <= 8 for _, g in got.groupby("source"))


def test_rounding_is_unbiased(spark):
    rows = [(i, " ".join(["w"] * (5 + i % 7)), "a" if i % 3 else "b") for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").cache()
    total, n = Counter(), 12
    for seed in range(n):
        for r in mixing.mix(df, seed=seed).collect():
            total[r["source"]] += r["taken"]
    for r in mixing.mix(df).select("source", "target").distinct().collect():
        assert abs(total[r["source"]] / n - r["target"]) < 12


def test_near_duplicates(spark):
    d = "/root/testdata/sf0.01"
    got = queries.op6_minhash_dedup(spark, d).toPandas().set_index("doc_id")
    sets, where = {}, defaultdict(list)
    for doc_id, text in docs_of(spark, d)[["doc_id", "text"]].itertuples(index=False):
        w = BLANK.findall(text.translate(LOWER))
        sets[doc_id] = {tuple(w[i : i + 4]) for i in range(len(w) - 3)} or ({tuple(w)} if w else set())
        for s in sets[doc_id]:
            where[s].append(doc_id)
    both = Counter(p for ids in where.values() for p in combinations(ids, 2))
    links = [(a, b) for (a, b), n in both.items() if 100 * n >= 80 * (len(sets[a]) + len(sets[b]) - n)]
    want = components_by_hand(sets, links)
    assert links and got.component_id.to_dict() == want
    assert got.n_shingles.to_dict() == {k: len(v) for k, v in sets.items()}


def test_group_without_a_hub(spark):
    """Near copies that link only to their neighbours: a chain is one component though its ends are far apart."""
    words = [f"w{i}" for i in range(400)]
    rows = [(k, " ".join(words[4 * k : 4 * k + 200])) for k in range(20)]
    got = minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert {r["component_id"] for r in got} == {0}


def test_components_on_random_graphs(spark):
    rng = random.Random(4)
    edges = [(rng.randint(0, 300), rng.randint(0, 300)) for _ in range(220)] + [(1000, x) for x in range(1001, 1100)]
    got = {r["node"]: r["component"] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    nodes = {n for e in edges if e[0] != e[1] for n in e}
    assert got == components_by_hand(nodes, [e for e in edges if e[0] != e[1]])


def test_language_model(spark):
    d = "/root/testdata/sf0.01"
    got = queries.op7_context_mixing(spark, d).toPandas().set_index("doc_id")
    tokens = {i: [*BLANK.findall(t.translate(LOWER)), "\n"] for i, t in docs_of(spark, d)[["doc_id", "text"]].itertuples(index=False)}
    held = {i: zlib.crc32(str(i).encode()) % 5 == 1 for i in tokens}
    c = Counter(w for i, t in tokens.items() if not held[i] for w in t)
    n, v = sum(c.values()), len(c)
    for i, t in tokens.items():
        r = got.loc[i]
        base = sum(np.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in t)
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[i], len(t), sum(c[w] > 0 for w in t), n)
        assert abs(r.base_score - base) < 1e-6 * abs(base)
    # a model of bits: well under eight a byte, and well above the word model on texts it has not seen
    unseen = got[got.held_out]
    assert 1.0 < unseen.bits_per_byte.mean() < 2.5
    assert unseen.score.sum() > 0.9 * unseen.base_score.sum()
    assert got[~got.held_out].score.sum() > 0.9 * got[~got.held_out].base_score.sum()


def test_packer_takes_the_tightest_compatible_bin():
    rng = random.Random(6)
    packer = packing.Packer(100, 2)
    bins = []
    for _ in range(600):
        size, cluster, source = rng.randint(1, 60), rng.randint(0, 25), rng.choice("abc")
        fits = [(100 - b["fill"], i) for i, b in enumerate(bins) if 100 - b["fill"] >= size and cluster not in b["clusters"] and b["sources"][source] < 2]
        number, offset = packer.place(size, cluster, source)
        if fits:
            assert 100 - bins[number]["fill"] == min(fits)[0]
        else:
            assert number == len(bins)
            bins.append({"fill": 0, "clusters": set(), "sources": Counter()})
        assert offset == bins[number]["fill"]
        bins[number]["fill"] += size
        bins[number]["clusters"].add(cluster)
        bins[number]["sources"][source] += 1


def test_packing_query_equals_plain_best_fit(spark, sf_dir):
    """The whole query: pieces largest first, each to the tightest bin without its cluster and with room for its source."""
    got = queries.op9_bestfit_packing(spark, sf_dir).toPandas()
    docs = docs_of(spark, sf_dir)
    want, cluster_of = {}, dict(zip(got.doc_id, got.cluster))
    parts = []
    for doc_id, text, source in docs[["doc_id", "text", "source"]].itertuples(index=False):
        n = len(BLANK.findall(text)) + 1
        parts += [(min(packing.CAPACITY, n - at), cluster_of[doc_id], doc_id, at // packing.CAPACITY, source) for at in range(0, n, packing.CAPACITY)]
    texts = docs.set_index("doc_id").text.str.translate(LOWER)
    assert all((texts[a] == texts[b]) == (cluster_of[a] == cluster_of[b]) for a, b in combinations(list(cluster_of)[:60], 2))
    bins = []
    for size, cluster, doc_id, piece, source in sorted(parts, key=lambda x: (-x[0], x[1], x[2], x[3])):
        fits = [(packing.CAPACITY - b["fill"], k) for k, b in enumerate(bins) if packing.CAPACITY - b["fill"] >= size and cluster not in b["clusters"] and b["sources"][source] < packing.SOURCE_LIMIT and b["fill"] < packing.CAPACITY]
        if fits:
            k = min(fits)[1]
        else:
            k = len(bins)
            bins.append({"fill": 0, "clusters": set(), "sources": Counter()})
        want[doc_id, piece] = (k, bins[k]["fill"], size)
        bins[k]["fill"] += size
        bins[k]["clusters"].add(cluster)
        bins[k]["sources"][source] += 1
    assert {(r.doc_id, r.piece): (r.bin_id, r.offset, r.size) for r in got.itertuples()} == want
    assert all(r.bin_fill == bins[r.bin_id]["fill"] and r.start == r.piece * packing.CAPACITY for r in got.itertuples())


def test_piece_count_query_is_the_library(spark, sf_dir):
    from tokenizers import Tokenizer, models

    found = pieces.read_pieces(_tokenizer_assets.path("piece_bpe_32k.model"))
    low = min(s for _, s in found)
    lib = Tokenizer(models.Unigram([("<unk>", low), *found, *[(f"<0x{i:02X}>", low) for i in range(256)]], 0, byte_fallback=True))
    got = queries.op8_piece_counts(spark, sf_dir).toPandas().set_index("doc_id")
    for doc_id, text in docs_of(spark, sf_dir)[["doc_id", "text"]].itertuples(index=False):
        assert got.n_pieces[doc_id] == (len(lib.encode("▁" + text.replace(" ", "▁")).ids) if text else 0)
    with pytest.raises(ValueError, match="whole"):
        pieces.PieceCounter([("a", -1.5)])


def test_clashing_unit_digests_are_encoded_whole(monkeypatch):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    enc, lib = tokenfile.TextEncoder(path), Tokenizer.from_file(path)
    real = tokenfile._digests
    monkeypatch.setattr(tokenfile, "_digests", lambda *a: real(*a) & np.array([[7, np.uint64(2**64 - 1)]], np.uint64))
    ids, lengths = enc.column(pa.array(["one two three four", "five six seven"], pa.string()))
    assert ids.tolist() == [*lib.encode("one two three four").ids, *lib.encode("five six seven").ids] and lengths.sum() == len(ids)


def test_shards(spark, sf_dir):
    got = queries.op10_stratified_shards(spark, sf_dir).toPandas()
    docs = docs_of(spark, sf_dir).set_index("doc_id")
    assert len(got) == len(docs) and got.doc_id.is_unique
    sizes = got.groupby("shard").size()
    assert len(sizes) == 40 and sizes.max() - sizes.min() <= 1
    for _, g in got.groupby("shard"):
        assert sorted(g.slot) == list(range(len(g)))
    for r in got.itertuples():
        raw = docs.text[r.doc_id].encode()
        assert r.size == len(raw) + 16 and r.text_crc32 == zlib.crc32(raw)


def test_every_row_goes_where_its_fractional_rank_says(spark):
    """Ranks by definition: the seeded hash within a source, then the fractional rank over all rows."""
    from refmonitor.llm import sharding

    rows = [(i % 2900 if i % 5 else 1, f"t{i % 2900 if i % 5 else 1}", None if i % 7 == 0 and i % 5 else "hot" if i % 5 == 0 else f"s{i % 3}") for i in range(3000)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    hashed = df.select("doc_id", "source", F.octet_length("text").alias("n"), F.crc32(F.col("text").cast("binary")).alias("crc"), F.xxhash64(F.lit(17), "doc_id", F.crc32(F.col("text").cast("binary"))).alias("u")).collect()
    strata = defaultdict(list)
    for r in hashed:
        strata[r["source"]].append((r["u"] % 2**64, r["doc_id"], r["crc"]))
    placed = []
    for source, members in strata.items():
        for rank, (u, doc, crc) in enumerate(sorted(members)):
            placed.append(((rank + 0.5) / len(members), source is None, source or "", u if u < 2**63 else u - 2**64, doc, crc))
    want = Counter((doc, source or None, k * 4 // 3000) for k, (_, _, source, _, doc, _) in enumerate(sorted(placed)))
    got = Counter((r["doc_id"], r["stratum"], r["shard"]) for r in sharding.interleave(df, 4).collect())
    assert got == want


def test_shards_match_the_mixture(spark):
    from refmonitor.llm import sharding

    df = spark.range(30_000).select(F.col("id").alias("doc_id"), F.lit("x").alias("text"), F.when(F.col("id") % 3 == 0, "hot").otherwise(F.concat(F.lit("s"), (F.col("id") % 7).cast("string"))).alias("source"))
    got = sharding.interleave(df, 8).groupBy("shard", "stratum").count().toPandas()
    for _, g in got.groupby("stratum"):
        assert g["count"].max() - g["count"].min() <= 3


def test_no_python_in_native_operators():
    folder = Path(queries.__file__).parent
    for name in ("quality", "mixing", "sharding"):
        text = (folder / f"{name}.py").read_text()
        assert not re.search(r"pandas|mapInArrow|mapInPandas|\budf\b|\.rdd\b", text.replace("Python UDF", ""))


def _stretched(own, rest):
    return int(np.rint(np.clip(np.log((own + mixlm.DELTA) / (rest + mixlm.DELTA)), -8, 8) * mixlm.SCALE))


def test_bit_predictions_are_counts_along_the_word():
    """Predictions of the word so far, by definition: tokens that go on with the same bit against the others."""
    rng = random.Random(8)
    words = sorted({"".join(rng.choices("abcz", k=rng.randint(0, 9))).encode() for _ in range(300)}, key=lambda w: rng.random())
    n = np.array([[rng.randint(0, 3), rng.randint(0, 2)] for _ in words])
    x = mixlm.Block(pa.array(words, pa.binary()), n)
    ordered = [words[i] + b" " for i in x.order.tolist()]
    assert bytes(x.byte) == b"".join(ordered)
    mass = x.counts[:, 0]
    full, less = x.deep(mass, 0), x.deep(mass, 1)
    own = np.flatnonzero(mass)
    at = np.concatenate([np.arange(x.first[i], x.first[i] + x.size[i]) for i in own])
    assert (x.deep(mass, 1, own)[at] == less[at]).all()
    for at, (w, first) in enumerate(zip(ordered, x.first.tolist(), strict=True)):
        for place in range(len(w)):
            if place < mixlm.HEAD_BYTES:
                assert not full[first + place].any()
                continue
            for t in range(8):
                same = [i for i, o in enumerate(ordered) if len(o) > place and o[:place] == w[:place] and o[place] >> (8 - t) == w[place] >> (8 - t)]
                own = sum(int(mass[i]) for i in same if ordered[i][place] >> (7 - t) == w[place] >> (7 - t))
                rest = sum(int(mass[i]) for i in same) - own
                assert full[first + place, t] == _stretched(own, rest) and less[first + place, t] == _stretched(max(own - 1, 0), rest)


def test_contexts_over_blocks_are_those_of_the_corpus(spark):
    """Dealt into many blocks and counted in many splits, words get the predictions that one block gives them."""
    rng = random.Random(9)
    words = ["".join(rng.choices("abcd", k=rng.randint(1, 7))) for _ in range(400)]
    texts = [(i % 3, i % 2, i % 4 == 1, " ".join(rng.choices(words, k=40))) for i in range(60)]
    docs = spark.createDataFrame(texts, "split long, cls int, held_out boolean, text string")
    counts, held = Counter(), defaultdict(set)
    for split, cls, away, text in texts:
        for w in [*text.split(), ""]:
            counts[w.encode() + b" ", cls] += not away
            held[w.encode() + b" "].add(split)
    seen = []
    for blocks in (1, 7):
        asked = mixlm.gather(mixlm.count_words(docs, 2, blocks), 2, blocks)
        total, known = asked.agg(F.sum("tokens"), F.sum("known")).first()
        assert total == sum(counts.values()) and known == len({w for (w, _), c in counts.items() if c})
        got, splits = {}, {}
        for batch in mixlm._feed(asked).toArrow().to_batches():
            for x, told, (given, split, sizes) in mixlm._blocks(iter([batch]), 2):
                ends = np.cumsum(sizes)
                splits |= {w.as_py() + b" ": set(split[e - n : e].tolist()) for w, n, e in zip(given, sizes.tolist(), ends.tolist(), strict=True)}
                for side in (0, 1):
                    for k, s in mixlm._predictors(x, told, 2, side):
                        for i, (first, size) in enumerate(zip(x.first.tolist(), x.size.tolist(), strict=True)):
                            w = bytes(x.byte[first : first + size])
                            assert x.counts[i, k] == counts[w, k]
                            # without an own token, only what a class has is looked at
                            if not side or x.counts[i, k]:
                                got[w, k, side] = s[:, first : first + size].tobytes()
        assert splits == dict(held)
        seen.append(got)
    assert seen[0] == seen[1] and len(seen[0]) == 2 * len(held) + sum(c > 0 for c in counts.values())


def test_a_heavy_beginning_is_cut_without_losing_contexts(spark):
    """Words with a common beginning outweigh a block: it is cut into pieces of bounded size, which give the predictions of the whole."""
    rng = random.Random(12)
    words = sorted({"and" + "".join(rng.choices("abc", k=rng.randint(0, 6))) for _ in range(500)} | {"an", "b", "w" * 90, "w" * 91})
    docs = spark.createDataFrame([(i % 3, i % 2, i % 4 == 1, " ".join(rng.choices(words, k=60))) for i in range(60)], "split long, cls int, held_out boolean, text string")
    seen, most = [], 400
    for limit in (1 << 30, most):
        asked = mixlm.gather(mixlm.count_words(docs, 2, 1), 2, 1, limit)
        got, pieces = {}, []
        for batch in mixlm._feed(asked).toArrow().to_batches():
            for x, told, (given, _, sizes) in mixlm._blocks(iter([batch]), 2):
                pieces.append(int(x.size.sum() + sizes.sum()))
                for side in (0, 1):
                    for k, s in mixlm._predictors(x, told, 2, side):
                        for i, (first, size) in enumerate(zip(x.first.tolist(), x.size.tolist(), strict=True)):
                            if not side or x.counts[i, k]:
                                got[bytes(x.byte[first : first + size]), k, side] = s[:, first : first + size].tobytes()
        seen.append(got)
    assert seen[0] == seen[1] and len(pieces) > 5 and max(pieces) <= 2 * most


def test_rows_of_a_block_are_taken_by_slices():
    rows = pa.RecordBatch.from_arrays([pa.array([0] * 9), pa.array(range(9)), pa.array([b"w"] * 9, pa.binary()), pa.array([b"x" * n for n in (5, 5, 30, 1, 1, 1, 0, 9, 9)], pa.binary())], names=["block", "split", "words", "counts"])
    got = list(mixlm._sliced([rows, rows.slice(9)], 10))
    assert len(got) > 4 and [x for b in got for x in b.column(1).to_pylist()] == list(range(9))
    assert all(sum(map(len, b.column(3).to_pylist()[1:])) < 10 for b in got)


def test_splits_are_runs_of_rows_however_files_are_cut(spark, sf_dir):
    """The splits of a table, and so what a reader holds, do not grow with Spark's file partitions."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = docs.select(mixlm._split_column(docs, 30, 64).alias("split")).groupBy("split").count().collect()
    assert sum(r["count"] for r in rows) == docs.count() and len(rows) == -(-docs.count() // 30) and max(r["count"] for r in rows) <= 30


def test_what_followed_two_words_before(spark, monkeypatch):
    """Shares and gates of every pair, with all occurrences and without one, against plain counting; over several parts and flushes."""
    monkeypatch.setattr(mixlm, "PART_TOKENS", 100)
    monkeypatch.setattr(mixlm, "FLUSH_TOKENS", 50)
    rng = random.Random(10)
    texts = [" ".join(rng.choices("abc", k=rng.randint(0, 30))) for _ in range(40)]
    held = [i % 4 == 1 for i in range(40)]
    docs = spark.createDataFrame([(i % 3, h, t) for i, (t, h) in enumerate(zip(texts, held, strict=True))], "split long, held_out boolean, text string")
    counts, names, n_tokens = defaultdict(Counter), {}, 0
    bits = mixlm.context_bits(1000)
    for i, (t, h) in enumerate(zip(texts, held, strict=True)):
        raw = t.encode()
        token, context, _ = mixlm._tokens(mixlm.Words(np.frombuffer(raw, np.uint8), np.array([0, len(raw)])), 1)
        words = [None, None, *t.split(), "end"]
        for k, pair in enumerate(mixlm._pairs(context, token, bits).tolist()):
            before = tuple(words[k : k + 2])
            names[pair] = names.get(pair, (before, words[k + 2], set()))
            names[pair][2].add((i % 3, h))
            counts[before][words[k + 2]] += not h
    rows = mixlm.follow(docs, 1000).collect()
    found = {(r["split"], p): c for r in rows if r["pairs"] is not None for p, c in zip(mixlm._long(r["pairs"]).tolist(), np.frombuffer(r["gates"], "u1").reshape(-1, 4).tolist(), strict=True)}
    trials = hits = 0
    for pair, (before, word, asked) in names.items():
        total, own, kinds = sum(counts[before].values()), counts[before][word], sum(c > 0 for c in counts[before].values())
        for split, away in asked:
            if total > 1 or (away and total > 0):
                gate, share, gate_less, share_less = found[split, int(mixlm._code(np.array([pair], np.uint64))[0])]
                assert gate == mixlm._escape_gate(np.array([total]), np.array([kinds]))[0] and abs(mixlm._SHARES[share] - own / total) < 0.03
                if total > 1:
                    less = max(own - 1, 0)
                    assert gate_less == mixlm._escape_gate(np.array([total - 1]), np.array([kinds - (own == 1)]))[0]
                    assert abs(mixlm._SHARES[share_less] - less / (total - 1)) < 0.03
        if total > 1 and own:
            trials += own
            hits += own * (own > 1)
    assert sum(sum(r["trials"]) for r in rows if r["trials"]) == trials and sum(sum(r["hits"]) for r in rows if r["hits"]) == hits


def test_a_copy_is_predicted_and_a_single_text_is_not(spark):
    rng = random.Random(11)
    prose = ["".join(rng.choices("aeioustrnl", k=rng.randint(2, 8))) for _ in range(300)]
    rows = [(i, " ".join(rng.choices(prose, k=120))) for i in range(60)]
    rows += [(100 + i, rows[i][1]) for i in range(10)]
    got = {r["doc_id"]: r["bits_per_byte"] for r in mixlm.score(spark.createDataFrame(rows, "doc_id long, text string"), class_column=None).collect()}
    trained = [i for i in range(10) if zlib.crc32(str(i).encode()) % 5 != 1 and zlib.crc32(str(100 + i).encode()) % 5 != 1]
    single = [got[i] for i in range(10, 60)]
    assert trained and max(got[i] for i in trained) < 0.5 * min(single)


def test_passage_in_mid_sentence_is_found():
    """60 words without stop marks, at any offset in two longer sentences, by blanks or tabs."""
    rng = random.Random(9)
    found = 0
    for case in range(200):
        passage = [f"p{rng.randint(0, 10**6)}" for _ in range(60)]
        digests = []
        for _ in range(2):
            around = [[f"x{rng.randint(0, 10**6)}" for _ in range(rng.randint(1, 40))] for _ in range(2)]
            text = " \t"[case % 2].join([*around[0], *passage, *around[1]])
            u = spans.units(text)
            assert "".join(u) == text
            raw = text.encode()
            _, _, high, low = spans.Layout(np.frombuffer(raw, np.uint8), np.array([0, len(raw)])).runs()
            digests.append(set(zip(high.tolist(), low.tolist(), strict=True)))
        found += bool(digests[0] & digests[1])
    assert found == 200
