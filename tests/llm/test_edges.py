"""Nulls, empty and long texts, ties, repeated rows, empty tables and clashing extra columns, for every operator."""

import itertools
import re
from pathlib import Path

from refmonitor import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from refmonitor.llm import minhash, mixing, mixlm, packing, pieces, quality, sharding, spans, tokenfile, vectors

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, row string, signals int, _s int, fold string, tag int, _key int, kept int, key long"
LONG = " ".join(f"word{i % 977} and{i}." for i in range(30_000))
PROSE = "The quiet river runs past the old mill. Children play near the water every day. Nobody knows who built the stone bridge. It has stood here for three hundred years. People still cross it on their way to the market in town each week."


def _rows():
    texts = [(1, None), (2, ""), (3, " \n\t "), (4, PROSE), (5, PROSE), (5, PROSE), (None, PROSE), (None, None), (6, LONG), (7, "one two"), (8, "A b C d e"), (9, "a B c D e"), (10, "日本 語 <|endoftext|>  x \n y"), (11, "\n".join([PROSE] * 3))]
    out = []
    for i, (doc, text) in enumerate(texts):
        out.append((doc, text, None if i % 3 == 0 else "en", None if i % 4 == 0 else f"s{i % 2}", None if text is None else len(text), 7, "r", 1, 2, "f", 3, 4, 5, 6))
    return out


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(_rows(), SCHEMA)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


BPE = _tokenizer_assets.path("byte_bpe_50k.json")
PIECES = _tokenizer_assets.path("piece_bpe_32k.model")
OPERATORS = {
    "quality": lambda df: quality.judge(quality.with_signals(df.select("doc_id", "text")), quality.fit(quality.with_signals(df.select("text")))),
    "tokens": lambda df: tokenfile.round_trip(df, BPE),
    "spans": spans.dedup,
    "mixing": mixing.mix,
    "minhash": minhash.near_duplicates,
    "language model": mixlm.score,
    "pieces": lambda df: pieces.count_pieces(df, PIECES),
    "sharding": lambda df: sharding.interleave(df, 4),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_every_row_has_a_result(name, odd, none):
    got = OPERATORS[name](odd).collect()
    assert len(got) == len(_rows()), name
    assert sorted(str(r["doc_id"]) for r in got) == sorted(str(r[0]) for r in _rows())
    assert OPERATORS[name](none).count() == 0


def test_results_of_odd_rows(odd):
    near = {r["doc_id"]: r for r in minhash.near_duplicates(odd).collect() if r["doc_id"] is not None}
    assert near[1]["n_shingles"] == near[2]["n_shingles"] == near[3]["n_shingles"] == 0 and near[1]["kept"]
    assert near[5]["component_id"] == 4 and not near[5]["kept"] and near[9]["component_id"] == 8 and near[7]["n_shingles"] == 1
    tokens = {r["doc_id"]: r["n_tokens"] for r in tokenfile.round_trip(odd, BPE).collect()}
    assert tokens[1] == tokens[2] == 1
    cut = {r["doc_id"]: r for r in spans.dedup(odd).collect() if r["doc_id"] is not None}
    assert cut[4]["text"] == PROSE and cut[5]["text"] == "" and cut[1]["text"] is None and cut[11]["removed_units"] == cut[11]["n_units"]
    judged = {r["doc_id"]: r["kept"] for r in OPERATORS["quality"](odd).collect()}
    assert not judged[1] and not judged[2] and not judged[3]


def test_stages_carry_all_columns(spark, odd, none):
    for _, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, odd, "").columns == odd.columns
        assert stage(spark, odd, "").count() <= len(_rows()) * 3
        assert stage(spark, none, "").count() == 0
    assert corpus_pipeline.STAGES[-1][1](spark, odd, "").count() >= len(_rows())
    assert corpus_pipeline.STAGES[-1][1](spark, none, "").count() == 0


def test_packing_keeps_every_token(odd):
    rows = packing.pack(odd, capacity=256).toPandas()
    want = sum((len(r[1].split()) if r[1] else 0) + 1 for r in _rows())
    assert rows["size"].sum() == want
    assert rows.groupby("bin_id")["size"].sum().max() <= 256
    assert (rows.groupby(["bin_id", "cluster"]).size() == 1).all()
    assert rows.groupby(["bin_id", rows["source"].fillna("")]).size().max() <= packing.SOURCE_LIMIT


def test_vectors_edges(spark):
    inf, nan = float("inf"), float("nan")
    rows = [(1, [1.0, 0.0], 1), (2, [1.0, 0.0], 1), (2, [1.0, 0.0], 1), (3, [2.0, 0.01], 1), (4, None, 1), (5, [], 1), (6, [0.0, 0.0], 1), (7, [1.0, None], 1), (8, [inf, 1.0], 1), (9, [nan, 1.0], 1), (10, [1.0, 0.0], None), (11, [1.0, 0.0, 0.0], 1), (12, [1.0, 0.0], 2), (None, [1.0, 0.0], 1), (13, [1e300, 1e298], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").withColumn("rep", F.lit(1)).withColumn("n", F.lit(1))
    got = {r["vec_id"]: r for r in vectors.near_vectors(df).collect()}
    assert len(vectors.near_vectors(df).collect()) == len(rows)
    assert got[1]["n_links"] == 4 and got[3]["component_id"] == 1 and not got[3]["kept"] and got[13]["component_id"] == 1
    for alone in (4, 5, 6, 7, 8, 9, 10, 11, 12):
        assert got[alone]["n_links"] == 0 and got[alone]["component_id"] == alone and got[alone]["kept"]
    assert vectors.near_vectors(df.limit(0)).count() == 0


def _names(folder):
    """Every column name that an operator's source spells out."""
    found = set()
    for p in folder.glob("*.py"):
        found |= set(re.findall(r"[\"']([A-Za-z_][A-Za-z0-9_]*)[\"']", p.read_text()))
    return sorted(x for x in found if not x.startswith("__"))


def test_any_extra_column_name(spark):
    """Stages carry extra columns under every name that the operators use inside, in any case."""
    folder = Path(minhash.__file__).parent
    own = ["doc_id", "text", "lang", "source", "n_chars"]
    names = [n for n in _names(folder) if n.lower() not in own]
    seen, extra = set(), []
    for n in names:
        if n.lower() not in seen:
            seen.add(n.lower())
            extra.append(n)
    assert {"removed_units", "_gone", "row", "signals", "_key"} <= set(extra)
    rows = [(i, f"{PROSE} Row {i} ends with words of its own, one after the other.", "en", f"s{i % 2}", 300, *[i] * len(extra)) for i in range(6)]
    schema = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"`{n}` int" for n in extra)
    docs = spark.createDataFrame(rows, schema)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, "")
        assert out.columns == docs.columns, name
        assert all(set(r[5:]) == {r["doc_id"]} for r in out.collect()), name
    assert corpus_pipeline.STAGES[-1][1](spark, docs, "").count() == 6


def test_rows_under_one_id_keep_their_own_links(spark):
    """Two texts under one id: each is compared by its own words."""
    other = " ".join(f"other{i} word{i * 3}" for i in range(60))
    rows = [(1, PROSE), (2, other), (2, PROSE), (3, other), (4, PROSE + " tail"), (2, PROSE)]
    got = sorted(tuple(r) for r in minhash.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).select("doc_id", "component_id", "kept").collect())
    assert got == [(1, 1, True), (2, 1, False), (2, 1, False), (2, 2, True), (3, 2, False), (4, 1, False)]


def test_large_buckets_are_dealt_into_tiles(spark, monkeypatch):
    """Tiles of three rows give the groups that one tile gives."""
    import random

    rng = random.Random(5)
    base = [f"w{rng.randint(0, 900)}" for _ in range(120)]
    rows = []
    for i in range(60):
        words = list(base)
        for _ in range(i % 9):
            words[rng.randint(0, 119)] = f"x{i}"
        rows.append((i, " ".join(words)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = []
    for tile in (1024, 3):
        monkeypatch.setattr(minhash, "TILE", tile)
        found.append(sorted(tuple(r) for r in minhash.near_duplicates(docs).select("doc_id", "component_id").collect()))
    assert found[0] == found[1] and len({c for _, c in found[0]}) > 1


def _pipeline_by_hand(rows):
    """quality (given), near duplicates by all pairs, spans by all runs: doc_id -> text after three stages."""
    words = {i: t.lower().split() for i, t in rows}
    sets = {i: {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for i, w in words.items()}
    group = {i: i for i in sets}

    def top(i):
        while group[i] != i:
            i = group[i]
        return i

    for a, b in itertools.combinations(sorted(sets), 2):
        both = len(sets[a] & sets[b])
        if 100 * both >= 80 * (len(sets[a]) + len(sets[b]) - both):
            x, y = sorted((top(a), top(b)))
            group[y] = x
    left = [(i, t) for i, t in rows if top(i) == i]
    first, out = {}, {}
    for again in (False, True):
        for i, t in left:
            parts = re.findall(r"[^.!?]+[.!?]+\s*", t)
            gone = set()
            for s in range(len(parts)):
                for e in range(s + 2, len(parts) + 1):
                    key = tuple(" ".join(parts[s:e]).lower().split())
                    if len(key) >= 20:
                        if not again:
                            first.setdefault(key, (i, s))
                        elif first[key] < (i, s):
                            gone |= set(range(s, e))
            out[i] = "".join(p for k, p in enumerate(parts) if k not in gone)
    return {i: t for i, t in out.items() if t.strip()}


def test_pipeline_against_plain_python(spark, tmp_path):
    """Planted copies, a repeated passage and junk: what three stages keep, what the mix takes, and that packing holds it all."""
    import random

    rng = random.Random(3)
    name = lambda: "".join(rng.choices("aeiourstlnm", k=rng.randint(3, 8)))
    prose = lambda n: " ".join(" ".join(name() for _ in range(rng.randint(6, 11))).capitalize() + "." for _ in range(n))
    passage = prose(9)
    rows = [(i, prose(14)) for i in range(40)]
    rows += [(100 + i, rows[i][1]) for i in range(6)]  # exact copies
    rows += [(200 + i, rows[i + 10][1].rsplit(" ", 2)[0] + " end.") for i in range(6)]  # near copies
    rows += [(300 + i, f"{prose(8)} {passage} {prose(8)}") for i in range(5)]
    junk = [(400 + i, "$$ ## %% " * 60) for i in range(5)] + [(500 + i, "too short.") for i in range(3)]
    frame = spark.createDataFrame([(i, t, "en", f"s{i % 3}", len(t)) for i, t in rows + junk], "doc_id long, text string, lang string, source string, n_chars long")
    frame.write.parquet(f"{tmp_path}/documents.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    good = stages["quality rules"](spark, docs, "")
    assert sorted(r["doc_id"] for r in good.collect()) == sorted(i for i, _ in rows)
    want = _pipeline_by_hand(sorted(rows))
    cut = stages["substring duplicates"](spark, stages["near duplicates"](spark, good, ""), "")
    assert {r["doc_id"]: r["text"].strip() for r in cut.collect()} == {i: t.strip() for i, t in want.items()}
    assert all(r["n_chars"] == len(r["text"]) for r in cut.collect())
    packed = corpus_pipeline.run(spark, str(tmp_path)).toPandas()
    sizes = {i: len(t.split()) + 1 for i, t in want.items()}
    copies = packed.groupby("doc_id")["size"].sum()
    # each document is there as often as the mix takes it, whole
    assert all(copies[i] % sizes[i] == 0 and copies[i] // sizes[i] <= 3 for i in copies.index) and set(copies.index) <= set(sizes)
    assert packed.groupby("bin_id")["size"].sum().max() <= packing.CAPACITY and (packed.groupby(["bin_id", "cluster"]).size() == 1).all()
    total = sum(s - 1 for s in sizes.values())
    assert abs((copies.sum() - (copies / copies.index.map(sizes)).sum()) - total) <= 0.06 * total
