"""Near duplicates by MinHash bands, odd sketches and exact confirmation.

A document's set holds the hashes of its distinct k-word shingles (fewer words: the whole sequence is one shingle).
Equal sets are folded first, so copies cost nothing below. The representatives' MinHash values give band keys. The
minima of the set in BINS bins of one hash are MinHash samples too (for a set smaller than that, nearly the whole set);
they fold into an odd sketch, a parity bitmap whose XOR has a population count that tells how many samples differ. Only
pairs that share a band and whose sketches agree are confirmed, on their full sets.

Groups are never expanded into pairs. First every member of a band bucket is tried against the bucket's smallest
member. Rounds follow that only look at pairs of a bucket which are still in different components: each round tries the
best untried partners, until none is left or the last round tries all that remain. A pair whose link could change no
component is not tried. A bucket of more than TILE rows is dealt into tiles, and every pair of tiles is a task's group
of its own. Copies of one set meet their smallest id through SALTS parts of the group, so no key holds them all.

Defined cases: null, empty or blank text has no set and links with nothing; rows with a null id are returned alone;
rows that share an id and differ in their sets are compared each by its own set, and rows alike are links of one
document; very long texts are one row like any other; extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialize
from .components import components
from .wordarrays import BASE, mix64, power_table

SHINGLE, PERCENT = 4, 80
BANDS, ROWS = 32, 4
BINS = 2048
SKETCH_WORDS = 16  # of 64 bits
#: A pair is confirmed unless its sketches put it so many deviations below the threshold.
DEVIATIONS = 3.5
ROUNDS = 2
#: Rows of a bucket that are compared at once; larger buckets are dealt into tiles, compared pair by pair.
TILE = 1024
SALTS = 64

_U = np.uint64
_rng = np.random.Generator(np.random.PCG64(20240607))
_MULTIPLY = _rng.integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64) * _U(2) + _U(1)
_ADD = _rng.integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64)


def word_hashes(text: bytes) -> np.ndarray:
    """64-bit hashes of the words of UTF-8 bytes, A-Z lower-cased, whole text at once."""
    b = np.frombuffer(text, np.uint8)
    blank = (b == 32) | ((b >= 9) & (b <= 13))
    edge = np.flatnonzero(np.diff(np.concatenate(([True], blank, [True])).view(np.int8)))
    starts, ends = edge[::2], edge[1::2]
    if not len(starts):
        return np.zeros(0, np.uint64)
    sizes = ends - starts
    low = b + ((b >= 65) & (b <= 90)).astype(np.uint8) * np.uint8(32)
    letters = low[~blank].astype(np.uint64) + _U(1)
    first = np.concatenate(([0], np.cumsum(sizes)[:-1]))
    place = np.arange(len(letters)) - np.repeat(first, sizes)
    return mix64(np.add.reduceat(letters * power_table(int(sizes.max()))[place], first) + sizes.astype(np.uint64))


def shingle_set(words: np.ndarray, k: int = SHINGLE) -> np.ndarray:
    """Sorted distinct shingle hashes."""
    n = len(words)
    if n == 0:
        return words
    if n < k:
        h = _U(n)
        with np.errstate(over="ignore"):
            for w in words:
                h = h * BASE + w
        return mix64(np.array([h], np.uint64))
    h = np.full(n - k + 1, _U(k))
    for i in range(k):
        h = h * BASE + words[i : n - k + 1 + i]
    return np.unique(mix64(h))


def signature(values: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """MinHash values, one row for each set; values are the sets end to end."""
    out = np.empty((len(starts), BANDS * ROWS), np.uint64)
    for j in range(BANDS * ROWS):
        out[:, j] = np.minimum.reduceat(values * _MULTIPLY[j] + _ADD[j], starts)
    return out


def band_keys(sig: np.ndarray) -> np.ndarray:
    keys = np.zeros((len(sig), BANDS), np.uint64)
    for r in range(ROWS):
        keys = mix64(keys * BASE + mix64(sig[:, r::ROWS]))
    return keys * _U(BANDS) + np.arange(BANDS, dtype=np.uint64)


def odd_sketch(values: np.ndarray, owner: np.ndarray, sets: int) -> tuple[np.ndarray, np.ndarray]:
    """Parity bitmaps of the binned minima of each set, as 64-bit words, and the number of samples in each."""
    h = mix64(values + _U(0xA24BAED4963EE407))
    cell = owner * BINS + (h >> _U(53)).astype(np.int64)
    order = np.lexsort((h, cell))
    first = order[np.flatnonzero(np.diff(cell[order], prepend=-1))]
    bits = 64 * SKETCH_WORDS
    at = owner[first] * bits + (mix64(h[first]) % _U(bits)).astype(np.int64)
    odd = (np.bincount(at, minlength=sets * bits) & 1).astype(np.uint8).reshape(sets, bits)
    return np.packbits(odd, axis=1, bitorder="little").view("<u8"), np.bincount(owner[first], minlength=sets)


def most_odd_bits(n_a, n_b, s_a, s_b, similarity: float, exp=np.exp, sqrt=np.sqrt, largest=np.maximum):
    """The largest XOR count at which sets of n_a and n_b values with s_a and s_b samples may have the similarity.

    At the threshold the union has (n_a + n_b) / (1 + similarity) values, which fill some bins; that share of the bins
    agree, give or take the deviation of a sample without replacement; the samples left over differ, and the parity of
    that many throws into the bitmap has a known mean and deviation. Works on arrays and on columns alike.
    """
    n = 64.0 * SKETCH_WORDS
    union = (n_a + n_b) / (1 + similarity)
    filled = BINS * (1 - exp(-union / BINS))
    spread = 4 * similarity * (1 - similarity) * filled * (1 - filled / union) + 1
    differ = largest(s_a + s_b - 2 * similarity * filled, 0.0 * union) + DEVIATIONS * sqrt(spread)
    p = (1 - exp(-2 * differ / n)) / 2
    return n * p + DEVIATIONS * sqrt(largest(n * p * (1 - p) - differ * (1 - 2 * p) * (1 - 2 * p), 1 + 0.0 * p))


_SETS = "doc_id long, code long, n_shingles long, set_a long, set_b long, keys array<bigint>, sketch array<bigint>, n_samples long"


def describe(docs: DataFrame, k: int = SHINGLE) -> DataFrame:
    """doc_id, a hash of the text, n_shingles, a 128-bit digest of the set, band keys and odd sketch of every whole text."""

    def chunk(ids: list, codes: list, sets: list[np.ndarray]) -> pa.RecordBatch:
        sizes = np.array([len(s) for s in sets], np.int64)
        some = np.flatnonzero(sizes)
        a, b = np.zeros(len(sets), np.uint64), np.zeros(len(sets), np.uint64)
        samples = np.zeros(len(sets), np.int64)
        keys: list = [[]] * len(sets)
        sketch: list = [[]] * len(sets)
        if len(some):
            values = np.concatenate([sets[i] for i in some])
            starts = np.concatenate(([0], np.cumsum(sizes[some])[:-1]))
            a[some] = np.add.reduceat(mix64(values + _U(1)), starts)
            b[some] = np.add.reduceat(mix64(values ^ _U(0x5DEECE66D)), starts)
            for i, x in zip(some, band_keys(signature(values, starts)).view(np.int64), strict=True):
                keys[i] = x
            odd, samples[some] = odd_sketch(values, np.repeat(np.arange(len(some)), sizes[some]), len(some))
            for i, x in zip(some, odd.view(np.int64), strict=True):
                sketch[i] = x
        kind = pa.list_(pa.int64())
        columns = [pa.array(ids, pa.int64()), pa.array(codes, pa.int64()), pa.array(sizes), pa.array(a.view(np.int64)), pa.array(b.view(np.int64)), pa.array(keys, kind), pa.array(sketch, kind), pa.array(samples)]
        return pa.RecordBatch.from_arrays(columns, names=["doc_id", "code", "n_shingles", "set_a", "set_b", "keys", "sketch", "n_samples"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, codes, sets, held = [], [], [], 0
            for doc_id, code, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                s = shingle_set(word_hashes(text.as_buffer().to_pybytes() if text.is_valid else b""), k)
                ids.append(doc_id)
                codes.append(code)
                sets.append(s)
                held += len(s)
                if held > 200_000:
                    yield chunk(ids, codes, sets)
                    ids, codes, sets, held = [], [], [], 0
            if ids:
                yield chunk(ids, codes, sets)

    text = F.col("text").cast("string")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("code"), text.alias("text")).mapInArrow(run, _SETS)


def _full_sets(docs: DataFrame, wanted: DataFrame, k: int) -> DataFrame:
    """(node, shingles) of the wanted nodes; wanted: (rep, node, code), where code is the hash of a text that has the node's set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sets = [shingle_set(word_hashes(t.as_buffer().to_pybytes() if t.is_valid else b""), k).view(np.int64) for t in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(sets, pa.list_(pa.int64()))], names=["node", "shingles"])

    text = F.col("text").cast("string")
    thin = docs.select(F.col("doc_id").cast("long").alias("rep"), F.xxhash64(text).alias("code"), text.alias("text"))
    return thin.join(wanted, ["rep", "code"]).select("node", "text").mapInArrow(run, "node long, shingles array<bigint>").dropDuplicates(["node"])


def _odd_bits(a: Column, b: Column) -> Column:
    total = F.lit(0)
    for i in range(SKETCH_WORDS):
        total = total + F.bit_count(F.get(a, F.lit(i)).bitwiseXOR(F.get(b, F.lit(i))))
    return total


def _confirm(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Exact test on full sets: (a, b, linked)."""
    left = sets.select(F.col("node").alias("a"), F.col("shingles").alias("x"))
    right = sets.select(F.col("node").alias("b"), F.col("shingles").alias("y"))
    both = pairs.join(left, "a").join(right, "b").withColumn("shared", F.size(F.array_intersect("x", "y")).cast("long"))
    return both.select("a", "b", (100 * F.col("shared") >= percent * (F.size("x") + F.size("y") - F.col("shared"))).alias("linked"))


def _bucket_pairs(rows: DataFrame, every: bool, similarity: float) -> DataFrame:
    """rows: (key, tiles, node, component, n_shingles, n_samples, sketch, keys), of buckets with two components or more -> pairs (a, b) worth a test.

    A bucket is dealt into as many tiles as it needs, and pairs of tiles are groups. Groups lie end to end in sorted
    partitions and are read as they stream past. A row meets its own tile and the next one and names its most similar
    partner of another component there, so a bucket of n rows names 3 n pairs at most; with every, it meets all tiles and
    names all partners that could be linked, each pair in the first of the bands that it shares.
    """

    def solve(side: np.ndarray, ids: np.ndarray, comp: np.ndarray, size: np.ndarray, samples: np.ndarray, sketch: np.ndarray, keys: np.ndarray, key: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        order = np.argsort(comp, kind="stable")
        ids, comp, size, samples, sketch = ids[order], comp[order], size[order].astype(np.float64), samples[order].astype(np.float64), sketch[order]
        side, keys, band = side[order], keys[order], int(_U(key % (1 << 64)) % _U(BANDS))
        two = bool((side == 0).any() and (side == 1).any())
        # how far below the bound the XOR count of the best partner is
        least, partner = np.zeros(len(ids)), np.zeros(len(ids), np.int64)
        for i in range(0, len(ids), TILE):
            for j in range(i, len(ids), TILE):
                a, b = slice(i, i + TILE), slice(j, j + TILE)
                if comp[a][0] == comp[b][-1]:
                    continue
                over = np.zeros((len(ids[a]), len(ids[b])))
                for w in range(SKETCH_WORDS):
                    over += np.bitwise_count(sketch[a, None, w] ^ sketch[None, b, w])
                over -= most_odd_bits(size[a, None], size[None, b], samples[a, None], samples[None, b], similarity)
                over[comp[a][:, None] == comp[b][None, :]] = 1
                if two:
                    over[side[a][:, None] == side[b][None, :]] = 1
                if every:
                    if i == j:
                        over[np.tril_indices(len(over))] = 1
                    x, y = np.nonzero(over <= 0)
                    new = (keys[a][x] == keys[b][y]).argmax(axis=1) == band
                    x, y = x[new], y[new]
                    if len(x):
                        yield ids[a][x], ids[b][y]
                    continue
                for mine, theirs, axis in ((a, b, 1), (b, a, 0)):
                    best = over.min(axis=axis)
                    better = np.flatnonzero(best < least[mine]) + mine.start
                    least[better] = best[better - mine.start]
                    partner[better] = over.argmin(axis=axis)[better - mine.start] + theirs.start
        if not every and (some := np.flatnonzero(least < 0)).size:
            # in another band that the two share first, the row has named this partner or a better one
            new = (keys[some] == keys[partner[some]]).argmax(axis=1) == band
            if new.any():
                yield ids[some[new]], ids[partner[some[new]]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        current = None

        def flush() -> Iterator[pa.RecordBatch]:
            if held:
                key, *columns = (np.concatenate(x) for x in zip(*held, strict=True))
                for a, b in solve(*columns, int(key[0])):
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])

        for batch in batches:
            key, low, high, *flat = (batch.column(i).to_numpy() for i in range(8))
            sketch = batch.column(8).flatten().to_numpy().view(np.uint64).reshape(-1, SKETCH_WORDS)
            keys = batch.column(9).flatten().to_numpy().reshape(-1, BANDS)
            cuts = np.concatenate(([0], np.flatnonzero((np.diff(key) != 0) | (np.diff(low) != 0) | (np.diff(high) != 0)) + 1, [len(key)])) if len(key) else [0]
            for s, e in zip(cuts[:-1], cuts[1:], strict=True):
                group = (key[s], low[s], high[s])
                if held and current != group:
                    yield from flush()
                    held = []
                current = group
                held.append((key[s:e], *[x[s:e] for x in flat], sketch[s:e], keys[s:e]))
        yield from flush()

    tile = F.pmod(F.xxhash64("node"), F.col("tiles"))
    around = F.array_distinct(F.array(*[F.pmod(F.col("tile") + step, F.col("tiles")) for step in (-1, 0, 1)]))
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.col("tiles") - 1) if every else around)
    dealt = rows.withColumn("tile", tile).withColumn("other", other)
    # side 0: the lower tile of a pair; a tile with itself is one side
    side = F.when(F.col("tile") <= F.col("other"), F.lit(0)).otherwise(F.lit(1)).cast("long")
    groups = dealt.select("key", F.least("tile", "other").alias("low"), F.greatest("tile", "other").alias("high"), side.alias("side"), "node", "component", "n_shingles", "n_samples", "sketch", "keys")
    return groups.repartition("key", "low", "high").sortWithinPartitions("key", "low", "high", "node").mapInArrow(run, "a long, b long").distinct()


def near_duplicates(docs: DataFrame, k: int = SHINGLE, percent: int = PERCENT) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id (smallest id reachable by links), kept."""
    described = materialize(describe(docs, k), "minhash")
    filled = described.where("n_shingles > 0 and doc_id is not null")
    # equal sets fold into the smallest id; the digest is 128 bits and the size. A part of a group per salt meets its fold
    whole = ["set_a", "set_b", "n_shingles"]
    thin = filled.select("doc_id", "code", *whole, F.pmod(F.xxhash64("doc_id"), F.lit(SALTS)).alias("salt"))
    parts = thin.groupBy(*whole, "salt").agg(F.min(F.struct("doc_id", "code")).alias("first"))
    folds = parts.groupBy(*whole).agg(F.min("first").alias("first"), F.collect_list("salt").alias("salts"))
    folds = folds.select(*whole, F.col("first.doc_id").alias("rep"), F.col("first.code").alias("code"), "salts")
    # sets that share their smallest id: one goes under the id, the others under a negative number of their own
    under = folds.groupBy("rep").agg(F.min(F.struct(*whole)).alias("own"))
    stray = -F.pmod(F.xxhash64(*whole), F.lit(1 << 61)) - F.lit(1 << 61)
    folds = folds.join(under, "rep").withColumn("node", F.when(F.struct(*whole) == F.col("own"), F.col("rep")).otherwise(stray)).drop("own")
    folds = materialize(folds, "minhash-folds")
    reps = filled.join(folds.select(F.col("rep").alias("doc_id"), "code", "node"), ["doc_id", "code"]).dropDuplicates(["node"])

    banded = reps.select("node", F.explode("keys").alias("key"))
    shared = banded.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.min("node").alias("pivot")).where("n > 1").select("key", "pivot")
    bucket = materialize(banded.join(shared, "key"), "minhash-buckets")
    involved = bucket.select("node").distinct()
    sketches = materialize(reps.select("node", "n_shingles", "n_samples", "sketch", "keys").join(involved, "node", "left_semi"), "minhash-sketches")

    stars = bucket.where("node <> pivot").select(F.col("pivot").alias("a"), F.col("node").alias("b")).distinct()
    left, right = (sketches.select(F.col("node").alias(x), F.struct("n_shingles", "n_samples", "sketch").alias(f"_{x}")) for x in ("a", "b"))
    n_a, n_b, s_a, s_b = (F.col(f"_{x}.{c}").cast("double") for c in ("n_shingles", "n_samples") for x in ("a", "b"))
    bound = most_odd_bits(n_a, n_b, s_a, s_b, percent / 100, F.exp, F.sqrt, F.greatest)
    likely = stars.join(left, "a").join(right, "b").where(_odd_bits(F.col("_a.sketch"), F.col("_b.sketch")) <= bound).select("a", "b")
    sets = materialize(_full_sets(docs, folds.select("rep", "code", "node").join(involved, "node", "left_semi"), k), "minhash-sets")
    tried = materialize(_confirm(likely, sets, percent), "minhash-tried")

    for step in range(ROUNDS):
        comp = components(tried.where("linked").select("a", "b"))
        placed = bucket.select("key", "node").join(comp, "node", "left").withColumn("component", F.coalesce("component", "node"))
        mixed = placed.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.ceil(F.count(F.lit(1)) / TILE).cast("long").alias("tiles")).where("lo < hi").select("key", "tiles")
        open_rows = materialize(placed.join(mixed, "key").join(sketches, "node"), "minhash-open")
        last = step == ROUNDS - 1
        for every in (False, True):
            if every or not last:
                named = _bucket_pairs(open_rows, every, percent / 100)
                fresh = materialize(_confirm(named.join(tried.select("a", "b"), ["a", "b"], "left_anti"), sets, percent), "minhash-tried")
                found = not fresh.isEmpty()
                if found:
                    tried = tried.unionByName(fresh)
                    break
        # all that could be linked has been tried: what is left is to gather the links
        if every:
            if found:
                comp = components(tried.where("linked").select("a", "b"))
            break

    # a component is called by the smallest id in it, which a stray set may have under its number
    named = comp.join(folds.select("node", "rep"), "node")
    named = named.join(named.groupBy("component").agg(F.min("rep").alias("component_id")), "component").select("node", "component_id")
    called = folds.join(named, "node", "left").select(*whole, F.coalesce("component_id", "rep").alias("component_id"), F.explode("salts").alias("salt"))
    final = thin.select("doc_id", *whole, "salt").join(called, [*whole, "salt"]).select("doc_id", "n_shingles", "component_id")
    rest = described.where("n_shingles = 0 or doc_id is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return final.unionByName(rest).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def keep_first(docs: DataFrame, k: int = 5, percent: int = PERCENT) -> DataFrame:
    """The documents without those that have a smaller id in their component, under their own columns."""
    gone = near_duplicates(docs, k, percent).where("not kept").select(F.col("doc_id").alias("_gone")).distinct()
    boxed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("doc_id").cast("long").alias("_key"))
    return boxed.join(gone, F.col("_key") == F.col("_gone"), "left_anti").select("row.*")
