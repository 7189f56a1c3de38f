"""Embedding near-dedup by product quantisation: inverted lists, residual codes, table-lookup distances, exact rerank.

Vectors are compared only within a label, by cosine. Copies of a vector are folded first. A bounded sample
(SAMPLE rows) fits the coarse centres and the residual codebooks; every row is indexed. Both filters are lossless, so
recall does not hang on the fit:

* probes: a partner within distance d of a query sits in another list only if the query is within d of the plane that
  halves the two centres, so exactly the lists that pass this test are probed;
* codes: a partner's decoded vector is at most d plus its own stored coding error from the query, so the table-lookup
  distance is compared with that.

What passes is confirmed by cosine in double precision. Lists are cut into tiles of bounded size on both sides, so a
list with a third of all rows is many tasks. A tile reports link counts and the edges of a spanning star per group of
linked rows, never its pairs.

Defined cases: a vector that is null, empty, zero or has null or non-finite components, and a row without label, links
with nothing and is its own component; vectors of different lengths are not compared; null ids are dropped from links;
rows that share an id are vectors of their own under one id; long vectors make the sample smaller (SAMPLE_COMPONENTS);
an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize
from .components import components

COSINE, SAMPLE, ROWS_PER_LIST, LISTS_MAX, SUBSPACES, CODES, TILE = 0.93, 20_000, 2_000, 256, 8, 256, 2_048
#: The sample holds at most so many components, whatever the vectors' length.
SAMPLE_COMPONENTS, SALTS = 1 << 23, 64


def _nearest(x: np.ndarray, centres: np.ndarray) -> np.ndarray:
    out = np.empty(len(x), np.int64)
    for lo in range(0, len(x), 4096):
        out[lo : lo + 4096] = (np.einsum("ij,ij->i", centres, centres) - 2 * x[lo : lo + 4096] @ centres.T).argmin(axis=1)
    return out


def _centres(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """k-means with a fixed seed; empty clusters keep their centre."""
    rng = np.random.default_rng(11)
    found = x[np.sort(rng.choice(len(x), min(k, len(x)), replace=False))].copy()
    for _ in range(rounds):
        at = _nearest(x, found)
        size = np.bincount(at, minlength=len(found))
        total = np.zeros_like(found)
        np.add.at(total, at, x)
        found[size > 0] = total[size > 0] / size[size > 0, None]
    return found


class Index:
    """Coarse centres and residual codebooks for unit vectors of one length."""

    def __init__(self, sample: np.ndarray, lists: int) -> None:
        self.coarse = _centres(sample, lists)
        residual = sample - self.coarse[_nearest(sample, self.coarse)]
        self.cuts = np.linspace(0, sample.shape[1], min(SUBSPACES, sample.shape[1]) + 1).astype(int)
        self.books = [_centres(residual[:, a:b], CODES) for a, b in zip(self.cuts[:-1], self.cuts[1:], strict=True)]
        square = np.einsum("ij,ij->i", self.coarse, self.coarse)
        self.gap = np.sqrt(np.maximum(square[:, None] + square - 2 * self.coarse @ self.coarse.T, 0))

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """List, codes and coding error of unit vectors."""
        at = _nearest(x, self.coarse)
        residual = x - self.coarse[at]
        codes = np.stack([_nearest(residual[:, a:b], book) for a, b, book in zip(self.cuts[:-1], self.cuts[1:], self.books, strict=True)], axis=1)
        rest = residual - np.concatenate([book[codes[:, s]] for s, book in enumerate(self.books)], axis=1)
        return at, codes.astype(np.uint8), np.sqrt(np.einsum("ij,ij->i", rest, rest))

    def probes(self, x: np.ndarray, at: np.ndarray, reach: float) -> list[np.ndarray]:
        """The lists that can hold a vector within reach."""
        far = np.einsum("ij,ij->i", self.coarse, self.coarse) - 2 * x @ self.coarse.T  # squared, less |x|^2
        over = (far - far[np.arange(len(x)), at][:, None]) / 2
        return [np.flatnonzero(o <= reach * self.gap[a] + 1e-7) for o, a in zip(over, at, strict=True)]

    def lookup(self, x: np.ndarray, which: int, codes: np.ndarray) -> np.ndarray:
        """Squared distances of queries to the decoded members of a list, by table lookup."""
        residual, out = x - self.coarse[which], np.zeros((len(x), len(codes)))
        for s, book in enumerate(self.books):
            part = residual[:, self.cuts[s] : self.cuts[s + 1]]
            table = np.einsum("ij,ij->i", part, part)[:, None] - 2 * part @ book.T + np.einsum("ij,ij->i", book, book)
            out += table[:, codes[:, s]]
        return out


def match_tile(index: Index, which: int, queries: pd.DataFrame, members: pd.DataFrame, cosine: float) -> pd.DataFrame:
    """Links of a tile: (rep, links, node) for every query with a partner, and (rep, 0, node) for every partner."""
    a, b = np.stack(queries["v"].to_numpy()), np.stack(members["v"].to_numpy())
    a_id, b_id = queries["rep"].to_numpy(), members["rep"].to_numpy()
    codes = np.stack([np.frombuffer(c, np.uint8) for c in members["codes"]])
    reach = math.sqrt(2 - 2 * cosine) + members["error"].to_numpy() + 1e-6
    x, y = np.nonzero(index.lookup(a, which, codes) <= reach * reach)
    linked = np.zeros((len(a), len(b)), bool)
    for lo in range(0, len(x), 1 << 18):
        i, j = x[lo : lo + (1 << 18)], y[lo : lo + (1 << 18)]
        linked[i, j] = (np.einsum("ij,ij->i", a[i], b[j]) >= cosine) & (a_id[i] != b_id[j])
    links = linked @ members["n"].to_numpy().astype(np.float64)
    rows, columns = np.flatnonzero(linked.any(axis=1)), np.flatnonzero(linked.any(axis=0))
    m = linked[np.ix_(rows, columns)]
    top = np.iinfo(np.int64).max
    row_node, column_node = a_id[rows].copy(), b_id[columns].copy()
    while len(rows):
        new_row = np.minimum(row_node, np.where(m, column_node[None, :], top).min(axis=1))
        new_column = np.minimum(column_node, np.where(m, new_row[:, None], top).min(axis=0))
        if (new_row == row_node).all() and (new_column == column_node).all():
            break
        row_node, column_node = new_row, new_column
    return pd.DataFrame({"rep": np.concatenate((a_id[rows], b_id[columns])), "links": np.concatenate((links[rows], np.zeros(len(columns)))).astype(np.int64), "node": np.concatenate((row_node, column_node))})


def near_vectors(table: DataFrame, cosine: float = COSINE) -> DataFrame:
    """One row per vector: vec_id, n_links, component_id, kept."""
    v = F.col("embedding").cast("array<double>")
    thin = table.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label"), v.alias("embedding"))
    fine = F.coalesce((F.size("embedding") > 0) & F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("embedding", lambda x: x != 0), F.lit(False))
    usable = thin.where(fine & F.col("label").isNotNull() & F.col("vec_id").isNotNull())
    # copies meet their fold through parts of the group, so that no key holds all copies of one vector
    usable = usable.withColumn("salt", F.pmod(F.xxhash64("vec_id"), F.lit(SALTS)))
    parts = usable.groupBy("label", "embedding", "salt").agg(F.min("vec_id").alias("rep"), F.count(F.lit(1)).alias("n"))
    folds = materialize(parts.groupBy("label", "embedding").agg(F.min("rep").alias("rep"), F.sum("n").alias("n"), F.collect_list("salt").alias("salts")), "vectors")
    spark = table.sparkSession
    shapes = [r["d"] for r in folds.select(F.size("embedding").alias("d")).distinct().collect()]

    found = None
    for d in sorted(shapes):
        part = folds.where(F.size("embedding") == d)
        # lists are held per label, so their number follows the rows of the largest label
        size = part.groupBy("label").count().agg(F.max("count")).first()[0]
        sample = part.orderBy(F.xxhash64("rep", "label")).limit(max(CODES, min(SAMPLE, SAMPLE_COMPONENTS // d))).select("embedding").toArrow()
        flat = sample.column(0).combine_chunks().flatten().to_numpy()
        index = Index(_unit(flat.reshape(-1, d)), max(1, min(LISTS_MAX, size // ROWS_PER_LIST)))
        shared = spark.sparkContext.broadcast(index)
        tiles = _tiles(part, shared, cosine)
        found = tiles if found is None else found.unionByName(tiles)
    if found is None:
        return thin.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    found = materialize(found, "vector-links")
    comp = components(found.select(F.col("rep").alias("a"), F.col("node").alias("b")))
    links = found.groupBy("rep").agg(F.sum("links").alias("links"))
    known = folds.join(links, "rep", "left").join(comp.withColumnRenamed("node", "rep"), "rep", "left")
    known = known.select("label", "embedding", F.explode("salts").alias("salt"), (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "rep").alias("component_id"))
    linked = usable.join(known, ["label", "embedding", "salt"]).select("vec_id", "n_links", "component_id")
    alone = thin.where(~(fine & F.col("label").isNotNull() & F.col("vec_id").isNotNull())).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def _unit(x: np.ndarray) -> np.ndarray:
    # scaling by the largest component first keeps the squares finite
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]


def _tiles(part: DataFrame, shared, cosine: float) -> DataFrame:
    def encode(batches):
        index = shared.value
        for b in batches:
            x = _unit(np.stack(b["embedding"].to_numpy()).astype(np.float64))
            at, codes, error = index.encode(x)
            yield pd.DataFrame({"label": b["label"], "rep": b["rep"], "n": b["n"], "v": list(x), "list": at, "codes": [c.tobytes() for c in codes], "error": error, "probes": index.probes(x, at, math.sqrt(2 - 2 * cosine) + 1e-6)})

    label = part.schema["label"].dataType.simpleString()
    coded = materialize(part.mapInPandas(encode, f"label {label}, rep long, n long, v array<double>, list long, codes binary, error double, probes array<long>"), "vector-codes")
    asked = coded.select("label", "rep", "v", F.explode("probes").alias("list"))
    members = coded.select("label", "rep", "n", "v", "list", "codes", "error")
    # tiles: every member tile meets every query tile of its list
    m_count = members.groupBy("label", "list").agg(F.ceil(F.count(F.lit(1)) / TILE).cast("int").alias("m_tiles"))
    q_count = asked.groupBy("label", "list").agg(F.ceil(F.count(F.lit(1)) / TILE).cast("int").alias("q_tiles"))
    grid = materialize(m_count.join(q_count, ["label", "list"]), "vector-grid")
    deal = F.xxhash64("rep")
    queries = asked.join(grid, ["label", "list"]).withColumn("q_tile", F.pmod(deal, F.col("q_tiles").cast("long"))).withColumn("m_tile", F.explode(F.sequence(F.lit(0).cast("long"), F.col("m_tiles").cast("long") - 1)))
    held = members.join(grid, ["label", "list"]).withColumn("m_tile", F.pmod(deal, F.col("m_tiles").cast("long"))).withColumn("q_tile", F.explode(F.sequence(F.lit(0).cast("long"), F.col("q_tiles").cast("long") - 1)))
    keys = ["label", "list", "q_tile", "m_tile"]

    def solve(key, q: pd.DataFrame, m: pd.DataFrame) -> pd.DataFrame:
        if not len(q) or not len(m):
            return pd.DataFrame({"rep": np.zeros(0, np.int64), "links": np.zeros(0, np.int64), "node": np.zeros(0, np.int64)})
        return match_tile(shared.value, int(key[1]), q, m.rename(columns=lambda c: c.removeprefix("m_")), cosine)

    theirs = held.select(*[F.col(c).alias(f"m_{c}") for c in (*keys, "rep", "n", "v", "codes", "error")])
    both = queries.select(*keys, "rep", "v").groupBy(*keys).cogroup(theirs.groupBy(*[f"m_{k}" for k in keys]))
    return both.applyInPandas(solve, "rep long, links long, node long")
