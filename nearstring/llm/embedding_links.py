"""Embedding near-duplicates by a subspace pigeonhole join, exact in double precision.

Unit vectors at cosine t lie within squared distance 2 - 2t. After one random
rotation the dimensions are cut into low-dimensional blocks, each with a share of
that squared distance in proportion to its dimensions; a linked pair stays within
the share of at least one block. Each block is a range join: a grid over the
block's leading coordinates brings together all vectors within the block's
radius, candidates are tested on the block, and survivors by their exact cosine.

A pair may meet in several blocks and cells. It belongs to the first block whose
share it keeps, and there to the cell of the corner its two boxes have in common,
so every pair is counted once although no list of pairs is ever made: a cell
gives back counts for each vector and the links that span its groups. Equal
vectors of a label are one class with a multiplicity.

Defined results: a vector with a null label, that is null, empty or zero, or that
has a null or non-finite component links with nothing. Vectors of different
length never link. Rows that repeat a vec_id are vectors of their own in the
counts. Empty tables give no rows and extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearstring.operators.cluster import components

from ._common import save, table, worker_cache
from ._tiles import Forest, gathered, runs, tile_pairs

#: Vectors in a cell before it is cut into tiles, and rows of a tile of the comparison.
BUCKET, TILE = 1024, 256
#: Room for rounding in the tests that only choose candidates.
SLACK = 1e-9


@dataclass(frozen=True)
class Settings:
    """``block``: dimensions of a block, about. ``cell``: width of a grid cell in block radii.
    ``per_cell``: vectors that a cell should hold, which sets how many coordinates the grid uses."""

    cosine: float = 0.98
    block: int = 16
    cell: float = 3.0
    per_cell: int = 600
    seed: int = 5


def rotation(dim: int, seed: int) -> np.ndarray:
    kept = worker_cache()
    if ("rotation", dim, seed) not in kept:
        q, r = np.linalg.qr(np.random.default_rng(seed).normal(size=(dim, dim)))
        kept[("rotation", dim, seed)] = q * np.sign(np.diag(r))
    return kept[("rotation", dim, seed)]


def blocks_of(dim: int, settings: Settings) -> list[tuple[int, int, float]]:
    """(from, to, squared radius) of each block."""
    n = max(1, round(dim / settings.block))
    cuts = [dim * i // n for i in range(n + 1)]
    return [(a, b, (2 - 2 * settings.cosine) * (b - a) / dim + SLACK) for a, b in zip(cuts, cuts[1:])]


def _usable(values: list | None) -> np.ndarray | None:
    if not values or None in values:
        return None
    x = np.array(values, dtype=np.float32)
    return x if np.isfinite(x).all() and x.any() else None


def _prepare(batches):
    """vec_id, label, dim, key of the equal vectors of a label, the vector as bytes; nulls for a vector that cannot link."""
    for batch in batches:
        ids, labels, vectors = batch.column(0), batch.column(1).to_pylist(), batch.column(2).to_pylist()
        found = [None if label is None else _usable(v) for label, v in zip(labels, vectors)]
        packed = [None if x is None else (x + np.float32(0)).astype("<f4").tobytes() for x in found]  # + 0: no negative zeros
        keys = [None if p is None else hashlib.md5(f"{label}\0".encode() + p).digest() for label, p in zip(labels, packed)]
        dims = [None if x is None else len(x) for x in found]
        yield pa.RecordBatch.from_arrays([ids, pa.array([None if p is None else label for p, label in zip(packed, labels)], pa.string()), pa.array(dims, pa.int32()), pa.array(keys, pa.binary()), pa.array(packed, pa.binary())], names=["vec_id", "label", "dim", "key", "vector"])


def _unit(packed: list[bytes]) -> np.ndarray:
    x = np.frombuffer(b"".join(packed), dtype="<f4").astype(np.float64).reshape(len(packed), -1)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def _cell_codes(cells: np.ndarray) -> np.ndarray:
    """One long for each row of cell coordinates; rows that collide share a cell, which is harmless."""
    code = np.zeros(len(cells), dtype=np.uint64)
    for c in cells.T:
        code = (code ^ c.astype(np.int64).view(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
        code ^= code >> np.uint64(31)
    return code.view(np.int64)


def _low_corner(x: np.ndarray, r: float, width: float) -> np.ndarray:
    return np.floor((x - r / 2) / width)


def _spread(settings: Settings, grid: int):
    """(rep, label, dim, block, cell) for every cell that a vector's box of half the radius meets."""

    def run(batches):
        for batch in batches:
            dims = batch.column(2).to_numpy()
            for dim in np.unique(dims):
                own = np.flatnonzero(dims == dim)
                part = batch.take(pa.array(own))
                x = _unit(part.column(4).to_pylist()) @ rotation(int(dim), settings.seed)
                for number, (a, b, squared) in enumerate(blocks_of(int(dim), settings)):
                    r = np.sqrt(squared)
                    y = x[:, a : min(b, a + grid)]
                    low = _low_corner(y, r, settings.cell * r)
                    high = np.floor((y + r / 2) / (settings.cell * r))
                    for step in product((0, 1), repeat=y.shape[1]):
                        here = ((low + step) <= high).all(axis=1)
                        rows = np.flatnonzero(here)
                        if not len(rows):
                            continue
                        cell = _cell_codes(low[rows] + step) if y.shape[1] else np.zeros(len(rows), np.int64)
                        chosen = part.take(pa.array(rows))
                        yield pa.RecordBatch.from_arrays([*chosen.columns, pa.array(np.full(len(rows), number, np.int32)), pa.array(cell)], names=["rep", "label", "dim", "many", "vector", "block", "cell"])

    return run


def links_in(x: np.ndarray, many: np.ndarray, number: int, cell: int, side: np.ndarray | None, settings: Settings, grid: int) -> tuple[np.ndarray, Forest]:
    """Among unit vectors that share a cell: how many vectors each links with in pairs that belong to this cell, and the links that span."""
    dim = x.shape[1]
    every = blocks_of(dim, settings)
    a, b, squared = every[number]
    r = np.sqrt(squared)
    z = x @ rotation(dim, settings.seed)
    y = z[:, a:b]
    norms = (y * y).sum(axis=1)
    count, forest = np.zeros(len(x), dtype=np.int64), Forest(len(x))
    for i in range(0, len(x), TILE):
        for j in range(i, len(x), TILE):
            near = norms[i : i + TILE, None] + norms[None, j : j + TILE] - 2 * y[i : i + TILE] @ y[j : j + TILE].T <= squared + SLACK
            if side is not None:
                near &= side[i : i + TILE, None] != side[None, j : j + TILE]
            if i == j:
                near &= np.triu(np.ones(near.shape, dtype=bool), 1)
            if not near.any():
                continue
            near &= x[i : i + TILE] @ x[j : j + TILE].T >= settings.cosine
            p, q = np.nonzero(near)
            if not len(p):
                continue
            p, q = p + i, q + j
            gap = (z[p] - z[q]) ** 2
            mine = np.ones(len(p), dtype=bool)
            for k, (c, d, limit) in enumerate(every[: number + 1]):
                kept = gap[:, c:d].sum(axis=1) <= limit
                mine &= kept if k == number else ~kept
            if grid:
                corner = np.maximum(y[p, :grid], y[q, :grid])
                mine &= _cell_codes(_low_corner(corner, r, settings.cell * r)) == cell
            p, q = p[mine], q[mine]
            np.add.at(count, p, many[q])
            np.add.at(count, q, many[p])
            forest.link(p, q)
    return count, forest


KEYS = ["label", "dim", "block", "cell", "tile_i", "tile_j"]


def _count(settings: Settings, grid: int):
    """Rows (a, b, n): a count n for class a, or with b a link between two classes."""

    def run(batches):
        for group in runs(batches, KEYS):
            x = _unit(group.column("vector").to_pylist())
            cut = group.column("tile_i")[0].as_py() != group.column("tile_j")[0].as_py()
            side = group.column("tile").to_numpy() if cut else None
            count, forest = links_in(x, group.column("many").to_numpy(), group.column("block")[0].as_py(), group.column("cell")[0].as_py(), side, settings, min(grid, settings.block))
            rep, some = group.column("rep").to_numpy(), np.flatnonzero(count)
            if len(some):
                edges = np.array(forest.edges, dtype=np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([rep[some], rep[edges[:, 0]]])), pa.array([None] * len(some) + rep[edges[:, 1]].tolist(), pa.int64()), pa.array(np.concatenate([count[some], np.zeros(len(edges), np.int64)]))], names=["a", "b", "n"])

    return run


def near_duplicates(vectors: DataFrame, settings: Settings = Settings()) -> DataFrame:
    """vec_id, n_links, component_id, kept of each row (vec_id, embedding, label)."""
    rows = vectors.select("vec_id", F.col("label").cast("string").alias("label"), "embedding")
    rows = save(rows.mapInArrow(_prepare, "vec_id long, label string, dim int, key binary, vector binary"), "vectors")
    able = rows.where("key is not null and vec_id is not null")
    classes = able.groupBy("key").agg(F.min("vec_id").alias("rep"), F.first("label").alias("label"), F.first("dim").alias("dim"), F.count(F.lit(1)).alias("many"), F.first("vector").alias("vector"))
    classes = save(classes, "classes")
    most = classes.groupBy("label", "dim").count().agg(F.max("count")).first()[0] or 0
    grid = min(settings.block - 1, max(0, int(np.ceil(np.log(max(1, most) / settings.per_cell) / np.log(1.8)))))
    cells = classes.select("rep", "label", "dim", "many", "vector").mapInArrow(_spread(settings, grid), "rep long, label string, dim int, many long, vector binary, block int, cell long")
    dealt = gathered(tile_pairs(cells, ["label", "dim", "block", "cell"], "rep", BUCKET).select(*KEYS, "tile", "rep", "many", "vector"), KEYS, [])
    found = save(dealt.mapInArrow(_count(settings, grid), "a long, b long, n long"), "vector-links")
    counts = found.where("b is null").groupBy(F.col("a").alias("rep")).agg(F.sum("n").alias("n"))
    roots = components(found.where("b is not null").select("a", "b"))
    named = classes.select("key", "rep", "many").join(counts, "rep", "left").join(roots.withColumnRenamed("node", "rep"), "rep", "left")
    named = named.select(F.col("key").alias("class"), (F.coalesce("n", F.lit(0)) + F.col("many") - 1).alias("n_links"), F.coalesce("root", "rep").alias("component_id"))
    linked = able.select("vec_id", "key").join(named, F.col("key") == F.col("class"))
    linked = linked.select("vec_id", F.col("n_links").cast("long").alias("n_links"), "component_id", (F.col("component_id") == F.col("vec_id")).alias("kept"))
    alone = rows.where("key is null or vec_id is null")  # apart, as null keys would all go to one task of the join
    return linked.unionByName(alone.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept")))


def op9_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


ORACLE = r"""
WITH RECURSIVE v AS (
  SELECT vec_id, label, list_transform(embedding, lambda y: CAST(y AS DOUBLE)) AS x FROM embeddings
), u AS (
  SELECT vec_id, label, x, sqrt(list_sum(list_transform(x, lambda c: c * c))) AS norm FROM v
  WHERE label IS NOT NULL AND x IS NOT NULL AND len(list_filter(x, lambda c: c IS NULL OR NOT isfinite(c))) = 0
), w AS (SELECT * FROM u WHERE norm > 0), p AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM w a JOIN w b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.x) = len(b.x)
  WHERE list_inner_product(a.x, b.x) / (a.norm * b.norm) >= 0.98
), reach AS (
  SELECT vec_id AS a, vec_id AS b FROM embeddings UNION SELECT r.a, p.b FROM reach r JOIN p ON r.b = p.a
), c AS (SELECT a, min(b) AS m FROM reach GROUP BY a), n AS (SELECT a, count(*) AS k FROM p GROUP BY a)
SELECT e.vec_id, CAST(coalesce(n.k, 0) AS BIGINT) AS n_links, CAST(c.m AS BIGINT) AS component_id, c.m = e.vec_id AS kept
FROM embeddings e LEFT JOIN n ON n.a = e.vec_id LEFT JOIN c ON c.a = e.vec_id
"""
