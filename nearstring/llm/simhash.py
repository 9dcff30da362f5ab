"""SimHash near-duplicates, by exact comparison of tiles of 64-bit fingerprints.

Distinct fingerprints are dealt to buckets by bit blocks: two that differ in at
most ``radius`` bits agree on all of ``agree`` of ``radius + agree`` blocks, so
every linked pair meets in some bucket whatever the data (no loss, at any size).
Inside a bucket, rows sorted by population count form tiles; pairs of tiles whose
population counts differ by more than the radius are skipped, the others are
compared exactly with numpy exclusive-or and bit counts. Only links that join two
groups leave a tile, so a group of n fingerprints costs n links, not n squared.

Defined results: null text is a text without words, whose fingerprint is zero;
all such documents link. Repeated rows share a fingerprint and a component. Empty
tables give empty results; extra columns are ignored.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearstring.operators.cluster import components

from ._common import bounded_side, pieces, save, table
from ._tiles import Forest, gathered, runs, tile_pairs

SHINGLE = 4
SEED = 42
RADIUS = 4
#: Fingerprints in a bucket before it is cut, and in a tile of the numpy comparison.
BUCKET = 2048
TILE = 256


def fingerprint(text: str | None) -> int:
    """The 64-bit fingerprint of one text; a bit is set if it is in over half of the shingle hashes."""
    words = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not words:
        return 0
    flat = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate([[0], ends[:-1] + 1]).tolist()
    ends = ends.tolist()
    tails = ends[SHINGLE - 1 :] or ends[-1:]
    digest = xxhash.xxh64_intdigest
    count, n = np.zeros(64, dtype=np.int64), len(tails)
    for at in range(0, n, 1 << 16):
        h = np.array([digest(flat[a:b], SEED) for a, b in zip(starts[at : at + (1 << 16)], tails[at : at + (1 << 16)])], dtype="<u8")
        count += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * count > n, bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed long."""

    def run(batches):
        for batch in pieces(batches, 1):
            found = np.array([fingerprint(t) for t in batch.column(1).to_pylist()], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found.view(np.int64))], names=["doc_id", "fp"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, fp long")


def masks(rows: int, radius: int = RADIUS, per_bucket: int = 4096) -> list[int]:
    """Bit masks such that fingerprints within the radius agree under at least one.

    With ``radius + agree`` blocks, ``agree`` of them are untouched. More agreeing
    blocks mean more selective buckets and more copies of each row; the smallest
    number is taken whose even buckets have at most ``per_bucket`` rows.
    """
    for agree in (1, 2, 3, 4):
        blocks = radius + agree
        if rows >> (64 * agree // blocks) <= per_bucket:
            break
    cuts = [64 * i // blocks for i in range(blocks + 1)]
    bits = [sum(1 << b for b in range(lo, hi)) for lo, hi in zip(cuts, cuts[1:])]
    return [sum(chosen) for chosen in combinations(bits, agree)]


def compare(fp: np.ndarray, side: np.ndarray | None, radius: int) -> list[tuple[int, int]]:
    """Links that span the groups of one bucket; with sides, only rows of different sides are compared."""
    pops = np.bitwise_count(fp)
    order = np.lexsort((fp, pops))
    fp, pops = fp[order], pops[order].astype(np.int64)
    side = None if side is None else side[order]
    forest = Forest(len(fp))
    cuts = range(0, len(fp), TILE)
    for a in cuts:
        ea = min(a + TILE, len(fp))
        for b in range(a, len(fp), TILE):
            if pops[b] - pops[ea - 1] > radius:
                break  # sorted by population count: all later tiles are further off
            eb = min(b + TILE, len(fp))
            near = np.bitwise_count(fp[a:ea, None] ^ fp[None, b:eb]) <= radius
            if side is not None:
                near &= side[a:ea, None] != side[None, b:eb]
            x, y = np.nonzero(near)
            forest.link(x + a, y + b)
    return [(int(fp[x]), int(fp[y])) for x, y in forest.edges]


def _links_of(radius: int):
    keys = ["mask", "block", "tile_i", "tile_j"]

    def run(batches):
        a, b = [], []
        for group in runs(batches, keys):
            fp = group.column("fp").to_numpy().view(np.uint64)
            cut = group.column("tile_i")[0].as_py() != group.column("tile_j")[0].as_py()
            for x, y in compare(fp, group.column("tile").to_numpy() if cut else None, radius):
                a.append(x)
                b.append(y)
            if len(a) > 1 << 16:
                yield _pairs(a, b)
                a, b = [], []
        yield _pairs(a, b)

    return run


def _pairs(a: list[int], b: list[int]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.array(x, dtype=np.uint64).view(np.int64)) for x in (a, b)], names=["a", "b"])


def links(distinct: DataFrame, radius: int = RADIUS) -> DataFrame:
    """Links (a, b) between distinct fingerprints ``fp`` that have the same components as all links within the radius."""
    every = masks(distinct.count(), radius)
    signed = [m - (1 << 64) if m >> 63 else m for m in every]
    blocks = F.array(*[F.struct(F.lit(i).alias("mask"), F.col("fp").bitwiseAND(F.lit(m)).alias("block")) for i, m in enumerate(signed)])
    keyed = distinct.select("fp", F.explode(blocks).alias("k")).select("fp", "k.mask", "k.block")
    tiles = tile_pairs(keyed, ["mask", "block"], "fp", BUCKET)
    dealt = gathered(tiles.select("mask", "block", "tile_i", "tile_j", "tile", "fp"), ["mask", "block", "tile_i", "tile_j"], [])
    return dealt.mapInArrow(_links_of(radius), "a long, b long")


def near_duplicates(docs: DataFrame, radius: int = RADIUS) -> DataFrame:
    """(doc_id, fp, component_id): component_id is the smallest doc_id reachable over links."""
    own = save(fingerprints(docs), "fingerprints")
    distinct = own.groupBy("fp").agg(F.min("doc_id").alias("least"))
    roots = components(links(distinct.select("fp"), radius))
    # only linked fingerprints go through the groups; both sides are saved, so that a large group can be split
    linked = save(distinct.join(roots.withColumnRenamed("node", "fp"), "fp"), "linked")
    smallest = save(linked.groupBy("root").agg(F.min("least").alias("component_id")), "smallest")
    known = linked.join(bounded_side(smallest), "root").select("fp", "component_id")
    of_fp = distinct.join(known, "fp", "left").select("fp", F.coalesce("component_id", "least").alias("component_id"))
    of_fp = save(of_fp, "fingerprint-components")
    return own.join(of_fp, "fp").select("doc_id", "fp", "component_id")


def op8_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
