"""Large buckets cut into pairs of bounded tiles, and runs of equal keys streamed from sorted partitions."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def tile_pairs(rows: DataFrame, keys: list[str], unit: str, most: int) -> DataFrame:
    """Give each row of a bucket with two rows or more to every pair of tiles it belongs to.

    A bucket of up to ``most`` rows is one tile, paired with itself. A larger one is
    dealt by a hash of ``unit`` into tiles of about ``most`` rows; any two of its
    rows meet in exactly one tile pair. Adds tile_i <= tile_j and tile, the row's own.
    Buckets of one row go: they have no pairs.
    """
    sizes = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("bucket_rows")).where("bucket_rows > 1")
    tiles = F.ceil(F.col("bucket_rows") / F.lit(most)).cast("int")
    met = rows.join(sizes, keys).withColumn("tiles", tiles)
    met = met.withColumn("tile", F.pmod(F.xxhash64(unit, F.lit(7)), F.col("tiles").cast("long")).cast("int"))
    met = met.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("tiles") - 1)))
    return met.withColumns({"tile_i": F.least("tile", "other"), "tile_j": F.greatest("tile", "other")}).drop("other", "tiles", "bucket_rows")


def gathered(rows: DataFrame, keys: list[str], then: list[str]) -> DataFrame:
    """Rows of one key in one partition, next to each other."""
    return rows.repartition(*keys).sortWithinPartitions(*keys, *then)


def runs(batches: Iterator[pa.RecordBatch], keys: list[str]) -> Iterator[pa.Table]:
    """Each run of equal keys as one table; only the run at hand and one batch are in memory."""
    held: list[pa.RecordBatch] = []
    last = None
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        columns = [batch.column(batch.schema.get_field_index(k)).to_numpy(zero_copy_only=False) for k in keys]
        change = np.zeros(n, dtype=bool)
        for c in columns:
            change[1:] |= c[1:] != c[:-1]
        first = tuple(c[0] for c in columns)
        change[0] = last is not None and first != last
        starts = np.flatnonzero(change)
        begin = 0
        for s in starts:
            if s > begin:
                held.append(batch.slice(begin, s - begin))
            if held:
                yield pa.Table.from_batches(held)
            held, begin = [], s
        held.append(batch.slice(begin))
        last = tuple(c[-1] for c in columns)
    if held:
        yield pa.Table.from_batches(held)


class Forest:
    """Union-find over 0..n-1 that takes links in bulk and remembers those that joined two trees."""

    def __init__(self, n: int):
        self.label = np.arange(n)
        self.edges: list[tuple[int, int]] = []

    def link(self, a: np.ndarray, b: np.ndarray) -> None:
        la, lb = self.label[a], self.label[b]
        apart = la != lb
        if not apart.any():
            return
        low, high = np.minimum(la, lb)[apart], np.maximum(la, lb)[apart]
        pairs = np.unique(low.astype(np.int64) * len(self.label) + high)
        up: dict[int, int] = {}

        def find(x: int) -> int:
            while x in up:
                x = up[x]
            return x

        for p in pairs.tolist():
            x, y = map(find, divmod(p, len(self.label)))
            if x != y:
                up[max(x, y)] = min(x, y)
                self.edges.append((x, y))
        if up:
            moved = np.arange(len(self.label))
            for x in up:
                moved[x] = find(x)
            self.label = moved[self.label]
