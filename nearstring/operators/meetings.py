"""The gram join of near positions where blocks of strings meet: maps settle most pairs, the joined grams of the others are counted, and no joined gram is moved or listed."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearstring.functions.grams import positional_grams
from nearstring.plans.pair_sums import Strings, _near_counts

#: Pairs of strings whose maps are compared at once, and pairs that go out in one batch.
CELLS, OUT = 1 << 20, 1 << 16


def coded(strings: DataFrame, q: int, maps: list, names: list[str]) -> DataFrame:
    """(sid, n, s, codes, and a map by each of ``names``): codes are hashes of the grams in the order of their positions."""
    grams = F.transform(positional_grams(F.col("s"), q), lambda g: F.xxhash64(g["gram"])).alias("codes")
    return strings.where("s is not null").select("sid", "n", "s", grams, *[m.alias(name) for m, name in zip(maps, names)])


class Side(Strings):
    """Coded strings ordered by length."""

    def __init__(self, rows: pa.Table, names: list[str]):
        rows = rows.combine_chunks().sort_by("n").combine_chunks()
        super().__init__([rows["sid"], rows["n"], rows["n"], rows["codes"].combine_chunks()])
        self.s, self.maps = rows["s"].combine_chunks(), [rows[name].to_numpy().view(np.uint64) for name in names]
        self.before = rows["before"].to_numpy() if "before" in rows.column_names else None


def _alike(left: Side, right: Side, most: list[int], within: int | None) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Numbers of the pairs whose maps differ in at most so many bits; ``within``: only right lengths so near are looked up."""
    size = len(right.sid)
    starts = np.flatnonzero(np.diff(left.n, prepend=-1)).tolist() if within is not None else [0]
    for a, b in zip(starts, [*starts[1:], len(left.sid)]):
        low, high = (0, size) if within is None else np.searchsorted(right.n, [left.n[a] - within, left.n[a] + within + 1]).tolist()
        if low == high:
            continue
        step = max(1, CELLS // (high - low))
        for at in range(a, b, step):
            rows = slice(at, min(b, at + step))
            i, j = np.nonzero(np.bitwise_count(left.maps[0][rows, None] ^ right.maps[0][low:high]) <= most[0])
            i, j = i + at, j + low
            for x, y, n in zip(left.maps[1:], right.maps[1:], most[1:]):
                same = np.bitwise_count(x[i] ^ y[j]) <= n
                i, j = i[same], j[same]
            if len(i):
                yield i, j


def _gathered(pairs: Iterator[tuple[np.ndarray, np.ndarray]]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    held, n = [], 0
    for i, j in pairs:
        held.append((i, j))
        n += len(i)
        if n >= OUT:
            yield tuple(map(np.concatenate, zip(*held)))
            held, n = [], 0
    if held:
        yield tuple(map(np.concatenate, zip(*held)))


def met_pairs(left: DataFrame, right: DataFrame, names: list[str], most: list[int], k: int, length: bool, residual: bool, least: int | None, longest: int, self_join: bool) -> DataFrame:
    """(id1, id2, s1, s2) of ``coded`` strings that join a gram at positions within k, with ``length`` at lengths within k, and with ``least`` at least
    as many grams as the longer string's length and ``least`` come to; of pairs with a string of more than ``longest`` characters. Lengths are looked up, or with ``residual`` tested for each pair.

    The right strings go to every task, so they must be few. In a self-join a pair counts if its left string is marked ``before``, or has the smaller id."""
    spark = left.sparkSession
    table = right.toArrow()
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, table.schema) as out:
        out.write_table(table)
    sent = spark.sparkContext.broadcast(sink.getvalue().to_pybytes())
    del table, sink

    def run(batches):
        there = None
        for batch in batches:
            if not batch.num_rows:
                continue
            there = there or Side(pa.ipc.open_stream(sent.value).read_all(), names)
            if not len(there.sid):
                return
            here = Side(pa.Table.from_batches([batch]), names)
            for i, j in _gathered(_alike(here, there, most, k if length and not residual else None)):
                far, longer = np.abs(here.n[i] - there.n[j]), np.maximum(here.n[i], there.n[j])
                keep = longer > longest
                if length:
                    keep &= far <= k
                if self_join:
                    keep &= here.before[i] | (here.sid[i] < there.sid[j])
                i, j, longer = i[keep], j[keep], longer[keep]
                if not len(i):
                    continue
                (shared,) = _near_counts(here, there, i, j, [k])
                keep = shared >= (1 if least is None else np.maximum(1, longer + least))
                i, j = i[keep], j[keep]
                for at in range(0, len(i), OUT):
                    x, y = i[at : at + OUT], j[at : at + OUT]
                    yield pa.RecordBatch.from_arrays([pa.array(here.sid[x]), pa.array(there.sid[y]), here.s.take(pa.array(x)), there.s.take(pa.array(y))], names=["id1", "id2", "s1", "s2"])

    found = left.mapInArrow(run, "id1 long, id2 long, s1 string, s2 string")
    found._sent = sent
    return found
