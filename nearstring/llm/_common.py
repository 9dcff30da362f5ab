"""Helpers that the training-data operators share."""

from __future__ import annotations

import ctypes
import sys
import types
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nearstring.sources.shared import discard, save

__all__ = ["BROADCAST_ROWS", "HELD_OUT", "Shipped", "ascii_lower", "bounded_side", "discard", "fraction_for", "hash_share", "held_out", "pieces", "save", "table", "worker_cache"]

#: Documents of this remainder are held out of every fit.
HELD_OUT = 1


#: Rows of one Arrow batch at most. Whole texts travel in them, and a batch is held by both the JVM and the worker.
BATCH_ROWS = 1000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One given table. The session's Arrow batches are made as small as texts need; it is a setting of running sessions."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= BATCH_ROWS:
        spark.conf.set(key, BATCH_ROWS)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def held_out(doc_id: Column) -> Column:
    """crc32 of the id as text, mod 3, is 1; a null id is never held out."""
    rest = F.crc32(doc_id.cast("string").cast("binary")) % F.lit(3)
    return F.coalesce(rest == HELD_OUT, F.lit(False))


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z alone. Pure ASCII texts take the fast byte path of lower()."""
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(F.translate(text, upper, upper.lower()))


#: Bytes of text that an operator turns into Python strings at once.
PIECE_BYTES = 2 << 20


def pieces(batches: Iterator[pa.RecordBatch], at: int, most: int = PIECE_BYTES) -> Iterator[pa.RecordBatch]:
    """The batches cut so that the texts of column ``at`` come to about ``most`` bytes a piece; a longer text is a piece of its own."""
    for batch in batches:
        sizes = pc.fill_null(pc.binary_length(batch.column(at)), 0).to_numpy(zero_copy_only=False)
        start = total = 0
        for i, n in enumerate(sizes.tolist()):
            if total and total + n > most:
                yield batch.slice(start, i - start)
                start, total = i, 0
            total += n
        if batch.num_rows > start:
            yield batch.slice(start)
    give_back()


def give_back() -> None:
    """Return memory that is free inside this worker process, which lives on between tasks, to the system."""
    pa.default_memory_pool().release_unused()
    trim = worker_cache().get("trim")
    if trim is None:
        try:
            trim = ctypes.CDLL(None).malloc_trim
        except (OSError, AttributeError):  # another C library
            trim = int
        worker_cache()["trim"] = trim
    trim(0)


def worker_cache() -> dict:
    """One dictionary for each Python worker process, shared by its tasks."""
    home = sys.modules.setdefault("_nearstring_worker_cache", types.ModuleType("_nearstring_worker_cache"))
    return home.__dict__.setdefault("kept", {})


def fraction_for(rows: int, most: int) -> float:
    return 1.0 if rows <= most else most / rows


def hash_share(key: Column, seed: int) -> Column:
    """A fixed pseudo-random number in [0, 1) for each key."""
    return F.pmod(F.xxhash64(key, F.lit(seed)), F.lit(1 << 30)) / F.lit(float(1 << 30))


class Shipped:
    """A bounded object (a fitted model) broadcast as bytes and unpacked once in each worker process."""

    def __init__(self, spark: SparkSession, thing: object, most_bytes: int = 256 << 20):
        blob = cloudpickle.dumps(thing)
        if len(blob) > most_bytes:
            raise ValueError(f"a model of {len(blob)} bytes exceeds the bound of {most_bytes}")
        self.key, self.blob = uuid.uuid4().hex, spark.sparkContext.broadcast(blob)

    def get(self):
        kept = worker_cache()
        if self.key not in kept:
            if len(kept) > 8:
                kept.clear()
            kept[self.key] = cloudpickle.loads(self.blob.value)
        return kept[self.key]


#: Rows of one long each up to which a saved side is broadcast (about 32 MB); beyond it is shuffled.
BROADCAST_ROWS = 1_000_000


def bounded_side(saved: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """A saved side of a join, marked for broadcast if its counted rows are few enough."""
    return F.broadcast(saved) if saved.count() <= most else saved
