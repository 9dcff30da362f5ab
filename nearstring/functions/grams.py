"""Positional grams of strings, and the auxiliary tables made of them."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Symbols put before and after a string. They must not occur in the data.
PADS = ("\x01", "\x02")


def holds_pad(s: Column, pads: tuple[str, str] = PADS) -> Column:
    return F.contains(s, F.lit(pads[0])) | F.contains(s, F.lit(pads[1]))


def gram_count(n: Column | int, q: int, pad: bool = True):
    """How many grams a string of n characters has; without padding none if it is shorter than q."""
    if pad:
        return n + (q - 1)
    return F.greatest(n - (q - 1), F.lit(0)) if isinstance(n, Column) else max(n - q + 1, 0)


#: Finding a character of a UTF-8 string takes time in proportion to its place. A longer string is
#: therefore cut into pieces first, and these into smaller ones, before grams are taken.
PIECES = (8192, 128)


def positional_grams(s: Column, q: int, pad: bool = True, pads: tuple[str, str] = PADS) -> Column:
    """array<struct<pos int, gram string>>, positions from 1 in the padded string; null for a null string."""
    if q < 1:
        raise ValueError("q must be at least 1")
    whole = F.concat(F.lit(pads[0] * (q - 1)), s, F.lit(pads[1] * (q - 1))) if pad and q > 1 else s
    count = gram_count(F.char_length(s), q, pad)
    empty = F.expr("cast(array() as array<struct<pos:int,gram:string>>)")
    grams = F.when(count <= PIECES[1], _grams(whole, count, F.lit(0), q)).otherwise(_cut(whole, count, F.lit(0), q, PIECES))
    return F.when(s.isNull(), None).when(count < 1, empty).otherwise(grams)


def _grams(text: Column, count: Column, before: Column, q: int) -> Column:
    return F.transform(F.sequence(F.lit(1), count), lambda i: F.struct((before + i).alias("pos"), F.substring(text, i, F.lit(q)).alias("gram")))


def _cut(text: Column, count: Column, before: Column, q: int, sizes: tuple[int, ...]) -> Column:
    """The first ``count`` grams of text, from pieces that overlap by q - 1 characters."""
    if not sizes:
        return _grams(text, count, before, q)
    size = sizes[0]
    starts = F.sequence(F.lit(0), F.floor((count - 1) / F.lit(size)).cast("int"))
    pieces = F.transform(starts, lambda j: F.struct((j * size).alias("at"), F.substring(text, j * size + 1, F.lit(size + q - 1)).alias("piece")))
    return F.flatten(F.transform(pieces, lambda p: _cut(p["piece"], F.least(count - p["at"], F.lit(size)), before + p["at"], q, sizes[1:])))


def gram_table(df: DataFrame, q: int, key: str = "id", col: str = "s", pad: bool = True, pads: tuple[str, str] = PADS) -> DataFrame:
    """(id, pos, gram, n) of every gram of every string; n, the string's length, saves a look-up of the base table."""
    s = F.col(col)
    # the length and the array are made before the rows are, so that no row carries or measures the string again
    made = df.where(s.isNotNull()).select(F.col(key).alias("id"), F.char_length(s).alias("n"), positional_grams(s, q, pad, pads).alias("grams"))
    # outer, as the optimizer would make a second copy of the array to test that it isn't empty
    return made.select("id", "n", F.inline_outer("grams")).where("pos is not null").select("id", "pos", "gram", "n")


def gram_bag(df: DataFrame, q: int, key: str = "id", col: str = "s", pad: bool = True) -> DataFrame:
    """(id, gram, cnt, n): how often each string has each gram, positions left out."""
    return gram_table(df, q, key, col, pad).groupBy("id", "gram", "n").agg(F.count(F.lit(1)).alias("cnt")).select("id", "gram", "cnt", "n")


@contextmanager
def prepared(df: DataFrame, q: int, mode: str = "inline", name: str = "nearstring_grams", buckets: int = 8, **options) -> Iterator[DataFrame]:
    """A gram table for the length of one operation.

    inline: a lazy plan that several readers may share as one exchange; cached: kept
    on executors' disks; bucketed: a catalogue table hashed and sorted by gram, so
    that joins on gram need no exchange. What was kept is dropped on the way out.
    """
    from pyspark import StorageLevel

    grams = gram_table(df, q, **options)
    if mode == "inline":
        yield grams
    elif mode == "cached":
        kept = grams.persist(StorageLevel.DISK_ONLY)
        try:
            yield kept
        finally:
            kept.unpersist()
    elif mode == "bucketed":
        from nearstring.plans.strategy import drop_table, save_bucketed

        yield save_bucketed(grams, name, buckets)
        drop_table(df.sparkSession, name)
    else:
        raise ValueError(f"unknown mode {mode}")
