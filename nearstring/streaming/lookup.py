"""New strings of a stream against a relation at rest, and counts of matches over time."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from nearstring.functions.grams import gram_table
from nearstring.operators.filters import position_cond
from nearstring.operators.joins import approx_lookup


def lookup_batches(stream: DataFrame, static: DataFrame, k: int, q: int, write: Callable[[DataFrame, int], None], checkpoint: str, available_now: bool = True) -> StreamingQuery:
    """Match each micro-batch of (id, s, ...) with the static (id, s) by the batch operators.

    A batch's strings are few, so their grams go to every task; nothing is kept between
    batches. ``write`` gets (id1, id2, s1, s2, dist) and the batch number, by which it can make
    a repeated batch overwrite itself.
    """

    def one(batch: DataFrame, number: int) -> None:
        write(approx_lookup(batch.select("id", "s").where("id is not null and s is not null"), static, k, q), number)

    writer = stream.writeStream.foreachBatch(one).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def event_time(df: DataFrame, ts: str = "ts") -> DataFrame:
    """A watermark needs a timestamp with a zone; the session's zone gives it."""
    return df.withColumn(ts, F.col(ts).cast("timestamp"))


def match_counts(matches: DataFrame, window: str, slide: str | None = None, late: str = "10 minutes", ts: str = "ts", by: tuple[str, ...] = ()) -> DataFrame:
    """Windowed counts of matches; rows later than ``late`` are dropped and their windows' state with them."""
    span = F.window(ts, window, slide) if slide else F.window(ts, window)
    counts = event_time(matches, ts).withWatermark(ts, late).groupBy(span.alias("w"), *by).agg(F.count(F.lit(1)).alias("n"))
    return counts.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *by, "n")


def session_counts(matches: DataFrame, gap: str, by: tuple[str, ...], late: str = "10 minutes", ts: str = "ts") -> DataFrame:
    """Counts by session of each key; a stream has no sessions without keys."""
    counts = event_time(matches, ts).withWatermark(ts, late).groupBy(F.session_window(ts, gap).alias("w"), *by).agg(F.count(F.lit(1)).alias("n"))
    return counts.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *by, "n")


def once(stream: DataFrame, keys: list[str], late: str = "10 minutes", ts: str = "ts") -> DataFrame:
    """Each key once within the watermark."""
    return event_time(stream, ts).withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)


def gram_pairs(left: DataFrame, right: DataFrame, q: int, k: int, band: str, late: str = "10 minutes") -> DataFrame:
    """Common grams of two streams (id, s, ts) whose times lie within a band of each other; the band bounds the state."""

    def side(df: DataFrame, i: int) -> DataFrame:
        timed = event_time(df).withWatermark("ts", late)
        with_key = timed.withColumn("row", F.struct("id", "ts"))
        return gram_table(with_key, q, "row").select(F.col("id.id").alias(f"id{i}"), F.col("id.ts").alias(f"ts{i}"), F.col("pos").alias(f"pos{i}"), F.col("n").alias(f"n{i}"), F.col("gram").alias(f"gram{i}"))

    near = F.expr(f"ts2 between ts1 - interval {band} and ts1 + interval {band}")
    cond = (F.col("gram1") == F.col("gram2")) & near & position_cond(F.col("pos1"), F.col("pos2"), k) & (F.abs(F.col("n1") - F.col("n2")) <= k)
    return side(left, 1).join(side(right, 2), cond)
