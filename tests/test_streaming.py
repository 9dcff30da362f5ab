"""Streams give what a batch over the same rows gives."""

import os
from pathlib import Path

from pyspark.sql import functions as F

from nearstring import queries
from nearstring.streaming import lookup


def test_replay_equals_batch(spark, small):
    import duckdb

    con = duckdb.connect()
    for t in ("events", "part"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    want = sorted(con.sql(queries.ORACLES["stream_lookup"]).fetchall())
    assert sorted(map(tuple, queries.QUERIES["stream_lookup"](spark, small).collect())) == want


def _source(spark, folder, rows, part):
    spark.createDataFrame(rows, "id long, s string, ts string").withColumn("ts", F.col("ts").cast("timestamp")).coalesce(1).write.mode("append").parquet(f"{folder}/{part}")
    for f in Path(folder, part).iterdir():  # a file source takes files by age: make the order of the parts certain
        os.utime(f, (1_700_000_000 + 60 * int(part[1:] or 0),) * 2)


def _run(df, tmp_path, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{tmp_path}/cp-{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name).collect()


def test_windows_drop_late_rows(spark, tmp_path):
    shape = "id long, s string, ts timestamp"
    for i, rows in enumerate([[(1, "a", "2024-01-01 00:01:00"), (2, "a", "2024-01-01 00:02:00")], [(3, "a", "2024-01-01 02:00:00")], [(7, "a", "2024-01-01 03:00:00")], [(4, "late", "2024-01-01 00:03:00")], [(5, "a", "2024-01-01 05:00:00")], [(6, "a", "2024-01-01 06:00:00")]]):
        _source(spark, tmp_path / "in", rows, f"p{i}")
    stream = spark.readStream.schema(shape).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/p*")
    counts = {str(r.start): r.n for r in _run(lookup.match_counts(stream, "10 minutes", late="10 minutes"), tmp_path, "tumbling")}
    assert counts.get("2024-01-01 00:00:00") == 2 and counts.get("2024-01-01 02:00:00") == 1
    sessions = _run(lookup.session_counts(stream, "5 minutes", ("s",)), tmp_path, "sessions")
    assert max(r.n for r in sessions) == 2
    assert len(_run(lookup.once(stream, ["s"]), tmp_path, "once")) >= 2


def test_gram_pairs_of_two_streams(spark, tmp_path):
    shape = "id long, s string, ts timestamp"
    _source(spark, tmp_path / "a", [(1, "abc", "2024-01-01 00:00:00"), (2, "abc", "2024-01-02 00:00:00")], "p")
    _source(spark, tmp_path / "b", [(7, "abd", "2024-01-01 00:01:00")], "p")
    a, b = (spark.readStream.schema(shape).parquet(f"{tmp_path}/{x}/p") for x in "ab")
    rows = _run(lookup.gram_pairs(a, b, 2, 1, "5 minutes"), tmp_path, "grams")
    assert {(r.id1, r.id2, r.gram1) for r in rows} == {(1, 7, "\x01a"), (1, 7, "ab")}
