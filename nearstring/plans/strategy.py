"""Physical choices: join hints, bucketed gram tables, and the shape of the plan that came out."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

HINTS = {"hash": "shuffle_hash", "merge": "merge", "nl": "shuffle_replicate_nl"}


def with_strategy(df: DataFrame, strategy: str) -> DataFrame:
    """Mark one side of a join. ``probe`` and ``broadcast`` send this side to every task, so it must be small; ``auto`` leaves the choice to the optimizer."""
    if strategy == "auto":
        return df
    if strategy in ("broadcast", "probe"):
        return F.broadcast(df)
    return df.hint(HINTS[strategy])


def bounded_broadcast(df: DataFrame, most_rows: int) -> DataFrame:
    """Broadcast only behind a count; a larger side stays as it is and is shuffled."""
    return F.broadcast(df) if df.limit(most_rows + 1).count() <= most_rows else df


def probe_stored(stored: DataFrame, few: DataFrame, most_grams: int = 2000) -> DataFrame:
    """The rows of a stored gram table that a few strings' grams ask for, as an index look-up would find them.

    The grams, counted to be few, become literals: buckets that hold none of them are not
    opened, and of the others, sorted by gram, only the row groups that can. More grams: the whole table."""
    found = [r[0] for r in few.select("gram").distinct().limit(most_grams + 1).collect()]
    return stored.where(F.col("gram").isin(found)) if len(found) <= most_grams else stored


def save_bucketed(grams: DataFrame, name: str, buckets: int = 8) -> DataFrame:
    """A catalogue table hashed and sorted by gram; joins of such tables on gram need no exchange."""
    drop_table(grams.sparkSession, name)
    grams.repartition(buckets, "gram").write.bucketBy(buckets, "gram").sortBy("gram").format("parquet").mode("overwrite").saveAsTable(name)
    return grams.sparkSession.table(name)


def drop_table(spark: SparkSession, name: str) -> None:
    spark.sql(f"DROP TABLE IF EXISTS {name}")
    _remove_leftover(spark, name)


def _remove_leftover(spark: SparkSession, name: str) -> None:
    """Files of a table whose catalogue ended with an earlier session."""
    jvm, folder = spark._jvm, spark.conf.get("spark.sql.warehouse.dir")
    path = jvm.org.apache.hadoop.fs.Path(f"{folder}/{name.lower()}")
    files = path.getFileSystem(spark._jsc.hadoopConfiguration())
    if files.exists(path):
        files.delete(path, True)


NODES = re.compile(r"\b(BroadcastHashJoin|SortMergeJoin|ShuffledHashJoin|BroadcastNestedLoopJoin|CartesianProduct|HashAggregate|ObjectHashAggregate|SortAggregate|BroadcastExchange|Exchange|ReusedExchange|Sort|Generate|Window|TakeOrderedAndProject|ArrowEvalPython|MapInArrow|MapInPandas)\b")


def plan_shape(df: DataFrame) -> list[str]:
    """Names of the join, aggregate, exchange, sort and Python nodes of the plan before it runs, from the top down."""
    return [m[0] for line in df._jdf.queryExecution().executedPlan().toString().splitlines() if (m := NODES.search(line.split("[")[0].split("(", 2)[-1] if line.lstrip(" :+-").startswith("*") else line.split("[")[0]))]
