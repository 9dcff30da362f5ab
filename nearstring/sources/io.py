"""Reading string columns, validating them, and writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nearstring.functions.grams import PADS, holds_pad
from nearstring.functions.strings import normalised


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """parquet, orc, csv, json, text or jdbc; text formats want a schema, which is never inferred."""
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    reader = reader.schema(schema) if schema else reader
    return reader.load() if fmt == "jdbc" else reader.load(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return read(spark, f"{sf_dir}/{name}.parquet")


def prepare(df: DataFrame, key: str, col: str, normalise: tuple[str, ...] = ()) -> DataFrame:
    """(id, s): the two columns a match needs, null strings and null keys left out as they match nothing."""
    if dict(df.dtypes)[col] != "string":
        raise TypeError(f"{col} is not a string column")
    s = normalised(F.col(col), normalise) if normalise else F.col(col)
    return df.select(F.col(key).alias("id"), s.alias("s")).where("id is not null and s is not null")


def problems(df: DataFrame, key: str, col: str, pads: tuple[str, str] = PADS) -> DataFrame:
    """(problem, rows): null keys, repeated keys, null strings and strings that hold a pad symbol."""
    rows = df.select(F.col(key).alias("id"), F.col(col).alias("s"))
    counts = rows.groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("s").isNull()).alias("null_strings"), F.count_if(holds_pad(F.col("s"), pads)).alias("pad_symbols"))
    one = counts.agg(
        F.coalesce(F.sum(F.when(F.col("id").isNull(), F.col("n"))), F.lit(0)).alias("null_keys"),
        F.coalesce(F.sum(F.when(F.col("id").isNotNull() & (F.col("n") > 1), F.col("n"))), F.lit(0)).alias("repeated_keys"),
        F.coalesce(F.sum("null_strings"), F.lit(0)).alias("null_strings"),
        F.coalesce(F.sum("pad_symbols"), F.lit(0)).alias("pad_symbols"),
    )
    return one.unpivot([], one.columns, "problem", "rows")


def require_valid(df: DataFrame, key: str, col: str) -> DataFrame:
    """df itself, after a check that its keys and strings can be joined."""
    bad = {r["problem"]: r["rows"] for r in problems(df, key, col).where("rows > 0 and problem <> 'null_strings'").collect()}
    if bad:
        raise ValueError(f"{key}, {col}: {bad}")
    return df


def write(df: DataFrame, target: str, fmt: str = "parquet", mode: str = "error", partition_by: tuple[str, ...] = ()) -> None:
    """A file sink, or ``noop`` to run a plan for its time alone."""
    writer = df.write.format(fmt).mode("overwrite" if fmt == "noop" else mode)
    writer = writer.partitionBy(*partition_by) if partition_by else writer
    writer.save() if fmt == "noop" else writer.save(target)
