"""Chat formatting: collapse cumulative snapshots, then render, on SQL functions alone.

A logged conversation that is a beginning of a longer one is a snapshot of it.
Each turn is hashed with its position; the running sum of these hashes over a
conversation is a hash of every beginning of it. A conversation is a snapshot if
its whole hash, with its number of turns, is that of a beginning inside another.
Equal conversations are first counted as one, so a much repeated one costs no more
than another. Anti-joins keep the maximal conversations, and only these have
their texts gathered and rendered.

Turns are ordered by turn, then role and text; numbering may have gaps, and rows
that repeat a turn are turns of their own. Null role renders as ``unknown`` and
null text as the empty string, and each differs from any value in comparison.
Rows without conv_id belong to no conversation and go. Marks of the format inside
a text are escaped. Empty tables give no rows and extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ._common import save, table

#: Marks of the rendered format. Fixed values.
OPEN, CLOSE, ESCAPED = "<|", "|>", "<\\|"
#: Independent sums that make one beginning's hash, each of terms under 2**40: no sum overflows below 2**23 turns.
SUMS = 3


def _order():
    return [F.col("turn").asc_nulls_first(), F.col("role").asc_nulls_first(), F.col("text_key").asc_nulls_first()]


def beginnings(turns: DataFrame) -> DataFrame:
    """(conv_id, pos, h0..): the hash of the first pos turns, for each turn of each conversation."""
    rows = turns.where(F.col("conv_id").isNotNull()).select("conv_id", "turn", "role", F.md5(F.col("text").cast("binary")).alias("text_key"))
    turns_so_far = Window.partitionBy("conv_id").orderBy(*_order())
    rows = rows.withColumn("pos", F.row_number().over(turns_so_far))
    running = turns_so_far.rowsBetween(Window.unboundedPreceding, Window.currentRow)
    parts = ["pos", F.col("role").isNull(), F.coalesce("role", F.lit("")), F.col("text_key").isNull(), F.coalesce("text_key", F.lit(""))]
    sums = [F.sum(F.shiftrightunsigned(F.xxhash64(F.lit(1000 + i), *parts), 24)).over(running).alias(f"h{i}") for i in range(SUMS)]
    return rows.select("conv_id", "pos", *sums)


def maximal(turns: DataFrame) -> DataFrame:
    """(conv_id, n_turns, n_copies) of each conversation that no longer one begins with; of equal ones the smallest conv_id."""
    key = ["pos", *(f"h{i}" for i in range(SUMS))]
    steps = save(beginnings(turns), "beginnings")
    sizes = steps.groupBy("conv_id").agg(F.max(F.struct(*key)).alias("last"))
    whole = sizes.select("conv_id", "last.*").groupBy(*key).agg(F.min("conv_id").alias("conv_id"), F.count(F.lit(1)).alias("n_copies"))
    ends = sizes.select("conv_id", F.col("last.pos").alias("n_turns"))
    inner = steps.join(ends, "conv_id").where(F.col("pos") < F.col("n_turns")).select(*key).distinct()
    return whole.join(inner, key, "left_anti").select("conv_id", F.col("pos").cast("long").alias("n_turns"), "n_copies")


def render(turns: DataFrame) -> DataFrame:
    """(conv_id, text): each conversation as one text, turn by turn."""
    clean = F.replace(F.coalesce("text", F.lit("")), F.lit(OPEN), F.lit(ESCAPED))
    role = F.replace(F.coalesce("role", F.lit("unknown")), F.lit(OPEN), F.lit(ESCAPED))
    line = F.concat(F.lit(OPEN), role, F.lit(CLOSE + "\n"), clean, F.lit("\n" + OPEN + "end" + CLOSE + "\n"))
    rows = turns.where(F.col("conv_id").isNotNull()).select("conv_id", "turn", "role", F.md5(F.col("text").cast("binary")).alias("text_key"), line.alias("line"))
    lines = F.array_sort(F.collect_list(F.struct(F.coalesce(F.col("turn"), F.lit(-(1 << 63))).alias("a"), F.col("role").isNotNull().alias("b"), F.coalesce("role", F.lit("")).alias("c"), F.col("text_key").isNotNull().alias("d"), F.coalesce("text_key", F.lit("")).alias("e"), "line")))
    return rows.groupBy("conv_id").agg(F.array_join(F.transform(lines, lambda s: s["line"]), "").alias("text"))


def chat_texts(turns: DataFrame) -> DataFrame:
    """conv_id, n_turns, n_copies and rendered text of each maximal conversation."""
    chosen = maximal(turns)
    kept = turns.join(chosen.select("conv_id"), "conv_id", "left_semi")
    return render(kept).join(chosen, "conv_id").select("conv_id", "n_turns", "n_copies", "text")


def op5_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_texts(table(spark, sf_dir, "conversations"))


ORACLE = r"""
WITH t AS (
  SELECT conv_id, turn, role, text, row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role NULLS FIRST, md5(text) NULLS FIRST) AS pos,
    concat('<|', replace(coalesce(role, 'unknown'), '<|', '<\|'), '|>', chr(10), replace(coalesce(text, ''), '<|', '<\|'), chr(10), '<|end|>', chr(10)) AS line,
    concat(CASE WHEN role IS NULL THEN 'n' ELSE 'r' || md5(role) END, CASE WHEN text IS NULL THEN 'n' ELSE 't' || md5(text) END) AS k
  FROM conversations WHERE conv_id IS NOT NULL
), c AS (
  SELECT conv_id, count(*) AS n, list(k ORDER BY pos) AS ks, string_agg(line, '' ORDER BY pos) AS txt FROM t GROUP BY conv_id
), e AS (
  SELECT min(conv_id) AS conv_id, n, ks, count(*) AS n_copies FROM c GROUP BY n, ks
), inside AS (
  SELECT DISTINCT ks[1:p] AS ks FROM (SELECT ks, unnest(range(1, n)) AS p FROM e)
)
SELECT e.conv_id, CAST(e.n AS BIGINT) AS n_turns, CAST(e.n_copies AS BIGINT) AS n_copies, c.txt AS text
FROM e JOIN c USING (conv_id) WHERE e.ks NOT IN (SELECT ks FROM inside)
"""
