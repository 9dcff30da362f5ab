"""Choice of the gram length, and estimates of the gram join."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearstring.functions.grams import gram_table

from . import metrics


def suggest_q(rel: DataFrame) -> DataFrame:
    """(alphabet, mean_len, q_theory, q_suggested): the logarithm of the mean length to the base of the alphabet, and 2 or 3 as measured to be best."""
    s = rel.where("s is not null")
    chars = s.select(F.explode(F.split("s", "")).alias("c")).where("c <> ''").agg(F.count_distinct("c").alias("alphabet"))
    mean = s.agg(F.round(F.avg(F.char_length("s")), 6).alias("mean_len"))
    theory = F.when((F.col("alphabet") > 1) & (F.col("mean_len") > 0), F.round(F.log("mean_len") / F.log("alphabet"), 6))
    return chars.join(F.broadcast(mean)).select("alphabet", "mean_len", theory.alias("q_theory"), F.greatest(F.lit(2), F.least(F.lit(3), F.coalesce(F.round(theory), F.lit(2)))).cast("long").alias("q_suggested"))


def sweep_q(rel: DataFrame, ks: list[int], qs: list[int], fraction: float = 1.0) -> DataFrame:
    """Candidate sizes of all filters for several gram lengths, on a sample of rows if a fraction is given."""
    rows = rel if fraction >= 1 else rel.where(F.pmod(F.xxhash64("id"), F.lit(1 << 20)) < F.lit(int(fraction * (1 << 20))))
    return reduce(DataFrame.unionByName, [metrics.filtered_sizes(rows, ks, q) for q in qs])


def gram_frequencies(rel: DataFrame, q: int) -> DataFrame:
    return gram_table(rel, q).groupBy("gram").agg(F.count(F.lit(1)).alias("freq"))


def estimate_gram_join(left: DataFrame, right: DataFrame, q: int, fraction: float | None = None) -> DataFrame:
    """(rows_joined) of the plain gram join from frequencies alone; from a sample of both sides if a fraction is given."""
    if fraction is not None:
        left, right = (x.where(F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(1 << 20)) < F.lit(int(fraction * (1 << 20)))) for salt, x in ((1, left), (2, right)))
    f1, f2 = gram_frequencies(left, q), gram_frequencies(right, q).withColumnRenamed("freq", "freq2")
    rows = F.coalesce(F.sum(F.col("freq") * F.col("freq2")), F.lit(0))
    return f1.join(f2, "gram").agg((F.round(rows / F.lit(fraction * fraction)).cast("long") if fraction is not None else rows).alias("rows_joined"))


def gram_skew(rel: DataFrame, q: int, top: int = 20) -> DataFrame:
    """The most frequent grams and the rows that each adds to a self-join."""
    return gram_frequencies(rel, q).orderBy(F.desc("freq"), "gram").limit(top).select("gram", "freq", (F.col("freq") * F.col("freq")).alias("join_rows"))
