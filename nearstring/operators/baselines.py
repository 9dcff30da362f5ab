"""What the filtered join is compared with: distance as the join predicate, and filters inside a pair function."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearstring.functions import bounds
from nearstring.functions.grams import positional_grams
from nearstring.functions.predicates import banded_distance
from nearstring.sources.shared import save

from .joins import ALL, distinct_strings, expand, expanded_self, looped_pairs, members, stored


def _sides(left: DataFrame, right: DataFrame) -> tuple[DataFrame, DataFrame]:
    return left.select(F.col("id").alias("id1"), F.col("s").alias("s1")), right.select(F.col("id").alias("id2"), F.col("s").alias("s2"))


def _distance(engine: str, k: int) -> Column:
    if engine == "native":
        return F.levenshtein("s1", "s2", k)

    @F.pandas_udf(T.IntegerType())
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([banded_distance(x, y, k) for x, y in zip(a, b)], dtype="int32")

    return run("s1", "s2")


def naive_join(left: DataFrame, right: DataFrame, k: int, engine: str = "native", self_join: bool = False) -> DataFrame:
    """The distance as join predicate: a nested loop over all pairs. ``python`` makes it opaque to the engine; ``native`` asks it of different strings, and multiplies out equal ones."""
    a, b = _sides(left, right)
    if engine == "native":
        left = stored(left)
        l = save(distinct_strings(left), "strings")
        if self_join:
            return expanded_self(left, l, looped_pairs(l, l, k, True))
        right = stored(right)
        r = save(distinct_strings(right), "strings")
        return expand(looped_pairs(l, r, k), members(left, l), members(right, r))
    met = a.join(b, F.col("id1") < F.col("id2")) if self_join else a.crossJoin(b)
    return met.withColumn("dist", _distance(engine, k)).where("dist >= 0").select("id1", "id2", "s1", "s2", "dist")


def _pass(a: str, b: str, k: int, q: int, chosen: frozenset) -> bool:
    """The filters on one pair of strings, as a function sees them: grams are made anew for every pair."""
    if "length" in chosen and abs(len(a) - len(b)) > k:
        return False
    if not chosen & {"count", "position"} or max(len(a), len(b)) <= bounds.short_cutoff(q, k):
        return True
    x, y = ("\x01" * (q - 1) + s + "\x02" * (q - 1) for s in (a, b))
    places: dict[str, list[int]] = {}
    for j in range(len(y) - q + 1):
        places.setdefault(y[j : j + q], []).append(j)
    near = "position" in chosen
    shared = sum(not near or abs(i - j) <= k for i in range(len(x) - q + 1) for j in places.get(x[i : i + q], ()))
    return shared >= (bounds.min_shared(len(a), len(b), q, k) if "count" in chosen else 1)


def filter_in_udf_join(left: DataFrame, right: DataFrame, k: int, q: int = 2, filters=ALL, engine: str = "python", self_join: bool = False) -> DataFrame:
    """Filters and distance inside the pair function: still a nested loop over all pairs."""
    chosen = frozenset(filters)
    a, b = _sides(left, right)
    if engine == "native":
        a, b = (x.withColumn(f"g{i}", positional_grams(F.col(f"s{i}"), q)).withColumn(f"n{i}", F.char_length(f"s{i}")) for i, x in ((1, a), (2, b)))
    met = a.join(b, F.col("id1") < F.col("id2")) if self_join else a.crossJoin(b)
    if engine == "python":

        @F.pandas_udf(T.IntegerType())
        def run(x: pd.Series, y: pd.Series) -> pd.Series:
            return pd.Series([banded_distance(p, r, k) if _pass(p, r, k, q, chosen) else -1 for p, r in zip(x, y)], dtype="int32")

        return met.withColumn("dist", run("s1", "s2")).where("dist >= 0").select("id1", "id2", "s1", "s2", "dist")
    cond = F.lit(True)
    if "length" in chosen:
        cond &= F.abs(F.col("n1") - F.col("n2")) <= k
    if chosen & {"count", "position"}:
        band = k if "position" in chosen else 1 << 30
        near = F.transform("g1", lambda x: F.size(F.filter("g2", lambda y: (y["gram"] == x["gram"]) & (F.abs(y["pos"] - x["pos"]) <= F.lit(band)))))
        least = bounds.min_shared(F.col("n1"), F.col("n2"), q, k) if "count" in chosen else F.lit(1)
        cond &= (F.greatest("n1", "n2") <= bounds.short_cutoff(q, k)) | (F.aggregate(near, F.lit(0), lambda acc, c: acc + c) >= least)
    return met.where(cond).withColumn("dist", F.levenshtein("s1", "s2", k)).where("dist >= 0").select("id1", "id2", "s1", "s2", "dist")


def exact_join(left: DataFrame, right: DataFrame) -> DataFrame:
    a, b = _sides(left, right)
    return a.join(b, F.col("s1") == F.col("s2")).select("id1", "id2", "s1", "s2", F.lit(0).alias("dist"))
