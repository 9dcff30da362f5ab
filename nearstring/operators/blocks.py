"""Joins under the extended distance, in which a block of characters moves at cost beta."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearstring.functions import bounds
from nearstring.functions.grams import gram_table
from nearstring.functions.predicates import block_edit_distance

from . import filters as fl
from .joins import distinct_strings, expand, gram_matches, members


def block_candidates(left: DataFrame, right: DataFrame, k: float, q: int = 2, beta: float = 1.0, bound: str = "safe", diagonal: bool = True, self_join: bool = False, complete_short: bool = True, strategy: str = "auto") -> DataFrame:
    """(id1, id2, n1, n2, shared) of distinct strings: lengths within k, enough common grams, enough of them on few diagonals.

    Moves keep lengths but not positions, so there is no position filter. ``bound="printed"``
    is the published bound, alone, for comparison.
    """
    edits = math.floor(k + 1e-9)
    g1 = gram_table(left, q, "sid")
    g2 = g1 if self_join else gram_table(right, q, "sid")
    met = gram_matches(g1, g2, edits, None, strategy, self_join)
    kept = fl.diagonal_filter(met, q, k, beta, bound, diagonal and bound == "safe")
    cutoff = bounds.block_cutoff(q, k, beta)
    if not complete_short:
        return kept
    return kept.where(F.greatest("n1", "n2") > cutoff).unionByName(fl.short_pairs(left, right, edits, cutoff, self_join))


def approx_block_join(left: DataFrame, right: DataFrame, k: float, q: int = 2, beta: float = 1.0, bound: str = "safe", diagonal: bool = True, verify: bool = True) -> DataFrame:
    """Pairs of rows within extended distance k: (id1, id2, s1, s2, dist double); dist is null without ``verify``.

    Pairs whose plain distance is at most beta are settled by the built-in distance, as no move
    can improve on it; only the rest go to Python, to a search bounded by k for any number of moves.
    """
    l, r = distinct_strings(left), distinct_strings(right)
    pairs = block_candidates(l, r, k, q, beta, bound, diagonal).select("id1", "id2")
    met = pairs.join(l.select(F.col("sid").alias("id1"), F.col("s").alias("s1")), "id1").join(r.select(F.col("sid").alias("id2"), F.col("s").alias("s2")), "id2")
    if verify:
        plain = met.withColumn("plain", F.levenshtein("s1", "s2"))
        easy = plain.where((F.col("plain") <= F.lit(beta)) & (F.col("plain") <= F.lit(k))).withColumn("dist", F.col("plain").cast("double"))
        rest = plain.where(F.col("plain") > F.lit(min(beta, k))).withColumn("dist", block_edit_distance(F.col("s1"), F.col("s2"), beta, k)).where("dist is not null")
        found = easy.unionByName(rest).drop("plain")
    else:
        found = met.withColumn("dist", F.lit(None).cast("double"))
    return expand(found, members(left, l), members(right, r)).select("id1", "id2", "s1", "s2", "dist")
