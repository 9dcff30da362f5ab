"""The three filters, each on its own, and the completion for short strings.

Candidate pairs are DataFrames (id1, id2, n1, n2, shared). Matches are joined
grams (id1, id2, pos1, pos2, gram, n1, n2).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearstring.functions import bounds

PAIR = ["id1", "id2", "n1", "n2"]


def length_cond(n1: Column, n2: Column, k: int) -> Column:
    return F.abs(n1 - n2) <= F.lit(k)


def position_cond(p1: Column, p2: Column, k: int) -> Column:
    return F.abs(p1 - p2) <= F.lit(k)


def overlap(matches: DataFrame, measure: str = "pairs", k: int = 0) -> DataFrame:
    """(id1, id2, n1, n2, shared) by one of three measures, none of which counts distinct grams.

    pairs: joined rows; bag: for every gram the smaller of its two counts;
    banded_bag: for every gram the largest one-to-one matching of its positions within k.
    """
    if measure == "pairs":
        return matches.groupBy(*PAIR).agg(F.count(F.lit(1)).alias("shared"))
    one = matches.groupBy(*PAIR, "gram").agg(F.array_sort(F.collect_set("pos1")).alias("a"), F.array_sort(F.collect_set("pos2")).alias("b"))
    if measure == "bag":
        shared = F.least(F.size("a"), F.size("b"))
    elif measure == "banded_bag":
        shared = _matching(F.col("a"), F.col("b"), k)
    else:
        raise ValueError(f"unknown measure {measure}")
    return one.groupBy(*PAIR).agg(F.sum(shared.cast("long")).alias("shared"))


def _matching(a: Column, b: Column, k: int) -> Column:
    """Greedy over sorted positions: each takes the first free partner within k."""
    start = F.struct(F.lit(-(1 << 30)).alias("last"), F.lit(0).alias("n"))

    def step(acc, p):
        free = F.filter(b, lambda x: (x > acc["last"]) & (F.abs(x - p) <= F.lit(k)))
        partner = F.get(free, F.lit(0))
        return F.when(partner.isNull(), acc).otherwise(F.struct(partner.alias("last"), (acc["n"] + 1).alias("n")))

    return F.aggregate(a, start, step, lambda acc: acc["n"])


def bag_overlap(b1: DataFrame, b2: DataFrame, k: int | None, self_join: bool = False) -> DataFrame:
    """The measure ``bag`` from gram bags, which are smaller than gram tables where grams repeat; k filters lengths."""
    b1, b2 = (b.select(F.col("id").alias(f"id{i}"), F.col("n").alias(f"n{i}"), F.col("cnt").alias(f"c{i}"), "gram") for i, b in ((1, b1), (2, b2)))
    met = b1.join(b2, "gram")
    met = met.where("id1 < id2") if self_join else met
    met = met.where(length_cond(F.col("n1"), F.col("n2"), k)) if k is not None else met
    return met.groupBy(*PAIR).agg(F.sum(F.least("c1", "c2")).alias("shared"))


def count_filter(shared: DataFrame, q: int, k: int) -> DataFrame:
    return shared.where(F.col("shared") >= bounds.min_shared(F.col("n1"), F.col("n2"), q, k))


def length_pairs(left: DataFrame, right: DataFrame, k: int, self_join: bool = False) -> DataFrame:
    """Pairs of strings whose lengths differ by at most k, by an equi-join on the lengths of the band; shared is 0."""
    a = left.select(F.col("sid").alias("id1"), F.col("n").alias("n1"), F.explode(F.sequence(F.col("n") - k, F.col("n") + k)).alias("n2"))
    b = right.select(F.col("sid").alias("id2"), F.col("n").alias("n2"))
    met = a.join(b, "n2")
    met = met.where("id1 < id2") if self_join else met
    return met.select(*PAIR, F.lit(0).cast("long").alias("shared"))


def short_pairs(left: DataFrame, right: DataFrame, k: int, cutoff: int, self_join: bool = False) -> DataFrame:
    """Pairs of strings of at most ``cutoff`` characters, for which the count filter demands nothing and may meet nothing."""
    return length_pairs(left.where(F.col("n") <= cutoff), right.where(F.col("n") <= cutoff), k, self_join)


def diagonal_filter(matches: DataFrame, q: int, k: float, beta: float, bound: str = "safe", diagonal: bool = True) -> DataFrame:
    """Count filter for block moves, and the sum over the best diagonals of the surviving segments.

    The matches of a pair are counted by diagonal first; the second grouping is by a
    prefix of the first one's keys.
    """
    by = matches.groupBy(*PAIR, (F.col("pos2") - F.col("pos1")).alias("diagonal")).agg(F.count(F.lit(1)).alias("c"))
    counts = by.groupBy(*PAIR).agg(F.sum("c").alias("shared"), F.sort_array(F.collect_list("c"), asc=False).alias("cs"))
    n1, n2 = F.col("n1"), F.col("n2")
    kept = counts.where(F.col("shared") >= bounds.min_shared_blocks(n1, n2, q, k, beta, bound))
    if diagonal:
        best = F.aggregate(F.slice("cs", 1, bounds.diagonals(k, beta)), F.lit(0).cast("long"), lambda a, c: a + c)
        kept = kept.where(best >= bounds.min_shared_blocks(n1, n2, q, k, beta, "safe"))
    return kept.drop("cs")
