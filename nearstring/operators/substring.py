"""Approximate substring join: pairs of a pattern and a text that holds a part within k edits of it."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearstring.functions import bounds
from nearstring.functions.grams import gram_bag, gram_table
from nearstring.functions.predicates import substring_distance_bits
from nearstring.plans.strategy import bounded_broadcast

from .joins import distinct_strings, expand, members

#: Short patterns, each of which meets every text, up to which they are broadcast.
MOST_SHORT = 10_000


def grams_of(s: str, q: int, pad: bool) -> list[str]:
    if pad and q > 1:
        s = "\x01" * (q - 1) + s + "\x02" * (q - 1)
    return [s[i : i + q] for i in range(len(s) - q + 1)]


def alignment_cost(pattern: str, text: str, q: int, k: int, form: str = "unpadded") -> tuple[bool, int]:
    """Whether the sparse alignment of gram sequences stays within its threshold, and the states it visited.

    The alignment may only begin where a pattern gram occurs in the text, paying one for
    each pattern gram before it; then grams that agree are free and an unmatched gram on
    either side, or on both, costs one; the text after the last pattern gram is free.
    For each cost in turn, the furthest pattern gram reached on each diagonal is kept,
    so only diagonals that an occurrence opened are ever touched.

    ``unpadded``: grams inside the strings alone, threshold k*q. ``padded_wide``: with end
    padding, whose 2(q - 1) grams an inner occurrence cannot match, added to the threshold.
    """
    pad = form == "padded_wide"
    if form not in ("unpadded", "padded_wide"):
        raise ValueError(f"unknown form {form}")
    p, t = grams_of(pattern, q, pad), grams_of(text, q, pad)
    limit, m, n = k * q + (2 * (q - 1) if pad else 0), len(p), len(t)
    if m <= limit:
        return True, 0
    at: dict[str, list[int]] = {}
    for j, g in enumerate(t):
        at.setdefault(g, []).append(j)
    reach: dict[int, int] = {}
    visited = 0
    for cost in range(limit + 1):
        grown: dict[int, int] = {}
        for d, i in reach.items():
            for e, far in ((d, i + 1), (d - 1, i + 1), (d + 1, i)):
                inside = far + e <= n or e == d - 1  # a step without text needs none
                if inside and far > grown.get(e, reach.get(e, -1)):
                    grown[e] = far
        for j in at.get(p[cost], ()):  # begin at this gram: the ones before it are paid
            if cost > grown.get(j - cost, reach.get(j - cost, -1)):
                grown[j - cost] = cost
        for d, i in grown.items():
            while i < m and 0 <= i + d < n and p[i] == t[i + d]:
                i += 1
                visited += 1
            visited += 1
            if i >= m:
                return True, visited
            reach[d] = i
    return False, visited


def alignment_filter(p: Column, t: Column, q: int, k: int, form: str = "unpadded") -> Column:
    """struct<passes boolean, visited bigint> of two string columns."""
    kind = T.StructType([T.StructField("passes", T.BooleanType()), T.StructField("visited", T.LongType())])

    @F.pandas_udf(kind)
    def run(a: pd.Series, b: pd.Series) -> pd.DataFrame:
        return pd.DataFrame([alignment_cost(x, y, q, k, form) for x, y in zip(a, b)], columns=["passes", "visited"])

    return run(p, t)


def _checked(p: Column, t: Column, q: int, k: int, align: bool) -> Column:
    """Alignment filter and exact distance in one trip to Python; null above k."""

    @F.pandas_udf(T.IntegerType())
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        out = []
        for x, y in zip(a, b):
            d = None if align and not alignment_cost(x, y, q, k)[0] else substring_distance_bits(x, y)
            out.append(d if d is not None and d <= k else None)
        return pd.Series(out, dtype="Int32")

    return run(p, t)


def count_candidates(left: DataFrame, right: DataFrame, k: int, q: int = 2, measure: str = "bag", complete_short: bool = True) -> DataFrame:
    """(id1, id2, n1, n2, shared) of distinct patterns and texts: enough common inner grams, whatever the positions and lengths.

    ``bag`` joins counts by gram, so that a long text with a frequent gram gives one row
    for it; ``pairs`` joins every occurrence. Patterns too short for a demand meet all texts.
    """
    if measure == "bag":
        a, b = gram_bag(left, q, "sid", pad=False), gram_bag(right, q, "sid", pad=False)
        rows = F.sum(F.least("cnt1", "cnt2"))
    else:
        a, b = (gram_table(x, q, "sid", pad=False).withColumn("cnt", F.lit(1)) for x in (left, right))
        rows = F.count(F.lit(1))
    a = a.select(F.col("id").alias("id1"), F.col("n").alias("n1"), F.col("cnt").alias("cnt1"), "gram")
    b = b.select(F.col("id").alias("id2"), F.col("n").alias("n2"), F.col("cnt").alias("cnt2"), "gram")
    cutoff = bounds.substring_cutoff(q, k)
    shared = a.where(F.col("n1") > cutoff).join(b, "gram").groupBy("id1", "id2", "n1", "n2").agg(rows.alias("shared"))
    found = shared.where(F.col("shared") >= bounds.min_shared_substring(F.col("n1"), q, k))
    return found.unionByName(short_patterns(left, right, cutoff)) if complete_short else found


#: Seeds up to which they are broadcast, and the share of texts that gram frequencies are taken from.
MOST_SEEDS, SAMPLE_SHARE = 1_000_000, 16


def _rare_disjoint(grams: Column, q: int, k: int) -> Column:
    """Of an array of (freq, pos, gram) in that order, k + 1 that do not overlap, rare ones first; where that ends early, those at 1, q + 1, 2q + 1 ..."""
    empty = F.filter(grams, lambda g: F.lit(False))

    def step(acc, g):
        free = (F.size(acc) < F.lit(k + 1)) & ~F.exists(acc, lambda c: F.abs(c["pos"] - g["pos"]) < F.lit(q))
        return F.when(free, F.concat(acc, F.array(g))).otherwise(acc)

    chosen = F.aggregate(grams, empty, step)
    tiles = F.filter(grams, lambda g: (F.pmod(g["pos"] - F.lit(1), F.lit(q)) == 0) & (g["pos"] <= F.lit(k * q + 1)))
    return F.when(F.size(chosen) == k + 1, chosen).otherwise(tiles)


def seed_candidates(left: DataFrame, right: DataFrame, k: int, q: int = 2) -> DataFrame:
    """(id1, id2) of distinct patterns and texts: the text has one of k + 1 disjoint grams of the pattern, of which k edits must leave one.

    The grams are rare ones, by their frequency in a share of the texts, which guides the choice alone. They
    are few, so the texts' grams meet them where they are made. Patterns too short for k + 1 grams meet all texts.
    """
    cutoff = bounds.substring_cutoff(q, k)
    own = gram_table(left.where(F.col("n") > cutoff), q, "sid", pad=False)
    theirs = gram_table(right, q, "sid", pad=False).select(F.col("id").alias("id2"), "gram")
    sample = gram_table(right.where(F.pmod(F.xxhash64("sid"), F.lit(SAMPLE_SHARE)) == 0), q, "sid", pad=False)
    freq = sample.join(bounded_broadcast(own.select("gram").distinct(), MOST_SEEDS), "gram", "left_semi").groupBy("gram").agg(F.count(F.lit(1)).alias("freq"))
    known = own.join(freq, "gram", "left").groupBy("id").agg(F.array_sort(F.collect_list(F.struct(F.coalesce("freq", F.lit(0)).alias("freq"), "pos", "gram"))).alias("grams"))
    seeds = known.select(F.col("id").alias("id1"), F.explode(_rare_disjoint(F.col("grams"), q, k)).alias("seed")).select("id1", F.col("seed.gram").alias("gram")).distinct()
    met = theirs.join(bounded_broadcast(seeds, MOST_SEEDS), "gram").select("id1", "id2").distinct()
    return met.unionByName(short_patterns(left, right, cutoff).select("id1", "id2"))


def short_patterns(left: DataFrame, right: DataFrame, cutoff: int) -> DataFrame:
    """Every text for each pattern of at most ``cutoff`` characters; there are few such strings, and their number is checked."""
    a = left.where(F.col("n") <= cutoff).select(F.col("sid").alias("id1"), F.col("n").alias("n1"))
    b = right.select(F.col("sid").alias("id2"), F.col("n").alias("n2"))
    return b.join(bounded_broadcast(a, MOST_SHORT)).select("id1", "id2", "n1", "n2", F.lit(0).cast("long").alias("shared"))


def approx_substring_join(left: DataFrame, right: DataFrame, k: int, q: int = 2, filters=frozenset({"count", "alignment"}), verify: bool = True, measure: str = "bag", strategy: str = "auto") -> DataFrame:
    """Pairs of rows (id, s), patterns left and texts right: (id1, id2, s1, s2, dist), dist to the nearest part of the text.

    Without ``verify`` dist is null and pairs are what the chosen filters leave. The empty part
    counts as a part: a pattern of at most k characters matches every text. ``strategy``:
    ``count`` joins all grams for the count filter; ``seeds`` joins k + 1 rare grams of each pattern
    alone, a weaker demand of far fewer rows; auto: seeds where all filters are on and pairs are verified.
    """
    l, r = distinct_strings(left), distinct_strings(right)
    if strategy == "auto":
        strategy = "seeds" if verify and {"count", "alignment"} <= set(filters) else "count"
    if strategy == "seeds":
        pairs = seed_candidates(l, r, k, q)
    elif "count" in filters:
        pairs = count_candidates(l, r, k, q, measure).select("id1", "id2")
    else:
        pairs = r.select(F.col("sid").alias("id2")).crossJoin(l.select(F.col("sid").alias("id1"))).select("id1", "id2")
    met = pairs.join(l.select(F.col("sid").alias("id1"), F.col("s").alias("s1")), "id1").join(r.select(F.col("sid").alias("id2"), F.col("s").alias("s2")), "id2")
    align = "alignment" in filters
    if verify and k == 0:
        found = met.where(F.contains("s2", "s1")).withColumn("dist", F.lit(0))
    elif verify:
        found = met.withColumn("dist", _checked(F.col("s1"), F.col("s2"), q, k, align)).where("dist is not null")
    else:
        kept = met.where(alignment_filter(F.col("s1"), F.col("s2"), q, k)["passes"]) if align else met
        found = kept.withColumn("dist", F.lit(None).cast("int"))
    return expand(found, members(left, l), members(right, r)).select("id1", "id2", "s1", "s2", "dist")
