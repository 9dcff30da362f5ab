"""Connected components by alternating star contractions, each round a saved table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nearstring.sources.shared import discard, save


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """From links (a, b) of long ids: (node, root) for every linked node, root the smallest id it reaches.

    A round links the larger neighbours of every node to its smallest neighbour,
    then does the same on the smaller side; the rounds end when nothing moves,
    which takes a number of rounds about logarithmic in the longest path. Group
    minima are partial aggregates and hubs only meet their minimum in a join, so
    no node's neighbours are ever gathered in one place.
    """
    big, small = F.greatest("a", "b"), F.least("a", "b")
    now = save(edges.where("a <> b").select(big.alias("u"), small.alias("v")).distinct(), "links")
    mark = _mark(now)
    for _ in range(most_rounds):
        if mark[0] == 0:
            break
        after = save(_round(now), "links")
        seen = _mark(after)
        discard(now)
        now = after
        if seen == mark:
            break
        mark = seen
    else:
        raise RuntimeError("components did not settle")
    stars = now.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return stars.unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())


def _mark(links: DataFrame) -> tuple[int, int, int]:
    parts = F.xxhash64("u", "v")
    row = links.agg(F.count(F.lit(1)), F.sum(F.shiftright(parts, 32)), F.sum(parts.bitwiseAND(F.lit(0xFFFFFFFF)))).first()
    return row[0], row[1] or 0, row[2] or 0


def _round(links: DataFrame) -> DataFrame:
    both = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
    large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
    least = large.groupBy("u").agg(F.min("v").alias("m"))
    other = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return other.unionByName(least.select("u", F.col("m").alias("v"))).distinct()


def clusters(rel: DataFrame, pairs: DataFrame) -> DataFrame:
    """(id, cluster_id) of every row: the smallest id it is connected with by matching pairs, itself if it matches nothing."""
    roots = components(pairs.select(F.col("id1").alias("a"), F.col("id2").alias("b")))
    return rel.select("id").join(roots.withColumnRenamed("node", "id"), "id", "left").select("id", F.coalesce("root", "id").alias("cluster_id"))
