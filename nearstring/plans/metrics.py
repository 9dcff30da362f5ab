"""Cost and accuracy measures: candidate sizes, gram-join sizes, table sizes, times."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nearstring.functions import bounds
from nearstring.functions.grams import gram_table
from nearstring.operators.joins import approx_self_join, distinct_strings, gram_matches
from nearstring.sources.shared import save

from .pair_sums import pair_sums
from .strategy import plan_shape, save_bucketed

__all__ = ["COMBOS", "accuracy", "alignment_counters", "build_time", "candidate_sizes", "cross_size", "filtered_sizes", "gram_join_sizes", "gram_table_bytes", "length_histogram", "plan_shape", "timed", "true_size"]

#: The subsets of the three filters: L length, P position, C count.
COMBOS = ("none", "L", "P", "C", "LP", "LC", "PC", "LPC")


def gram_table_bytes(rel: DataFrame, q: int, extra_bytes: int = 12) -> DataFrame:
    """(rows, predicted, bound, bound_holds): size of the gram table by the space model, and its linear bound, valid for a mean length of at least q - 1."""
    one = rel.where("s is not null").agg(F.count(F.lit(1)).alias("strings"), F.coalesce(F.sum(F.char_length("s")), F.lit(0)).alias("chars"))
    rows = F.col("chars") + F.col("strings") * F.lit(q - 1)
    width = F.lit(q + extra_bytes)
    return one.select(rows.alias("rows"), (width * rows).alias("predicted"), (2 * width * F.col("chars")).alias("bound"), (F.col("chars") >= F.col("strings") * F.lit(q - 1)).alias("bound_holds"))


def length_histogram(rel: DataFrame, width: int = 1) -> DataFrame:
    bucket = (F.floor(F.char_length("s") / F.lit(width)) * F.lit(width)).cast("long")
    return rel.where("s is not null").groupBy(bucket.alias("len_bucket")).agg(F.count(F.lit(1)).alias("cnt"))


def _pair_weight(strings: DataFrame, met: DataFrame) -> DataFrame:
    """Add w, the number of row pairs that a pair of distinct strings, or a string with itself, stands for."""
    a = strings.select(F.col("sid").alias("id1"), F.col("copies").alias("c1"))
    b = strings.select(F.col("sid").alias("id2"), F.col("copies").alias("c2"))
    own = F.floor(F.col("c1") * (F.col("c1") - 1) / 2).cast("long")
    return met.join(a, "id1").join(b, "id2").withColumn("w", F.when(F.col("id1") == F.col("id2"), own).otherwise(F.col("c1") * F.col("c2")))


def cross_size(rel: DataFrame) -> DataFrame:
    n = F.count(F.lit(1))
    return rel.where("s is not null").agg(F.floor(n * (n - 1) / 2).cast("long").alias("cross_pairs"))


def true_size(rel: DataFrame, k: int, q: int = 2) -> DataFrame:
    """Number of row pairs within k edits, without listing the pairs of equal rows."""
    strings = distinct_strings(rel)
    found = approx_self_join(rel, k, q, expanded=False).select("id1", "id2")
    same = strings.where("copies > 1").select(F.col("sid").alias("id1"), F.col("sid").alias("id2"))
    return _pair_weight(strings, found.unionByName(same)).agg(F.coalesce(F.sum("w"), F.lit(0)).alias("true_pairs"))


def _true_sizes(rel: DataFrame, strings: DataFrame, ks: list[int], q: int) -> DataFrame:
    """(k, true_pairs) for all thresholds, from one join under the largest."""
    found = approx_self_join(rel, max(ks), q, expanded=False, strings=strings).select("id1", "id2", "dist")
    same = strings.where("copies > 1").select(F.col("sid").alias("id1"), F.col("sid").alias("id2"), F.lit(0).alias("dist"))
    sums = _pair_weight(strings, found.unionByName(same)).agg(*[F.coalesce(F.sum(F.when(F.col("dist") <= k, F.col("w"))), F.lit(0)).alias(str(k)) for k in ks])
    return sums.unpivot([], sums.columns, "k", "true_pairs").select(F.col("k").cast("int").alias("k"), "true_pairs")


def _length_sizes(rel: DataFrame, ks: list[int]) -> DataFrame:
    """(k, candidates) of the length filter alone, from the histogram of lengths."""
    h = length_histogram(rel).select(F.col("len_bucket").alias("n"), "cnt")
    ks_ = F.explode(F.array(*map(F.lit, ks)))
    own = h.select(ks_.alias("k"), F.floor(F.col("cnt") * (F.col("cnt") - 1) / 2).cast("long").alias("w"))
    far = h.select(F.col("n").alias("n1"), F.col("cnt").alias("c1"), F.explode(F.sequence(F.lit(1), F.lit(max(ks)))).alias("d"))
    met = far.withColumn("n", F.col("n1") + F.col("d")).join(h, "n").select(ks_.alias("k"), "d", (F.col("c1") * F.col("cnt")).alias("w")).where("d <= k").drop("d")
    return own.unionByName(met).groupBy("k").agg(F.sum("w").alias("candidates"))


def candidate_sizes(rel: DataFrame, ks: list[int] = (1, 2, 3), q: int = 2, with_true: bool = True) -> DataFrame:
    """(k, q, combo, candidates, cross_pairs, true_pairs, pct_cross, ratio_true) of a self-join, pairs unordered.

    All thresholds and all eight filter combinations are sums over pairs, made where blocks of strings
    meet (``pair_sums``), so no joined gram and no pair is moved.
    Pairs with no common gram are left out of all combinations with P or C, as in the
    relational form; the completion for short strings is not part of this measure.
    """
    ks = list(ks)
    strings = save(distinct_strings(rel), "strings")
    long = pair_sums(strings, ks, q)
    cross = cross_size(rel)
    every = cross.select(F.explode(F.array(*map(F.lit, ks))).alias("k"), F.lit("none").alias("combo"), F.col("cross_pairs").alias("candidates"))
    lengths = _length_sizes(rel, ks).select("k", F.lit("L").alias("combo"), "candidates")
    out = long.unionByName(every).unionByName(lengths).join(F.broadcast(cross))
    if with_true:
        truth = _true_sizes(rel, strings, ks, q)
        out = out.join(F.broadcast(truth), "k")
    else:
        out = out.withColumn("true_pairs", F.lit(None).cast("long"))
    pct = F.round(F.when(F.col("cross_pairs") > 0, 100 * F.col("candidates") / F.col("cross_pairs")), 6)
    ratio = F.round(F.when(F.col("true_pairs") > 0, F.col("candidates") / F.col("true_pairs")), 6)
    return out.select(F.col("k").cast("long").alias("k"), F.lit(q).cast("long").alias("q"), "combo", "candidates", "cross_pairs", F.col("true_pairs").cast("long").alias("true_pairs"), pct.alias("pct_cross"), ratio.alias("ratio_true"))


def filtered_sizes(rel: DataFrame, ks: list[int], q: int) -> DataFrame:
    """(k, q, candidates) of all three filters together, for all thresholds from one gram join under the conditions of the largest."""
    strings, most = distinct_strings(rel), max(ks)
    g = gram_table(strings, q, "sid")
    met = gram_matches(g, g, most, most, self_join=True, identity=True)
    dn, dp = F.abs(F.col("n1") - F.col("n2")), F.abs(F.col("pos1") - F.col("pos2"))
    pairs = met.groupBy("id1", "id2", "n1", "n2").agg(*[F.count_if((dn <= k) & (dp <= k)).alias(f"p{k}") for k in ks])
    enough = {k: F.col(f"p{k}") >= F.greatest(F.lit(1), bounds.min_shared(F.col("n1"), F.col("n2"), q, k)) for k in ks}
    kept = pairs.where(reduce(Column.__or__, enough.values()))
    wide = _pair_weight(strings, kept).agg(*[F.coalesce(F.sum(F.when(test, F.col("w"))), F.lit(0)).alias(str(k)) for k, test in enough.items()])
    return wide.unpivot([], wide.columns, "k", "candidates").select(F.col("k").cast("long").alias("k"), F.lit(q).cast("long").alias("q"), F.col("candidates").cast("long").alias("candidates"))


def gram_join_sizes(rel: DataFrame, ks: list[int] = (1, 2, 3), q: int = 2) -> DataFrame:
    """(k, q, condition, rows_joined): joined grams of unordered row pairs, with no condition, with length, with length and position."""
    strings = distinct_strings(rel)
    g = gram_table(strings, q, "sid")
    met = gram_matches(g, g, self_join=True, identity=True)
    by_gap = met.groupBy("id1", "id2", F.least(F.abs(F.col("n1") - F.col("n2")), F.lit(max(ks) + 1)).alias("dn"), F.least(F.abs(F.col("pos1") - F.col("pos2")), F.lit(max(ks) + 1)).alias("dp")).agg(F.count(F.lit(1)).alias("c"))
    rows = F.col("w") * F.col("c")
    sums: list[Column] = []
    for k in ks:
        tests = {"equi": F.lit(True), "length": F.col("dn") <= k, "length_position": (F.col("dn") <= k) & (F.col("dp") <= k)}
        sums += [F.coalesce(F.sum(F.when(t, rows)), F.lit(0)).alias(f"{k} {name}") for name, t in tests.items()]
    wide = _pair_weight(strings, by_gap).agg(*sums)
    parts = F.split("what", " ")
    return wide.unpivot([], wide.columns, "what", "rows").select(parts[0].cast("long").alias("k"), F.lit(q).cast("long").alias("q"), parts[1].alias("condition"), F.col("rows").cast("long").alias("rows_joined"))


def accuracy(cands: DataFrame, truth: DataFrame) -> DataFrame:
    """(candidates, true_pairs, false_pos, false_neg, precision, recall) of pairs (id1, id2)."""
    a = cands.select("id1", "id2").distinct().withColumn("a", F.lit(1))
    b = truth.select("id1", "id2").distinct().withColumn("b", F.lit(1))
    one = a.join(b, ["id1", "id2"], "full").agg(F.count("a").alias("candidates"), F.count("b").alias("true_pairs"), F.count_if(F.col("a").isNotNull() & F.col("b").isNull()).alias("false_pos"), F.count_if(F.col("b").isNotNull() & F.col("a").isNull()).alias("false_neg"))
    hit = F.col("candidates") - F.col("false_pos")
    return one.select("*", F.when(F.col("candidates") > 0, F.round(hit / F.col("candidates"), 6)).alias("precision"), F.when(F.col("true_pairs") > 0, F.round(hit / F.col("true_pairs"), 6)).alias("recall"))


def alignment_counters(left: DataFrame, right: DataFrame, k: int, q: int = 2) -> DataFrame:
    """(pairs, passed, visited, full_table): states that the sparse alignment touched on the count filter's pairs, against all cells."""
    from nearstring.operators.substring import alignment_filter, count_candidates

    l, r = distinct_strings(left), distinct_strings(right)
    met = count_candidates(l, r, k, q).join(l.select(F.col("sid").alias("id1"), F.col("s").alias("s1")), "id1").join(r.select(F.col("sid").alias("id2"), F.col("s").alias("s2")), "id2")
    seen = met.select(alignment_filter(F.col("s1"), F.col("s2"), q, k).alias("f"), (F.greatest(F.col("n1") - q + 1, F.lit(0)) * F.greatest(F.col("n2") - q + 1, F.lit(0))).alias("cells"))
    return seen.agg(F.count(F.lit(1)).alias("pairs"), F.count_if("f.passes").alias("passed"), F.sum("f.visited").alias("visited"), F.sum(F.col("cells").cast("long")).alias("full_table"))


def timed(df: DataFrame, label: str) -> dict:
    """Run a plan for its time: wall seconds, and of its stages CPU seconds, other task seconds, shuffled, read and spilled bytes."""
    sc = df.sparkSession.sparkContext
    group = f"nearstring {label} {time.time_ns()}"
    sc.setJobGroup(group, label)
    began = time.perf_counter()
    try:
        df.write.format("noop").mode("overwrite").save()
    finally:
        wall = time.perf_counter() - began
        sc._jsc.clearJobGroup()
    out = {"label": label, "wall_s": wall, "cpu_s": 0.0, "io_s": 0.0, "shuffle_bytes": 0, "input_bytes": 0, "spill_bytes": 0}
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    store, tracker = sc._jsc.sc().statusStore(), sc.statusTracker()
    for job in tracker.getJobIdsForGroup(group):
        info = tracker.getJobInfo(job)
        for stage in info.stageIds if info else ():
            try:
                s = store.lastStageAttempt(stage)
            except Exception:  # a skipped stage has no attempt
                continue
            cpu = s.executorCpuTime() / 1e9
            out["cpu_s"] += cpu
            out["io_s"] += max(0.0, s.executorRunTime() / 1e3 - cpu)
            out["shuffle_bytes"] += s.shuffleWriteBytes()
            out["input_bytes"] += s.inputBytes()
            out["spill_bytes"] += s.diskBytesSpilled()
    return out


def build_time(rel: DataFrame, q: int, name: str = "nearstring_build", buckets: int = 8) -> dict:
    """Seconds to make the gram table and to store it hashed and sorted by gram, which stands for its index."""
    from .strategy import drop_table

    made = timed(gram_table(rel, q), "gram table")["wall_s"]
    began = time.perf_counter()
    save_bucketed(gram_table(rel, q), name, buckets)
    stored = time.perf_counter() - began
    drop_table(rel.sparkSession, name)
    return {"generate_s": made, "bucketed_s": stored}
