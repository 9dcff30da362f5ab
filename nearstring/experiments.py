"""The experiment workloads W1-W16, re-expressed on the given tables: ``python -m nearstring.experiments SF_DIR [W1 ...]``.

Each prints JSON lines of its measures. Times are wall seconds to a sink that keeps nothing.
"""

from __future__ import annotations

import json
import sys
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession

from nearstring.functions import grams
from nearstring.operators import baselines, blocks, joins, substring
from nearstring.operators import filters as fl
from nearstring.plans import metrics, strategy, tune
from nearstring.sources.workloads import fixture

SETS = ("short_names", "mid_concat", "wide_uniform")
Rows = Iterator[dict]


def _time(df: DataFrame, label: str) -> float:
    return round(metrics.timed(df, label)["wall_s"], 3)


def _counted(rel: DataFrame, k: int, q: int, way: str = "auto", grams2: DataFrame | None = None) -> DataFrame:
    """The plain gram join with all filters under one join strategy, counted."""
    strings = joins.distinct_strings(rel)
    g = grams.gram_table(strings, q, "sid")
    return fl.count_filter(fl.overlap(joins.gram_matches(g, g if grams2 is None else grams2, k, k, way, True)), q, k)


def w1(spark: SparkSession, d: str) -> Rows:
    """A sample of 1,000 strings: distance as predicate, filters inside the function, the gram plan."""
    rel = fixture(spark, d, "short_names").orderBy("id").limit(1000).cache()
    n = rel.count()
    for k in (1, 2, 3):
        ways = {
            "predicate, opaque": baselines.naive_join(rel, rel, k, "python", True),
            "filters in the function": baselines.filter_in_udf_join(rel, rel, k, self_join=True),
            "predicate, built in": baselines.naive_join(rel, rel, k, self_join=True),
            "gram plan": joins.approx_self_join(rel, k, strategy="grams"),
            "rare-gram prefixes": joins.approx_self_join(rel, k, strategy="prefix"),
            "as chosen": joins.approx_self_join(rel, k),
        }
        took = {name: _time(df, name) for name, df in ways.items()}
        for name, s in took.items():
            yield {"rows": n, "k": k, "way": name, "seconds": s, "times_faster_than_opaque": round(took["predicate, opaque"] / s, 2)}
    rel.unpersist()


def w2(spark: SparkSession, d: str) -> Rows:
    """The full set: the predicate opaque and built in for one threshold, the gram plan and the prefixes for all."""
    rel = fixture(spark, d, "short_names").repartition(32).cache()  # a nested loop has only its input's partitions to work in
    n = rel.count()
    for k in (1, 2, 3):
        ways = {"gram plan": joins.approx_self_join(rel, k, strategy="grams"), "rare-gram prefixes": joins.approx_self_join(rel, k, strategy="prefix"), "as chosen": joins.approx_self_join(rel, k)}
        if k == 1:
            ways |= {"predicate, opaque": baselines.naive_join(rel, rel, k, "python", True), "predicate, built in": baselines.naive_join(rel, rel, k, self_join=True)}
        for name, df in ways.items():
            yield {"rows": n, "k": k, "way": name, "seconds": _time(df, name)}
    rel.unpersist()


def w3(spark: SparkSession, d: str) -> Rows:
    """Candidates by filter combination, q = 2."""
    for name in SETS:
        for r in metrics.candidate_sizes(fixture(spark, d, name)).orderBy("k", "combo").collect():
            yield {"set": name, **r.asDict()}


def w4(spark: SparkSession, d: str) -> Rows:
    """Candidates by gram length, all filters."""
    for name in SETS:
        for r in tune.sweep_q(fixture(spark, d, name), [2, 3], [1, 2, 3, 4, 5]).orderBy("k", "q").collect():
            yield {"set": name, "k": r.k, "q": r.q, "candidates": r.candidates}


def w5(spark: SparkSession, d: str) -> Rows:
    """Size of the gram join under its conditions."""
    for name in SETS:
        for r in metrics.gram_join_sizes(fixture(spark, d, name)).orderBy("k", "condition").collect():
            yield {"set": name, **r.asDict()}


def _is_small(rel: DataFrame, most: int = 300) -> bool:
    return rel.limit(most + 1).count() <= most


def w6(spark: SparkSession, d: str) -> Rows:
    """No index: hash and sort-merge joins by k and by q, and nested loops on grams where the set is small enough to wait for them."""
    rel = fixture(spark, d, "short_names")
    for k, q in [(1, 3), (2, 3), (3, 3), (3, 1), (3, 2), (3, 4), (3, 5)]:
        for way in ("hash", "merge", "nl") if _is_small(rel) else ("hash", "merge"):
            yield {"k": k, "q": q, "way": way, **{x: round(v, 3) for x, v in metrics.timed(_counted(rel, k, q, way), way).items() if x in ("wall_s", "cpu_s", "io_s")}}


def _stored(spark: SparkSession, d: str, q: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    strings = joins.distinct_strings(fixture(spark, d, "short_names"))
    g = grams.gram_table(strings, q, "sid")
    return strings, g, strategy.save_bucketed(g, f"nearstring_stored_{q}")


def w7(spark: SparkSession, d: str) -> Rows:
    """One stored side: the grams of a few strings looked up in it, against sort-merge of these and of the whole set."""
    for k, q in [(1, 3), (2, 3), (3, 3), (3, 2), (3, 5)]:
        _, g, stored = _stored(spark, d, q)
        few = grams.gram_table(joins.distinct_strings(fixture(spark, d, "probe_set")), q, "sid")
        for label, way, a, b in (("probe", "probe", strategy.probe_stored(stored, few), few), ("merge, few", "merge", stored, few), ("merge", "merge", stored, g)):
            yield {"k": k, "q": q, "way": label, "seconds": _time(fl.count_filter(fl.overlap(joins.gram_matches(a, b, k, k, way)), q, k), way)}
        strategy.drop_table(spark, f"nearstring_stored_{q}")


def w8(spark: SparkSession, d: str) -> Rows:
    """Two stored sides: sort-merge without exchange of grams."""
    for k, q in [(1, 3), (2, 3), (3, 3), (1, 5), (2, 5), (3, 5), (1, 2), (3, 2)]:
        _, _, stored = _stored(spark, d, q)
        met = joins.gram_matches(stored, stored, k, k, "merge", True)
        exchanges = met._jdf.queryExecution().executedPlan().toString().count("Exchange")
        yield {"k": k, "q": q, "exchanges_below_join": exchanges, "seconds": _time(fl.count_filter(fl.overlap(met), q, k), "two stored")}
        strategy.drop_table(spark, f"nearstring_stored_{q}")


def w9(spark: SparkSession, d: str) -> Rows:
    """A few strings against many."""
    few, many = fixture(spark, d, "probe_set"), fixture(spark, d, "short_names")
    for k in (1, 2, 3):
        for name, df in (("lookup", joins.approx_lookup(few, many, k)), ("merge", joins.approx_join(few, many, k, strategy="merge"))):
            yield {"k": k, "way": name, "seconds": _time(df, name)}


def w10(spark: SparkSession, d: str) -> Rows:
    """Plans the optimizer chooses."""
    rel = fixture(spark, d, "short_names")
    _, _, stored = _stored(spark, d, 2)
    plans = {"no index": _counted(rel, 1, 2), "one stored": _counted(rel, 1, 2, "auto", stored), "two stored": fl.count_filter(fl.overlap(joins.gram_matches(stored, stored, 1, 1, "auto", True)), 2, 1)}
    for name, df in plans.items():
        yield {"organisation": name, "nodes": metrics.plan_shape(df)}
    strategy.drop_table(spark, "nearstring_stored_2")


def w11(spark: SparkSession, d: str) -> Rows:
    """Two relations, one with injected errors."""
    for left, right in (("part_names", "typo_parts"), ("customers", "typo_customers")):
        for k in (0, 1, 2):
            df = joins.approx_join(fixture(spark, d, left), fixture(spark, d, right), k)
            yield {"sets": f"{left}, {right}", "k": k, "matches": df.count(), "originals_found": df.where("id1 = id2").count()}


def w12(spark: SparkSession, d: str) -> Rows:
    """Time and space of the gram tables."""
    for name in SETS:
        rel = fixture(spark, d, name)
        yield {"set": name, **metrics.gram_table_bytes(rel, 2).first().asDict(), **{k: round(v, 3) for k, v in metrics.build_time(rel, 2).items()}}


def w13(spark: SparkSession, d: str) -> Rows:
    """Length distributions."""
    for name in SETS:
        yield {"set": name, "histogram": {r.len_bucket: r.cnt for r in metrics.length_histogram(fixture(spark, d, name), 5).orderBy("len_bucket").collect()}}


def w14(spark: SparkSession, d: str) -> Rows:
    """Names of places inside addresses, and benchmark passages inside documents."""
    p, a = fixture(spark, d, "geo_patterns"), fixture(spark, d, "geo_addresses").select("id", "s")
    for k in (0, 1, 2):
        for filters in (("count",), ("count", "alignment")):
            df = substring.approx_substring_join(p, a, k, filters=set(filters))
            yield {"k": k, "filters": filters, "matches": df.count(), "seconds": _time(df, "substring")}
        yield {"k": k, **metrics.alignment_counters(p, a, k).first().asDict()}
    df = substring.approx_substring_join(fixture(spark, d, "passages"), fixture(spark, d, "texts"), 0, q=8)
    yield {"passages in documents": df.count(), "seconds": _time(df, "passages")}


def w15(spark: SparkSession, d: str) -> Rows:
    """Names with their words exchanged."""
    a, b = fixture(spark, d, "names_spaced"), fixture(spark, d, "names_swapped")
    yield {"plain distance 1": joins.approx_join(a, b, 1).count()}
    for beta, k in ((1.0, 1), (1.0, 2), (1.5, 2), (2.0, 2), (3.0, 3)):
        df = blocks.approx_block_join(a, b, k, beta=beta)
        yield {"beta": beta, "k": k, "matches": df.count(), "swaps_found": df.where("id1 = id2").count()}


def w16(spark: SparkSession, d: str) -> Rows:
    """Worked examples: two spellings of a name."""
    rel = spark.createDataFrame([(1, "john_smith"), (2, "john_a_smith"), (3, "jonh_smith")], "id long, s string")
    g = grams.gram_table(rel, 3)
    shared = {(r.id1, r.id2): r.shared for r in fl.overlap(joins.gram_matches(g, g, self_join=True), "bag").collect()}
    yield {"grams": {r.id: r["count"] for r in g.groupBy("id").count().collect()}, "shared by 1 and 2": shared[1, 2], "within 2": sorted((r.id1, r.id2, r.dist) for r in joins.approx_self_join(rel, 2, 3).collect())}


WORKLOADS: dict[str, Callable[[SparkSession, str], Rows]] = {f.__name__.upper(): f for f in (w1, w2, w3, w4, w5, w6, w7, w8, w9, w10, w11, w12, w13, w14, w15, w16)}


def main(args: list[str]) -> None:
    spark = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in args[1:] or WORKLOADS:
        for row in WORKLOADS[name](spark, args[0]):
            print(json.dumps({"workload": name, **row}, default=str), flush=True)
    spark.stop()


if __name__ == "__main__":
    main(sys.argv[1:])
