"""Joins on the fixtures: every variant gives the plain distance's pairs, and sizes are as measured before."""

import random
from functools import cache

import pytest
from pyspark.sql import functions as F

from nearstring.functions import grams
from nearstring.functions.predicates import banded_distance
from nearstring.operators import baselines, blocks, cluster, joins, substring
from nearstring.operators import filters as fl
from nearstring.plans import metrics, sql, strategy, tune
from nearstring.sources import io
from nearstring.sources.workloads import fixture


@cache
def truth(names, k):
    from nearstring.functions.predicates import banded_distance

    return {(a, b) for a, s in names for b, t in names if a < b and banded_distance(s, t, k) >= 0}


@pytest.fixture(scope="module")
def names(spark, small):
    rel = fixture(spark, small, "short_names")
    edge = spark.createDataFrame([(9001, "a"), (9002, "b"), (9003, ""), (9004, None), (9005, "ab"), (9006, "bbaabab"), (9007, "bbaabab"), (9008, "éa"), (9009, "ea")], "id long, s string")
    return rel.unionByName(edge).cache()


@pytest.fixture(scope="module")
def known(names):
    return tuple((r.id, r.s) for r in names.where("s is not null").collect())


def pairs(df):
    found = [(r.id1, r.id2) for r in df.select("id1", "id2").collect()]
    assert len(found) == len(set(found))
    return set(found)


@pytest.mark.parametrize("filters", [(), ("length",), ("count",), ("position",), ("length", "count"), ("length", "position"), ("count", "position"), ("length", "count", "position")])
@pytest.mark.parametrize("k", [1, 2])
def test_every_filter_set(names, known, filters, k):
    assert pairs(joins.approx_self_join(names, k, filters=filters, strategy="grams")) == truth(known, k)


@pytest.mark.parametrize("q", [1, 2, 3, 5])
@pytest.mark.parametrize("way", ["auto", "nested", "plain", "grams", "prefix", "hash", "merge", "broadcast"])
def test_strategies(names, known, q, way):
    assert pairs(joins.approx_self_join(names, 2, q, strategy=way)) == truth(known, 2)


@pytest.mark.parametrize("measure,filters", [("bag", ("count", "length")), ("bag", tuple(joins.ALL)), ("banded_bag", tuple(joins.ALL))])
def test_measures(names, known, measure, filters):
    assert pairs(joins.approx_self_join(names, 2, measure=measure, filters=filters)) == truth(known, 2)


def test_without_completion_pairs_are_lost(names, known):
    found = pairs(joins.approx_self_join(names, 1, strategy="grams", complete_short=False))
    assert (9001, 9002) not in found and found < truth(known, 1)


def test_measures_are_ordered(names):
    strings = joins.distinct_strings(names)
    g = grams.gram_table(strings, 2, "sid")
    met = joins.gram_matches(g, g, 2, 2, self_join=True).cache()
    one = {m: {(r.id1, r.id2): r.shared for r in fl.overlap(met, m, 2).collect()} for m in ("pairs", "bag", "banded_bag")}
    assert all(one["pairs"][p] >= one["bag"][p] >= one["banded_bag"][p] for p in one["pairs"])


def test_self_pairs(names, known):
    pairs_k1 = truth(known, 1)
    assert pairs(joins.approx_self_join(names, 1, self_pairs="ordered")) == pairs_k1 | {(b, a) for a, b in pairs_k1}
    assert pairs(joins.approx_self_join(names, 1, self_pairs="with_identity")) == pairs_k1 | {(b, a) for a, b in pairs_k1} | {(i, i) for i, _ in known}
    assert pairs(joins.approx_self_join(names, 0)) == truth(known, 0)


def test_choice_of_plan(spark, names, monkeypatch):
    strings = joins.distinct_strings(names)
    assert joins.choice(strings, strings, 2, True) == "nested"
    monkeypatch.setattr(joins, "NESTED_PAIRS", 10)
    assert joins.choice(strings, strings, 2, True) == "prefix"
    apart = joins.distinct_strings(spark.range(300).selectExpr("id", "md5(cast(id as string)) as s"))
    assert joins.choice(apart, apart, 8, True) == "plain"


def test_bands_follow_lengths(spark):
    rel = lambda n: joins.distinct_strings(spark.range(200).selectExpr("id", f"repeat(cast(id as string), {n}) as s"))
    assert joins.useful_bands(rel("1"), 1) == () and joins.useful_bands(rel("cast(10 + id % 20 as int)"), 1) == ("length", "position")


def test_prefix_plan_shuffles_no_gram_table(names):
    strings = joins.distinct_strings(names)
    shape = strategy.plan_shape(joins.prefix_candidates(strings, strings, 1, self_join=True))
    assert "Window" in shape and "CartesianProduct" not in shape and "BroadcastNestedLoopJoin" not in shape


def test_link_counts(names, known):
    near = truth(known, 1)
    want = {i: sum(i in p for p in near) for i, _ in known}
    classes = {i: min(j for j, t in known if t == s) for i, s in known}
    for way in ("nested", "prefix"):
        found = joins.link_counts(names, 1, strategy=way).collect()
        assert {r.id: r.n_links for r in found} == want and {r.id: r.class_id for r in found} == classes


def test_two_relations_and_kinds(spark, names, known):
    right = spark.createDataFrame([(1, "eb"), (2, "bbaabb"), (3, "no such name"), (4, None)], "id long, s string")
    from nearstring.functions.predicates import banded_distance

    want = {(i, j) for i, s in known for j, t in ((1, "eb"), (2, "bbaabb"), (3, "no such name")) if banded_distance(s, t, 1) >= 0}
    assert pairs(joins.approx_join(names, right, 1)) == want
    assert pairs(joins.approx_lookup(right, names, 1)) == {(j, i) for i, j in want}
    semi = {r.id for r in joins.approx_join(names, right, 1, how="left_semi").collect()}
    anti = {r.id for r in joins.approx_join(names, right, 1, how="left_anti").collect()}
    assert semi == {i for i, _ in want} and semi | anti == {r.id for r in names.collect()} and not semi & anti
    left = joins.approx_join(names, right, 1, how="left")
    assert {r.id1 for r in left.collect()} == semi | anti
    best = joins.top_matches(joins.approx_join(names, right, 1))
    assert best.groupBy("id1").count().agg(F.max("count")).first()[0] == 1
    assert {r.id for r in joins.approx_select(names, "ab", 1).collect()} == {i for i, s in known if banded_distance(s, "ab", 1) >= 0}


def test_baselines_agree(names, known):
    few = names.limit(60).cache()
    want = {p for p in truth(known, 2) if set(p) <= {r.id for r in few.collect()}}
    for found in (baselines.naive_join(few, few, 2, self_join=True), baselines.naive_join(few, few, 2, "python", True), baselines.filter_in_udf_join(few, few, 2, self_join=True), baselines.filter_in_udf_join(few, few, 2, engine="native", self_join=True)):
        assert pairs(found) == want


#: Unordered pairs at sf0.01: fixture, k, joined grams (plain, length, length and position), candidates (L, C, LC, LP, LPC, P, PC), matches.
KNOWN = [
    ("short_names", 1, (374092, 103752, 64870), (70901, 2743, 2723, 26535, 2695, 88075, 2695), 2694),
    ("short_names", 2, (374092, 153534, 104376), (116012, 4098, 4055, 48114, 3904, 108447, 3911), 2906),
    ("short_names", 3, (374092, 195417, 146874), (154075, 9083, 8812, 68682, 7901, 122883, 7982), 4369),
    ("wide_uniform", 1, (3743466, 214144, 49155), (12098, 5218, 1075, 10405, 396, 215714, 396), 396),
    ("wide_uniform", 2, (3743466, 353587, 91344), (19972, 7244, 2532, 17422, 1182, 218811, 1341), 930),
    ("wide_uniform", 3, (3743466, 486078, 142118), (27399, 9894, 4547, 24369, 2181, 223414, 2635), 1600),
    ("mid_concat", 1, (4143817, 670828, 319171), (33023, 3296, 2676, 33023, 1485, 229503, 1485), 1461),
    ("mid_concat", 2, (4143817, 1045617, 508384), (53225, 3750, 2935, 53225, 2509, 229503, 2510), 2504),
    ("mid_concat", 3, (4143817, 1402167, 715625), (72373, 4634, 3756, 72373, 2529, 229503, 2534), 2506),
]


@pytest.mark.parametrize("name", ["short_names", "wide_uniform", "mid_concat"])
def test_ablation(spark, medium, name):
    rel = fixture(spark, medium, name).where("s rlike '^[ -~]*$'").cache()  # the strings that the figures were taken from
    sizes = {(r.k, r.combo): r for r in metrics.candidate_sizes(rel).collect()}
    rows = {(r.k, r.condition): r.rows_joined for r in metrics.gram_join_sizes(rel).collect()}
    for _, k, joined, cands, true in (x for x in KNOWN if x[0] == name):
        assert tuple(rows[k, c] for c in ("equi", "length", "length_position")) == joined
        assert tuple(sizes[k, c].candidates for c in ("L", "C", "LC", "LP", "LPC", "P", "PC")) == cands
        assert sizes[k, "L"].true_pairs == true
    # more filters never leave more, a larger threshold never less
    for k in (1, 2, 3):
        s = {c: sizes[k, c].candidates for c in metrics.COMBOS}
        assert s["LPC"] <= s["LC"] <= s["L"] <= s["none"] and s["LPC"] <= s["LP"] <= s["P"] and s["LPC"] <= s["PC"] <= s["C"]
    assert sizes[1, "LPC"].candidates <= sizes[2, "LPC"].candidates <= sizes[3, "LPC"].candidates


def test_candidates_hold_the_truth(spark, small):
    rel = fixture(spark, small, "wide_uniform")
    strings = joins.distinct_strings(rel)
    true = joins.approx_self_join(rel, 2, expanded=False)
    for q in (1, 2, 4):
        for filters in ((), ("length",), ("position",), ("count", "length"), tuple(joins.ALL)):
            r = metrics.accuracy(joins.candidates(strings, strings, 2, q, filters, self_join=True), true).first()
            assert r.false_neg == 0 and r.recall == 1.0


def test_plans(spark, small):
    rel = fixture(spark, small, "short_names")
    assert "BroadcastNestedLoopJoin" in metrics.plan_shape(baselines.naive_join(rel, rel, 1, self_join=True)) or "CartesianProduct" in metrics.plan_shape(baselines.naive_join(rel, rel, 1, self_join=True))
    strings = joins.distinct_strings(rel)
    g = grams.gram_table(strings, 2, "sid")
    for way, node in (("hash", "ShuffledHashJoin"), ("merge", "SortMergeJoin"), ("broadcast", "BroadcastHashJoin"), ("nl", "CartesianProduct")):
        assert node in metrics.plan_shape(joins.gram_matches(g, g, 1, 1, way, True)), way
    shape = metrics.plan_shape(joins.approx_self_join(rel, 1, strategy="grams"))
    assert "CartesianProduct" not in shape and "BroadcastNestedLoopJoin" not in shape


def test_bucketed_join_has_no_exchange(spark, small):
    strings = joins.distinct_strings(fixture(spark, small, "short_names"))
    with grams.prepared(strings, 2, "bucketed", "nearstring_test", key="sid") as g:
        plan = joins.gram_matches(g, g, 1, 1, "merge", True)._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin" in plan and "Exchange" not in plan
    assert not spark.catalog.tableExists("nearstring_test")


def test_space_model_and_sizes(spark, small):
    rel = fixture(spark, small, "short_names")
    r = metrics.gram_table_bytes(rel, 2).first()
    assert r.rows == grams.gram_table(rel, 2).count() and r.bound_holds and r.predicted <= r.bound
    took = metrics.timed(rel, "scan")
    assert took["wall_s"] > 0
    assert set(metrics.build_time(rel, 2)) == {"generate_s", "bucketed_s"}
    assert tune.suggest_q(rel).first().q_suggested in (2, 3)
    exact = tune.estimate_gram_join(rel, rel, 2).first()[0]
    g = grams.gram_table(rel, 2)
    assert exact == joins.gram_matches(g, g).count()


def test_substring_join(spark):
    from nearstring.functions.predicates import substring_distance

    p = spark.createDataFrame([(1, "new york"), (2, "rome"), (3, "ab"), (4, "")], "id long, s string")
    t = spark.createDataFrame([(1, "12 main st new yrok ny"), (2, "rom"), (3, "abab"), (4, "z"), (5, None)], "id long, s string")
    left, right = ([(r.id, r.s) for r in x.collect() if r.s is not None] for x in (p, t))
    for k in (0, 1, 2):
        want = {(i, j) for i, a in left for j, b in right if substring_distance(a, b) <= k}
        for options in ({}, {"filters": {"count"}}, {"filters": {"alignment"}}, {"measure": "pairs"}):
            assert pairs(substring.approx_substring_join(p, t, k, **options)) == want


def test_block_join(spark):
    from nearstring.functions.predicates import block_distance

    a = spark.createDataFrame([(1, "john smith "), (2, "a"), (3, "geeh"), (4, "jon smith ")], "id long, s string")
    b = spark.createDataFrame([(1, "smith john "), (2, "b"), (3, "eegh"), (4, "smith jon ")], "id long, s string")
    left, right = ([(r.id, r.s) for r in x.collect()] for x in (a, b))
    for beta, k in ((1.0, 1), (1.0, 2), (1.5, 2), (2.0, 3)):
        want = {(i, j) for i, s in left for j, t in right if block_distance(s, t, beta, k) is not None}
        assert pairs(blocks.approx_block_join(a, b, k, beta=beta)) == want
        assert pairs(blocks.approx_block_join(a, b, k, beta=beta, verify=False)) >= want
    assert pairs(blocks.approx_block_join(a, b, 3, beta=1.0)) == {(i, j) for i, s in left for j, t in right if block_distance(s, t, 1.0, 3) is not None}


def test_clusters(spark):
    edges = [(i, i + 1) for i in range(1, 60)] + [(100, i) for i in range(101, 140)] + [(7, 7)]
    found = {r.node: r.root for r in cluster.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert all(found[i] == 1 for i in range(1, 61)) and all(found[i] == 100 for i in range(100, 140))
    none = spark.createDataFrame([], "id1 long, id2 long")
    rel = spark.createDataFrame([(1, "a")], "id long, s string")
    assert [(r.id, r.cluster_id) for r in cluster.clusters(rel, none).collect()] == [(1, 1)]


def test_sql_text(spark, names, known):
    sql.register(spark)
    names.createOrReplaceTempView("test_names")
    found = spark.sql(sql.approx_join_sql("test_names", "test_names", "id", "s", "id", "s", 1))
    both = {(b, a) for a, b in truth(known, 1)} | truth(known, 1) | {(i, i) for i, _ in known}
    assert pairs(found) == both
    r = spark.sql("SELECT within_edits('ab', 'b', 1) a, within_edits_substring('bcd', 'abxde', 1) b, within_block_moves('geeh', 'eegh', 1.0D, 1.0D) c").first()
    assert tuple(r) == (True, True, True)


def test_validation_and_sources(spark, tmp_path):
    df = spark.createDataFrame([(1, "a"), (1, "b\x01"), (None, "c"), (2, None)], "id long, s string")
    assert {r.problem: r.rows for r in io.problems(df, "id", "s").collect()} == {"null_keys": 1, "repeated_keys": 2, "null_strings": 1, "pad_symbols": 1}
    with pytest.raises(ValueError):
        io.require_valid(df, "id", "s")
    assert io.prepare(df, "id", "s").count() == 2
    for fmt in ("parquet", "orc", "json", "csv"):
        io.write(df, f"{tmp_path}/{fmt}", fmt)
        assert io.read(spark, f"{tmp_path}/{fmt}", fmt, "id long, s string").count() == 4
    io.write(df, "", "noop")
    with pytest.raises(ValueError):
        io.read(spark, "x", "csv")
    with pytest.raises(TypeError):
        io.prepare(df, "s", "id")


def test_struct_keys(spark):
    rel = spark.createDataFrame([((1, 0), "abcd"), ((1, 1), "abxd"), ((2, 0), "abcd"), ((2, 1), "zzzzzz")], "id struct<conv:long,turn:long>, s string")
    found = {(tuple(r.id1), tuple(r.id2), r.dist) for r in joins.approx_self_join(rel, 1).collect()}
    assert found == {((1, 0), (1, 1), 1), ((1, 0), (2, 0), 0), ((1, 1), (2, 0), 1)}


def test_sampled_estimate(spark, medium):
    rel = fixture(spark, medium, "wide_uniform")
    exact = tune.estimate_gram_join(rel, rel, 2).first()[0]
    guess = tune.estimate_gram_join(rel, rel, 2, 0.5).first()[0]
    assert 0.5 < guess / exact < 2


SETS = [(), ("length",), ("count",), ("position",), ("length", "count"), ("length", "position"), ("count", "position"), ("length", "count", "position")]


@pytest.mark.parametrize("filters", SETS)
def test_no_pair_is_shuffled_before_its_test(names, known, filters, monkeypatch):
    plans = []
    kept = joins.save

    def seen(df, label):
        plans.append((label, df._jdf.queryExecution().executedPlan().toString()))
        return kept(df, label)

    monkeypatch.setattr(joins, "save", seen)
    monkeypatch.setattr(joins, "SLICE_ROWS", 1000)
    assert pairs(joins.approx_self_join(names, 2, filters=filters, strategy="grams")) == truth(known, 2)
    made = [plan for label, plan in plans if label != "strings"]
    assert made and not any(f"hashpartitioning({c}" in p for p in made for c in ("id1", "gram", "key"))


@pytest.mark.parametrize("measure,filters", [("pairs", tuple(joins.ALL)), ("pairs", ("count",)), ("bag", ("count", "length")), ("banded_bag", tuple(joins.ALL))])
def test_slices_and_residuals_lose_nothing(names, known, measure, filters, monkeypatch):
    monkeypatch.setattr(joins, "SLICE_ROWS", 1000)
    strings = joins.distinct_strings(names).cache()
    for q, residual in ((2, False), (3, True)):
        found = joins.dealt_pairs(strings, strings, 2, q, filters, measure, True, residual=residual)
        assert pairs(joins.expanded_self(names, strings, found)) == truth(known, 2)


def test_copies_are_multiplied_out_by_many_tasks(spark):
    rel = spark.range(1300).selectExpr("id", "CASE WHEN id < 1200 THEN 'same' ELSE concat('sam', id % 2) END AS s")
    found = joins.approx_self_join(rel, 1)
    assert found.count() == found.distinct().count() == 1300 * 1299 // 2
    shares = [r["count"] for r in found.groupBy(F.spark_partition_id()).count().collect()]
    assert max(shares) < 0.5 * sum(shares)


def test_sql_text_joins_equal_strings_once(spark):
    spark.range(400).selectExpr("id", "concat('name ', id % 4) AS s").createOrReplaceTempView("test_copies")
    text = sql.approx_join_sql("test_copies", "test_copies", "id", "s", "id", "s", 1)
    assert spark.sql(text).distinct().count() == 400 * 400
    assert spark.sql(text[: text.rindex("SELECT l.id")] + "SELECT s1, s2 FROM found").count() == 16


def _words(spark, n):
    rnd = random.Random(11)
    texts = ["".join(rnd.choice("aab") for _ in range(rnd.randint(0, 7))) + rnd.choice(["", "é日", "xyz"]) for _ in range(n)]
    return spark.createDataFrame(list(enumerate(texts)), "id long, s string"), texts


@pytest.mark.parametrize("k", [1, 2])
def test_slices_meet_once(spark, monkeypatch, k):
    """Right sides in several parts: every pair once, the smaller id first, in loops and in gram joins of every filter set."""
    monkeypatch.setattr(joins, "SLICE_ROWS", 60)
    rel, texts = _words(spark, 150)
    want = sorted((i, j) for i in range(150) for j in range(i + 1, 150) if banded_distance(texts[i], texts[j], k) >= 0)
    for filters in ((), ("length",), ("position",), tuple(joins.ALL)):
        got = joins.approx_self_join(rel, k, filters=filters, strategy="grams")
        assert sorted((r.id1, r.id2) for r in got.select("id1", "id2").collect()) == want, filters
    got = baselines.naive_join(rel, rel, k, self_join=True)
    assert sorted((r.id1, r.id2) for r in got.select("id1", "id2").collect()) == want


@pytest.mark.parametrize("k,q", [(1, 2), (2, 3), (3, 2)])
def test_gram_maps_leave_out_no_counted_pair(spark, k, q):
    """Strings of few letters repeat grams, so that pairs join more grams than they share different ones."""
    strings = joins.distinct_strings(_words(spark, 150)[0])
    g = joins.signed_grams(strings, q)
    every, fewer = (fl.overlap(joins.gram_matches(g, g, k, k, self_join=True, count=c)) for c in (None, (q, k)))
    counted = [sorted(map(tuple, fl.count_filter(x, q, k).collect())) for x in (every, fewer)]
    assert counted[0] == counted[1]
    assert k > 1 or fewer.count() < every.count()


def test_pair_sums_against_all_pairs(spark, monkeypatch):
    from itertools import combinations

    from nearstring.plans import pair_sums as ps

    for name, size in (("SLICE", 40), ("ROWS", 16), ("FREQUENT", 4)):
        monkeypatch.setattr(ps, name, size)
    rng = random.Random(4)
    texts = ["".join(rng.choice("aab é") for _ in range(rng.randint(0, 9))) for _ in range(120)] + ["en web " + "".join(rng.choice("ab") for _ in range(8)) for _ in range(60)] + ["same"] * 5
    ks, q, want = [1, 3], 2, {}
    pads = ["#" + t + "$" for t in texts]
    for i, j in combinations(range(len(texts)), 2):
        grams = [[p[x : x + q] for x in range(len(p) - q + 1)] for p in (pads[i], pads[j])]
        steps = [abs(x - y) for x, g in enumerate(grams[0]) for y, h in enumerate(grams[1]) if g == h]
        longest, near_length = max(len(texts[i]), len(texts[j])), abs(len(texts[i]) - len(texts[j]))
        for k in ks:
            c, p, least = len(steps), sum(s <= k for s in steps), longest + q - 1 - k * q
            some, enough, both = p >= 1, c >= max(1, least), p >= max(1, least)
            for combo, test in (("P", some), ("C", enough), ("LP", some and near_length <= k), ("LC", enough and near_length <= k), ("PC", both), ("LPC", both and near_length <= k)):
                want[k, combo] = want.get((k, combo), 0) + test
    rel = spark.createDataFrame(list(enumerate(texts)), "id long, s string")
    assert {(r.k, r.combo): r.candidates for r in ps.pair_sums(joins.distinct_strings(rel), ks, q).collect()} == want


def test_prefix_moves_no_chance_meeting(spark):
    rel = spark.createDataFrame([(i, f"Customer#{i * 7919 % 100000:09d} X") for i in range(400)], "id long, s string")
    strings = joins.distinct_strings(rel)
    met = joins.prefix_candidates(strings, strings, 2, self_join=True).count()
    assert met == joins.nested_pairs(strings, strings, 2, self_join=True).count() > 0


@pytest.mark.parametrize("q,k,filters,residual", [(1, 2, joins.ALL, False), (2, 2, joins.ALL, True), (2, 1, ("position",), False), (3, 2, ("position", "count"), False), (2, 2, ("position", "length"), True)])
def test_near_grams_are_counted_where_strings_meet(spark, monkeypatch, q, k, filters, residual):
    """No gram of the strings becomes a row, so grams that all of them share are not joined to each other one by one; slices lose nothing."""
    rnd = random.Random(q)
    words = ["de src1 Zu " + "".join(rnd.choice("abé😀") for _ in range(rnd.randint(0, 6))) for _ in range(150)] + ["", "a", "ab", "b" * 70, "b" * 71]
    strings = joins.distinct_strings(spark.createDataFrame(list(enumerate(words)), "id long, s string"))

    def never(*args, **options):
        raise AssertionError("grams were made rows")

    monkeypatch.setattr(joins, "signed_grams", never)
    monkeypatch.setattr(joins, "SLICE_ROWS", 200)
    different = sorted(set(words))
    found = {frozenset((r.s1, r.s2)): r.dist for r in joins.dealt_pairs(strings, strings, k, q, filters, self_join=True, residual=residual).collect()}
    true = {frozenset((a, b)): d for i, a in enumerate(different) for b in different[:i] if (d := banded_distance(a, b, k)) >= 0}
    assert found == true
    both = joins.dealt_pairs(strings, strings, k, q, filters, residual=residual)
    assert both.count() == 2 * len(found) + len(different)
