"""Every experiment workload runs on the smallest tables and says what it should."""

import pytest

from nearstring import experiments


@pytest.fixture(scope="module")
def run(spark, small):
    return lambda name: list(experiments.WORKLOADS[name](spark, small))


def test_all_are_there():
    assert list(experiments.WORKLOADS) == [f"W{i}" for i in range(1, 17)]


@pytest.mark.parametrize("name", ["W1", "W2"])
def test_ways(run, name):
    rows = run(name)
    assert {r["k"] for r in rows} == {1, 2, 3} and all(r["seconds"] > 0 for r in rows)
    assert {"predicate, opaque", "predicate, built in", "gram plan", "rare-gram prefixes"} <= {r["way"] for r in rows}


def test_candidates_fall_with_filters(run):
    rows = {(r["set"], r["k"], r["combo"]): r for r in run("W3")}
    for (name, k, combo), r in rows.items():
        if combo == "LPC":
            assert r["candidates"] <= min(rows[name, k, c]["candidates"] for c in ("none", "L", "C", "LP", "LC", "PC"))


def test_sizes_by_gram_length_and_condition(run):
    assert len(run("W4")) == 3 * 2 * 5
    rows = {(r["set"], r["k"], r["condition"]): r["rows_joined"] for r in run("W5")}
    assert all(rows[s, k, "length_position"] <= rows[s, k, "length"] <= rows[s, k, "equi"] for s, k, _ in rows)


def test_no_index(run):
    rows = run("W6")
    assert {r["way"] for r in rows} == {"hash", "merge", "nl"} and all(r["wall_s"] > 0 for r in rows)


def test_indexes(run):
    assert {r["way"] for r in run("W7")} == {"probe", "merge, few", "merge"}
    assert all(r["exchanges_below_join"] == 0 for r in run("W8"))


def test_plans_chosen(run):
    nodes = {r["organisation"]: r["nodes"] for r in run("W10")}
    assert set(nodes) == {"no index", "one stored", "two stored"} and all("HashAggregate" in n for n in nodes.values())


def test_two_relations(run):
    rows = run("W11")
    for name in {r["sets"] for r in rows}:
        found = [r["originals_found"] for r in sorted((r for r in rows if r["sets"] == name), key=lambda r: r["k"])]
        assert found == sorted(found) and found[1] > found[0]


def test_space_and_lengths(run):
    assert all(r["predicted"] <= r["bound"] for r in run("W12") if r["bound_holds"])
    assert all(sum(r["histogram"].values()) > 0 for r in run("W13"))


def test_extensions(run):
    rows = [r for r in run("W14") if "filters" in r]
    assert all(len({r["matches"] for r in rows if r["k"] == k}) == 1 for k in (0, 1, 2))
    swapped = [r for r in run("W15") if "swaps_found" in r]
    assert all(r["swaps_found"] == 64 or r["swaps_found"] == max(x["swaps_found"] for x in swapped) for r in swapped)


def test_worked_examples(run):
    (row,) = run("W16")
    assert row["grams"] == {1: 12, 2: 14, 3: 12} and row["shared by 1 and 2"] == 11 and (1, 2, 2) in row["within 2"]
