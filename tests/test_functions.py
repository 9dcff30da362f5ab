"""Grams, bounds and distances: worked examples and brute force."""

import random
import warnings
from collections import Counter

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from nearstring.functions import bounds, grams, predicates
from nearstring.operators.substring import alignment_cost

words = st.text("ab", max_size=9)


def edit(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        corner, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            corner, row[j] = row[j], min(corner + (x != y), row[j] + 1, row[j - 1] + 1)
    return row[-1]


def padded(s, q):
    w = "\x01" * (q - 1) + s + "\x02" * (q - 1)
    return [w[i : i + q] for i in range(len(w) - q + 1)]


def shared(a, b, q):
    return sum((Counter(padded(a, q)) & Counter(padded(b, q))).values())


def rows(spark, s, q, pad=True):
    df = spark.createDataFrame([(1, s)], "id long, s string")
    return [(r.pos, r.gram) for r in grams.gram_table(df, q, pad=pad).orderBy("pos").collect()]


def test_example_of_positional_grams(spark):
    a, b = rows(spark, "john_smith", 3), rows(spark, "john_a_smith", 3)
    assert (len(a), len(b)) == (12, 14)
    assert a[0] == (1, "\x01\x01j") and a[-1] == (12, "h\x02\x02")
    assert sum((Counter(g for _, g in a) & Counter(g for _, g in b)).values()) == 11
    assert len(set(a) & set(b)) == 5
    later = {(p + 2, g) for p, g in a}
    assert len(later & set(b)) == 6
    assert predicates.banded_distance("john_smith", "john_a_smith", 2) == 2


def test_corresponding_grams(spark):
    a, b = rows(spark, "abaxabaaba", 3), rows(spark, "abaabaaba", 3)
    # positions of the unpadded example are two less than those counted on the padded string
    at_a = [p - 2 for p, g in a if g == "aba"]
    at_b = [p - 2 for p, g in b if g == "aba"]
    assert [(x, y) for x in at_a for y in at_b if x == 5 or x == 8]
    assert predicates.banded_distance("abaxabaaba", "abaabaaba", 1) == 1


@pytest.mark.parametrize("s", ["", "a", "éa日😀", "x" * 128, "y" * 129, "ab" * 5000])
@pytest.mark.parametrize("q", [1, 2, 3])
@pytest.mark.parametrize("pad", [True, False])
def test_grams_of_any_length(spark, s, q, pad):
    w = "\x01" * (q - 1) + s + "\x02" * (q - 1) if pad else s
    assert rows(spark, s, q, pad) == [(i + 1, w[i : i + q]) for i in range(len(w) - q + 1)]


def test_null_has_no_grams(spark):
    df = spark.createDataFrame([(1, None), (2, "")], "id long, s string")
    assert grams.gram_table(df, 1).count() == 0
    assert [r.id for r in grams.gram_table(df, 2).collect()] == [2]


@settings(max_examples=400, deadline=None)
@given(words, words, st.integers(0, 4))
def test_banded_distance(a, b, k):
    d = edit(a, b)
    assert predicates.banded_distance(a, b, k) == (d if d <= k else -1)


@settings(max_examples=400, deadline=None)
@given(words, words)
def test_substring_distance(p, t):
    best = min(edit(p, t[i:j]) for i in range(len(t) + 1) for j in range(i, len(t) + 1))
    assert predicates.substring_distance(p, t) == best == predicates.substring_distance_bits(p, t)


@settings(max_examples=600, deadline=None)
@given(words, words, st.integers(1, 3), st.integers(0, 3))
def test_count_bound_never_dismisses(a, b, q, k):
    if edit(a, b) <= k:
        assert shared(a, b, q) >= bounds.min_shared(len(a), len(b), q, k)


def test_distinct_grams_would_dismiss():
    s = "bbaabab"
    assert len(set(padded(s, 1))) < bounds.min_shared(7, 7, 1, 0) == shared(s, s, 1)


@settings(max_examples=400, deadline=None)
@given(words, st.text("ab", max_size=14), st.integers(1, 3), st.integers(0, 2))
def test_substring_filters_never_dismiss(p, t, q, k):
    if predicates.substring_distance(p, t) <= k:
        inner = Counter(p[i : i + q] for i in range(len(p) - q + 1)) & Counter(t[i : i + q] for i in range(len(t) - q + 1))
        assert sum(inner.values()) >= bounds.min_shared_substring(len(p), q, k)
        assert alignment_cost(p, t, q, k)[0]
        assert alignment_cost(p, t, q, k, "padded_wide")[0]


def test_alignment_of_an_inner_occurrence():
    assert alignment_cost("bcd", "abcde", 2, 0)[0]
    assert not alignment_cost("bcdbcd", "aaaaaa", 2, 1)[0]


def script(rnd, a, beta, k):
    """A string that a random script of cost at most k makes of a."""
    cost = 0
    while True:
        move = rnd.random() < 0.5
        cost += beta if move else 1
        if cost > k:
            return a
        if move and len(a) > 1:
            a = rnd.choice(sorted(one_move(a)))
        else:
            i = rnd.randint(0, len(a))
            a = rnd.choice([a[:i] + "b" + a[i:], a[:i] + a[i + 1 :], a[:i] + "a" + a[i + 1 :]])


def test_safe_block_bound_and_diagonals():
    rnd = random.Random(4)
    for _ in range(3000):
        a = "".join(rnd.choice("ab") for _ in range(rnd.randint(1, 10)))
        beta, k, q = rnd.choice([1, 1.5, 2, 3]), rnd.choice([1, 2, 3]), rnd.choice([2, 3])
        b = script(rnd, a, beta, k)
        need = bounds.min_shared_blocks(len(a), len(b), q, k, beta)
        assert shared(a, b, q) >= need
        x, y = padded(a, q), padded(b, q)
        by = Counter(j - i for i, g in enumerate(x) for j, h in enumerate(y) if g == h)
        assert sum(sorted(by.values(), reverse=True)[: bounds.diagonals(k, beta)]) >= need


def test_printed_block_bound():
    with warnings.catch_warnings(record=True) as seen:
        warnings.simplefilter("always")
        assert shared("geeh", "eegh", 2) < bounds.min_shared_blocks(4, 4, 2, 1, 1.0, "printed")
    assert seen
    assert shared("geeh", "eegh", 2) >= bounds.min_shared_blocks(4, 4, 2, 1, 1.0)
    assert predicates.block_distance("geeh", "eegh", 1.0, 1) == 1.0
    with warnings.catch_warnings():
        warnings.simplefilter("error")
        assert bounds.min_shared_blocks(9, 7, 2, 2, 3.0, "printed") == bounds.min_shared(9, 7, 2, 2)


def test_block_distance_properties():
    rnd = random.Random(6)
    for _ in range(200):
        a, b = ("".join(rnd.choice("ab") for _ in range(rnd.randint(0, 6))) for _ in "12")
        d = predicates.block_distance(a, b, 1.0, 2)
        assert d == predicates.block_distance(b, a, 1.0, 2)
        plain = edit(a, b)
        if plain <= 2:
            assert d is not None and d <= plain
        dearer = predicates.block_distance(a, b, 1.5, 2)
        if dearer is not None:
            assert d is not None and d <= dearer <= max(len(a), len(b))
    assert predicates.block_distance("small ring ", "ring small ", 1.0, 1) == 1.0
    assert predicates.block_distance("a", "b", 1.0, 3) == 1.0


def test_native_predicates(spark):
    df = spark.createDataFrame([("éa", "ea"), ("abc", "abd"), (None, "a"), ("", "ab")], "a string, b string")
    got = df.select(predicates.edit_distance(F.col("a"), F.col("b")).alias("d"), predicates.within_edits(F.col("a"), F.col("b"), 1).alias("w")).collect()
    assert [(r.d, r.w) for r in got] == [(1, True), (1, True), (None, None), (2, False)]


def one_move(s):
    n = len(s)
    return {s[:i] + s[j:m] + s[i:j] + s[m:] for i in range(n - 1) for j in range(i + 1, n) for m in range(j + 1, n + 1)}


def test_block_search_against_enumeration():
    """All strings that up to three moves make, and the plain distance from each."""
    rnd = random.Random(21)
    for _ in range(150):
        a = "".join(rnd.choice("abc") for _ in range(rnd.randint(0, 7)))
        b = list(a)
        rnd.shuffle(b)
        b = "".join(b[: rnd.randint(max(0, len(b) - 1), len(b))] + [rnd.choice("abc")] * rnd.randint(0, 1))
        reached, at = [{a}], {a}
        for _ in range(3):
            at = set().union(at, *map(one_move, at))
            reached.append(at)
        for beta, k in ((1.0, 1), (1.0, 2), (1.0, 3), (1.5, 3), (2.0, 2)):
            costs = [beta * m + d for m in range(int(k / beta) + 1) for s in reached[m] if (d := predicates.banded_distance(s, b, int(k - beta * m + 1e-9))) >= 0]
            assert predicates.block_distance(a, b, beta, k) == (min(costs) if costs else None), (a, b, beta, k)


def test_block_search_of_long_strings():
    rnd = random.Random(22)
    for _ in range(20):
        a = "".join(rnd.choice("abcdefghijklmnop ") for _ in range(100))
        b = a[:20] + a[50:80] + a[20:50] + a[80:]
        assert predicates.block_distance(a, b, 1.0, 1) == 1.0
        c = b[:10] + b[60:70] + b[10:60] + b[70:]
        c = c[:5] + "#" + c[6:]
        assert predicates.block_distance(a, c, 1.0, 3) == 3.0


def test_moves_needed():
    assert [predicates.moves_needed(x) for x in ((0, 1, 2), (1, 0), (2, 1, 0), (2, 0, 1), (3, 2, 1, 0))] == [0, 1, 2, 1, 3]
