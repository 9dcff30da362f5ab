"""Distances and decisions on pairs of strings.

The plain edit distance is Spark's own, banded under a threshold and counting
characters. The substring and block-move distances have no built-in form and
run in Arrow batches on the pairs that the filters left.
"""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T


def edit_distance(a: Column, b: Column) -> Column:
    return F.levenshtein(a, b)


def within_edits(a: Column, b: Column, k: int) -> Column:
    """Null if either string is null."""
    return F.levenshtein(a, b, k) >= 0


# --- plain Python forms, for baselines that want an opaque function and for tests


def banded_distance(a: str, b: str, k: int) -> int:
    """The edit distance if at most k, else -1; only the band of 2k + 1 diagonals is filled."""
    if abs(len(a) - len(b)) > k:
        return -1
    far = k + 1
    row = [j if j <= k else far for j in range(len(b) + 1)]
    for i, x in enumerate(a, 1):
        lo, hi = max(1, i - k), min(len(b), i + k)
        corner, row[0] = row[0], min(i, far)
        if lo > 1:
            corner, row[lo - 1] = row[lo - 1], far
        for j in range(lo, hi + 1):
            best = corner + (x != b[j - 1])
            best = min(best, row[j - 1] + 1, row[j] + 1 if j < i + k else far)
            corner, row[j] = row[j], min(best, far)
        if min(row[lo - 1 : hi + 1]) > k:
            return -1
    return row[len(b)] if row[len(b)] <= k else -1


def substring_distance(pattern: str, text: str) -> int:
    """Least edit distance of the pattern to any part of the text, the empty part included."""
    column = list(range(len(pattern) + 1))
    best = column[-1]
    for c in text:
        corner = column[0]
        for i, p in enumerate(pattern, 1):
            corner, column[i] = column[i], min(corner + (p != c), column[i] + 1, column[i - 1] + 1)
        best = min(best, column[-1])
    return best


def substring_distance_bits(pattern: str, text: str) -> int:
    """The same by bit-parallel columns: the pattern's rows are the bits of one integer."""
    m = len(pattern)
    if not m:
        return 0
    at: dict[str, int] = {}
    for i, c in enumerate(pattern):
        at[c] = at.get(c, 0) | 1 << i
    every, top = (1 << m) - 1, 1 << (m - 1)
    up, down, score, best = every, 0, m, m
    for c in text:
        same = at.get(c, 0)
        zero = (((same & up) + up) ^ up) | same | down
        right_up = down | ~(zero | up) & every
        right_down = up & zero
        score += bool(right_up & top) - bool(right_down & top)
        right_up = right_up << 1 & every  # the row above the pattern costs nothing anywhere
        up = (right_down << 1 | ~(zero | right_up)) & every
        down = right_up & zero
        best = min(best, score)
    return best


@F.pandas_udf(T.IntegerType())
def _best_substring(p: pd.Series, t: pd.Series) -> pd.Series:
    return pd.Series([None if a is None or b is None else substring_distance_bits(a, b) for a, b in zip(p, t)], dtype="Int32")


def best_substring_distance(p: Column, t: Column) -> Column:
    return _best_substring(p, t)


def within_edits_substring(p: Column, t: Column, k: int) -> Column:
    return F.contains(t, p) if k == 0 else best_substring_distance(p, t) <= k


def moves_needed(order: tuple[int, ...]) -> int:
    """Fewest exchanges of two neighbouring runs that sort an order of 0..n-1, by deepening; one exchange mends three breaks at most."""

    def breaks(x: tuple[int, ...]) -> int:
        return sum(v - u != 1 for u, v in zip((-1, *x), (*x, len(x))))

    def reaches(x: tuple[int, ...], left: int) -> bool:
        n = breaks(x)
        if not n:
            return True
        if n > 3 * left:
            return False
        cuts = [i for i in range(len(x) + 1) if (x[i] if i < len(x) else len(x)) - (x[i - 1] if i else -1) != 1]
        return any(reaches(x[:i] + x[j:m] + x[i:j] + x[m:], left - 1) for s, i in enumerate(cuts) for t, j in enumerate(cuts[s + 1 :], s + 1) for m in cuts[t + 1 :])

    most = 0
    while not reaches(order, most):
        most += 1
    return most


def fewest_edits(a: str, b: str, moves: int, edits: int) -> int | None:
    """Fewest edits, at most ``edits``, that make b of some order of blocks of a which ``moves`` moves can bring about; None if more.

    b is read from the left, each part of it against a block of a that is not used yet. A
    block begins with a character of its own that agrees or is replaced, or at a's first
    character: deletions before it belong to the end of the block before it in a. Blocks
    that do not follow one another in a are breaks, of which a move makes three at most,
    so a search goes on only where a block's first character fits and breaks remain.
    """
    n, m, most, best = len(a), len(b), 3 * moves, edits + 1
    places: dict[str, list[int]] = {}
    for i, c in enumerate(a):
        places.setdefault(c, []).append(i)
    seen: dict[tuple, int] = {}
    # place in b, place and end of the block at hand, unused parts of a, starts of the blocks so far, breaks, edits
    stack: list[tuple] = [(0, 0, n, (), (0,), 0, 0)]

    def jumps(j: int, at: int, unused: tuple, starts: tuple, broken: int, used: int):
        for lo, hi in unused:
            for q in range(lo, hi):
                if q == at:
                    continue
                cost = 0 if j < m and a[q] == b[j] else 1
                if used + cost >= best:
                    continue
                rest = tuple(x for x in ((lo, q), *(u for u in unused if u[0] != lo)) if x[0] < x[1])
                if broken + 1 + len(rest) > most:
                    continue
                if j < m:
                    stack.append((j + 1, q + 1, hi, rest, (*starts, q), broken + 1, used + cost))
                if q == 0 and used + 1 < best:
                    stack.append((j, 1, hi, rest, (*starts, 0), broken + 1, used + 1))

    if moves:
        jumps(0, 0, ((0, n),), (), 0, 0)
    while stack:
        j, p, hi, rest, starts, broken, used = state = stack.pop()
        if used >= best or broken + len(rest) > most:
            continue
        left = hi - p + sum(y - x for x, y in rest)
        if abs(left - (m - j)) + used >= best or seen.get(state[:5], best) <= used:
            continue
        seen[state[:5]] = used
        if not rest and j == m:
            if broken + (hi != n) <= most:
                ranks = {x: r for r, x in enumerate(sorted(starts))}
                if moves_needed(tuple(ranks[x] for x in starts)) <= moves:
                    best = used + hi - p
            continue
        if used + 1 < best:
            if p < hi and j < m and a[p] != b[j]:
                stack.append((j + 1, p + 1, hi, rest, starts, broken, used + 1))
            if p < hi:
                stack.append((j, p + 1, hi, rest, starts, broken, used + 1))
            if j < m:
                stack.append((j + 1, p, hi, rest, starts, broken, used + 1))
        if p > starts[-1] and broken < most:
            jumps(j, p, ((p, hi), *rest) if p < hi else rest, starts, broken, used)
        if p < hi and j < m and a[p] == b[j]:
            stack.append((j + 1, p + 1, hi, rest, starts, broken, used))
    return best if best <= edits else None


def block_distance(a: str, b: str, beta: float, k: float) -> float | None:
    """The extended distance if at most k, else None.

    A script can be reordered into moves first and edits after, so the distance is the
    least of beta * m + the fewest edits after m moves, over all m that fit into k.
    """
    best = float(d) if (d := banded_distance(a, b, math.floor(k + 1e-9))) >= 0 else None
    for m in range(1, math.floor(k / beta + 1e-9) + 1):
        left = math.floor((k if best is None else min(k, best)) - beta * m + 1e-9)
        if abs(len(a) - len(b)) > left:
            break  # moves keep the length, and what is left for edits only shrinks
        d = fewest_edits(a, b, m, left)
        if d is not None and (best is None or beta * m + d < best):
            best = beta * m + d
    return best


def block_edit_distance(a: Column, b: Column, beta: float, k: float) -> Column:
    """Extended distance as double, null above k."""

    @F.pandas_udf(T.DoubleType())
    def run(x: pd.Series, y: pd.Series) -> pd.Series:
        return pd.Series([None if p is None or q is None else block_distance(p, q, beta, k) for p, q in zip(x, y)], dtype="float64")

    return run(a, b)
