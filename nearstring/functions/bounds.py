"""Least numbers of grams that strings within a distance must share.

Each function takes lengths as ints or columns, and constants as plain numbers,
which reach the plan as literals. Counts are whole numbers, so bounds are rounded up.
"""

from __future__ import annotations

import math
import warnings

from pyspark.sql import Column
from pyspark.sql import functions as F


def _max(a, b):
    return F.greatest(a, b) if isinstance(a, Column) or isinstance(b, Column) else max(a, b)


def min_shared(n1, n2, q: int, k: int):
    """Within k edits: one edit touches at most q grams of the longer string's nmax + q - 1."""
    return _max(n1, n2) + ((q - 1) - k * q)


def short_cutoff(q: int, k: int) -> int:
    """Longest nmax for which ``min_shared`` demands nothing."""
    return 1 + (k - 1) * q


def min_shared_substring(n1, q: int, k: int):
    """A pattern within k edits of a part of a text: its inner grams less q for each edit."""
    return n1 + (1 - (k + 1) * q)


def substring_cutoff(q: int, k: int) -> int:
    return (k + 1) * q - 1


def broken_by_moves(q: int, k: float, beta: float) -> int:
    """Most grams that edits and moves of total cost k can break: a move breaks 3(q - 1), an edit q."""
    return max(q * math.floor(k - beta * m + 1e-9) + 3 * (q - 1) * m for m in range(math.floor(k / beta + 1e-9) + 1))


def min_shared_blocks(n1, n2, q: int, k: float, beta: float, form: str = "safe"):
    """Within extended distance k at move cost beta.

    ``safe`` subtracts the worst mixture of edits and moves. ``printed`` is the bound as
    published, which for cheap moves can dismiss true pairs; it warns where it does.
    """
    longest = _max(n1, n2)
    if form == "safe":
        return longest + (q - 1 - broken_by_moves(q, k, beta))
    if form != "printed":
        raise ValueError(f"unknown form {form}")
    if printed_is_unsafe(q, k, beta):
        warnings.warn(f"the published bound can dismiss true pairs at q={q}, k={k}, beta={beta}", stacklevel=2)
    return longest + math.ceil(-1 - 3 * (k - 1) * q / min(3.0, beta) - 1e-9)


def printed_is_unsafe(q: int, k: float, beta: float) -> bool:
    return math.ceil(-1 - 3 * (k - 1) * q / min(3.0, beta) - 1e-9) > q - 1 - broken_by_moves(q, k, beta)


def block_cutoff(q: int, k: float, beta: float) -> int:
    return broken_by_moves(q, k, beta) - q + 1


def diagonals(k: float, beta: float) -> int:
    """Most diagonals that the surviving grams of a pair within k can lie on: a move makes three cuts, an edit one."""
    return 1 + max(3 * m + math.floor(k - beta * m + 1e-9) for m in range(math.floor(k / beta + 1e-9) + 1))
