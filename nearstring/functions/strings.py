"""Optional normalisation of strings before matching; never applied by itself."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

PRINTABLE = "^[ -~]*$"


def one_blank(s: Column) -> Column:
    return F.trim(F.regexp_replace(s, r"\s+", " "))


def normalised(s: Column, steps: tuple[str, ...] = ("case", "blank", "punctuation")) -> Column:
    """case: lower; punctuation: anything but letters, digits and blanks goes; blank: runs of white space become one."""
    if "case" in steps:
        s = F.lower(s)
    if "punctuation" in steps:
        s = F.regexp_replace(s, r"[^\p{L}\p{N}\s]", "")
    return one_blank(s) if "blank" in steps else s


def is_printable_ascii(s: Column) -> Column:
    return s.rlike(PRINTABLE)
