"""Keyword predicates on free text."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def tokens(text: Column) -> Column:
    """Lower-case runs of letters."""
    return F.filter(F.split(F.lower(text), r"[^\p{L}]+"), lambda w: w != "")


def has_token(text: Column, terms: str | list[str], mode: str = "all") -> Column:
    """Token equality (not substrings) with all or any of the given words; null text has no token."""
    words = sorted({w for t in ([terms] if isinstance(terms, str) else terms) for w in t.lower().split()})
    found = tokens(text)
    if mode == "any":
        hit = F.arrays_overlap(found, F.array(*map(F.lit, words)))
    else:
        hit = F.lit(True)
        for w in words:
            hit = hit & F.array_contains(found, w)
    return F.coalesce(hit, F.lit(False))


def id_between(column: Column, lo: int, hi: int) -> Column:
    return column.between(lo, hi)
