"""Column builders for users of the methods."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def item_key(*cols: Column | str) -> Column:
    """One string for several columns that no other values of them share: each part carries its length."""
    parts = []
    for c in cols:
        text = (F.col(c) if isinstance(c, str) else c).cast("string")
        parts.append(F.concat(F.coalesce(F.length(text).cast("string"), F.lit("-")), F.lit(":"), F.coalesce(text, F.lit(""))))
    return F.concat(*parts)


def words(text: Column | str) -> Column:
    """Lower-case runs of a-z."""
    return F.filter(F.split(F.lower(F.col(text) if isinstance(text, str) else text), "[^a-z]+"), lambda w: w != "")


def shingles(tokens: Column, n: int) -> Column:
    """All runs of n tokens, joined by one space; none if there are fewer. ``tokens`` should be a plain column."""
    count = F.size(tokens) - n + 1
    starts = F.when(count > 0, F.sequence(F.lit(1), F.greatest(count, F.lit(1)))).otherwise(F.array().cast("array<int>"))
    return F.transform(starts, lambda i: F.array_join(F.slice(tokens, i, F.lit(n)), " "))


def binary_entropy(p: Column) -> Column:
    inside = -p * F.log2(p) - (1 - p) * F.log2(1 - p)
    return F.when((p <= 0) | (p >= 1), F.lit(0.0)).otherwise(inside)


def worst_error(m: Column, n: Column, k: Column, a: Column, w: Column) -> Column:
    return F.pow(1 - F.pow(F.exp(-k * n / m), a - w + 1), k)
