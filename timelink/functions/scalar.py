"""Column expressions of single values."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def col(c: Column | str) -> Column:
    return F.col(c) if isinstance(c, str) else c


def day_gap(a: Column | str, b: Column | str) -> Column:
    """Days between two day numbers, without sign."""
    return F.abs(col(a) - col(b))


def date_gap(a: Column | str, b: Column | str) -> Column:
    return F.abs(F.datediff(col(a), col(b)))


def qgrams(value: Column | str, q: int = 2, pad: bool = False) -> Column:
    """Distinct substrings of q characters; a shorter value is its own only gram; null and empty values have none."""
    v = F.coalesce(col(value), F.lit(""))
    if pad:
        v = F.when(v != "", F.concat(F.lit("_" * (q - 1)), v, F.lit("_" * (q - 1)))).otherwise(v)
    n = F.length(v)
    starts = F.when(n >= q, F.sequence(F.lit(1), F.greatest(n - q + 1, F.lit(1)))).otherwise(F.array().cast("array<int>"))
    grams = F.transform(starts, lambda i: F.substring(v, i, F.lit(q)))
    return F.when(n == 0, F.array().cast("array<string>")).when(n < q, F.array(v)).otherwise(F.array_distinct(grams))


def normalise(value: Column | str) -> Column:
    """Lower case, single spaces, no leading or trailing space."""
    return F.trim(F.regexp_replace(F.lower(col(value)), r"\s+", " "))


def hash_rank(seed: object, *cols: Column | str) -> Column:
    """A key that orders rows at random but the same way in every run and partitioning."""
    return F.sha2(F.concat_ws("|", F.lit(str(seed)), *(col(c).cast("string") for c in cols)), 256)


def snapshot(day: Column | str, length: int = 61) -> Column:
    return F.expr(f"{day} div {length}") if isinstance(day, str) else (day / length).cast("int")
