"""Relational operators around the methods: range and as-of joins, join strategies, reports, set operations, top-k."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(a: DataFrame, b: DataFrame, on: str, most: int, equal: list[str] | None = None) -> DataFrame:
    """Rows of a and b whose integer column `on` is at most so far apart, and whose `equal` columns match; b's columns get _b."""
    width = max(1, most)
    left = a.withColumn("_k", F.expr(f"{on} div {width}"))
    right = b.select(*(F.col(c).alias(f"{c}_b") for c in b.columns)).withColumn("_k", F.explode(F.array(*(F.expr(f"{on}_b div {width}") + d for d in (-1, 0, 1)))))
    cond = (left["_k"] == right["_k"]) & (F.abs(left[on] - right[f"{on}_b"]) <= most)
    for c in equal or []:
        cond = cond & (left[c] == right[f"{c}_b"])
    return left.join(right, cond).drop("_k")


def asof_join(left: DataFrame, right: DataFrame, by: list[str], on: str, cols: list[str]) -> DataFrame:
    """left with the cols of right's last row at or before it: one union, one sort, no pairs. Ties of right go to the greater row."""
    last = F.struct(*(F.col(c) for c in cols))
    l = left.select(*left.columns, F.lit(None).cast(right.select(last.alias("x")).schema["x"].dataType).alias("_r"), F.lit(1).alias("_side"))  # noqa: E741
    r = right.select(*(F.col(c) if c in [*by, on] else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns), last.alias("_r"), F.lit(0).alias("_side"))
    w = Window.partitionBy(*by).orderBy(on, "_side", "_r").rowsBetween(Window.unboundedPreceding, 0)
    out = l.union(r).withColumn("_r", F.last("_r", ignorenulls=True).over(w)).where("_side = 1")
    return out.select(*left.columns, *(F.col("_r")[c].alias(f"{c}_asof") for c in cols))


def hinted(a: DataFrame, b: DataFrame, on: list[str], strategy: str, how: str = "inner") -> DataFrame:
    """A join by a named strategy: broadcast, merge or shuffle_hash."""
    return a.join(b.hint(strategy), on, how)


def guarded_cross(a: DataFrame, b: DataFrame, most: int) -> DataFrame:
    if (n := a.count() * b.count()) > most:
        raise ValueError(f"{n} rows are more than {most}")
    return a.crossJoin(b)


def top_k(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)


def salted_sum(df: DataFrame, keys: list[str], value: str, salts: int = 16) -> DataFrame:
    """Sum in two steps, so that a hot key is spread over several tasks."""
    part = df.withColumn("_s", F.pmod(F.xxhash64(*df.columns), F.lit(salts))).groupBy(*keys, "_s").agg(F.sum(value).alias(value))
    return part.groupBy(*keys).agg(F.sum(value).alias(value))


def grouping_sets(df: DataFrame, sets: list[list[str]], aggs: list[Column]) -> DataFrame:
    every = sorted({c for s in sets for c in s})
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *(F.col(c) for c in every)).agg(*aggs)
