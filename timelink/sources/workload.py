"""Owners, snapshots and record classes of the experiments."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..spec import ATTRIBUTES


def dealt(reg: DataFrame, owners: int) -> DataFrame:
    """Snapshots go to owners in turn."""
    return reg.withColumn("owner", (F.col("snapshot") % owners).cast("int"))


def classified(reg: DataFrame, attrs: tuple[str, ...] = ATTRIBUTES) -> DataFrame:
    """kind: `unique` entities have records in one snapshot only; `exact` records repeat the entity's record before; others are
    `updated`, an entity's first record among them."""
    w = Window.partitionBy("entity").orderBy("day", "rid")
    same = reduce(lambda a, b: a & b, (F.col(a).eqNullSafe(F.lag(a).over(w)) for a in attrs)) & F.lag("rid").over(w).isNotNull()
    whole = Window.partitionBy("entity")
    single = F.min("snapshot").over(whole) == F.max("snapshot").over(whole)
    return reg.withColumn("kind", F.when(single, "unique").when(same, "exact").otherwise("updated"))


def mix_no_exact(reg: DataFrame, attrs: tuple[str, ...] = ATTRIBUTES) -> DataFrame:
    return classified(reg, attrs).where("kind <> 'exact'")


def mix_fifth_exact(reg: DataFrame, attrs: tuple[str, ...] = ATTRIBUTES) -> DataFrame:
    """All unique and updated records and a fifth of the exact copies."""
    return classified(reg, attrs).where("kind <> 'exact' or rid % 5 = 0")


def true_pairs(reg: DataFrame) -> DataFrame:
    """Number of record pairs of one entity at different owners, from counts by entity, without making the pairs."""
    n = reg.groupBy("entity", "owner").agg(F.count("*").alias("n")).groupBy("entity").agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("n")).alias("own"))
    return n.agg(F.coalesce(F.sum(F.expr("(n * n - own) div 2")), F.lit(0)).alias("true_pairs"))
