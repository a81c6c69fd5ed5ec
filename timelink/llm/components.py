"""Connected components of a link table by alternating large-star and small-star rounds.

Every round is two shuffles whose groups reduce by min, so a hub with many neighbours costs its map-side combined minimum
and one join; rounds are written to shared tables, so a lost executor repeats one round at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import Workspace


def connected_components(links: DataFrame, work: Workspace, tag: str = "cc", most_rounds: int = 60) -> DataFrame:
    """links(a, b) -> (id, component): each linked id with the smallest id that it reaches. Empty links give no rows."""
    pairs = lambda e: e.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v")
    edges = work.write(pairs(links).distinct(), f"{tag}-0")
    last = None
    for k in range(1, most_rounds + 1):
        # every larger neighbour goes to the smallest of the neighbourhood, itself included
        both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        # every smaller neighbour goes to the smallest one
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("e")).select("e.*")
        edges = work.write(small.where("u <> v").distinct(), f"{tag}-{k}")
        work.drop(f"{tag}-{k - 1}")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == last:
            break
        last = now
    else:
        raise RuntimeError(f"components aren't settled after {most_rounds} rounds")
    return edges.select(F.col("u").alias("id"), F.col("v").alias("component")).union(edges.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct())
