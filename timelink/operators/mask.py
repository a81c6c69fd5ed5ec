"""Veils: bit vectors that drop positions of an attribute in proportion to its drift."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bits
from ..spec import LinkSpec
from .encode import Segment, order_list


def bit_counts(decays: DataFrame, plan: list[Segment], use_collision: DataFrame | None = None) -> DataFrame:
    """attr, h_id, days, seg_len, n1 (and owner, if the decays have it): (1 - drift) of the segment, rounded down in integers.
    use_collision: decays of sharing a value, which take off their part as well."""
    seg = F.create_map(*(x for s in plan for x in (F.lit(s.attr), F.lit(s.length).cast("long"))))
    out = decays.withColumn("seg_len", seg[F.col("attr")]).withColumn("n1", F.expr("seg_len * (den - num) div den"))
    if use_collision is not None:
        share = use_collision.select("attr", "h_id", F.col("num").alias("_a"), F.col("den").alias("_p"))
        out = out.join(F.broadcast(share), ["attr", "h_id"], "left").withColumn("n1", F.coalesce(F.expr("n1 * (_p - _a) div _p"), F.col("n1"))).drop("_a", "_p")
    own = ["owner"] if "owner" in decays.columns else []
    return out.select(*own, "attr", "h_id", "days", F.col("seg_len").cast("int").alias("seg_len"), F.col("n1").cast("int").alias("n1"))


def _rank(seed: str, length: int) -> list[int]:
    return sorted(range(length), key=lambda p: (hashlib.sha256(f"{seed}|{p}".encode()).hexdigest(), p))


def veil_words(counts: list, plan: list[Segment], spec: LinkSpec, seed: object, nested: bool = False, ordered: bool = True) -> dict[int, list[int]]:
    """h_id -> words. counts: rows with attr, h_id, n1 of one list of veils. Each segment keeps the first n1 of its positions in a
    seeded order: another one for each horizon, or the same one if nested, so that longer horizons keep subsets."""
    order = order_list(spec) if ordered else list(range(spec.bits))
    at = {s.attr: s for s in plan}
    chosen: dict[int, list[int]] = {}
    for r in counts:
        s = at[r["attr"]]
        name = f"{seed}|{s.attr}" if nested else f"{seed}|{r['h_id']}|{s.attr}"
        chosen.setdefault(r["h_id"], []).extend(order[s.offset + p] for p in _rank(name, s.length)[: r["n1"]])
    return {h: bits.literal(p, spec.bits) for h, p in chosen.items()}


def _table(spark: SparkSession, rows: list[tuple], spec: LinkSpec, owner: bool) -> DataFrame:
    words = ", ".join(f"{w} long" for w in bits.names(spec.bits))
    flat = spark.createDataFrame(rows, ("owner int, " if owner else "") + f"h_id int, {words}")
    return flat.select(*(["owner"] if owner else []), "h_id", bits.pack(spec.bits, name="m"))


def shared(decays: DataFrame, plan: list[Segment], spec: LinkSpec, nested: bool = False) -> DataFrame:
    """h_id, m: one list of veils that an owner makes for all. A row a horizon."""
    rows = bit_counts(decays, plan).collect()
    return _table(decays.sparkSession, [(h, *w) for h, w in sorted(veil_words(rows, plan, spec, spec.seed, nested).items())], spec, False)


def independent(local: DataFrame, plan: list[Segment], spec: LinkSpec) -> DataFrame:
    """owner, h_id, m: each owner's veils, from its own decays and its own seed."""
    rows = bit_counts(local, plan).collect()
    out = []
    for o in sorted({r["owner"] for r in rows}):
        own = [r for r in rows if r["owner"] == o]
        out += [(o, h, *w) for h, w in sorted(veil_words(own, plan, spec, f"{spec.seed}-{o}").items())]
    return _table(local.sparkSession, out, spec, True)
