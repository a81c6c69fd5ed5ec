"""Similarity of candidate pairs from bit counts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import bits
from ..spec import LinkSpec
from .decay import horizon_of
from .encode import Segment, segment_masks

PAIR = ("owner_a", "rid_a", "owner_b", "rid_b")


def attach(pairs: DataFrame, enc: DataFrame) -> DataFrame:
    """pairs with the filters fa, fb and days day_a, day_b of their records."""
    side = lambda s: enc.select(F.col("owner").alias(f"owner_{s}"), F.col("rid").alias(f"rid_{s}"), F.col("day").alias(f"day_{s}"), F.col("f").alias(f"f{s}"))
    return pairs.join(side("a"), ["owner_a", "rid_a"]).join(side("b"), ["owner_b", "rid_b"])


def ratio(common: Column, a: Column, b: Column, fn: str = "dice") -> Column:
    """Similarity from common and own bit counts; 0 if both are empty."""
    c = common.cast("double")
    forms = {
        "dice": (2 * c, a + b),
        "jaccard": (c, a + b - common),
        "cosine": (c, F.sqrt(a.cast("double") * b)),
        "overlap": (c, F.least(a, b)),
    }
    num, den = forms[fn]
    return F.round(F.when(den > 0, num / den).otherwise(0.0), 6)


def hamming_similarity(a: Column, b: Column, spec: LinkSpec) -> Column:
    return F.round(1 - bits.distance(a, b, spec.bits) / F.lit(float(spec.bits)), 6)


def scores(joined: DataFrame, spec: LinkSpec, fn: str = "dice", veil_a: Column | None = None, veil_b: Column | None = None) -> DataFrame:
    """joined with common, weight_a, weight_b and sim."""
    a, b = F.col("fa"), F.col("fb")
    left = [a] if veil_a is None else [a, veil_a]
    right = [b] if veil_b is None else [b, veil_b]
    both = [*left, *right] if veil_a is not veil_b else [a, b, *([veil_a] if veil_a is not None else [])]
    out = bits.in_short_methods(joined).withColumns({"common": bits.weight(both, spec.bits), "weight_a": bits.weight(left, spec.bits), "weight_b": bits.weight(right, spec.bits)})
    return out.withColumn("sim", ratio(F.col("common"), F.col("weight_a"), F.col("weight_b"), fn))


def dice(pairs: DataFrame, enc: DataFrame, spec: LinkSpec, fn: str = "dice") -> DataFrame:
    """Similarity without veils."""
    return scores(attach(pairs, enc), spec, fn).select(*PAIR, "common", "weight_a", "weight_b", "sim")


def with_horizon(joined: DataFrame, spec: LinkSpec) -> DataFrame:
    return joined.withColumn("h_id", horizon_of(F.abs(F.col("day_a") - F.col("day_b")), spec.horizons))


def veiled_dice(pairs: DataFrame, enc: DataFrame, veils: DataFrame, spec: LinkSpec, fn: str = "dice", bound: bool = False) -> DataFrame:
    """Similarity under the shared veil of the pair's horizon. bound: drop pairs first that can't reach the threshold, since common
    bits are at most the smaller weight."""
    joined = with_horizon(attach(pairs, enc), spec).join(F.broadcast(veils), "h_id")  # a row a horizon
    m = F.col("m")
    if bound:
        a, b = bits.weight([F.col("fa"), m], spec.bits), bits.weight([F.col("fb"), m], spec.bits)
        joined = joined.where(2 * F.least(a, b) >= F.lit(spec.threshold) * (a + b))
    return scores(joined, spec, fn, m, m).select(*PAIR, "h_id", "common", "weight_a", "weight_b", "sim")


def independent_dice(pairs: DataFrame, enc: DataFrame, veils: DataFrame, spec: LinkSpec) -> DataFrame:
    """Each side under its owner's own veil: the plain result of the private comparison. Pairs that met with filters and days keep them."""
    return independent_scores(pairs if "fa" in pairs.columns else attach(pairs, enc), veils, spec)


def independent_scores(joined: DataFrame, veils: DataFrame, spec: LinkSpec, keep: tuple[str, ...] = ()) -> DataFrame:
    """The same of pairs that bring filters and days along; keep: more of their columns."""
    joined = with_horizon(joined, spec)
    for s in ("a", "b"):
        side = veils.select(F.col("owner").alias(f"owner_{s}"), "h_id", F.col("m").alias(f"m{s}"))
        joined = joined.join(F.broadcast(side), [f"owner_{s}", "h_id"])  # a row an owner and horizon
    return scores(joined, spec, "dice", F.col("ma"), F.col("mb")).select(*PAIR, *keep, "h_id", "common", "weight_a", "weight_b", "sim")


def by_segment(pairs: DataFrame, enc: DataFrame, plan: list[Segment], spec: LinkSpec) -> DataFrame:
    """A similarity for each attribute; the segments' masks are known to owners only."""
    masks = segment_masks(plan, spec)
    joined = attach(pairs, enc)
    a, b = F.col("fa"), F.col("fb")
    one = lambda m: ratio(bits.weight([a, b], spec.bits, m), bits.weight(a, spec.bits, m), bits.weight(b, spec.bits, m))
    return joined.select(*PAIR, *(one(masks[s.attr]).alias(f"sim_{s.attr}") for s in plan))


def classify(sims: DataFrame, threshold: float, keep_sim: bool = False) -> DataFrame:
    """Ids of pairs at or above the threshold; similarities leave only if asked for."""
    return sims.where(F.col("sim") >= threshold).select(*PAIR, *(["sim"] if keep_sim else []))
