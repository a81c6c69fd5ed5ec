"""Work of each step by formula, and as counted."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from ..operators import block, encode
from ..spec import LinkSpec


def predict(spec: LinkSpec, records: int, owners: int, grams: float, block_size: float, blocks: float, sample: int | None = None) -> dict[str, float]:
    """Units of work from parameters: records an owner, grams a value, records a block."""
    s, h, m, d = sample or spec.sample or records, len(spec.horizons), len(spec.attrs), owners
    return {
        "horizons": s * h,
        "counts": s * s * h * m,
        "encrypt": h * m,
        "add": d * h * m,
        "encode": records * grams * spec.hashes * m,
        "veils": h * spec.bits * m,
        "block_keys": d * records * spec.rounds * spec.bits // spec.positions,
        "compare": block_size * block_size * blocks,
    }


def observe(df: DataFrame, name: str) -> tuple[DataFrame, Observation]:
    """Counts the rows that pass while another action runs."""
    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen


def counters(reg: DataFrame, spec: LinkSpec) -> DataFrame:
    """step, units: rows that each step really handles - distinct grams and values in place of every record's, and keys."""
    from ..functions.scalar import qgrams

    values = encode.distinct_values(reg, spec.attrs)
    grams = values.select("attr", F.explode(qgrams("value", spec.q)).alias("gram"))
    one = lambda df, step: df.agg(F.count("*").alias("units")).select(F.lit(step).alias("step"), "units")
    enc = encode.filters(reg, encode.plan_of(reg, spec), spec)
    return one(reg, "records").union(one(values, "values")).union(one(grams, "value grams")).union(one(grams.distinct(), "distinct grams")).union(one(block.hamming(enc, spec), "block keys"))
