"""Baselines: pooled filters without time, multi-party filters, segmented filters without veils, full and plain comparison."""

from __future__ import annotations

from functools import reduce
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import bits
from ..functions.scalar import qgrams
from ..operators import block, compare, encode
from ..secure.ringsum import ringsum_column
from ..sources.tables import handed_over
from ..spec import LinkSpec


def pooled_filters(reg: DataFrame, spec: LinkSpec) -> DataFrame:
    return handed_over(encode.filters(reg, encode.pooled_plan(spec), spec, pooled=True), "pooled")


def pooled(reg: DataFrame, spec: LinkSpec, blocks: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """One filter for all attributes, no time: matches, scores, candidates."""
    enc = pooled_filters(reg, spec)
    pairs = handed_over(block.pairs(block.hamming(enc, spec) if blocks is None else blocks), "pairs")
    scores = compare.dice(pairs, enc, spec)
    return compare.classify(scores, spec.threshold), scores, pairs


def segmented_plain(reg: DataFrame, spec: LinkSpec, blocks: DataFrame | None = None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Segmented filters without veils: what segmentation alone brings."""
    enc = handed_over(encode.filters(reg, encode.plan_of(reg, spec), spec), "encodings")
    pairs = handed_over(block.pairs(block.hamming(enc, spec) if blocks is None else blocks), "pairs")
    scores = compare.dice(pairs, enc, spec)
    return compare.classify(scores, spec.threshold), scores, pairs


def exhaustive(reg: DataFrame, spec: LinkSpec, most: int = 50_000_000) -> DataFrame:
    """Every cross-owner pair by pooled filters; refused where that is too many."""
    return compare.dice(block.full(reg, most), pooled_filters(reg, spec), spec)


def exhaustive_counts(reg: DataFrame, spec: LinkSpec, block: int = 2000) -> DataFrame:
    """weight, common, n: how many cross-owner pairs have so many bits in both filters together and in common. Equal filters of an
    owner are compared once and count as often as they occur. Filters stand in blocks, a row each, and every block of an owner meets every
    block of a later one by reading them again, so nothing is shuffled more than once and two blocks bound a task's step at any size."""
    words = bits.names(spec.bits)
    enc = pooled_filters(reg, spec).select("owner", *(F.col(f"f.{w}").alias(w) for w in words))
    spark = reg.sparkSession
    parts = 2 * spark.sparkContext.defaultParallelism  # tasks are the square of it
    apart = enc.repartition(parts, *words).groupBy("owner", *words).agg(F.count("*").alias("n"))

    def pack(batches):
        for t in batches:
            owner = t.column("owner").to_numpy()
            n, v = t.column("n").to_numpy(), np.stack([t.column(w).to_numpy() for w in words], axis=1)
            for o in np.unique(owner):
                at = np.flatnonzero(owner == o)
                for k in range(0, len(at), block):
                    some = at[k : k + block]
                    yield pa.RecordBatch.from_pylist([{"owner": int(o), "v": v[some].tobytes(), "n": n[some].tobytes()}], schema=packed)

    packed = pa.schema([("owner", pa.int32()), ("v", pa.binary()), ("n", pa.binary())])
    blocks = handed_over(apart.mapInArrow(pack, "owner int, v binary, n binary"), "blocks")
    a, b = (blocks.select(F.col("owner").alias(f"owner_{s}"), F.col("v").alias(f"v_{s}"), F.col("n").alias(f"n_{s}")) for s in "ab")
    bytes_ = spark.conf.get("spark.sql.execution.arrow.maxBytesPerBatch", None)
    if bytes_ is None or not bytes_.isdigit() or int(bytes_) > 8 << 20:  # a row of two blocks is about half a megabyte
        spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(8 << 20))
    cells = a.hint("shuffle_replicate_nl").join(b, F.col("owner_a") < F.col("owner_b"))

    def count(batches):
        high, wide = 2 * spec.bits + 1, spec.bits + 1
        total = np.zeros(high * wide, dtype=np.int64)
        for t in batches:
            for i in range(t.num_rows):
                x, y = (np.frombuffer(t.column(c)[i].as_py(), dtype=np.uint64).reshape(-1, len(words)) for c in ("v_a", "v_b"))
                nx, ny = (np.frombuffer(t.column(c)[i].as_py(), dtype=np.int64) for c in ("n_a", "n_b"))
                wx, wy = (np.bitwise_count(v).sum(axis=1, dtype=np.int64) for v in (x, y))
                columns = np.ascontiguousarray(y.T)
                for k in range(0, len(x), 100):
                    c = np.zeros((len(x[k : k + 100]), len(y)), dtype=np.int32)
                    for w in range(len(words)):
                        c += np.bitwise_count(x[k : k + 100, w, None] & columns[None, w])
                    key = ((wx[k : k + 100, None] + wy[None, :]) * wide + c).ravel()
                    low = key.min()
                    found = np.bincount(key - low, weights=(nx[k : k + 100, None] * ny[None, :]).ravel())  # exact below 2**53
                    total[low : low + len(found)] += found.astype(np.int64)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at // wide), pa.array(at % wide), pa.array(total[at])], names=["weight", "common", "n"])

    counts = cells.select("v_a", "n_a", "v_b", "n_b").mapInArrow(count, "weight long, common long, n long")
    return counts.groupBy("weight", "common").agg(F.sum("n").alias("n"))


def plain_qgram(pairs: DataFrame, reg: DataFrame, spec: LinkSpec, weights: dict[str, float] | None = None) -> DataFrame:
    """Dice of the q-gram sets themselves, pooled over attributes, or weighted by attribute: the answer without privacy."""
    grams = {a: qgrams(a, spec.q) for a in spec.attrs}
    side = lambda s: reg.select(F.col("owner").alias(f"owner_{s}"), F.col("rid").alias(f"rid_{s}"), *(g.alias(f"{a}_{s}") for a, g in grams.items()))
    j = pairs.join(side("a"), ["owner_a", "rid_a"]).join(side("b"), ["owner_b", "rid_b"])
    w = weights or {}
    num = [F.lit(2.0 * w.get(a, 1.0)) * F.size(F.array_intersect(f"{a}_a", f"{a}_b")) for a in spec.attrs]
    den = [F.lit(w.get(a, 1.0)) * (F.size(f"{a}_a") + F.size(f"{a}_b")) for a in spec.attrs]
    total = reduce(add, den)
    return j.select(*compare.PAIR, F.round(F.when(total > 0, reduce(add, num) / total).otherwise(0.0), 6).alias("sim"))


def party_masks(spec: LinkSpec, owners: int) -> list[list[int]]:
    """Bits of each owner's segment: consecutive stretches of the vector."""
    edge = [spec.bits * i // owners for i in range(owners + 1)]
    return [bits.literal(list(range(a, b)), spec.bits) for a, b in zip(edge, edge[1:], strict=False)]


def multiparty(reg: DataFrame, spec: LinkSpec, segment_rule: str = "off", blocks: DataFrame | None = None, most: int | None = None) -> DataFrame:
    """Candidates of one record at each owner (rid_0, rid_1, ...) with sim = owners * common / total, where each owner counts its
    segment and sums go round. segment_rule: any drops a candidate if some segment is below the segment threshold, all if every
    segment is. The number of candidates is the product of block sizes; only a caller that names a number `most` has more refused. Candidates
    flow out of the join; they are shuffled to find duplicates only if there are several rounds, since one round meets none twice. Columns
    that blocks have besides their keys come out for each owner (entity_0, entity_1, ...)."""
    d = spec.owners
    if d < 3:
        raise ValueError("the sum of two parties would show each the other's value")
    enc = pooled_filters(reg, spec)
    keyed = block.phonetic(reg) if blocks is None else blocks
    if most is not None:
        sizes = keyed.groupBy("round", "key").pivot("owner", list(range(d))).count().na.fill(0)
        total = sizes.agg(F.sum(reduce(lambda a, b: a * b, (F.col(str(o)).cast("double") for o in range(d)))).alias("n")).first().n or 0
        if total > most:
            raise ValueError(f"{total:.0f} candidates are more than {most}")
    ends = keyed.agg(F.min("round").alias("a"), F.max("round").alias("b")).first()
    more = [c for c in keyed.columns if c not in ("round", "key", "owner", "rid")]
    masks = party_masks(spec, d)
    weights = [bits.weight(F.col("f"), spec.bits, m).alias(f"s{k}") for k, m in enumerate(masks)]  # counted once a record, not once a candidate
    rows = bits.in_short_methods(keyed.join(enc.select("owner", "rid", "f", *weights), ["owner", "rid"]))
    own = [rows.where(F.col("owner") == o).select("round", "key", *(F.col(c).alias(f"{c}_{o}") for c in ("rid", *more)), *(F.col(c).alias(f"{c}_of{o}") for c in ("f", *(f"s{k}" for k in range(d))))) for o in range(d)]
    cand = reduce(lambda a, b: a.join(b, ["round", "key"]), own)
    counts = {}
    for k, m in enumerate(masks):
        counts[f"c{k}"] = bits.weight([F.col(f"f_of{o}") for o in range(d)], spec.bits, m)
        counts[f"t{k}"] = reduce(add, (F.col(f"s{k}_of{o}") for o in range(d)))
    ids = [f"{c}_{o}" for c in ("rid", *more) for o in range(d)]
    cand = cand.select(*ids, *(c.alias(n) for n, c in counts.items()))
    low = [F.when(F.col(f"t{o}") > 0, d * F.col(f"c{o}") < F.lit(spec.low_segment) * F.col(f"t{o}")).otherwise(F.lit(spec.low_segment > 0)) for o in range(d)]
    if segment_rule == "any":
        cand = cand.where(~reduce(lambda a, b: a | b, low))
    elif segment_rule == "all":
        cand = cand.where(~reduce(lambda a, b: a & b, low))
    elif segment_rule != "off":
        raise ValueError(segment_rule)
    common = ringsum_column([F.col(f"c{o}") for o in range(d)], spec.seed)
    all_ = ringsum_column([F.col(f"t{o}") for o in range(d)], spec.seed + 1)
    out = cand.select(*ids, common.cast("long").alias("common"), all_.cast("long").alias("total"))
    sim = F.round(F.when(F.col("total") > 0, d * F.col("common") / F.col("total")).otherwise(0.0), 6)
    out = out.withColumn("sim", sim)
    return out if ends.a == ends.b else out.distinct()
