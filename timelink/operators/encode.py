"""Bloom-filter encodings, built from dictionaries: each distinct q-gram is hashed once and each distinct value folded once."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import bits
from ..functions.hashing import halves
from ..functions.scalar import hash_rank, qgrams
from ..sources.tables import handed_over
from ..spec import LinkSpec


@dataclass(frozen=True)
class Segment:
    attr: str
    length: int
    offset: int


def avg_lengths(reg: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    """owner, attr, avg_len."""
    wide = reg.groupBy("owner").agg(*(F.avg(F.length(a)).alias(a) for a in attrs))
    return wide.selectExpr("owner", f"stack({len(attrs)}, {', '.join(f'{a!r}, {a}' for a in attrs)}) as (attr, avg_len)")


def global_lengths(per_owner: DataFrame) -> DataFrame:
    """attr, avg_len: every owner counts alike, whatever its size."""
    return per_owner.groupBy("attr").agg(F.avg("avg_len").alias("avg_len"))


def bit_plan(lengths: dict[str, float], spec: LinkSpec, mode: str = "proportional") -> list[Segment]:
    """Bits of each attribute by average length (or equal): largest remainders, ties by attribute order, one bit at least."""
    total = sum(lengths[a] for a in spec.attrs)
    share = [spec.bits * (lengths[a] / total if mode == "proportional" and total else 1 / len(spec.attrs)) for a in spec.attrs]
    size = [int(s) for s in share]
    rank = sorted(range(len(size)), key=lambda i: (-round(share[i] - size[i], 9), i))
    for i in rank[: spec.bits - sum(size)]:
        size[i] += 1
    while min(size) < 1:
        size[size.index(max(size))] -= 1
        size[size.index(min(size))] += 1
    return [Segment(a, n, sum(size[:i])) for i, (a, n) in enumerate(zip(spec.attrs, size, strict=True))]


def plan_of(reg: DataFrame, spec: LinkSpec, mode: str = "proportional") -> list[Segment]:
    """The plan from owners' average lengths: a few numbers go through the driver."""
    rows = global_lengths(avg_lengths(reg, spec.attrs)).collect()
    return bit_plan({r.attr: r.avg_len or 0.0 for r in rows}, spec, mode)


def plan_table(spark: SparkSession, plan: list[Segment]) -> DataFrame:
    return spark.createDataFrame([(s.attr, s.length, s.offset) for s in plan], "attr string, seg_len int, seg_off int")


def pooled_plan(spec: LinkSpec) -> list[Segment]:
    """One segment for all attributes."""
    return [Segment(a, spec.bits, 0) for a in spec.attrs]


def bit_order(spark: SparkSession, spec: LinkSpec) -> DataFrame:
    """pos, new_pos: the secret order of the bits, a table of `bits` rows."""
    pos = spark.range(spec.bits).select(F.col("id").cast("int").alias("pos"))
    w = Window.orderBy(hash_rank(spec.secret, "pos"), "pos")  # a bounded table
    return pos.select("pos", (F.row_number().over(w) - 1).alias("new_pos"))


def order_list(spec: LinkSpec) -> list[int]:
    """The same order as a list: new position of each position."""
    import hashlib

    rank = sorted(range(spec.bits), key=lambda p: (hashlib.sha256(f"{spec.secret}|{p}".encode()).hexdigest(), p))
    out = [0] * spec.bits
    for i, p in enumerate(rank):
        out[p] = i
    return out


def distinct_values(reg: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    return reg.selectExpr(f"stack({len(attrs)}, {', '.join(f'{a!r}, {a}' for a in attrs)}) as (attr, value)").where("value is not null and value <> ''").distinct()


def gram_positions(grams: DataFrame, plan: list[Segment], spec: LinkSpec, pooled: bool = False) -> DataFrame:
    """attr, gram, j, pos: positions of each distinct gram in the vector before the secret order. Pooled filters hash a gram alike
    in every attribute."""
    u, v = halves(F.concat_ws("|", F.lit(spec.secret), F.lit("*") if pooled else F.col("attr"), F.col("gram")))
    seg = F.create_map(*(x for s in plan for x in (F.lit(s.attr), F.lit(s.length).cast("long"))))
    off = F.create_map(*(x for s in plan for x in (F.lit(s.attr), F.lit(s.offset).cast("long"))))
    g = grams.select("attr", "gram", u.alias("u"), v.alias("v"), seg[F.col("attr")].alias("n"), off[F.col("attr")].alias("o"))
    return g.select("attr", "gram", "u", "v", "n", "o", F.explode(F.sequence(F.lit(0), F.lit(spec.hashes - 1))).alias("j")).select("attr", "gram", "j", F.expr("cast(o + pmod(u + j * v, n) as int)").alias("pos"))


def value_words(reg: DataFrame, plan: list[Segment], spec: LinkSpec, pooled: bool = False, ordered: bool = True) -> DataFrame:
    """attr, value, words of each distinct value, positions in the secret order."""
    values = handed_over(distinct_values(reg, spec.attrs), "values")  # read twice below; else the register's plan would stand there twice
    pairs = values.select("attr", "value", F.explode(qgrams("value", spec.q)).alias("gram"))
    pos = gram_positions(pairs.select("attr", "gram").distinct(), plan, spec, pooled)
    if ordered:
        order = F.array(*(F.lit(p) for p in order_list(spec)))
        pos = pos.withColumn("pos", order[F.col("pos")])
    grams = pos.groupBy("attr", "gram").agg(*bits.fold("pos", spec.bits))
    return pairs.join(grams, ["attr", "gram"]).groupBy("attr", "value").agg(*(F.bit_or(w).alias(w) for w in bits.names(spec.bits)))


def filters(reg: DataFrame, plan: list[Segment], spec: LinkSpec, pooled: bool = False, keep: tuple[str, ...] = ("owner", "rid", "day"), ordered: bool = True) -> DataFrame:
    """keep columns and f, the record's filter. Values join their words by attribute: Spark broadcasts a small dictionary and
    shuffles a large one. The dictionary is written once: joined as a plan, it would stand there once for each attribute. One filter travels
    from join to join, not one for each attribute."""
    words = handed_over(value_words(reg, plan, spec, pooled, ordered), "words")
    out = reg.select("*", F.struct(*(F.lit(0).cast("long").alias(w) for w in bits.names(spec.bits))).alias("f"))
    for a in spec.attrs:
        side = words.where(F.col("attr") == a).select(F.col("value").alias(f"v_{a}"), bits.pack(spec.bits, name=f"f_{a}"))
        out = out.join(side, F.col(a) == F.col(f"v_{a}"), "left").select(*reg.columns, F.struct(*bits.either(["f", f"f_{a}"], spec.bits)).alias("f"))
    return out.select(*keep, "f")


def segment_masks(plan: list[Segment], spec: LinkSpec, ordered: bool = True) -> dict[str, list[int]]:
    """Words of each attribute's own positions; known to owners only."""
    order = order_list(spec) if ordered else list(range(spec.bits))
    return {s.attr: bits.literal([order[p] for p in range(s.offset, s.offset + s.length)], spec.bits) for s in plan}


def fill_rates(enc: DataFrame, plan: list[Segment], spec: LinkSpec) -> DataFrame:
    """attr, ones, cells: bits set in all records' segments."""
    masks = segment_masks(plan, spec)
    wide = enc.agg(F.count("*").alias("n"), *(F.sum(bits.weight(F.col("f"), spec.bits, masks[s.attr])).alias(s.attr) for s in plan))
    return wide.selectExpr("n", f"stack({len(plan)}, {', '.join(f'{s.attr!r}, {s.attr}, {s.length}' for s in plan)}) as (attr, ones, seg_len)").selectExpr("attr", "ones", "n * seg_len as cells")


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), parts)
