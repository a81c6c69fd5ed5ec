"""Blocking: Hamming hashing of filters, phonetic keys, and candidate pairs."""

from __future__ import annotations

import hashlib
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import bits
from ..sources.tables import handed_over
from ..spec import LinkSpec


def round_masks(spec: LinkSpec, mode: str = "sampled") -> list[list[int]]:
    """Words of the positions of each key. sampled: one set a round. split: a round deals all bits into sets of that size."""
    out = []
    for r in range(spec.rounds):
        order = sorted(range(spec.bits), key=lambda p: (hashlib.sha256(f"{spec.seed}|{r}|{p}".encode()).hexdigest(), p))
        step = spec.positions
        ends = [step] if mode == "sampled" else list(range(step, spec.bits + 1, step))
        out += [bits.literal(order[e - step : e], spec.bits) for e in ends]
    return out


def _masks(spec: LinkSpec, mode: str = "sampled") -> Column:
    """The rounds' positions as one literal array."""
    words = bits.names(spec.bits)
    rows = (", ".join(f"'{w}', {x}L" for w, x in zip(words, m, strict=True)) for m in round_masks(spec, mode))
    return F.expr("array(" + ", ".join(f"named_struct({r})" for r in rows) + ")")


def hamming(enc: DataFrame, spec: LinkSpec, mode: str = "sampled", keep: tuple[str, ...] = ("owner", "rid")) -> DataFrame:
    """keep columns, round, key: a row for each record and round, whose key is a hash of the filter's bits at the round's positions.
    Filters don't travel with the keys."""
    words = bits.names(spec.bits)
    rows = enc.select(*{*keep, "f"}, F.posexplode(_masks(spec, mode)).alias("round", "m"))
    return rows.select(*keep, "round", F.xxhash64(*(F.col("f")[w].bitwiseAND(F.col("m")[w]) for w in words)).alias("key"))


def first_round(a: Column, b: Column, spec: LinkSpec, mode: str = "sampled") -> Column:
    """First round in which two filters agree, for streams, which can't drop duplicates by a shuffle."""
    apart = lambda m: reduce(lambda x, y: x.bitwiseOR(y), (a[w].bitwiseXOR(b[w]).bitwiseAND(m[w]) for w in bits.names(spec.bits)))
    return F.array_position(F.transform(_masks(spec, mode), lambda m: apart(m) == 0), True) - 1


def phonetic(reg: DataFrame, attrs: tuple[str, ...] = ("first_name", "last_name"), mode: str = "both") -> DataFrame:
    """owner, rid, round, key: Soundex codes of the attributes together, or of either of them."""
    codes = [F.soundex(a) for a in attrs]
    keys = F.array(F.concat_ws("|", *codes)) if mode == "both" else F.array(*codes)
    return reg.select("owner", "rid", F.posexplode(keys).alias("round", "key")).where("key is not null")


def exact(reg: DataFrame, *cols: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """Equal values of the columns are a block. keep: columns that travel with the keys."""
    return reg.select("owner", "rid", *keep, F.lit(0).alias("round"), F.concat_ws("|", *cols).alias("key"))


def common(keys: DataFrame) -> DataFrame:
    """Rows whose block key at least two owners have."""
    shared = keys.groupBy("round", "key").agg(F.min("owner").alias("a"), F.max("owner").alias("b")).where("a <> b").select("round", "key")
    return keys.join(shared, ["round", "key"], "left_semi")


def size_guard(keys: DataFrame, least: int) -> DataFrame:
    """round, key, n, ok: blocks and whether they hold at least so many records."""
    return keys.groupBy("round", "key").agg(F.count("*").alias("n")).withColumn("ok", F.col("n") >= least)


def _met(left: DataFrame, right: DataFrame, on: list[str], carry: tuple[str, ...] = ()) -> DataFrame:
    a, b = left.alias("a"), right.alias("b")
    cond = F.col("a.owner") < F.col("b.owner")
    for c in on:
        cond = cond & (F.col(f"a.{c}") == F.col(f"b.{c}"))
    return a.join(b, cond).select(*(F.col(f"{s}.{c}").alias(f"{c}_{s}") for s in "ab" for c in ("owner", "rid", *carry)))


def in_cells(keys: DataFrame, sizes: DataFrame, cell: int, carry: tuple[str, ...] = ()) -> DataFrame:
    """Pairs of the blocks in sizes (round, key, n), whose records are dealt into parts of about `cell`: a cell of a part of the one
    side and a part of the other is a join key of its own, so every pair meets once and no task gets a block as a whole."""
    rows = keys.join(sizes, ["round", "key"]).withColumn("_n", F.ceil(F.col("n") / cell).cast("int"))
    rows = rows.withColumn("_at", F.pmod(F.xxhash64("owner", "rid"), F.col("_n")).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.col("_n") - 1))
    left = rows.withColumn("q", every).withColumnRenamed("_at", "p")
    right = rows.withColumn("p", every).withColumnRenamed("_at", "q")
    return _met(left, right, ["round", "key", "p", "q"], carry)


def met(keys: DataFrame, cell: int = 5000, carry: tuple[str, ...] = ()) -> DataFrame:
    """Pairs of records of two owners in one block, once for each round in which they meet, with the carried columns of both (c_a, c_b).
    Blocks of more than `cell` records are met in cells. Pairs of one round flow out of the join; nothing that is as many as they are is
    shuffled."""
    large = keys.groupBy("round", "key").agg(F.count("*").alias("n")).where(F.col("n") > cell)
    large = handed_over(large, "large-blocks")
    if large.isEmpty():
        return _met(keys, keys, ["round", "key"], carry)
    rest = keys.join(large.select("round", "key"), ["round", "key"], "left_anti")
    return _met(rest, rest, ["round", "key"], carry).union(in_cells(keys, large, cell, carry))


def pairs(keys: DataFrame, dedupe: str = "record", cell: int = 5000) -> DataFrame:
    """owner_a, rid_a, owner_b, rid_b of records of two owners in one block, once each. record: pairs go to their first record, where
    duplicates fall and the filter is joined without another shuffle; distinct: duplicates fall by a shuffle of all columns. Blocks of
    more than `cell` records are met in cells."""
    every = met(keys, cell)
    if dedupe == "distinct":
        return every.distinct()
    if dedupe == "record":
        return every.repartition("owner_a", "rid_a").distinct()
    raise ValueError(dedupe)


def met_counts(rows: DataFrame, keys: tuple[str, ...]) -> DataFrame:
    """owner_a, owner_b, n: how many pairs of records of two owners agree in some of the key columns (null agrees with nothing). Counted
    by inclusion and exclusion from the records of each owner and combination of keys; no pair is made."""
    parts = []
    for k in range(1, len(keys) + 1):
        for some in combinations(keys, k):
            n = rows.dropna(subset=list(some)).groupBy("owner", *some).agg(F.count("*").alias("n"))
            a, b = n.alias("a"), n.alias("b")
            same = reduce(lambda x, y: x & y, (F.col(f"a.{c}") == F.col(f"b.{c}") for c in some), F.col("a.owner") < F.col("b.owner"))
            signed = F.col("a.n") * F.col("b.n") * F.lit(1 if k % 2 else -1)
            parts.append(a.join(b, same).groupBy(F.col("a.owner").alias("owner_a"), F.col("b.owner").alias("owner_b")).agg(F.sum(signed).alias("n")))
    return reduce(lambda x, y: x.unionByName(y), parts).groupBy("owner_a", "owner_b").agg(F.sum("n").alias("n"))


def full(reg: DataFrame, most: int = 50_000_000) -> DataFrame:
    """All pairs of records of two owners: the quadratic reference, refused beyond `most` pairs."""
    n = [r.n for r in reg.groupBy("owner").agg(F.count("*").alias("n")).collect()]
    if (sum(n) ** 2 - sum(x * x for x in n)) // 2 > most:
        raise ValueError("too many pairs for a comparison without blocks")
    a, b = reg.select("owner", "rid").alias("a"), reg.select("owner", "rid").alias("b")
    j = a.join(b, F.col("a.owner") < F.col("b.owner"))
    return j.select(F.col("a.owner").alias("owner_a"), F.col("a.rid").alias("rid_a"), F.col("b.owner").alias("owner_b"), F.col("b.rid").alias("rid_b"))
