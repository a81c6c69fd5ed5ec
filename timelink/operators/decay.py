"""Drift and collision: how likely a value changes, and how likely two entities share one, within a horizon."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.scalar import hash_rank
from ..spec import horizon_days


def sample(reg: DataFrame, size: int | None, seed: object, unit: str = "entity") -> DataFrame:
    """About `size` records of each owner: single records, or all records of so many entities that they make up the size.
    A hash threshold keeps slightly more than needed, and only those are ranked, so no owner is sorted as a whole. Without a size, all records."""
    if size is None:
        return reg
    key = "rid" if unit == "record" else "entity"
    n = reg.groupBy("owner", "entity").agg(F.count("*").alias("n")).groupBy("owner").agg(F.sum("n").alias("_n"), F.count("*").alias("_e"))
    want = F.lit(size) if unit == "record" else F.ceil(F.lit(size) * F.col("_e") / F.col("_n"))
    have = F.col("_n") if unit == "record" else F.col("_e")
    rows = reg.withColumn("_h", hash_rank(seed, key)).join(F.broadcast(n), "owner")  # a row an owner
    share = F.conv(F.substring("_h", 1, 8), 16, 10).cast("long") / F.lit(float(1 << 32))
    near = rows.where(share <= 1.3 * want / have + 200.0 / have).withColumn("_want", want)
    ranked = near.withColumn("_r", F.dense_rank().over(Window.partitionBy("owner").orderBy("_h", key)))
    return ranked.where("_r <= _want").select(*reg.columns)


def transitions(reg: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    """owner, entity, attr, gap, changed of consecutive records of an entity at an owner. One sort for all attributes."""
    w = Window.partitionBy("owner", "entity").orderBy("day", "rid")
    steps = reg.select("owner", "entity", (F.col("day") - F.lag("day").over(w)).alias("gap"), *((~F.col(a).eqNullSafe(F.lag(a).over(w))).alias(a) for a in attrs)).where("gap is not null")
    pairs = ", ".join(f"'{a}', {a}" for a in attrs)
    return steps.selectExpr("owner", "entity", "gap", f"stack({len(attrs)}, {pairs}) as (attr, changed)")


def lifespans(reg: DataFrame, attrs: tuple[str, ...]) -> DataFrame:
    """owner, entity, attr, span, ended: runs of one value; the last run of an entity is cut off by the data's end."""
    stacked = reg.selectExpr("owner", "entity", "rid", "day", f"stack({len(attrs)}, {', '.join(f'{a!r}, {a}' for a in attrs)}) as (attr, value)")
    w = Window.partitionBy("owner", "entity", "attr").orderBy("day", "rid")
    new = stacked.withColumn("new", (F.lag("rid").over(w).isNull() | ~(F.col("value").eqNullSafe(F.lag("value").over(w)))).cast("int"))
    runs = new.withColumn("run", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0))).groupBy("owner", "entity", "attr", "run").agg(F.min("day").alias("a"), F.max("day").alias("b"))
    v = Window.partitionBy("owner", "entity", "attr").orderBy("run")
    follow = F.lead("a").over(v)
    return runs.select("owner", "entity", "attr", (F.coalesce(follow, F.col("b")) - F.col("a")).alias("span"), follow.isNotNull().alias("ended"))


def _per_horizon(df: DataFrame, keys: list[str], horizons: tuple[int, ...], counts: dict[str, callable]) -> DataFrame:
    """One pass for all horizons: a conditional count for each, then a row for each."""
    aggs = [F.count_if(cond(h)).alias(f"{name}_{i}") for i, h in enumerate(horizons) for name, cond in counts.items()]
    wide = df.groupBy(*keys).agg(*aggs)
    rows = F.explode(F.array(*(F.struct(F.lit(i).alias("h_id"), F.lit(h).alias("days"), *(F.col(f"{name}_{i}").alias(name) for name in counts)) for i, h in enumerate(horizons))))
    return wide.select(*keys, rows.alias("e")).select(*keys, "e.*")


def change_counts(reg: DataFrame, attrs: tuple[str, ...], horizons: tuple[int, ...], mode: str = "entity") -> DataFrame:
    """owner, attr, h_id, days, n_change, n_keep.

    entity: entities with some change within the horizon, and entities that kept a value at least so long.
    transition: the same counts of steps. strict: entities all of whose steps change within it, or all keep at least so long.
    lifespan: runs that ended within it, and runs that lasted longer (or at least so long, if the data cut them off)."""
    keys = ["owner", "attr"]
    if mode == "lifespan":
        runs = lifespans(reg, attrs)
        return _per_horizon(runs, keys, horizons, {"n_change": lambda h: F.col("ended") & (F.col("span") <= h), "n_keep": lambda h: (F.col("ended") & (F.col("span") > h)) | (~F.col("ended") & (F.col("span") >= h))})
    steps = transitions(reg, attrs)
    if mode == "transition":
        return _per_horizon(steps, keys, horizons, {"n_change": lambda h: F.col("changed") & (F.col("gap") <= h), "n_keep": lambda h: ~F.col("changed") & (F.col("gap") >= h)})
    own = steps.groupBy("owner", "entity", "attr").agg(
        F.min(F.when(F.col("changed"), F.col("gap"))).alias("c_min"), F.max(F.when(F.col("changed"), F.col("gap"))).alias("c_max"), F.max(F.when(~F.col("changed"), F.col("gap"))).alias("k_max"), F.min(F.when(~F.col("changed"), F.col("gap"))).alias("k_min")
    )
    if mode == "entity":
        return _per_horizon(own, keys, horizons, {"n_change": lambda h: F.col("c_min") <= h, "n_keep": lambda h: F.col("k_max") >= h})
    if mode == "strict":
        return _per_horizon(own, keys, horizons, {"n_change": lambda h: F.col("k_max").isNull() & (F.col("c_max") <= h), "n_keep": lambda h: F.col("c_max").isNull() & (F.col("k_min") >= h)})
    raise ValueError(mode)


def near_days(reg: DataFrame, other: DataFrame, most: int, cond) -> DataFrame:
    """Rows of reg (a) and other (b) at most so many days apart: an equi-join on day ranges and their neighbours."""
    width = max(1, most)
    a = reg.withColumn("_k", F.expr(f"day div {width}"))
    b = other.withColumn("_k", F.explode(F.array(*(F.expr(f"day div {width}") + d for d in (-1, 0, 1)))))
    a, b = a.alias("a"), b.alias("b")
    return a.join(b, (F.col("a._k") == F.col("b._k")) & (F.abs(F.col("a.day") - F.col("b.day")) <= most) & cond)


def pair_counts(reg: DataFrame, attrs: tuple[str, ...], horizons: tuple[int, ...], mode: str = "entity") -> DataFrame:
    """owner, attr, h_id, days, n_agree, n_pair: distinct entity pairs (or record pairs) within the horizon that share a value, and
    all of them. Entity pairs are counted in cells of two blocks of entities, record pairs come from histograms."""
    return record_pair_counts(reg, attrs, horizons) if mode == "record" else entity_pair_counts(reg, attrs, horizons)


def entity_pair_counts(reg: DataFrame, attrs: tuple[str, ...], horizons: tuple[int, ...], block: int = 500) -> DataFrame:
    """Entity pairs by the smallest gap of two of their records, and of two with one value. An owner's entities are dealt into blocks,
    and a cell holds the records of two blocks, so a task's memory is bounded and only counts leave it."""
    rows = reg.select("owner", "entity", F.col("day").cast("long").alias("day"), *attrs).where("entity is not null and day is not null")
    n = rows.groupBy("owner").agg(F.ceil(F.approx_count_distinct("entity") / block).cast("int").alias("_n"))
    rows = rows.join(F.broadcast(n), "owner").withColumn("_b", F.pmod(F.xxhash64("entity"), F.col("_n")).cast("int"))  # a row an owner
    cell = F.explode(F.transform(F.sequence(F.lit(0), F.col("_n") - 1), lambda q: F.struct(F.least("_b", q).alias("_p"), F.greatest("_b", q).alias("_q"))))
    placed = rows.withColumn("_c", cell).select("owner", "_c._p", "_c._q", "_b", "entity", "day", *attrs)

    def count(f):
        p, q = f["_p"].iloc[0], f["_q"].iloc[0]
        codes = {a: pd.factorize(f[a])[0] for a in attrs}  # -1 is null
        sides = []
        for b in (p, q):
            at = np.flatnonzero(f["_b"].to_numpy() == b)
            who, names = pd.factorize(f["entity"].to_numpy()[at])
            sides.append((who, f["day"].to_numpy()[at], len(names), {a: c[at] for a, c in codes.items()}))
        (xe, xd, nx, xv), (ye, yd, ny, yv) = sides
        once = np.triu(np.ones((nx, ny), dtype=bool), 1) if p == q else np.ones((nx, ny), dtype=bool)
        tally = lambda m: [int(np.count_nonzero(m[once] <= h)) for h in horizons]
        every = tally(_nearest(xe, xd, nx, ye, yd, ny))
        out = []
        for a in attrs:
            i, j = xv[a] >= 0, yv[a] >= 0
            near = every if i.all() and j.all() else tally(_nearest(xe[i], xd[i], nx, ye[j], yd[j], ny))
            same = tally(_nearest_equal(xe[i], xd[i], xv[a][i], nx, ye[j], yd[j], yv[a][j], ny))
            out += [(f["owner"].iloc[0], a, k, h, same[k], near[k], every[-1]) for k, h in enumerate(horizons)]
        return pd.DataFrame(out, columns=["owner", "attr", "h_id", "days", "n_agree", "n_pair", "n"])

    kind = reg.schema["owner"].dataType.simpleString()
    cells = placed.groupBy("owner", "_p", "_q").applyInPandas(count, f"owner {kind}, attr string, h_id int, days int, n_agree long, n_pair long, n long")
    sums = cells.groupBy("owner", "attr", "h_id", "days").agg(*(F.sum(c).alias(c) for c in ("n_agree", "n_pair", "n")))
    return sums.where("n > 0").drop("n")


_FAR = 1 << 40


def _nearest(xe, xd, nx, ye, yd, ny, most: int = 2000) -> np.ndarray:
    """Smallest gap in days of each entity of x (coded from 0) and each of y: of every day, the last and the next record of y."""
    out = np.full((nx, ny), _FAR)
    if not len(xe) or not len(ye):
        return out
    days = np.unique(np.concatenate([xd, yd]))
    at = np.full((len(days), ny), -_FAR)
    at[np.searchsorted(days, yd), ye] = yd
    near = days[:, None] - np.maximum.accumulate(at, axis=0)
    at[at == -_FAR] = _FAR
    np.minimum(near, np.minimum.accumulate(at[::-1], axis=0)[::-1] - days[:, None], out=near)
    x = np.unique(np.stack([xe, np.searchsorted(days, xd)], axis=1), axis=0)
    edges = np.append(np.flatnonzero(np.diff(x[:, 0], prepend=-1)), len(x))
    k = 0
    while k < len(edges) - 1:  # whole entities, about `most` records at a time
        j = max(k + 1, int(np.searchsorted(edges, edges[k] + most, side="right")) - 1)
        part = x[edges[k] : edges[j]]
        out[part[edges[k:j] - edges[k], 0]] = np.minimum.reduceat(near[part[:, 1]], edges[k:j] - edges[k], axis=0)
        k = j
    return out


def _nearest_equal(xe, xd, xv, nx, ye, yd, yv, ny, most: int = 1 << 20) -> np.ndarray:
    """The same among records of one value: record pairs of equal values, a bounded number at a time."""
    out = np.full(nx * ny, _FAR)
    order = np.argsort(yv, kind="stable")
    ye, yd, yv = ye[order], yd[order], yv[order]
    first = np.searchsorted(yv, xv, side="left")
    n = np.searchsorted(yv, xv, side="right") - first
    before = np.concatenate([[0], np.cumsum(n)])
    k = 0
    while k < len(xe):
        j = max(k + 1, int(np.searchsorted(before, before[k] + most, side="right")) - 1)
        i = np.repeat(np.arange(k, j), n[k:j])
        o = first[i] + np.arange(len(i)) - (before[i] - before[k])
        np.minimum.at(out, xe[i] * ny + ye[o], np.abs(xd[i] - yd[o]))
        k = j
    return out.reshape(nx, ny)


def record_pair_counts(reg: DataFrame, attrs: tuple[str, ...], horizons: tuple[int, ...]) -> DataFrame:
    """Record pairs of different entities from histograms of (value, day): a symmetric range of days around each cell counts its
    pairs, and pairs inside an entity are taken off. No pair is ever made."""
    long = reg.selectExpr("owner", "entity", "day", f"stack({len(attrs)}, {', '.join(f'{a!r}, {a}' for a in attrs)}) as (attr, value)").where("value is not null")

    def near(keys: list[str], name: str) -> DataFrame:
        cells = long.groupBy(*keys, "day").agg(F.count("*").alias("n"))
        w = Window.partitionBy(*keys).orderBy(F.col("day").cast("long"))
        sums = cells.select("owner", "attr", "n", *(F.sum("n").over(w.rangeBetween(-h, h)).alias(f"s_{i}") for i, h in enumerate(horizons)))
        return sums.groupBy("owner", "attr").agg(*(F.sum(F.expr(f"n * s_{i}")).alias(f"{name}_{i}") for i in range(len(horizons))), F.sum("n").alias(f"{name}_n"))

    parts = [near(k, n) for k, n in ((["owner", "attr", "value"], "a"), (["owner", "attr"], "p"), (["owner", "attr", "entity", "value"], "ae"), (["owner", "attr", "entity"], "pe"))]
    wide = reduce(lambda x, y: x.join(y, ["owner", "attr"]), parts)
    # (sum over records of records in range, itself included, less the records) / 2 pairs; pairs of one entity are in both terms alike
    rows = F.explode(F.array(*(F.struct(F.lit(i).alias("h_id"), F.lit(h).alias("days"), F.expr(f"(a_{i} - ae_{i}) div 2").alias("n_agree"), F.expr(f"(p_{i} - pe_{i}) div 2").alias("n_pair")) for i, h in enumerate(horizons))))
    return wide.select("owner", "attr", rows.alias("e")).select("owner", "attr", "e.*")


def value_collision(reg: DataFrame, attr: str) -> DataFrame:
    """value, n, n_all: how common each value of an attribute is."""
    total = reg.where(F.col(attr).isNotNull()).agg(F.count("*").alias("n_all"))
    return reg.where(F.col(attr).isNotNull()).groupBy(F.col(attr).alias("value")).agg(F.count("*").alias("n")).join(F.broadcast(total)).withColumn("collision", F.round(F.col("n") / F.col("n_all"), 6))


def decays(counts: DataFrame, yes: str = "n_change", no: str = "n_keep", keys: tuple[str, ...] = ("attr",), guard: str = "carry") -> DataFrame:
    """keys, h_id, days, num, den, rate, supported. A horizon without support takes the rate of the one before (carry), 1 (one), or
    none (null)."""
    out = counts.groupBy(*keys, "h_id", "days").agg(F.sum(yes).alias("num"), F.sum(F.col(yes) + F.col(no)).alias("den"))
    out = out.withColumn("supported", F.col("den") > 0)
    w = Window.partitionBy(*keys).orderBy("h_id").rowsBetween(Window.unboundedPreceding, 0)
    if guard == "carry":
        for c in ("num", "den"):
            out = out.withColumn(f"_{c}", F.last(F.when(F.col("supported"), F.col(c)), ignorenulls=True).over(w))
        out = out.withColumns({"num": F.coalesce("_num", F.lit(0)), "den": F.coalesce("_den", F.lit(1))}).drop("_num", "_den")
    elif guard == "one":
        out = out.withColumns({"num": F.when(F.col("supported"), F.col("num")).otherwise(1), "den": F.when(F.col("supported"), F.col("den")).otherwise(1)})
    rate = F.when(F.col("den") > 0, F.round(F.col("num") / F.col("den"), 6))
    return out.select(*keys, "h_id", "days", F.col("num").cast("long"), F.col("den").cast("long"), rate.alias("rate"), "supported")


def expert_decays(spark: SparkSession, rows: list[tuple[str, int, int, float]]) -> DataFrame:
    """(attr, h_id, days, drift) given by people who know the data; integers are parts of a million."""
    if any(not 0 <= r[3] <= 1 for r in rows):
        raise ValueError("a drift is a probability")
    return spark.createDataFrame([(a, h, d, round(p * 1_000_000), 1_000_000, float(p), True) for a, h, d, p in rows], "attr string, h_id int, days int, num long, den long, rate double, supported boolean")


def gaps(reg: DataFrame) -> DataFrame:
    """owner, entity, gap of consecutive records of an entity."""
    w = Window.partitionBy("owner", "entity").orderBy("day", "rid")
    return reg.select("owner", "entity", (F.col("day") - F.lag("day").over(w)).alias("gap")).where("gap > 0")


def support_below(g: DataFrame, prev: int, min_entities: int) -> DataFrame:
    """owner, days: the smallest horizon above prev that holds gaps of min_entities entities above prev. Entities are summed by their
    smallest gap first, so an owner is as many rows as it has gaps."""
    own = g.where(F.col("gap") > prev).groupBy("owner", "entity").agg(F.min("gap").alias("gap"))
    by_gap = own.groupBy("owner", "gap").agg(F.count("*").alias("n"))
    upto = F.sum("n").over(Window.partitionBy("owner").orderBy("gap").rowsBetween(Window.unboundedPreceding, 0))
    return by_gap.withColumn("upto", upto).where(F.col("upto") >= min_entities).groupBy("owner").agg(F.min("gap").alias("days"))


def gen_horizons(reg: DataFrame, rounds: int, size: int | None, min_entities: int, seed: object = 0, rule: str = "quantile", agree=max) -> list[int]:
    """Horizons by rounds: every owner proposes one that min_entities of its sampled entities support (all entities if size is None),
    and the largest is agreed on: `agree` gets the owners' proposals, in the protocols a private maximum. tight: the smallest one above
    the last. quantile: round i of n aims at the i/n quantile of gaps. Ends early if an owner can't propose. Only a number an owner
    reaches the driver in each round."""
    g = gaps(reg if size is None else sample(reg, size, seed)).persist()
    try:
        owners = g.select("owner").distinct().count()
        out, prev = [], 0
        for i in range(1, rounds + 1):
            found = {r.owner: r.days for r in support_below(g, prev, min_entities).collect()}
            if len(found) < max(1, owners):
                break
            if rule == "quantile":
                aim = {r.owner: r.q for r in g.groupBy("owner").agg(F.percentile("gap", F.lit(i / rounds)).cast("int").alias("q")).collect()}
                found = {o: max(d, aim.get(o, d)) for o, d in found.items()}
            prev = agree([int(found[o]) for o in sorted(found)])
            out.append(int(prev))
        return out
    finally:
        g.unpersist()


def fixed_horizons(values: list[int], unit: str = "day") -> tuple[int, ...]:
    days = tuple(horizon_days(v, unit) for v in values)
    if any(a >= b for a, b in zip(days, days[1:], strict=False)):
        raise ValueError("horizons have to grow")
    return days


def check_support(reg: DataFrame, horizons: tuple[int, ...], min_entities: int) -> DataFrame:
    """owner, h_id, days, entities, ok: entities with a pair of consecutive records within the horizon."""
    own = gaps(reg).groupBy("owner", "entity").agg(F.min("gap").alias("gap"))
    out = _per_horizon(own, ["owner"], horizons, {"entities": lambda h: F.col("gap") <= h})
    return out.withColumn("ok", F.col("entities") >= min_entities)


def horizon_of(gap: Column | str, horizons: tuple[int, ...]) -> Column:
    """Index of the smallest horizon that is at least the gap; beyond the largest, the largest."""
    g = F.col(gap) if isinstance(gap, str) else gap
    out = F.lit(len(horizons) - 1)
    for i in range(len(horizons) - 2, -1, -1):
        out = F.when(g <= horizons[i], F.lit(i)).otherwise(out)
    return out
