"""Accuracy, significance, blocking quality, runtime and scaling."""

from __future__ import annotations

import math
import time
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bits
from ..functions.scalar import qgrams
from ..operators.compare import PAIR
from ..sources.workload import true_pairs
from ..spec import ATTRIBUTES, LinkSpec


def labelled(pairs: DataFrame, reg: DataFrame) -> DataFrame:
    """pairs with is_true: both records are of one entity. Ids only meet labels here, after linkage."""
    side = lambda s: reg.select(F.col("owner").alias(f"owner_{s}"), F.col("rid").alias(f"rid_{s}"), F.col("entity").alias(f"e_{s}"))
    j = pairs.join(side("a"), ["owner_a", "rid_a"]).join(side("b"), ["owner_b", "rid_b"])
    return j.withColumn("is_true", F.col("e_a") == F.col("e_b")).drop("e_a", "e_b")


def accuracy(matches: DataFrame, candidates: DataFrame, reg: DataFrame) -> DataFrame:
    """matched, matched_true, compared, true_pairs, precision over compared pairs, precision over matches, recall."""
    m = labelled(matches.select(*PAIR), reg).agg(F.count("*").alias("matched"), F.count_if("is_true").alias("matched_true"))
    c = candidates.agg(F.count("*").alias("compared"))
    out = m.join(F.broadcast(c)).join(F.broadcast(true_pairs(reg)))  # a row each
    part = lambda a, b: F.round(F.when(F.col(b) > 0, F.col(a) / F.col(b)), 6)
    return out.select("*", part("matched_true", "compared").alias("precision_compared"), part("matched_true", "matched").alias("precision_classified"), part("matched_true", "true_pairs").alias("recall"))


def blocking(candidates: DataFrame, reg: DataFrame) -> DataFrame:
    """candidates, true_found, true_pairs, all_pairs, completeness, reduction, per_true."""
    found = labelled(candidates.select(*PAIR), reg).agg(F.count("*").alias("candidates"), F.count_if("is_true").alias("true_found"))
    n = reg.groupBy("owner").agg(F.count("*").alias("n")).agg(F.expr("(sum(n) * sum(n) - sum(n * n)) div 2").alias("all_pairs"))
    out = found.join(F.broadcast(true_pairs(reg))).join(F.broadcast(n))  # a row each
    return out.select("*", F.round(F.col("true_found") / F.col("true_pairs"), 6).alias("completeness"), F.round(1 - F.col("candidates") / F.col("all_pairs"), 6).alias("reduction"), F.round(F.col("candidates") / F.col("true_pairs"), 6).alias("per_true"))


def pass_rate(distance: int, spec: LinkSpec) -> float:
    """Chance that two filters at this Hamming distance share a block."""
    return 1 - (1 - (1 - distance / spec.bits) ** spec.positions) ** spec.rounds


def change_overview(reg: DataFrame, owners: tuple[int, ...] = (2, 3, 5, 7, 10), attrs: tuple[str, ...] = ATTRIBUTES) -> DataFrame:
    """owners, attr, avg_changed: entities with more than one value at an owner, averaged over owners. Snapshots are dealt to each
    number of owners in one pass."""
    dealt = reg.select("entity", "snapshot", *attrs, F.explode(F.array(*map(F.lit, owners))).alias("owners")).withColumn("owner", F.col("snapshot") % F.col("owners"))
    own = dealt.groupBy("owners", "owner", "entity").agg(*((F.min(a) != F.max(a)).alias(a) for a in attrs))
    per = own.groupBy("owners", "owner").agg(*(F.count_if(a).alias(a) for a in attrs))
    wide = per.groupBy("owners").agg(*(F.round(F.avg(a), 6).alias(a) for a in attrs))
    return wide.selectExpr("owners", f"stack({len(attrs)}, {', '.join(f'{a!r}, {a}' for a in attrs)}) as (attr, avg_changed)")


def beta_fraction(a: float, b: float, x: float) -> float:
    """Continued fraction of the incomplete beta function."""
    tiny = 1e-300
    c, d = 1.0, 1 - (a + b) * x / (a + 1)
    d = 1 / (d if abs(d) > tiny else tiny)
    out = d
    for m in range(1, 400):
        for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d, c = 1 + num * d, 1 + num / c
            d, c = 1 / (d if abs(d) > tiny else tiny), (c if abs(c) > tiny else tiny)
            out *= d * c
        if abs(d * c - 1) < 1e-14:
            break
    return out


def incomplete_beta(a: float, b: float, x: float) -> float:
    if x <= 0 or x >= 1:
        return min(max(x, 0.0), 1.0)
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log(1 - x))
    return front * beta_fraction(a, b, x) / a if x < (a + 1) / (a + b + 2) else 1 - front * beta_fraction(b, a, 1 - x) / b


def student_p(t: float, df: float) -> float:
    """Two-sided p value of Student's distribution."""
    return incomplete_beta(df / 2, 0.5, df / (df + t * t))


def t_test(runs: DataFrame, paired: bool = True) -> DataFrame:
    """runs(owners, run, x, y) -> owners, n, t, df, p: paired differences, or Welch's test."""
    if paired:
        s = runs.withColumn("d", F.col("x") - F.col("y")).groupBy("owners").agg(F.count("*").alias("n"), F.avg("d").alias("m"), F.stddev_samp("d").alias("s"))
        t = F.when(F.col("s") > 0, F.col("m") / (F.col("s") / F.sqrt("n")))
        out = s.select("owners", "n", t.alias("t"), (F.col("n") - 1).cast("double").alias("df"))
    else:
        s = runs.groupBy("owners").agg(F.count("*").alias("n"), F.avg("x").alias("mx"), F.avg("y").alias("my"), F.var_samp("x").alias("vx"), F.var_samp("y").alias("vy"))
        e = (F.col("vx") + F.col("vy")) / F.col("n")
        df = e * e / ((F.pow(F.col("vx") / F.col("n"), 2) + F.pow(F.col("vy") / F.col("n"), 2)) / (F.col("n") - 1))
        out = s.select("owners", "n", F.when(e > 0, (F.col("mx") - F.col("my")) / F.sqrt(e)).alias("t"), df.alias("df"))

    @F.pandas_udf("double")
    def p(t, df):
        import pandas as pd

        return pd.Series([None if a != a or b != b else student_p(a, b) for a, b in zip(t.astype(float), df.astype(float), strict=True)])

    return out.withColumn("p", p("t", "df"))


@contextmanager
def phase_timer(name: str, into: dict):
    began = time.time()
    yield
    into[name] = into.get(name, 0.0) + time.time() - began


def run_to_nowhere(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def scaling(points: DataFrame) -> DataFrame:
    """points(phase, n, seconds) -> phase, power, r2: slope of log time over log size."""
    x, y = F.log("n"), F.log("seconds")
    return points.groupBy("phase").agg(F.regr_slope(y, x).alias("power"), F.regr_r2(y, x).alias("r2"))


def decay_curves(curves: list[tuple[str, int, DataFrame]]) -> DataFrame:
    """(kind, sample size, decays) -> kind, size, attr, h_id, rate, falls: whether a curve falls anywhere."""
    from pyspark.sql import Window

    out = None
    for kind, size, d in curves:
        part = d.select(F.lit(kind).alias("kind"), F.lit(size).alias("size"), "attr", "h_id", "rate")
        out = part if out is None else out.union(part)
    return out.withColumn("falls", F.coalesce(F.col("rate") < F.lag("rate").over(Window.partitionBy("kind", "size", "attr").orderBy("h_id")), F.lit(False)))


def encoding_error(scores: DataFrame, plain: DataFrame) -> DataFrame:
    """n, mean_error, mean_difference of filter similarities against q-gram similarities of the same pairs."""
    j = scores.select(*PAIR, F.col("sim").alias("x")).join(plain.select(*PAIR, F.col("sim").alias("y")), list(PAIR))
    return j.agg(F.count("*").alias("n"), F.round(F.avg(F.abs(F.col("x") - F.col("y"))), 6).alias("mean_error"), F.round(F.avg(F.col("x") - F.col("y")), 6).alias("mean_difference"))


def expected_fill(reg: DataFrame, attr: str, length: int, spec: LinkSpec) -> DataFrame:
    """Share of a segment that hashing fills on average: 1 - exp(-hashes * grams / length)."""
    n = F.size(qgrams(attr, spec.q))
    return reg.agg(F.round(F.avg(1 - F.exp(-spec.hashes * n / F.lit(float(length)))), 6).alias("expected"))


def memory(transcript: DataFrame) -> DataFrame:
    """Bytes that each kind of party receives."""
    return transcript.groupBy("receiver").agg(F.sum("bytes").alias("bytes"))


def weight_histogram(enc: DataFrame, spec: LinkSpec, veils: DataFrame | None = None) -> DataFrame:
    """Hamming weights of filters before (h_id -1) and after veiling, and how many records have each."""
    plain = enc.select(F.lit(-1).alias("h_id"), bits.weight(F.col("f"), spec.bits).alias("weight"))
    if veils is not None:
        veiled = enc.join(F.broadcast(veils)).select("h_id", bits.weight([F.col("f"), F.col("m")], spec.bits).alias("weight"))  # a row a horizon
        plain = plain.union(veiled)
    return plain.groupBy("h_id", "weight").agg(F.count("*").alias("n"))


def spark_rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)
