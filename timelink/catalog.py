"""SQL surface: views of the stages and functions that SQL can call."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .operators import block, compare, decay, encode, mask
from .secure.compare import ones_prefixes
from .sources.register import register as build
from .spec import LinkSpec


@F.udtf(returnType="pos int, gram string")
class QGrams:
    """Distinct q-grams of a text with their first offset."""

    def eval(self, text: str, q: int):
        if not text:
            return
        seen = set()
        for i in range(max(1, len(text) - q + 1)):
            g = text[i : i + q]
            if g not in seen:
                seen.add(g)
                yield i, g


@F.udtf(returnType="prefix string")
class OnesPrefixes:
    """Prefixes of a number in binary that end in a one."""

    def eval(self, x: int, bits: int):
        for p in sorted(ones_prefixes(x, bits)):
            yield (p,)


def register(spark: SparkSession, folder: str, spec: LinkSpec | None = None, owners: int = 2) -> None:
    """Views register, transitions, decays, encodings, veils, candidates and matches, and the functions timelink_qgrams,
    timelink_prefixes and timelink_soundex."""
    spec = spec or LinkSpec()
    reg = build(spark, folder, owners)
    reg.createOrReplaceTempView("register")
    decay.transitions(reg, spec.attrs).createOrReplaceTempView("transitions")
    rates = decay.decays(decay.change_counts(reg, spec.attrs, spec.horizons))
    rates.createOrReplaceTempView("decays")
    plan = encode.plan_of(reg, spec)
    enc = encode.filters(reg, plan, spec)
    enc.createOrReplaceTempView("encodings")
    veils = mask.shared(rates, plan, spec)
    veils.createOrReplaceTempView("veils")
    pairs = block.pairs(block.hamming(enc, spec))
    pairs.createOrReplaceTempView("candidates")
    compare.classify(compare.veiled_dice(pairs, enc, veils, spec), spec.threshold).createOrReplaceTempView("matches")
    spark.udtf.register("timelink_qgrams", QGrams)
    spark.udtf.register("timelink_prefixes", OnesPrefixes)
    spark.udf.register("timelink_soundex", F.pandas_udf(lambda s: s.map(_soundex), T.StringType()))


def _soundex(s: str | None) -> str | None:
    """The published code: first letter and three digits of the consonants that follow."""
    if not s or not s[0].isalpha():
        return s
    digit = {c: str(d) for d, group in enumerate(("bfpv", "cgjkqsxz", "dt", "l", "mn", "r"), 1) for c in group}
    out, last = s[0].upper(), digit.get(s[0].lower(), "")
    for c in s[1:].lower():
        d = digit.get(c, "")
        if d and d != last:
            out += d
        if c not in "hw":
            last = d
    return (out + "000")[:4]
