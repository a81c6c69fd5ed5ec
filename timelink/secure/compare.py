"""Private order of integers by prefix sets, private maximum, and private horizon lookup.

x > y if and only if a prefix of x that ends in a one is also a prefix of y whose last zero was turned into a one. In the ciphertext
form, owner one encrypts a table of its bits; owner two combines, for each zero of y, the entries of that prefix and a random
multiplier, so owner one finds a zero among random values or nothing."""

from __future__ import annotations

import random

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import additive


def ones_prefixes(x: int, bits: int) -> set[str]:
    s = format(x, f"0{bits}b")
    return {s[: i + 1] for i in range(bits) if s[i] == "1"}


def zeros_prefixes(y: int, bits: int) -> set[str]:
    s = format(y, f"0{bits}b")
    return {s[:i] + "1" for i in range(bits) if s[i] == "0"}


def greater(x: int, y: int, bits: int = 32, keys: tuple | None = None, seed: int | None = None) -> bool:
    """x > y. With keys by ciphertexts, else by the prefix sets that these stand for."""
    if not 0 <= x < 1 << bits or not 0 <= y < 1 << bits:
        raise ValueError("value out of range")
    if keys is None:
        return bool(ones_prefixes(x, bits) & zeros_prefixes(y, bits))
    public, secret = keys
    rng = random.Random(seed) if seed is not None else random.SystemRandom()
    mine = ones_prefixes(x, bits)
    # owner one: for each prefix length the ciphertext of its ones-prefix as a number, or of a random number if it has none
    table = []
    for i in range(bits):
        own = [p for p in mine if len(p) == i + 1]
        table.append(additive.encrypt(public, int(own[0], 2) if own else rng.randrange(1 << bits, public.n), rng))
    # owner two: difference to its zeros-prefix of that length, times a random number, in random order
    answers = []
    for p in zeros_prefixes(y, bits):
        diff = additive.add(public, table[len(p) - 1], additive.encrypt(public, public.n - int(p, 2), rng))
        answers.append(pow(diff, rng.randrange(1, public.n), public.square))
    rng.shuffle(answers)
    return any(additive.decrypt(secret, c) == 0 for c in answers)


def maximum(values: list[int], bits: int = 32, keys: tuple | None = None) -> int:
    """Largest value by comparisons of two parties at a time."""
    best = values[0]
    for v in values[1:]:
        if greater(v, best, bits, keys):
            best = v
    return best


def private_horizon(a: int, b: int, horizons: tuple[int, ...], bits: int = 32, keys: tuple | None = None) -> int:
    """Horizon of two stamps: order them, then search for the first horizon that, added to the earlier one, isn't below the later one."""
    first, last = (b, a) if greater(a, b, bits, keys) else (a, b)
    low, high = 0, len(horizons) - 1
    while low < high:
        mid = (low + high) // 2
        if greater(last, first + horizons[mid], bits, keys):
            low = mid + 1
        else:
            high = mid
    return low


def prefix_columns(value: Column, bits: int) -> tuple[Column, Column]:
    """Arrays of the ones and zeros prefixes of a column."""
    s = F.lpad(F.conv(value.cast("string"), 10, 2), bits, "0")
    every = F.sequence(F.lit(1), F.lit(bits))
    ones = F.transform(F.filter(every, lambda i: F.substring(s, i, F.lit(1)) == "1"), lambda i: F.substring(s, F.lit(1), i))
    zeros = F.transform(F.filter(every, lambda i: F.substring(s, i, F.lit(1)) == "0"), lambda i: F.concat(F.substring(s, F.lit(1), i - 1), F.lit("1")))
    return ones, zeros


def greater_column(x: Column, y: Column, bits: int = 16) -> Column:
    """x > y from prefix sets: what the two owners learn, as a column."""
    return F.arrays_overlap(prefix_columns(x, bits)[0], prefix_columns(y, bits)[1])


def horizon_column(a: Column, b: Column, horizons: tuple[int, ...], bits: int = 16) -> Column:
    """private_horizon from prefix sets, as a column."""
    swap = greater_column(a, b, bits)
    first, last = F.when(swap, b).otherwise(a), F.when(swap, a).otherwise(b)
    out = F.lit(len(horizons) - 1)
    for i in range(len(horizons) - 2, -1, -1):
        out = F.when(greater_column(last, first + horizons[i], bits), out).otherwise(F.lit(i))
    return out


def horizon_table(days: DataFrame, horizons: tuple[int, ...], keys: tuple, bits: int = 16) -> DataFrame:
    """days(day_a, day_b) with h_id, found by ciphertexts: a row for each two stamps, whatever the number of pairs that have them."""

    @F.pandas_udf("int")
    def run(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([private_horizon(int(x), int(y), horizons, bits, keys) for x, y in zip(a, b, strict=True)])

    return days.select("day_a", "day_b").distinct().repartition(int(days.sparkSession.conf.get("spark.sql.shuffle.partitions")), "day_a", "day_b").withColumn("h_id", run("day_a", "day_b"))
