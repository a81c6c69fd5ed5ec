"""Sum of private integers of three parties or more: the first adds a random offset, each adds its value and passes it on."""

from __future__ import annotations

import random

from pyspark.sql import Column
from pyspark.sql import functions as F

MODULUS = 1 << 62


def ringsum(values: list[int], seed: int | None = None) -> int:
    if len(values) < 3:
        raise ValueError("with fewer than three parties the others' value would be plain")
    offset = (random.Random(seed) if seed is not None else random.SystemRandom()).randrange(MODULUS)
    held = (offset + values[0]) % MODULUS
    for v in values[1:]:
        held = (held + v) % MODULUS
    return (held - offset) % MODULUS


def ringsum_column(values: list[Column], seed: Column | int) -> Column:
    """The same for columns: a seeded offset goes round and is taken off at the end."""
    if len(values) < 3:
        raise ValueError("with fewer than three parties the others' value would be plain")
    offset = F.pmod(F.xxhash64(F.lit(seed) if isinstance(seed, int) else seed), F.lit(1 << 40))
    held = offset
    for v in values:
        held = held + v
    return held - offset
