"""Keyed hash positions of q-grams."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .scalar import col


def halves(key: Column) -> tuple[Column, Column]:
    """Two 32-bit integers of a SHA-256 hash."""
    h = F.sha2(key, 256)
    part = lambda k: F.conv(F.substring(h, k, 8), 16, 10).cast("long")
    return part(1), part(9)


def positions(gram: Column | str, attr: Column | str, hashes: int, length: Column | int, secret: str) -> Column:
    """Array of (u + j * v) mod length, j < hashes, by double hashing with a secret."""
    u, v = halves(F.concat_ws("|", F.lit(secret), col(attr), col(gram)))
    n = F.lit(length) if isinstance(length, int) else length
    return F.transform(F.sequence(F.lit(0), F.lit(hashes - 1)), lambda j: F.pmod(u + j.cast("long") * v, n.cast("long")).cast("int"))
