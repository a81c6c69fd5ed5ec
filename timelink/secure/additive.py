"""Additively homomorphic encryption (the published Paillier scheme) with a grouped sum of ciphertexts.

The default of 128 bits reproduces an experiment's setting and is not secure; give more bits for use."""

from __future__ import annotations

import hashlib
import random
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _probable_prime(n: int, rng: random.Random, rounds: int = 40) -> bool:
    if n < 4:
        return n in (2, 3)
    if any(n % p == 0 for p in (2, 3, 5, 7, 11, 13, 17, 19, 23, 29)):
        return n in (2, 3, 5, 7, 11, 13, 17, 19, 23, 29)
    d, s = n - 1, 0
    while d % 2 == 0:
        d, s = d // 2, s + 1
    for _ in range(rounds):
        x = pow(rng.randrange(2, n - 1), d, n)
        if x in (1, n - 1):
            continue
        for _ in range(s - 1):
            x = x * x % n
            if x == n - 1:
                break
        else:
            return False
    return True


def _prime(bits: int, rng: random.Random) -> int:
    while True:
        n = rng.getrandbits(bits) | (1 << (bits - 1)) | (1 << (bits - 2)) | 1
        if _probable_prime(n, rng):
            return n


@dataclass(frozen=True)
class PublicKey:
    n: int

    @property
    def square(self) -> int:
        return self.n * self.n


@dataclass(frozen=True)
class SecretKey:
    p: int
    q: int


def keygen(bits: int = 128, seed: int | None = None) -> tuple[PublicKey, SecretKey]:
    """A modulus of so many bits. A seed makes tests repeatable; without one the system's randomness is used."""
    rng = random.Random(seed) if seed is not None else random.SystemRandom()
    while True:
        p, q = _prime(bits // 2, rng), _prime(bits - bits // 2, rng)
        if p != q:
            return PublicKey(p * q), SecretKey(p, q)


def encrypt(key: PublicKey, m: int, rng: random.Random | None = None) -> int:
    r = (rng or random.SystemRandom()).randrange(1, key.n)
    return (1 + m % key.n * key.n) * pow(r, key.n, key.square) % key.square


def add(key: PublicKey, *ciphertexts: int) -> int:
    out = 1
    for c in ciphertexts:
        out = out * c % key.square
    return out


def decrypt(secret: SecretKey, c: int) -> int:
    n = secret.p * secret.q
    phi = (secret.p - 1) * (secret.q - 1)
    return (pow(c, phi, n * n) - 1) // n * pow(phi, -1, n) % n


def encrypt_counts(df: DataFrame, column: str, key: PublicKey, out: str, seed: object = None) -> DataFrame:
    """A ciphertext column, in hexadecimal; seeded per value and row only for tests."""

    @F.pandas_udf("string")
    def run(v: pd.Series) -> pd.Series:
        rng = lambda i, x: random.Random(hashlib.sha256(f"{seed}|{i}|{x}".encode()).digest()) if seed is not None else None
        return pd.Series([None if pd.isna(x) else format(encrypt(key, int(x), rng(i, x)), "x") for i, x in enumerate(v)])

    return df.withColumn(out, run(column))


def sum_ciphertexts(key: PublicKey):
    """Aggregate that multiplies ciphertexts, which adds what they hide."""

    @F.pandas_udf("string")
    def run(v: pd.Series) -> str:
        return format(add(key, *(int(x, 16) for x in v.dropna())), "x")

    return run


def decrypt_column(df: DataFrame, column: str, secret: SecretKey, out: str) -> DataFrame:
    @F.pandas_udf("long")
    def run(v: pd.Series) -> pd.Series:
        return pd.Series([None if x is None else decrypt(secret, int(x, 16)) for x in v], dtype="Int64")

    return df.withColumn(out, run(column))
