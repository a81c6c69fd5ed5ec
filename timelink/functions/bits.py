"""Bit vectors as structs of 63-bit words: columnar, comparable and counted inside generated code.

Position p is bit p % 63 of word p div 63, so every word is a non-negative long."""

from __future__ import annotations

from functools import reduce
from operator import add

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WIDTH = 63
METHOD = 8000  # bytes; the JVM never compiles a longer method, it interprets it row by row


def in_short_methods(df: DataFrame) -> DataFrame:
    """The frame, in a session whose generated code is left out where a stage would be one method beyond METHOD, as those over the words
    of several vectors are: its operators then run in methods of their own, which the JVM compiles."""
    conf = df.sparkSession.conf
    if int(conf.get("spark.sql.codegen.hugeMethodLimit")) > METHOD:
        conf.set("spark.sql.codegen.hugeMethodLimit", str(METHOD))
    return df


def n_words(bits: int) -> int:
    return -(-bits // WIDTH)


def names(bits: int) -> list[str]:
    return [f"w{i}" for i in range(n_words(bits))]


def fold(position: Column | str, bits: int) -> list[Column]:
    """Aggregates that set the bits at the positions of a group, one for each word."""
    p = F.col(position) if isinstance(position, str) else position
    word, bit = (p / WIDTH).cast("int"), F.pmod(p, F.lit(WIDTH)).cast("int")
    one = F.call_function("shiftleft", F.lit(1).cast("long"), bit)
    return [F.coalesce(F.bit_or(F.when(word == i, one)), F.lit(0).cast("long")).alias(w) for i, w in enumerate(names(bits))]


def literal(positions: list[int], bits: int) -> list[int]:
    """Words with these positions set."""
    out = [0] * n_words(bits)
    for p in positions:
        out[p // WIDTH] |= 1 << (p % WIDTH)
    return out


def each(bits: int, body) -> list[Column]:
    return [body(w).alias(w) for w in names(bits)]


def pack(bits: int, prefix: str = "", name: str = "f") -> Column:
    return F.struct(*(F.col(prefix + w).alias(w) for w in names(bits))).alias(name)


def either(vectors: list[str], bits: int) -> list[Column]:
    """Union of struct columns, word by word."""
    return each(bits, lambda w: reduce(lambda a, b: a.bitwiseOR(b), (F.coalesce(F.col(f"{v}.{w}"), F.lit(0).cast("long")) for v in vectors)))


def both(vectors: list[Column], bits: int) -> list[Column]:
    return [reduce(lambda a, b: a.bitwiseAND(b), (v[w] for v in vectors)).alias(w) for w in names(bits)]


def weight(vectors: list[Column] | Column, bits: int, mask: list[int] | None = None) -> Column:
    """Number of positions set in all the vectors (and in the literal mask)."""
    vectors = vectors if isinstance(vectors, list) else [vectors]
    words = both(vectors, bits)
    if mask is not None:
        words = [w.bitwiseAND(F.lit(m)) for w, m in zip(words, mask, strict=True) if m]
    return reduce(add, (F.bit_count(w) for w in words), F.lit(0))


def distance(a: Column, b: Column, bits: int) -> Column:
    """Hamming distance."""
    return reduce(add, (F.bit_count(a[w].bitwiseXOR(b[w])) for w in names(bits)))


def to_binary(v: Column, bits: int) -> Column:
    """Big-endian words one after another, for sinks."""
    return F.concat(*(F.unhex(F.lpad(F.hex(v[w]), 16, "0")) for w in names(bits)))


def from_binary(b: Column, bits: int) -> Column:
    word = lambda i: F.conv(F.hex(F.substring(b, i * 8 + 1, 8)), 16, 10).cast("long")
    return F.struct(*(word(i).alias(w) for i, w in enumerate(names(bits))))


def to_array(v: Column, bits: int) -> Column:
    return F.array(*(v[w] for w in names(bits)))


def set_positions(v: Column, bits: int) -> Column:
    """Array of the positions that are set."""
    words = to_array(v, bits)
    every = F.sequence(F.lit(0), F.lit(bits - 1))
    return F.filter(every, lambda p: F.call_function("shiftright", words[(p / WIDTH).cast("int")], F.pmod(p, F.lit(WIDTH)).cast("int")).bitwiseAND(F.lit(1).cast("long")) == 1)
