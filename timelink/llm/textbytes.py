"""Vector passes over the UTF-8 bytes of Arrow text columns: blocks of whole texts, words, and prefix polynomial hashes."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa

BLOCK_BYTES = 1 << 20
CACHED = 1 << 14  # elements of an array operation whose steps should find each other in the processor's cache


@lru_cache(maxsize=1)
def _trim():
    """glibc keeps freed arrays for reuse, which adds up over a worker's tasks; with a fixed limit large ones go straight back. It
    costs time, so only operators with large arrays ask for it. Other C libraries are left alone."""
    try:
        libc = ctypes.CDLL("libc.so.6")
        libc.mallopt(-3, 2 << 20)  # M_MMAP_THRESHOLD
        return libc.malloc_trim
    except (OSError, AttributeError):
        return lambda _: None


def give_back() -> None:
    """Return freed memory to the system, now and from now on."""
    _trim()(0)


U = np.uint64

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32

#: Modulus of the prefix hashes, a Mersenne prime, and a base for each of two independent hashes.
PRIME = U((1 << 61) - 1)
BASES = (0x1A3C5E7F9B2D4F61, 0x0C6A4B93D5E7F1A7)
_POWERS: dict[int, tuple[np.ndarray, np.ndarray]] = {}
_LOW32, _LOW31, _LOW30, _LOW29 = (U((1 << k) - 1) for k in (32, 31, 30, 29))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def fold(x: np.ndarray) -> np.ndarray:
    """x modulo PRIME."""
    x = (x & PRIME) + (x >> U(61))
    np.subtract(x, PRIME, out=x, where=x >= PRIME)
    return x


def times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a * b modulo PRIME, by halves of 30 and 31 bits; 2**61 counts as 1."""
    a1, a0, b1, b0 = a >> U(31), a & _LOW31, b >> U(31), b & _LOW31
    middle = a1 * b0 + a0 * b1
    return fold((a1 * b1 << U(1)) + (middle >> U(30)) + ((middle & _LOW30) << U(31)) + a0 * b0)


def minus(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    d = a - b
    np.add(d, PRIME, out=d, where=a < b)
    return d


def _powers_of(base: int, n: int) -> np.ndarray:
    out = np.ones(n, dtype=np.uint64)
    have = 1
    while have < n:
        more = min(have, n - have)
        out[have : have + more] = times(out[:more], np.full(1, pow(base, have, int(PRIME)), dtype=np.uint64))
        have += more
    return out


def powers(n: int, which: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo PRIME for i < n at least."""
    have = _POWERS.get(which)
    if have is None or len(have[0]) < n:
        size = max(n, BLOCK_BYTES + 1)
        have = _powers_of(BASES[which], size), _powers_of(pow(BASES[which], -1, int(PRIME)), size)
        if size <= 8 * BLOCK_BYTES:  # those of a longer stretch aren't kept
            _POWERS[which] = have
    return have


class PrefixHash:
    """Hash of any stretch of an array of symbols (bytes, or longs below PRIME) in constant time, from prefix sums of symbols times
    powers of the base modulo a prime: two different stretches of n symbols agree for n - 1 bases at most."""

    def __init__(self, data: np.ndarray, which: int = 0):
        self.up, self.down = powers(len(data) + 1, which)
        self.sums = np.empty(len(data) + 1, dtype=np.uint64)
        self.sums[0] = 0
        small = data.dtype == np.uint8
        for k in range(0, len(data), 1 << 18):  # sums of so many products stay below 2**64
            v = data[k : k + (1 << 18)]
            up = self.up[k : k + len(v)]
            if small:
                v = v.astype(np.uint64) + U(1)
                low, high = v * (up & _LOW32), v * (up >> U(32))
            else:
                t = times(v, up)
                low, high = t & _LOW32, t >> U(32)
            low, high = np.cumsum(low), np.cumsum(high)
            self.sums[k + 1 : k + 1 + len(v)] = fold(fold(low) + ((high & _LOW29) << U(32)) + (high >> U(29)) + self.sums[k])

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        out = np.empty(len(start), dtype=np.uint64)
        for k in range(0, len(start), CACHED):
            s, e = start[k : k + CACHED], end[k : k + CACHED]
            out[k : k + CACHED] = times(minus(self.sums[e], self.sums[s]), self.down[s])
        return out

    def same(self, a: np.ndarray, b: np.ndarray, n: np.ndarray) -> np.ndarray:
        """Whether the n symbols from a on and those from b on hash alike, by one product for each pair."""
        out = np.empty(len(a), dtype=bool)
        for k in range(0, len(a), CACHED):
            x, y, m = a[k : k + CACHED], b[k : k + CACHED], n[k : k + CACHED]
            low, high = np.minimum(x, y), np.maximum(x, y)
            out[k : k + CACHED] = times(minus(self.sums[low + m], self.sums[low]), self.up[high - low]) == minus(self.sums[high + m], self.sums[high])
        return out


_WRAPS: tuple[np.ndarray, np.ndarray] | None = None
_BYTES = mix(np.arange(256, dtype=np.uint64) + U(1))


class FilingHash:
    """The same modulo 2**64: cheaper, but some unlike stretches always agree. For choosing and filing, where whatever meets is
    compared."""

    def __init__(self, data: np.ndarray):
        global _WRAPS
        if _WRAPS is None or len(_WRAPS[0]) <= len(data):
            both = []
            for b in (BASES[0], pow(BASES[0], -1, 1 << 64)):
                steps = np.full(max(len(data), BLOCK_BYTES) + 1, b, dtype=np.uint64)
                steps[0] = 1
                both.append(np.multiply.accumulate(steps))
            _WRAPS = both[0], both[1]
        up, self.down = _WRAPS
        self.sums = np.zeros(len(data) + 1, dtype=np.uint64)
        values = _BYTES[data] if data.dtype == np.uint8 else mix(data.astype(np.uint64) + U(1))
        values *= up[: len(data)]
        np.cumsum(values, out=self.sums[1:])

    def __call__(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.sums[end] - self.sums[start]) * self.down[start]

    def grams(self, n: int) -> np.ndarray:
        """Hashes of all stretches of n symbols."""
        k = len(self.sums) - n
        return (self.sums[n:] - self.sums[:k]) * self.down[:k]


def text_blocks(batch: pa.RecordBatch, column: str, most: int = BLOCK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of runs of whole texts of at most `most` bytes, or one longer text."""
    texts = batch.column(batch.schema.get_field_index(column))
    if pa.types.is_string(texts.type) or pa.types.is_binary(texts.type):
        texts = texts.cast(pa.large_binary())
    elif not pa.types.is_large_binary(texts.type):
        texts = texts.cast(pa.large_string()).cast(pa.large_binary())
    if texts.null_count:
        texts = texts.fill_null(b"")
    n = len(texts)
    if not n:
        return
    _, where, data = texts.buffers()
    offsets = np.frombuffer(where, dtype=np.int64)[texts.offset : texts.offset + n + 1]
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None else np.zeros(0, dtype=np.uint8)
    first = 0
    while first < n:
        end = int(np.searchsorted(offsets, offsets[first] + most, side="right")) - 1
        end = min(n, max(end, first + 1))
        yield first, end, raw[offsets[first] : offsets[end]], offsets[first : end + 1] - offsets[first]
        first = end


def split_words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and each text's first word index (with the total at the end)."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    word = ~_SPACE[data]
    cut = np.zeros(len(data) + 1, dtype=bool)
    cut[offsets] = True
    begins = word.copy()
    begins[1:] &= ~word[:-1] | cut[1:-1]
    ends = word.copy()
    ends[:-1] &= ~word[1:] | cut[1:-1]
    starts = np.flatnonzero(begins)
    return starts, np.flatnonzero(ends) + 1, np.searchsorted(starts, offsets)


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return _LOWER[data]


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, which: int = 0, piece: int = 1 << 20) -> np.ndarray:
    """Hash of each word; hashed in pieces of whole words, so that prefix sums take little memory."""
    out = np.empty(len(starts), dtype=np.uint64)
    k = 0
    while k < len(starts):
        j = max(k + 1, int(np.searchsorted(ends, starts[k] + piece, side="right")))
        low = starts[k]
        s, e = starts[k:j] - low, ends[k:j] - low
        out[k:j] = mix(PrefixHash(data[low : ends[j - 1]], which)(s, e) + (mix((e - s).astype(np.uint64)) << U(61)))
        k = j
    return out


class Words:
    """The words of a block of texts: starts, ends, each text's first word, and the number of each word among the block's distinct
    ones, which are told apart by their bytes."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray):
        self.starts, self.ends, self.first = split_words(data, offsets)
        at = np.concatenate([[0], np.cumsum(self.ends - self.starts)])
        coded = binary_column(data[~_SPACE[data]] if len(data) else data, at).dictionary_encode()
        self.code = coded.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        words = coded.dictionary.cast(pa.large_binary())
        _, where, raw = words.buffers()
        self.at = np.frombuffer(where, dtype=np.int64)[words.offset : words.offset + len(words) + 1] if len(words) else np.zeros(1, np.int64)
        self.raw = np.frombuffer(raw, dtype=np.uint8) if raw is not None else np.zeros(0, np.uint8)

    def hashes(self, which: int = 0) -> np.ndarray:
        """Hash of each distinct word."""
        return word_hashes(self.raw, self.at[:-1], self.at[1:], which)


def ragged(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """starts[0], starts[0] + 1, ... (counts[0] of them), starts[1], ..."""
    total = int(counts.sum())
    if not total:
        return np.zeros(0, dtype=np.int64)
    before = np.cumsum(counts) - counts
    return np.arange(total, dtype=np.int64) + np.repeat(starts - before, counts)


def binary_column(data: np.ndarray, ends: np.ndarray) -> pa.Array:
    """Array of byte strings cut from data at the given ends (ends[0] = 0 first)."""
    return pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(ends) - 1, [None, pa.py_buffer(np.ascontiguousarray(ends, dtype=np.int64)), pa.py_buffer(np.ascontiguousarray(data))]).cast(pa.binary())
