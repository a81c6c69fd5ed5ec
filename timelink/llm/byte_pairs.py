"""BPE encoding and decoding by forced-boundary splitting.

A pair of bytes that no vocabulary token holds side by side can never end up inside one token, so a text may be cut
between them and its fragments encoded apart. Cuts are taken only where the pre-tokenizer, too, behaves the same on both
sides of the cut: between a visible character and a following ASCII space or line feed, and between two ASCII letters.
The same fragments come again and again, so each block of texts encodes its distinct fragments (told apart by their bytes)
once and writes the id lists out per occurrence. A long text is encoded in pieces that end at a cut. Decoding concatenates the bytes of the tokens.

Defined results: null and empty texts have no ids and decode to the empty text; a text with the string of an added token
goes to the tokenizer whole (no cuts); repeated rows are encoded alike; no rows give no rows.
"""

from __future__ import annotations

import os
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import bounded_batches, read_table
from .textbytes import binary_column, ragged, text_blocks

VOCABULARY = "byte_bpe_50k.json"
CACHE_FRAGMENTS = 400_000  # a worker forgets its fragments beyond this number
PIECE = 1 << 20  # bytes of a long text that are encoded at a time


def vocabulary_path(name: str = VOCABULARY) -> str:
    from timelink import _tokenizer_assets

    return _tokenizer_assets.path(name)


def byte_letters() -> dict[str, int]:
    """The printable character that stands for each byte in a byte-level vocabulary: itself where it is visible in
    Latin-1, else the next free code point from 256 on."""
    shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or 174 <= b <= 255]
    hidden = [b for b in range(256) if b not in set(shown)]
    return {chr(b): b for b in shown} | {chr(256 + i): b for i, b in enumerate(hidden)}


@lru_cache(maxsize=2)
def coder(path: str) -> "Coder":
    return Coder(path)


class Coder:
    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_truncation()
        self.tokenizer.no_padding()
        letters = byte_letters()
        added = self.tokenizer.get_added_tokens_decoder()
        self.special = [t.content.encode() for t in added.values()]
        size = self.tokenizer.get_vocab_size(with_added_tokens=True)
        self.token = [b""] * size
        for text, i in self.tokenizer.get_vocab(with_added_tokens=True).items():
            self.token[i] = added[i].content.encode() if i in added else bytes(letters[c] for c in text)
        inside = np.zeros(65536, dtype=bool)
        for i, t in enumerate(self.token):
            if len(t) > 1 and i not in added:
                b = np.frombuffer(t, dtype=np.uint8).astype(np.int64)
                inside[b[:-1] * 256 + b[1:]] = True
        left, right = np.divmod(np.arange(65536), 256)
        letter = lambda b: ((b | 32) >= 97) & ((b | 32) <= 122)
        gap = (right == 0x20) | (right == 0x0A)
        #: 1: cut; 2: cut if the left byte ends a two-byte letter, which is never white space unless it begins with C2.
        self.cut = np.where(inside, 0, np.where((left > 0x20) & (left < 0x7F) & gap | letter(left) & letter(right), 1, np.where((left >= 0x80) & (left < 0xC0) & gap, 2, 0))).astype(np.uint8)
        lengths = np.array([len(t) for t in self.token], dtype=np.int64)
        self.token_at = np.concatenate([[0], np.cumsum(lengths)])
        self.token_bytes = np.frombuffer(b"".join(self.token), dtype=np.uint8)
        self.forget()

    def forget(self) -> None:
        """Known fragments by their bytes, and the place of their ids in `flat`."""
        self.known: dict[bytes, int] = {}
        self.at, self.count, self.flat = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint32)

    def learn(self, pieces: list[bytes]) -> None:
        """Ids of new fragments from the tokenizer."""
        lists = []
        for k in range(0, len(pieces), 20_000):
            lists += [e.ids for e in self.tokenizer.encode_batch_fast([x.decode() for x in pieces[k : k + 20_000]], add_special_tokens=False)]
        self.known.update(zip(pieces, range(len(self.at), len(self.at) + len(pieces)), strict=True))
        count = np.array([len(x) for x in lists], dtype=np.int64)
        self.at = np.concatenate([self.at, len(self.flat) + np.cumsum(count) - count])
        self.count = np.concatenate([self.count, count])
        self.flat = np.concatenate([self.flat, np.array([i for x in lists for i in x], dtype=np.uint32)])

    def fragments(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Starts of the fragments of all texts."""
        begin = np.zeros(len(data) + 1, dtype=bool)
        begin[offsets] = True
        if len(data) > 1:
            kind = self.cut[data[:-1].astype(np.int64) * 256 + data[1:]]
            after = np.zeros(len(data) - 1, dtype=bool)
            after[1:] = (data[:-2] >= 0xC3) & (data[:-2] < 0xE0)
            begin[1:-1] |= (kind == 1) | ((kind == 2) & after)
        return np.flatnonzero(begin[:-1])

    def has_added(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Texts that hold the string of an added token."""
        out = np.zeros(len(offsets) - 1, dtype=bool)
        raw = data.tobytes() if len(data) else b""
        for s in self.special:
            at = raw.find(s)
            while at >= 0:
                row = int(np.searchsorted(offsets, at, side="right")) - 1
                out[row] |= at + len(s) <= offsets[row + 1]
                at = raw.find(s, at + 1)
        return out

    def encode_block(self, data: np.ndarray, offsets: np.ndarray, piece: int = PIECE) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after another, and each text's first id (with the total at the end). A long text goes piece by piece,
        each of which ends at a forced cut."""
        whole = self.has_added(data, offsets)
        if len(offsets) != 2 or len(data) <= 2 * piece or whole[0]:
            return self._encode(data, offsets, whole)
        out, a = [], 0
        while a < len(data):
            size = piece
            while True:
                starts = self.fragments(data[a : a + size], np.array([0, min(size, len(data) - a)]))
                if a + size >= len(data) or len(starts) > 1:
                    break
                size *= 2
            b = len(data) if a + size >= len(data) else a + int(starts[-1])
            out.append(self._encode(data[a:b], np.array([0, b - a]), whole)[0])
            a = b
        ids = np.concatenate(out)
        return ids, np.array([0, len(ids)])

    def _encode(self, data: np.ndarray, offsets: np.ndarray, whole: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        starts = self.fragments(data, offsets)
        if whole.any():  # such texts stay in one piece
            row = np.searchsorted(offsets, starts, side="right") - 1
            starts = starts[~whole[row] | (offsets[row] == starts)]
        coded = binary_column(data, np.append(starts, len(data))).dictionary_encode()  # fragments are told apart by their bytes
        which, pieces = coded.indices.to_numpy(zero_copy_only=False), coded.dictionary.to_pylist()
        if len(self.known) + len(pieces) > CACHE_FRAGMENTS:
            self.forget()
        if new := [x for x in pieces if x not in self.known]:
            self.learn(new)
        pos = np.array([self.known[x] for x in pieces], dtype=np.int64)
        at, count = self.at[pos][which], self.count[pos][which]
        total = np.concatenate([[0], np.cumsum(count)])
        return self.flat[ragged(at, count)], total[np.searchsorted(starts, offsets)]

    def decode_block(self, ids: np.ndarray, at: np.ndarray, piece: int = PIECE) -> tuple[np.ndarray, np.ndarray]:
        """Bytes of all texts, and each text's first byte (with the total at the end)."""
        count = self.token_at[1:] - self.token_at[:-1]
        parts = [self.token_bytes[ragged(self.token_at[i], count[i])] for i in (ids[k : k + piece].astype(np.int64) for k in range(0, len(ids), piece))]
        ends = np.concatenate([[0], np.cumsum(count[ids])])
        return np.concatenate(parts) if parts else np.zeros(0, np.uint8), ends[at]


def _text_column(data: np.ndarray, ends: np.ndarray) -> pa.Array:
    """Decoded bytes as text; a broken sequence becomes the replacement character, as in the tokenizer's decoder."""
    raw = binary_column(data, ends)
    try:
        return raw.cast(pa.string())
    except pa.ArrowInvalid:
        return pa.array([x.decode(errors="replace") for x in raw.to_pylist()], pa.string())


def encode(docs: DataFrame, text: str = "text", key: str = "doc_id", path: str | None = None, decode: bool = True) -> DataFrame:
    """key, n_tokens, ids (little-endian unsigned 32-bit integers, as binary) and, with decode, decoded. No shuffle."""
    bounded_batches(docs.sparkSession)
    path = path or vocabulary_path()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = coder(path)
        for batch in batches:
            for lo, hi, data, offsets in text_blocks(batch, "_text"):
                ids, at = c.encode_block(data, offsets)
                cols = [batch.column(0).slice(lo, hi - lo), pa.array(np.diff(at)), binary_column(ids.astype("<u4").view(np.uint8), at * 4)]
                if decode:
                    cols.append(_text_column(*c.decode_block(ids, at)))
                yield pa.RecordBatch.from_arrays(cols, names=["key", "n_tokens", "ids", "decoded"][: len(cols)])

    kind = docs.schema[key].dataType.simpleString()
    src = docs.select(F.col(key).alias("_key"), F.col(text).cast("string").alias("_text"))
    out = src.mapInArrow(run, f"key {kind}, n_tokens long, ids binary" + ", decoded string" * decode)
    return out.withColumnRenamed("key", key)


def digests() -> list:
    return [F.sha2("ids", 256).alias("ids_sha256"), F.sha2(F.col("decoded").cast("binary"), 256).alias("decoded_sha256")]


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = encode(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return out.select("doc_id", "n_tokens", *digests())


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The encoded corpus: docs without text, with n_tokens, ids and digests of ids and decoded text. Columns named like these are
    replaced."""
    made = ("n_tokens", "ids", "ids_sha256", "decoded_sha256")
    rest = [c for c in docs.columns if c not in ("text", *made)]
    out = encode(docs.select(F.struct(*rest).alias("__row"), "text"), key="__row")
    return out.select("__row.*", "n_tokens", "ids", *digests())
