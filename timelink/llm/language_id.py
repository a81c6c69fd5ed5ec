"""Language identification by cross-parsing entropy.

For each language a suffix automaton of labelled reference text recognises every string that occurs in it. A text is parsed
from left to right into phrases, each the longest match that the automaton allows; the entropy estimate is the number of
phrases times the logarithm of the reference's size, divided by the text's length. The language with the smallest estimate
wins. All languages and many texts are parsed side by side: one gather a character moves all of them. Blocks of `block` characters
of a long text are walked side by side, too, and again from the state before them where that isn't the start of a phrase, so the
phrases are those of one parse from left to right.

Only text and language labels of the reference rows are used; the reference is a bounded sample (`reference_chars` a
language), chosen by a hash of the text.

Defined results: null texts and texts without a letter are `und` with score 0; ties go to the language first in code-point
order; without reference texts every text is `und`; repeated rows are judged alike; no rows give no rows.
"""

from __future__ import annotations

import unicodedata
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import bounded_batches, read_table


@dataclass(frozen=True)
class ParseSpec:
    reference_chars: int = 24_000  # of each language; with very many languages total_chars is shared among them
    total_chars: int = 480_000
    reference_texts: int = 40
    symbols: int = 96  # classes of characters: the most frequent letters, other letters, and all else
    block: int = 4096
    chunk: int = 1 << 21  # characters parsed at a time


@lru_cache(maxsize=1)
def letter_table() -> np.ndarray:
    """True for code points of the letter categories."""
    return np.fromiter((unicodedata.category(chr(i))[0] == "L" for i in range(0x110000)), dtype=bool, count=0x110000)


def points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)


class Alphabet:
    """Symbol of each code point: 0 between words, 1 other letters, then the most frequent letters of the reference."""

    def __init__(self, reference: str, size: int):
        p = points(reference)
        p = p[letter_table()[p]]
        seen, count = np.unique(p, return_counts=True)
        own = seen[np.lexsort((seen, -count))][: size - 2]
        self.own, self.size = own, len(own) + 2

    def table(self) -> np.ndarray:
        t = letter_table().astype(np.uint8)
        t[self.own] = np.arange(2, self.size)
        return t

    @staticmethod
    def squeeze(symbols: np.ndarray) -> np.ndarray:
        """One symbol for each run of non-letters."""
        keep = np.ones(len(symbols), dtype=bool)
        keep[1:] = (symbols[1:] != 0) | (symbols[:-1] != 0)
        return keep


def suffix_automaton(symbols: np.ndarray, size: int) -> np.ndarray:
    """Moves of the smallest automaton of all substrings, with -1 where a string leaves it. State 0 is the empty string."""
    most = 2 * len(symbols) + 2
    move = np.full((most, size), -1, dtype=np.int32)
    link, length = [-1] * most, [0] * most
    last, count = 0, 1
    for s in symbols.tolist():
        new, count = count, count + 1
        length[new] = length[last] + 1
        p = last
        while p >= 0 and move[p, s] < 0:
            move[p, s] = new
            p = link[p]
        if p < 0:
            link[new] = 0
        else:
            q = int(move[p, s])
            if length[q] == length[p] + 1:
                link[new] = q
            else:
                copy, count = count, count + 1
                length[copy], link[copy] = length[p] + 1, link[q]
                move[copy] = move[q]
                while p >= 0 and move[p, s] == q:
                    move[p, s] = copy
                    p = link[p]
                link[q] = link[new] = copy
        last = new
    return move[:count]


@dataclass
class Parser:
    """All automata in one table: next state after the symbol, whether inside the phrase or as the start of the next one;
    the two lowest bits count the phrases that end."""

    languages: list[str]
    alphabet: Alphabet
    table: np.ndarray
    roots: np.ndarray
    logs: np.ndarray
    _lookup: np.ndarray | None = None

    @staticmethod
    def build(references: dict[str, str], spec: ParseSpec) -> "Parser":
        names = sorted(references)
        alphabet = Alphabet("".join(references[n].lower() for n in names), spec.symbols)
        lookup = alphabet.table()
        tables, roots, logs, base = [], [], [], 0
        for n in names:
            s = lookup[points(references[n].lower())]
            s = s[Alphabet.squeeze(s)]
            m = suffix_automaton(s, alphabet.size).astype(np.int64)
            restart = np.where(m[0] >= 0, m[0], 0)
            ended = np.where(m[0] >= 0, 1, 2)[None, :] - (np.arange(len(m)) == 0)[:, None] * (m[0] < 0)  # a symbol that the reference lacks is a phrase of its own
            step = np.where(m >= 0, (m + base) * 4, (restart + base)[None, :] * 4 + ended)
            tables.append(step.astype(np.int32)), roots.append(base), logs.append(np.log2(max(2, len(s))))
            base += len(m)
        return Parser(names, alphabet, np.concatenate(tables), np.array(roots), np.array(logs))

    def lookup(self) -> np.ndarray:
        """Symbol of each code point, made once in each process."""
        if self._lookup is None:
            self._lookup = self.alphabet.table()
        return self._lookup

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_lookup": None}

    def walk(self, symbols: np.ndarray, starts: np.ndarray, ends: np.ndarray, states: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Phrases that end in each stretch (row) for each language (column), from these states on, and the states after it."""
        size = self.table.shape[1]
        flat = self.table.reshape(-1)
        n = ends - starts
        order = np.argsort(-n, kind="stable")
        lens = n[order]
        state = states[order] * size
        count = np.zeros(states.shape, dtype=np.int64)
        live = len(n) - np.searchsorted(lens[::-1], np.arange(lens[0] if len(lens) else 0), side="right")
        first = starts[order]
        for t in range(len(live)):
            k = live[t]
            nxt = flat[state[:k] + symbols[first[:k] + t].astype(np.int64)[:, None]]
            count[:k] += nxt & 3
            np.multiply(nxt >> 2, size, out=state[:k], casting="unsafe")
        out, after = np.empty_like(count), np.empty_like(state)
        out[order], after[order] = count, state // size
        return out, after

    def phrases(self, symbols: np.ndarray, starts: np.ndarray, ends: np.ndarray, row: np.ndarray) -> np.ndarray:
        """Phrases of each stretch for each language; neighbouring stretches of one row follow each other. All are walked side by side
        from the root; those that begin inside a phrase are walked again from the state before them, until no state changes."""
        roots = np.repeat(self.roots[None, :], len(starts), axis=0)
        inner = np.append(False, row[1:] == row[:-1]) if len(row) else np.zeros(0, bool)
        entry = roots.copy()
        count, after = self.walk(symbols, starts, ends, entry)
        while True:
            now = np.where(inner[:, None], np.roll(after, 1, axis=0), roots)
            again = np.flatnonzero((now != entry).any(axis=1))
            if not len(again):
                break
            entry[again] = now[again]
            count[again], after[again] = self.walk(symbols, starts[again], ends[again], entry[again])
        last = ~np.append(inner[1:], False) if len(row) else inner
        return count + (last[:, None] & (after != roots))  # the phrase that the text's end cuts

    def judge(self, texts: list[str | None], spec: ParseSpec) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Index of the best language (-1: none), score and bits a character of it."""
        lookup = self.lookup()
        at, pieces, letters = [], [], np.zeros(len(texts), dtype=bool)
        total = 0
        best, score, bits = np.full(len(texts), -1), np.zeros(len(texts)), np.zeros(len(texts))
        sums, chars = np.zeros((len(texts), len(self.roots))), np.zeros(len(texts))

        def flush():
            if pieces:
                symbols = np.concatenate(pieces)
                starts, ends, row = map(np.concatenate, zip(*at, strict=True))
                np.add.at(sums, row, self.phrases(symbols, starts, ends, row))
                pieces.clear(), at.clear()

        for i, text in enumerate(texts):
            if not text:
                continue
            s = lookup[points(text.lower())]
            letters[i] = bool(s.any())
            if not letters[i]:
                continue
            s = s[Alphabet.squeeze(s)]
            edge = np.arange(0, len(s), spec.block)
            at.append((edge + total, np.minimum(edge + spec.block, len(s)) + total, np.full(len(edge), i)))
            pieces.append(s)
            chars[i] = len(s)
            total += len(s)
            if total >= spec.chunk:
                flush()
                total = 0
        flush()
        has = letters & (len(self.roots) > 0)
        if has.any():
            h = sums[has] * self.logs / chars[has][:, None]
            order = np.argsort(h, axis=1, kind="stable")
            low = np.take_along_axis(h, order[:, :1], 1)[:, 0]
            second = np.take_along_axis(h, order[:, 1:2], 1)[:, 0] if h.shape[1] > 1 else np.full(len(h), np.inf)
            best[has], bits[has] = order[:, 0], low
            score[has] = np.where(np.isinf(second), 1.0, second / np.maximum(low + second, 1e-12))
        return best, score, bits


def references(train: DataFrame, spec: ParseSpec, text: str = "text", lang: str = "lang") -> dict[str, str]:
    """Reference text of each language: texts in the order of a hash until the bound is met."""
    rows = train.where(F.col(lang).isNotNull() & F.col(text).rlike(r"\p{L}")).select(F.col(lang).alias("l"), F.col(text).alias("t"))
    sizes = {r.l: (r.n, r.chars) for r in rows.groupBy("l").agg(F.approx_count_distinct(F.xxhash64("t")).alias("n"), F.avg(F.length("t")).alias("chars")).collect()}
    if not sizes:
        return {}
    most = min(spec.reference_chars, spec.total_chars // len(sizes))
    scale = 1 << 40
    share = F.lit(scale)
    for name, (n, _) in sizes.items():
        share = F.when(F.col("l") == name, F.lit(min(scale, int(2.5 * spec.reference_texts / max(1, n) * scale) + 1))).otherwise(share)
    some = rows.where(F.pmod(F.xxhash64(F.lit(5), "t"), F.lit(scale)) < share).distinct()
    picked = some.withColumn("r", F.row_number().over(_by_hash())).where(F.col("r") <= 3 * spec.reference_texts)
    picked = picked.select("l", "r", F.substring("t", 1, most).alias("t")).orderBy("l", "r").collect()  # of a long text, what the bound lets in
    out: dict[str, str] = {}
    for r in picked:
        have = out.get(r.l, "")
        if len(have) < most:
            out[r.l] = (have + " " + r.t)[:most]
    return out


def _by_hash():
    from pyspark.sql import Window

    return Window.partitionBy("l").orderBy(F.xxhash64("t"), "t")


def identify(docs: DataFrame, train: DataFrame, spec: ParseSpec = ParseSpec(), keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """keep columns, lang_pred, score, bits_per_char. No shuffle of texts: the automata go to the tasks."""
    spark = docs.sparkSession
    bounded_batches(spark)
    found = references(train, spec)
    held = spark.sparkContext.broadcast(Parser.build(found, spec) if found else None)

    def run(batches):
        parser = held.value
        for batch in batches:
            for lo in range(0, batch.num_rows, 2000):
                part = batch.slice(lo, 2000)
                texts = part.column(part.num_columns - 1).to_pylist()
                if parser is None:
                    best, score, bits, names = np.full(len(texts), -1), np.zeros(len(texts)), np.zeros(len(texts)), []
                else:
                    best, score, bits = parser.judge(texts, spec)
                    names = parser.languages
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], pa.array([names[b] if b >= 0 else "und" for b in best], pa.string()), pa.array(score), pa.array(bits)], names=[*part.schema.names[:-1], "lang_pred", "score", "bits_per_char"])

    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    return docs.select(*keep, F.col("text").alias("_text")).mapInArrow(run, f"{kinds}, lang_pred string, score double, bits_per_char double")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    docs = docs.withColumn("held_out", F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(3)) == 1)
    return identify(docs, docs.where(~F.col("held_out")).select("text", "lang"), keep=("doc_id", "held_out"))
