"""Removal of passages that occur more than once, by a hash-compared suffix sort.

A law says what repeats: every window of `length` symbols (bytes, or words) that also starts elsewhere. Windows are filed under
their minimizer, the `gram` symbols in them with the smallest hash (the first on ties): equal windows have equal minimizers at
equal offsets, wherever they stand. Neighbouring windows that share one minimizer occurrence form a span. Spans with a gram of
their own hold no repeat. Spans of the same bytes (by a 128-bit cryptographic digest) are one kind with a number of copies; the
kinds of a gram meet, and there the starts of their windows are sorted as suffixes. A comparison finds the common extension by
binary search on prefix polynomial hashes, so it costs a logarithm of the length; neighbours in the order with an extension of a
whole window are compared symbol by symbol before they count. The windows of a gram of very many kinds are dealt over several
sorts by their own hash, which equal windows share, so no task gathers an unbounded group.

Words are compared as words, whatever white space stands between them. With `across`, a window repeats only if it also starts in
another row.

Defined results: null is the empty text; texts shorter than a window keep all; equal rows and rows with one doc_id, or none, are
occurrences each for itself, so two equal texts of a window or more lose everything; extra columns are left out; no rows give no
rows.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Workspace, keyed_rows, read_table, with_row_keys
from .textbytes import PRIME, U, FilingHash, PrefixHash, Words, binary_column, give_back, mix, ragged, split_words, text_blocks, word_hashes


@dataclass(frozen=True)
class Law:
    unit: str  # "byte" or "word"
    length: int  # symbols of a window
    gram: int
    across: bool = False  # repeats inside one text don't count

    @property
    def code(self) -> int:
        return self.length << 1 | (self.unit == "word")


BYTES = Law("byte", 400, 192)
WORDS = Law("word", 50, 24, across=True)  # passages of over 50 words hold such a window


@dataclass(frozen=True)
class PassageSpec:
    laws: tuple[Law, ...] = (BYTES,)
    sort_rows: int = 4000  # spans that one suffix sort takes at a time
    part_kinds: int = 1000  # kinds of a gram for each of the sorts that its windows are dealt over
    piece: int = 1 << 17  # bytes of texts, or symbols of a long one, that are filed at a time: arrays that the allocator keeps for reuse


def window_minimizers(symbols: np.ndarray, law: Law) -> tuple[np.ndarray, np.ndarray]:
    """For each window start: position of its minimizer; and the hashes of all grams."""
    n = len(symbols) - law.gram + 1
    w = law.length - law.gram + 1
    at = np.arange(n)
    grams = mix(FilingHash(symbols).grams(law.gram) ^ U(law.code << 48))
    bits = max(1, int(n).bit_length())
    key = (grams >> U(bits) << U(bits)) | at.astype(np.uint64)  # position below the hash: the first of equals wins
    pad = -n % w
    rows = np.concatenate([key, np.full(pad, ~U(0))]).reshape(-1, w)
    left = np.minimum.accumulate(rows, axis=1).reshape(-1)
    right = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    low = np.minimum(right[: n - w + 1], left[w - 1 : n])
    return (low & U((1 << bits) - 1)).astype(np.int64), grams


def spans_of(symbols: np.ndarray, offsets: np.ndarray, law: Law) -> tuple[np.ndarray, ...]:
    """text, first start and number of windows (in the text), minimizer's offset from the start, and gram hash of each span."""
    none = (np.zeros(0, np.int64),) * 4 + (np.zeros(0, np.uint64),)
    lens = np.diff(offsets)
    count = np.maximum(lens - law.length + 1, 0)
    if not count.any():
        return none
    where, grams = window_minimizers(symbols, law)
    starts = ragged(offsets[:-1], count)  # windows inside one text
    row = np.repeat(np.arange(len(lens)), count)
    m = where[starts]
    new = np.ones(len(starts), dtype=bool)
    new[1:] = (m[1:] != m[:-1]) | (row[1:] != row[:-1])
    first = np.flatnonzero(new)
    n = np.diff(np.append(first, len(starts)))
    lo, r = starts[first], row[first]
    return r, lo - offsets[r], n, m[first] - lo, grams[m[first]]


def pieces(symbols: np.ndarray, offsets: np.ndarray, law: Law, most: int) -> Iterator[tuple[np.ndarray, ...]]:
    """spans_of, for a long text by pieces that overlap by a window; a span may be cut in two, which changes no result."""
    if len(offsets) > 2 or len(symbols) <= 2 * most:
        yield spans_of(symbols, offsets, law)
        return
    for k in range(0, len(symbols) - law.length + 1, most):
        part = symbols[k : k + most + law.length - 1]
        r, lo, n, o, g = spans_of(part, np.array([0, len(part)]), law)
        yield r, lo + k, n, o, g


def word_symbols(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, ...]:
    """Filing hash of each word, starts and ends of words, and each text's first word."""
    w = Words(data, offsets)
    return mix(FilingHash(w.raw)(w.at[:-1], w.at[1:]))[w.code], w.starts, w.ends, w.first


SPAN = "row long, lo int, n short, o short, law int, g long, w binary"


def spans(docs: DataFrame, spec: PassageSpec) -> DataFrame:
    """docs(row, text) -> all spans; w is a digest of a span's bytes."""

    def run(batches):
        for batch in batches:
            give_back()
            for first, _, data, offsets in text_blocks(batch, "text", spec.piece):
                raw = memoryview(np.ascontiguousarray(data))
                for k, law in enumerate(spec.laws):
                    if law.unit == "byte":
                        symbols, at, begin, end = data, offsets, None, None
                    else:
                        symbols, begin, end, at = word_symbols(data, offsets)
                    for r, lo, n, o, g in pieces(symbols, at, law, spec.piece):
                        a, z = at[r] + lo, at[r] + lo + n - 1 + law.length
                        if begin is not None:
                            a, z = begin[a], end[z - 1]
                        w = b"".join(hashlib.blake2b(raw[i:j], digest_size=16).digest() for i, j in zip(a.tolist(), z.tolist(), strict=True))
                        w = binary_column(np.frombuffer(w, dtype=np.uint8), np.arange(len(r) + 1) * 16)
                        ids = batch.column(0).take(pa.array(r + first))
                        yield pa.RecordBatch.from_arrays(
                            [ids, pa.array(lo.astype(np.int32)), pa.array(n.astype(np.int16)), pa.array(o.astype(np.int16)), pa.array(np.full(len(r), k, np.int32)), pa.array(g.view(np.int64)), w],
                            names=["row", "lo", "n", "o", "law", "g", "w"],
                        )

    return docs.select("row", "text").mapInArrow(run, SPAN)


class SuffixBlock:
    """Windows of several texts of symbols, ordered by (group, next `length` symbols)."""

    def __init__(self, texts: list[np.ndarray], length: int):
        self.data = np.concatenate(texts) if texts else np.zeros(0, np.uint8)
        self.at = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
        values = self.data if self.data.dtype == np.uint8 else mix(self.data.astype(np.uint64) + U(1)) % PRIME
        self.length, self.h = length, PrefixHash(values)
        self.first = self.data  # what tells most windows apart at once: a word, or eight bytes as one number
        if self.data.dtype == np.uint8:
            padded = np.concatenate([self.data, np.zeros(8, np.uint8)])
            self.first = np.lib.stride_tricks.sliding_window_view(padded, 8)[: len(self.data)].copy().view(">u8")[:, 0].astype(np.uint64)

    def extension(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Common symbols of the windows at a and b, up to the window's length, by binary search on prefix hashes."""
        low, high = np.zeros(len(a), np.int64), np.full(len(a), self.length, dtype=np.int64)
        for _ in range(int(self.length).bit_length()):
            mid = (low + high + 1) // 2
            same = self.h.same(a, b, mid)
            low, high = np.where(same, mid, low), np.where(same, high, mid - 1)
        return low

    def before(self, a: np.ndarray, b: np.ndarray, ties: bool) -> np.ndarray:
        """Window a stands before window b; equal windows do as `ties` says."""
        x, y = self.first[a], self.first[b]
        out = x < y
        close = np.flatnonzero(x == y)
        a, b = a[close], b[close]
        e = self.extension(a, b)
        full = e >= self.length
        step = np.where(full, 0, e)
        out[close] = np.where(full, ties, self.data[a + step] < self.data[b + step])
        return out

    def sort(self, starts: np.ndarray, group: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Mergesort within each group: runs of doubling length, each element ranked in the sibling run by binary search."""
        order = np.argsort(group, kind="stable")
        s, g = starts[order], group[order]
        head = np.flatnonzero(np.append(True, g[1:] != g[:-1]))
        size = np.diff(np.append(head, len(g)))
        base, most = np.repeat(head, size), np.repeat(size, size)
        idx = np.arange(len(s)) - base
        run = 1
        while run < (size.max() if len(size) else 0):
            live = np.flatnonzero(most > run)
            i, b, m = idx[live], base[live], most[live]
            odd = (i // run) % 2 == 1
            start = i // run * run
            lo = np.where(odd, start - run, start + run)
            lo, hi = np.minimum(lo, m), np.minimum(lo + run, m)
            origin = lo.copy()
            me = s[live]
            while True:
                todo = np.flatnonzero(lo < hi)
                if not len(todo):
                    break
                mid = (lo[todo] + hi[todo]) // 2
                other = s[b[todo] + mid]
                mine = me[todo]
                o = odd[todo]
                # a left element passes the smaller ones of the right run, a right element also the equal ones of the left run
                passes = np.empty(len(todo), dtype=bool)
                passes[o] = ~self.before(mine[o], other[o], False)
                passes[~o] = self.before(other[~o], mine[~o], False)
                lo[todo] = np.where(passes, mid + 1, lo[todo])
                hi[todo] = np.where(passes, hi[todo], mid)
            place = np.where(odd, start - run, start) + (i - start) + (lo - origin)
            s[b + place] = me
            run *= 2
        return s, g

    def repeated(self, starts: np.ndarray, group: np.ndarray, owner: np.ndarray | None = None) -> np.ndarray:
        """Of the windows, those whose symbols occur at another start of the group, or, with owner (a number for each text), in a
        text of another owner; symbols are compared, not only hashes."""
        if len(starts) < 2:
            return np.zeros(0, np.int64)
        s, g = self.sort(starts, group)
        near = np.flatnonzero(g[1:] == g[:-1])
        near = near[self.h.same(s[near], s[near + 1], np.full(len(near), self.length))]
        view = np.lib.stride_tricks.sliding_window_view(self.data, self.length)
        same = np.zeros(len(s), dtype=bool)  # as the one before
        for k in range(0, len(near), 8192):
            x = near[k : k + 8192]
            same[x[(view[s[x]] == view[s[x + 1]]).all(axis=1)] + 1] = True
        head = np.flatnonzero(~same)
        size = np.diff(np.append(head, len(s)))
        if owner is None:
            good = size > 1
        else:
            own = owner[np.searchsorted(self.at, s, side="right") - 1]
            good = np.minimum.reduceat(own, head) < np.maximum.reduceat(own, head)
        return s[np.repeat(good, size)]


def symbols_of(texts: list[bytes], law: Law) -> list[np.ndarray]:
    """Bytes of each text, or numbers of its words: equal ones for equal words, whatever their hash."""
    if law.unit == "byte":
        return [np.frombuffer(t, dtype=np.uint8) for t in texts]
    data = np.frombuffer(b"".join(texts), dtype=np.uint8)
    offsets = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
    words = Words(data, offsets)
    return [words.code[a:b] for a, b in zip(words.first[:-1], words.first[1:], strict=True)]


def sort_spans(f: pd.DataFrame, law: Law) -> pd.DataFrame:
    """Runs of repeated window starts in rows (row, lo, k, o, g, text): k has the windows' starts in the text as 16-bit numbers, o
    the minimizer's place in it; lo is the text's first symbol in its row. All windows that may equal each other are there."""
    block = SuffixBlock(symbols_of(list(f.text), law), law.length)
    k = [np.frombuffer(x, dtype=np.int16) for x in f.k]
    which = np.repeat(np.arange(len(f)), [len(x) for x in k])
    within = np.concatenate(k).astype(np.int64)
    _, gid = np.unique(f.g.to_numpy(), return_inverse=True)
    _, owner = np.unique(f.row.to_numpy(), return_inverse=True)
    offset = f.o.to_numpy().astype(np.int64)[which] - within  # windows with the minimizer at one offset only can be equal
    found = np.sort(block.repeated(block.at[which] + within, gid[which] * 65536 + offset, owner if law.across else None))
    which = np.searchsorted(block.at, found, side="right") - 1
    pos = f.lo.to_numpy().astype(np.int64)[which] + found - block.at[which]
    return runs(f.row.to_numpy()[which], pos)


def runs(row: np.ndarray, pos: np.ndarray) -> pd.DataFrame:
    """Maximal runs of consecutive positions of a row."""
    order = np.lexsort((pos, row))
    row, pos = row[order], pos[order]
    new = np.append(True, (row[1:] != row[:-1]) | (pos[1:] > pos[:-1] + 1)) if len(row) else np.zeros(0, bool)
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(row)) - 1 if len(row) else first
    return pd.DataFrame({"row": row[first].astype(np.int64), "lo": pos[first].astype(np.int64), "n": (pos[last] - pos[first] + 1).astype(np.int64)})


def covered(lo: np.ndarray, n: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the maximal stretches that windows lo .. lo + n - 1 of each run cover."""
    if not len(lo):
        return lo, lo
    order = np.argsort(lo, kind="stable")
    a, z = lo[order], (lo + n - 1 + length)[order]
    far = np.maximum.accumulate(z)
    head = np.flatnonzero(np.append(True, a[1:] > far[:-1]))
    return a[head], far[np.append(head[1:], len(a)) - 1]


def without(text: bytes, a: np.ndarray, z: np.ndarray) -> bytes:
    """text without the stretches a .. z."""
    edges = [0, *np.stack([a, z], axis=1).ravel().tolist(), len(text)]
    return b"".join(text[i:j] for i, j in zip(edges[::2], edges[1::2], strict=True))


def outcome(raw: bytes, marks: dict[int, tuple[np.ndarray, np.ndarray]], spec: PassageSpec, keep: bool) -> tuple:
    """n_bytes; bytes and stretches removed by the first law; words that repeat by the law of words, if there is one; digest of what
    stays, and with keep what stays."""
    a, z = covered(*marks[0], spec.laws[0].length)
    words = None
    for k, law in enumerate(spec.laws):
        if law.unit == "word":
            lo, hi = covered(*marks[k], law.length)
            words = int((hi - lo).sum())
            if k == 0 and len(lo):
                data = np.frombuffer(raw, dtype=np.uint8)
                starts, _, _ = split_words(data, np.array([0, len(data)]))
                a, z = starts[lo], np.append(starts, len(data))[hi]  # with the white space behind
    kept = without(raw, a, z) if len(a) else raw
    return len(raw), int((z - a).sum()), len(a), words, hashlib.sha256(kept).hexdigest(), kept if keep else None


#: Marked spans of a text, as one array for each of their columns: arrays cross to Python and back as a whole, structs one by one.
MARKS = {"law": "int", "lo": "int", "n": "int", "o": "int", "g": "long", "good": "boolean", "asks": "boolean", "kinds": "int"}
RESULT = "row long, n_bytes long, n_removed long, n_spans long, n_words_repeated long, kept_sha256 string, kept binary"
NAMES = ["row", "n_bytes", "n_removed", "n_spans", "n_words_repeated", "kept_sha256", "kept"]
ASK = "row long, law int, g long, part int, lo long, o int, k binary, text binary"


def _marks(law: np.ndarray, lo: np.ndarray, n: np.ndarray, spec: PassageSpec) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """law -> (lo, n) of marked runs of windows."""
    return {k: (lo[law == k].astype(np.int64), n[law == k].astype(np.int64)) for k in range(len(spec.laws))}


def asked(row: int, raw: bytes, marks: list, spec: PassageSpec) -> list[tuple]:
    """Rows of ASK of one text: what each sort of each asking span gets."""
    out = []
    data = np.frombuffer(raw, dtype=np.uint8)
    split = split_words(data, np.array([0, len(data)])) if any(spec.laws[m["law"]].unit == "word" for m in marks) else None
    for m in marks:
        law = spec.laws[m["law"]]
        size = m["n"] - 1 + law.length
        if law.unit == "byte":
            begin = end = None
        else:
            begin, end = split[0][m["lo"] : m["lo"] + size], split[1][m["lo"] : m["lo"] + size]
        cut = lambda i, j, m=m, begin=begin, end=end: raw[m["lo"] + i : m["lo"] + j] if begin is None else raw[begin[i] : end[j - 1]]
        at = np.arange(m["n"], dtype=np.int16)
        parts = -(-m["kinds"] // spec.part_kinds)
        if parts < 2:
            out.append((row, m["law"], m["g"], 0, m["lo"], m["o"], at.tobytes(), cut(0, size)))
            continue
        if begin is None:
            h = FilingHash(data[m["lo"] : m["lo"] + size])
        else:
            a = int(begin[0])
            h = FilingHash(word_hashes(data[a : end[-1]], begin - a, end - a))
        part = (mix(h(at.astype(np.int64), at + np.int64(law.length))) % U(parts)).astype(np.int64)
        for p in np.unique(part).tolist():
            k = at[part == p]
            i, j = int(k[0]), int(k[-1]) + law.length
            out.append((row, m["law"], m["g"], p, m["lo"] + i, m["o"] - i, (k - k[0]).astype(np.int16).tobytes(), cut(i, j)))
    return out


def repeated_passages(docs: DataFrame, spec: PassageSpec, work: Workspace, keep: bool) -> DataFrame:
    """docs(row, text), each row with a number of its own -> RESULT."""
    docs = docs.select("row", F.coalesce("text", F.lit("")).alias("text"))
    all_spans = work.write(spans(docs, spec), "spans")
    # a gram with one occurrence holds no repeat: the smallest and largest digest also tell whether all spans are equal
    grams = all_spans.groupBy("g").agg(F.count("*").alias("c"), F.min("w").alias("w0"), F.max("w").alias("w1")).where("c > 1").select("g", (F.col("w0") == F.col("w1")).alias("one"))
    grams = work.write(grams, "grams")  # as a table, so that the join below can split a gram with very many spans
    alive = work.write(all_spans.join(grams, "g"), "alive")
    work.drop("spans", "grams")
    across = F.lit(False)
    for k, law in enumerate(spec.laws):
        across = across | (F.lit(law.across) & (F.col("law") == k))
    place = F.struct("row", "lo")
    kinds = alive.groupBy("g", "w").agg(F.min("law").alias("law"), F.count("*").alias("c"), F.min(place).alias("low"), F.max(place).alias("high"), F.first("one").alias("one"))
    good = F.when(across, F.col("low.row") < F.col("high.row")).otherwise(F.col("c") > 1)
    kinds = work.write(kinds.select("g", "w", "one", good.alias("good"), "low", "high"), "kinds")
    open_grams = kinds.where("not one").groupBy("g").agg(F.min("good").alias("settled"), F.count("*").alias("kinds")).where("not settled").select("g", "kinds")
    open_grams = work.write(open_grams, "open")
    tagged = alive.join(kinds.drop("one"), ["g", "w"]).join(open_grams, "g", "left").withColumn("here", place)
    # one of equal spans stands for all of them; across rows two do, so that windows of either find another row
    asks = F.col("kinds").isNotNull() & (~F.col("good") | (F.col("here") == F.col("low")) | (across & (F.col("here") == F.col("high"))))
    marks = tagged.select("row", "law", "lo", F.col("n").cast("int").alias("n"), F.col("o").cast("int").alias("o"), "g", "good", asks.alias("asks"), F.coalesce("kinds", F.lit(0)).cast("int").alias("kinds")).where("good or asks")
    per_doc = marks.groupBy("row").agg(F.collect_list(F.struct(*MARKS)).alias("marks")).select("row", *(F.col("marks")[c].alias(f"m_{c}") for c in MARKS))
    m_cols = [f"m_{c}" for c in MARKS]

    # one join of texts and marks: documents without open spans are finished, others keep text and marks for the next step
    joined = docs.join(per_doc, "row", "left")

    def finish(frames):
        give_back()
        for f in frames:
            out = []
            for row, raw, *found in zip(f.row, f.text, *(f[c] for c in m_cols), strict=True):
                raw = raw.encode() if isinstance(raw, str) else raw
                if found[0] is None:
                    out.append((row, *outcome(raw, _marks(*none, spec), spec, keep), None, *[None] * len(m_cols)))
                elif np.any(found[6]):
                    out.append((row, len(raw), None, None, None, None, None, raw, *found))
                else:
                    out.append((row, *outcome(raw, _marks(*found[:3], spec), spec, keep), None, *[None] * len(m_cols)))
            yield pd.DataFrame(out, columns=[*NAMES, "text", *m_cols])

    none = (np.zeros(0, np.int32),) * 3
    arrays = ", ".join(f"m_{c} array<{t}>" for c, t in MARKS.items())
    state = work.write(joined.select("row", "text", *m_cols).mapInPandas(finish, f"{RESULT}, text binary, {arrays}"), "state")
    work.drop("kinds", "open", "alive")
    pending = state.where("m_law is not null").select("row", "text", *m_cols)

    def ask(frames):
        for f in frames:
            out, held = [], 0
            for row, raw, *found in zip(f.row, f.text, *(f[c] for c in m_cols), strict=True):
                some = np.flatnonzero(found[6])
                out += asked(row, raw, [dict(zip(MARKS, m, strict=True)) for m in zip(*(x[some].tolist() for x in found), strict=True)], spec)
                held += len(raw)
                if held > 1 << 22:
                    yield pd.DataFrame(out, columns=["row", "law", "g", "part", "lo", "o", "k", "text"])
                    out, held = [], 0
            yield pd.DataFrame(out, columns=["row", "law", "g", "part", "lo", "o", "k", "text"])

    found = suffix_sorted(pending.mapInPandas(ask, ASK), spec)
    runs_ = F.collect_list(F.struct("law", F.col("lo").cast("int").alias("lo"), F.col("n").cast("int").alias("n")))
    extra = found.groupBy("row").agg(runs_.alias("more")).select("row", *(F.col("more")[c].alias(f"x_{c}") for c in ("law", "lo", "n")))

    def last(frames):
        give_back()
        for f in frames:
            out = []
            for row, raw, good, *found in zip(f.row, f.text, f.m_good, *(f[f"{w}_{c}"] for w in "mx" for c in ("law", "lo", "n")), strict=True):
                some = [x[good.astype(bool)] for x in found[:3]]
                if found[3] is not None:
                    some = [np.concatenate(x) for x in zip(some, found[3:], strict=True)]
                out.append((row, *outcome(raw, _marks(*some, spec), spec, keep)))
            yield pd.DataFrame(out, columns=NAMES)

    late = pending.select("row", "text", "m_law", "m_lo", "m_n", "m_good").join(extra, "row", "left").mapInPandas(last, RESULT)
    return state.where("m_law is null").select(*NAMES).union(late)


def suffix_sorted(ask: DataFrame, spec: PassageSpec) -> DataFrame:
    """Repeated windows among rows of ASK, each gram's part in one sort: row, law, lo, n."""

    def run(frames):
        give_back()
        held: list[pd.DataFrame] = []
        for f in frames:
            if not len(f):
                continue
            key = f.g.to_numpy() * 1_000_003 + f.part.to_numpy()
            cut = int(np.argmax(key == key[-1]))  # rows of the last sort may go on in the next frame
            if cut:
                held.append(f.iloc[:cut])
                yield from solve(pd.concat(held, ignore_index=True))
                held = []
            held.append(f.iloc[cut:])
        if held:
            yield from solve(pd.concat(held, ignore_index=True))
        give_back()

    def solve(f):
        key = f.g.to_numpy() * 1_000_003 + f.part.to_numpy()
        edges = np.append(np.flatnonzero(np.append(True, key[1:] != key[:-1])), len(f))
        k = 0
        while k < len(edges) - 1:  # whole groups, about sort_rows spans at a time
            j = max(k + 1, int(np.searchsorted(edges, edges[k] + spec.sort_rows, side="right")) - 1)
            j = min(j, len(edges) - 1)
            part = f.iloc[edges[k] : edges[j]]
            for law in part.law.unique():
                yield sort_spans(part[part.law == law].reset_index(drop=True), spec.laws[law]).assign(law=int(law))
            k = j

    rows = ask.repartition("g", "part").sortWithinPartitions("g", "part")
    return rows.mapInPandas(run, "row long, law int, lo long, n long")


def remove_passages(docs: DataFrame, spec: PassageSpec = PassageSpec(), work: Workspace | None = None, text: str = "text", keep: bool = True) -> DataFrame:
    """docs(doc_id, text) -> doc_id, n_bytes, n_removed, n_spans (by the first law), n_words_repeated (by the last law, null if no
    law is one of words), kept_sha256 and, with keep, kept (bytes that remain); a row for each row."""
    work = work or Workspace(docs.sparkSession, "passages")
    rows, plain = keyed_rows(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")), "passages-rows")
    out = repeated_passages(rows.select(F.col("__row").alias("row"), "text"), spec, work, keep)
    out = out.withColumnRenamed("row", "doc_id") if plain else rows.select("doc_id", F.col("__row").alias("row")).join(out, "row")
    return out.select("doc_id", *NAMES[1:])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = remove_passages(read_table(spark, sf_dir, "documents").select("doc_id", "text"), PassageSpec((BYTES, WORDS)), keep=False)
    return out.drop("kept")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """docs without passages of 50 words or more that other documents hold too; texts of which nothing stays go."""
    rows = with_row_keys(docs, "passages-rows")
    out = repeated_passages(rows.select(F.col("__row").alias("row"), "text"), PassageSpec((WORDS,)), Workspace(spark, "passages"), keep=True)
    out = out.select(F.col("row").alias("__row"), F.col("kept").alias("__kept"), F.col("n_removed").alias("__removed"))
    joined = rows.drop("text").join(out, "__row").where((F.length("__kept") > 0) | (F.col("__removed") == 0))
    joined = joined.withColumn("text", F.col("__kept").cast("string"))
    if "n_chars" in docs.columns:
        joined = joined.withColumn("n_chars", F.length("text").cast("long"))
    return joined.select(*docs.columns)
