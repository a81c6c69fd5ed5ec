"""Language-model scoring with a hidden Markov model.

Latent states emit word classes: each of the most frequent training words is a class of its own, all other words share
classes by their last characters, and the end of a text is a class. Within a class a word has its add-one share of the
training counts, with one share kept for words never seen, so the model is a proper distribution over words. Exact counts of
all training words are summed across partitions. Baum-Welch starts from a model that is fitted to the exact counts of neighbouring
classes in all training texts, and then runs over all training texts: partitions send counts, never texts. A text's likelihood comes from the scaled forward recursion over all of
its words, without any cut.

Defined results: null and empty texts are one end token. Repeated rows count and score one by one. A table without training
rows gives every token the share of an unseen word; no rows give no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import Workspace, read_table
from .textbytes import U, Words, lower_ascii, mix, ragged, text_blocks


#: Bytes of text whose forward and backward rows are in memory at once.
BLOCK = 6 << 20


@dataclass(frozen=True)
class ModelSpec:
    states: int = 4
    own_classes: int = 1000  # frequent words with a class each
    tail_classes: int = 256
    listed: int = 65_536  # frequent words whose counts travel with the code; all others are joined
    pair_rounds: int = 40  # rounds on the counts of neighbouring classes, with which Baum-Welch starts
    corpus_rounds: int = 2
    smoothing: float = 0.5
    step: int = 1 << 20  # expected counts are summed as integers of this fraction: the order of partitions doesn't matter

    @property
    def classes(self) -> int:
        return self.own_classes + self.tail_classes + 1


class Tokens:
    """The lower-cased words of a block of texts: two independent hashes of 61 bits and the tail class (0 .. tail_classes - 1) of each
    distinct word, the distinct word of each word, and each text's first word."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, spec: ModelSpec):
        w = Words(lower_ascii(data), offsets)
        self.code, self.first = w.code, w.first
        self.h, self.k = w.hashes(0), w.hashes(1)
        last = w.raw[w.at[1:] - 1].astype(np.uint64)
        prior = w.raw[np.maximum(w.at[1:] - 2, w.at[:-1])].astype(np.uint64)
        self.tail = (mix(last << U(8) | prior) % U(spec.tail_classes)).astype(np.int64)


def merged_counts(parts: list[tuple[np.ndarray, ...]]) -> tuple[np.ndarray, ...]:
    """h, k, tail and summed c of each distinct (h, k)."""
    h, k, t, c = (np.concatenate(x) for x in zip(*parts, strict=True))
    order = np.lexsort((k, h))
    h, k, t, c = h[order], k[order], t[order], c[order]
    head = np.flatnonzero(np.append(True, (h[1:] != h[:-1]) | (k[1:] != k[:-1]))) if len(h) else np.zeros(0, np.int64)
    return h[head], k[head], t[head], np.add.reduceat(c, head) if len(head) else c


def word_counts(train: DataFrame, spec: ModelSpec) -> DataFrame:
    """h, k, tail, c of every distinct training word."""

    def rows(held):
        h, k, t, c = merged_counts(held)
        return pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(k.view(np.int64)), pa.array(t.astype(np.int32)), pa.array(c)], names=["h", "k", "tail", "c"])

    def run(batches):
        held, size = [], 0
        for batch in batches:
            for _, _, data, offsets in text_blocks(batch, "text"):
                t = Tokens(data, offsets, spec)
                held.append((t.h, t.k, t.tail, np.bincount(t.code, minlength=len(t.h))))
                size += len(t.h)
                if size > 2_000_000:  # words that one task holds before it sends them on
                    yield rows(held)
                    held, size = [], 0
        if held:
            yield rows(held)

    return train.select("text").mapInArrow(run, "h long, k long, tail int, c long").groupBy("h", "k").agg(F.min("tail").alias("tail"), F.sum("c").alias("c"))


class Lexicon:
    """Counts of the listed words in hash order, their classes, and the shares of classes."""

    def __init__(self, h, k, c, own, tokens, distinct, mass, spec: ModelSpec):
        order = np.lexsort((k, h))
        self.h, self.k, self.c, self.own = h[order], k[order], c[order], own[order]
        self.tokens, self.distinct, self.mass, self.spec = tokens, distinct, mass, spec  # mass: sum of c + 1, plus 1, by class

    def find(self, h: np.ndarray, k: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Index among the listed words, and whether it is there."""
        if not len(self.h):
            return np.zeros(len(h), np.int64), np.zeros(len(h), bool)
        at = np.searchsorted(self.h, h)
        while True:  # words of one first hash stand side by side
            here = np.minimum(at, len(self.h) - 1)
            step = (at < len(self.h)) & (self.h[here] == h) & (self.k[here] < k)
            if not step.any():
                return here, (self.h[here] == h) & (self.k[here] == k)
            at = at + step

    def sequences(self, data, offsets):
        """Class ids of all texts with their ends, each text's first token (with the total at the end), and the words."""
        t = Tokens(data, offsets, self.spec)
        place, there = self.find(t.h, t.k)
        t.place, t.there = place, there
        own = np.where(there, self.own[place] if len(self.own) else -1, -1)
        classes = np.where(own >= 0, own, self.spec.own_classes + t.tail)
        at = t.first + np.arange(len(t.first))
        seq = np.full(int(at[-1]), self.spec.classes - 1, dtype=np.int64)
        seq[ragged(at[:-1], np.diff(t.first))] = classes[t.code]
        return seq, at, t


@dataclass
class Model:
    start: np.ndarray
    move: np.ndarray
    emit: np.ndarray

    @staticmethod
    def fresh(spec: ModelSpec, share: np.ndarray) -> "Model":
        rng = np.random.default_rng(7)
        k = spec.states
        emit = share * rng.uniform(0.5, 1.5, size=(k, spec.classes))
        move = np.full((k, k), 0.3 / k) + np.eye(k) * 0.7
        return Model(np.full(k, 1 / k), move / move.sum(1, keepdims=True), emit / emit.sum(1, keepdims=True))

    def updated(self, counts: np.ndarray, share: np.ndarray, spec: ModelSpec) -> "Model":
        k, a = spec.states, spec.smoothing
        start, move, emit = counts[:k] + a, counts[k : k + k * k].reshape(k, k) + a, counts[k + k * k :].reshape(k, -1)
        emit = emit + share * (a * spec.classes)
        return Model(start / start.sum(), move / move.sum(1, keepdims=True), emit / emit.sum(1, keepdims=True))


def lanes(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Texts by falling length, and how many of them have a token at each step."""
    n = np.diff(at)
    order = np.argsort(-n, kind="stable")
    most = int(n[order[0]]) if len(n) else 0
    live = len(n) - np.searchsorted(n[order][::-1], np.arange(most), side="right")
    return order, live


def forward(m: Model, seq: np.ndarray, at: np.ndarray, keep: bool = False):
    """log10 likelihood of each text; with keep also scaled forward rows and scales of all tokens."""
    order, live = lanes(at)
    emit = np.ascontiguousarray(m.emit.T)
    scale = np.ones(len(seq))
    alphas = np.empty((len(seq), len(m.start))) if keep else None
    first = at[:-1][order]
    a = None
    for t in range(len(live)):
        k = live[t]
        pos = first[:k] + t
        e = emit[seq[pos]]
        a = (m.start * e) if t == 0 else (a[:k] @ m.move) * e
        s = a.sum(axis=1)
        a = a / s[:, None]
        scale[pos] = s
        if keep:
            alphas[pos] = a
    logs = np.log10(scale)
    total = np.add.reduceat(np.append(logs, 0.0), at[:-1]) if len(at) > 1 else np.zeros(0)
    return (total, alphas, scale, order, live) if keep else total


def expected_counts(m: Model, seq: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Expected starts, moves and emissions of all texts, flat."""
    k, c = m.emit.shape
    _, alphas, scale, order, live = forward(m, seq, at, keep=True)
    emit = np.ascontiguousarray(m.emit.T)
    betas = np.ones((len(seq), k))
    first = at[:-1][order]
    for t in range(len(live) - 2, -1, -1):
        n = live[t + 1]
        pos = first[:n] + t
        betas[pos] = ((betas[pos + 1] * emit[seq[pos + 1]]) @ m.move.T) / scale[pos + 1][:, None]
    inner = np.ones(len(seq), dtype=bool)
    inner[at[1:] - 1] = False
    p = np.flatnonzero(inner)
    moves = np.zeros((k, k))
    for i in range(0, len(p), 1 << 17):  # in pieces, so that products of rows take little memory
        q = p[i : i + (1 << 17)]
        moves += m.move * (alphas[q].T @ (betas[q + 1] * emit[seq[q + 1]] / scale[q + 1][:, None]))
    gamma = alphas
    gamma *= betas
    del betas
    gamma /= gamma.sum(axis=1, keepdims=True)
    emits = np.stack([np.bincount(seq, weights=gamma[:, i], minlength=c) for i in range(k)])
    return np.concatenate([gamma[at[:-1]].sum(axis=0), moves.reshape(-1), emits.reshape(-1)])


def build_lexicon(counts: DataFrame, spec: ModelSpec, ends: int) -> Lexicon:
    """Listed words come to the driver (a bounded number); totals and class shares are sums over all words."""
    step = F.floor(F.log2("c") * 8).cast("int")
    sizes = sorted(((r.b, r.n) for r in counts.groupBy(step.alias("b")).agg(F.count("*").alias("n")).collect()), reverse=True)
    least, room = (sizes[0][0] + 1 if sizes else 0), spec.listed
    for b, n in sizes:  # whole steps of frequency while they fit: the driver gets at most `listed` words
        if n > room:
            break
        least, room = b, room - n
    top = counts.where(step >= least).toPandas().sort_values(["c", "h", "k"], ascending=[False, True, True], ignore_index=True)
    h, k = (top[x].to_numpy().astype(np.int64).view(np.uint64) for x in ("h", "k"))
    c = top.c.to_numpy().astype(np.int64)
    own = np.full(len(h), -1, dtype=np.int64)
    n_own = min(spec.own_classes, len(h))
    own[:n_own] = np.arange(n_own)
    mass = np.ones(spec.classes)
    mass[:n_own] += c[:n_own] + 1
    mass[-1] += ends + (ends > 0)
    tokens, distinct = ends, int(ends > 0)
    for tail, s, n in counts.groupBy("tail").agg(F.sum("c"), F.count("*")).collect():
        tokens, distinct = tokens + s, distinct + n
        mass[spec.own_classes + tail] += s + n
    if n_own:
        np.add.at(mass, spec.own_classes + top["tail"].to_numpy()[:n_own], -(c[:n_own] + 1.0))
    return Lexicon(h, k, c, own, tokens, distinct, mass, spec)


def pair_counts(train: DataFrame, lex: Lexicon, spec: ModelSpec) -> tuple[np.ndarray, np.ndarray]:
    """How often each class begins a text, and how often each follows each other one, over all training texts. A task sends the cells
    that it met, at most (classes + 1) * classes; the driver gets as many."""
    held = train.sparkSession.sparkContext.broadcast(lex)
    cells = (spec.classes + 1) * spec.classes

    def run(batches):
        lex = held.value
        total = np.zeros(cells, dtype=np.int64)
        for batch in batches:
            for _, _, data, offsets in text_blocks(batch, "text", BLOCK):
                seq, at, _ = lex.sequences(data, offsets)
                prior = np.empty_like(seq)
                prior[1:] = seq[:-1]
                prior[at[:-1]] = spec.classes  # stands before a text
                total += np.bincount(prior * spec.classes + seq, minlength=cells)
        met = np.flatnonzero(total)
        for i in range(0, len(met), 1 << 17):
            some = met[i : i + (1 << 17)]
            yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(total[some])], names=["i", "v"])

    sums = train.select("text").mapInArrow(run, "i int, v long").groupBy("i").agg(F.sum("v").alias("v")).toArrow()
    held.unpersist()
    out = np.zeros(cells, dtype=np.int64)
    out[sums["i"].to_numpy()] = sums["v"].to_numpy()
    out = out.reshape(spec.classes + 1, spec.classes)
    return out[-1], out[:-1]


def from_pairs(model: Model, first: np.ndarray, pairs: np.ndarray, share: np.ndarray, spec: ModelSpec) -> Model:
    """The model after rounds of expectation and maximization on counts of first classes and of neighbouring classes. Both tokens of a
    pair have a state; a token inside a text is in two pairs, so its two halves make one."""
    joint = model.start[:, None] * model.move
    for _ in range(spec.pair_rounds):
        ahead, back = joint @ model.emit, joint.T @ model.emit
        ratio = pairs / (model.emit.T @ ahead)
        moves = joint * (model.emit @ ratio @ model.emit.T)
        right = model.emit * (back @ ratio)
        begin = model.start[:, None] * model.emit
        begin *= first / begin.sum(axis=0)
        twice = model.emit * (ahead @ ratio.T) + right + begin
        twice[:, -1] += right[:, -1] + begin[:, -1]  # an end has no pair after it
        model = model.updated(np.concatenate([begin.sum(axis=1), moves.reshape(-1), twice.reshape(-1) / 2]), share, spec)
        joint = moves + spec.smoothing
        joint /= joint.sum()
    return model


def train(train_docs: DataFrame, counts: DataFrame, spec: ModelSpec) -> tuple[Lexicon, Model]:
    spark = train_docs.sparkSession
    lex = build_lexicon(counts, spec, train_docs.count())
    share = lex.mass / lex.mass.sum()
    model = Model.fresh(spec, share)
    if lex.tokens:
        model = from_pairs(model, *pair_counts(train_docs, lex, spec), share, spec)
    for _ in range(spec.corpus_rounds if lex.tokens else 0):
        held = spark.sparkContext.broadcast((lex, model))

        def run(batches, held=held):
            lex, model = held.value
            total = 0.0
            for batch in batches:
                for _, _, data, offsets in text_blocks(batch, "text", BLOCK):
                    seq, at, _ = lex.sequences(data, offsets)
                    total = total + expected_counts(model, seq, at)
            if not np.isscalar(total):
                v = np.rint(total * spec.step).astype(np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(v))), pa.array(v)], names=["i", "v"])

        sums = train_docs.select("text").mapInArrow(run, "i long, v long").groupBy("i").agg(F.sum("v").alias("v")).toPandas()
        flat = np.zeros(spec.states * (1 + spec.states + spec.classes))
        flat[sums.i.to_numpy()] = sums.v.to_numpy() / spec.step
        model = model.updated(flat, share, spec)
        held.unpersist()
    return lex, model


def scored(docs: DataFrame, spec: ModelSpec = ModelSpec(), work: Workspace | None = None) -> DataFrame:
    """docs(doc_id, held_out, text) -> doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    spark = docs.sparkSession
    work = work or Workspace(spark, "markov")
    docs = docs.select("doc_id", "held_out", F.coalesce("text", F.lit("")).alias("text"))
    train_docs = docs.where(~F.col("held_out"))
    counts = work.write(word_counts(train_docs, spec), "counts")
    lex, model = train(train_docs, counts, spec)
    held = spark.sparkContext.broadcast((lex, model))

    def run(batches):
        lex, model = held.value
        log_mass = np.log10(lex.mass)
        log_c = np.log10(lex.c + 1.0)
        base = np.log10(lex.tokens + lex.distinct + 1.0)
        end_c = lex.mass[-1] - 1  # ends + 1, or 0 without training rows
        end = np.log10(max(end_c, 1.0))
        for batch in batches:
            for lo, hi, data, offsets in text_blocks(batch, "text", BLOCK):
                seq, at, t = lex.sequences(data, offsets)
                like = forward(model, seq, at)
                within = np.add.reduceat(np.append(log_mass[seq], 0.0), at[:-1])
                got = np.where(t.there, log_c[t.place] if len(log_c) else 0.0, 0.0)[t.code]
                sums = np.concatenate([[0.0], np.cumsum(got)])
                known = np.concatenate([[0], np.cumsum(t.there[t.code])])
                n = np.diff(at)
                rare = np.flatnonzero(~t.there[t.code])
                row = np.searchsorted(t.first, rare, side="right") - 1
                key, tf = np.unique(row * len(t.h) + t.code[rare], return_counts=True)
                row, code = np.divmod(key, max(1, len(t.h)))
                edges = pa.array(np.searchsorted(row, np.arange(hi - lo + 1)).astype(np.int32))
                lists = [pa.ListArray.from_arrays(edges, pa.array(x)) for x in (t.h[code].view(np.int64), t.k[code].view(np.int64), tf.astype(np.int32))]
                log_count = sums[t.first[1:]] - sums[t.first[:-1]] + end
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).slice(lo, hi - lo), batch.column(1).slice(lo, hi - lo), pa.array(n), pa.array(known[t.first[1:]] - known[t.first[:-1]] + int(end_c > 0)), pa.array(log_count - n * base), pa.array(log_count - within + like), *lists],
                    names=["doc_id", "held_out", "n_tokens", "known", "base", "score0", "h", "k", "tf"],
                )

    kind = docs.schema["doc_id"].dataType.simpleString()
    schema = f"doc_id {kind}, held_out boolean, n_tokens long, known long, base double, score0 double, h array<long>, k array<long>, tf array<int>"
    # a number for each row, written with it: repeated ids and rows stay apart
    state = work.write(docs.mapInArrow(run, schema).withColumn("row", F.monotonically_increasing_id()), "state")
    rare = state.select("row", F.explode(F.arrays_zip("h", "k", "tf")).alias("e")).select("row", "e.h", "e.k", "e.tf")
    found = rare.join(counts.select("h", "k", "c"), ["h", "k"]).groupBy("row").agg(F.sum("tf").alias("more"), F.sum(F.col("tf") * F.log10(F.col("c") + 1.0)).alias("extra"))
    out = state.drop("h", "k", "tf").join(found, "row", "left")
    more, extra = F.coalesce("more", F.lit(0)), F.coalesce("extra", F.lit(0.0))
    return out.select("doc_id", "held_out", "n_tokens", (F.col("known") + more).alias("n_known"), F.lit(lex.tokens).cast("long").alias("train_tokens"), (F.col("base") + extra).alias("base_score"), (F.col("score0") + extra).alias("score"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    held_out = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(7)) == 2
    return scored(docs.select("doc_id", held_out.alias("held_out"), "text"))
