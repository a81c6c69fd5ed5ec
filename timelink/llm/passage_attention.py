"""Document quality by attention-based multiple-instance learning.

A document is a bag of passages of `words` words. Each passage is encoded by shares of byte kinds, word shapes and repeats, and
a learned tanh layer; gated attention weights, learned from document labels alone, say how much each passage matters; the
weighted passage representation is scored by a logistic unit. Training takes a bounded sample of labelled documents
(`sample_texts`), chosen by a hash; scoring encodes every passage of every text.

Defined results: null, empty and white-space texts are a bag of one empty passage; a sample with one label only, or none,
scores every text by the smoothed share of good labels; several labels of one id count as several examples; repeated rows
are scored alike; no rows give no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import bounded_batches, read_table
from .textbytes import U, lower_ascii, mix, split_words, text_blocks, word_hashes

#: Bytes of each kind that a passage is described by.
KINDS = {
    "lower": range(97, 123), "upper": range(65, 91), "digit": range(48, 58), "wide": range(128, 256), "stop": b".?;:", "comma": b",",
    "shout": b"!", "bar": b"|", "symbol": b"#*$%&<>", "other": b"\"'()[]{}/\\@^_`~+-=", "line": b"\n",
}


@dataclass(frozen=True)
class BagSpec:
    words: int = 32
    hidden: int = 16
    gate: int = 8
    sample_texts: int = 1500
    rounds: int = 120
    rate: float = 0.02
    decay: float = 1e-4


def encode_passages(data: np.ndarray, offsets: np.ndarray, spec: BagSpec) -> tuple[np.ndarray, np.ndarray]:
    """Feature rows of all passages, and each text's first passage (with the total at the end)."""
    starts, ends, first = split_words(data, offsets)
    per = np.diff(first)
    bags = np.maximum(1, -(-per // spec.words))
    at = np.concatenate([[0], np.cumsum(bags)])
    x = np.zeros((int(at[-1]), len(KINDS) + 9))
    if not len(starts):
        return x, at
    text = np.repeat(np.arange(len(per)), per)
    passage = at[text] + (np.arange(len(starts)) - first[text]) // spec.words
    new = np.append(True, passage[1:] != passage[:-1])
    head = np.flatnonzero(new)
    rows = passage[head]
    n = np.diff(np.append(head, len(starts))).astype(np.float64)
    kind = np.full(256, len(KINDS), dtype=np.uint8)
    for i, members in enumerate(KINDS.values()):
        kind[list(members)] = i
    begin = starts[head]
    kinds = kind[data]
    last = np.append(head[1:], len(starts)) - 1
    size = np.maximum(ends[last] - begin, 1).astype(np.float64)
    for i in range(len(KINDS)):
        sums = np.concatenate([[0], np.cumsum(kinds == i, dtype=np.int64)])
        x[rows, i] = (sums[ends[last]] - sums[begin]) / size
    low = lower_ascii(data)
    h = word_hashes(low, starts, ends)
    same = np.append(False, (h[1:] == h[:-1]) & (text[1:] == text[:-1]))
    pair = mix(h + np.append(U(0), h[:-1]) * U(3))
    column = len(KINDS)

    def share(flag):
        nonlocal column
        x[rows, column] = np.add.reduceat(flag.astype(np.float64), head) / n
        column += 1

    def fresh(key, group):  # first of equal keys in a group
        k = mix(key ^ mix(group.astype(np.uint64)))
        seen = np.zeros(len(k), dtype=bool)
        seen[np.unique(k, return_index=True)[1]] = True
        return seen

    final = data[ends - 1]
    upper = (data[starts] >= 65) & (data[starts] <= 90)
    share(same)
    share(fresh(h, passage))
    share(fresh(pair, text))
    share(kind[final] == list(KINDS).index("shout"))
    share(upper)
    share(upper & (data[np.minimum(starts + 1, len(data) - 1)] < 97) & (ends - starts > 1))
    share(ends - starts == 1)
    x[rows, column] = np.log1p(size / n)
    x[rows, column + 1] = n / spec.words
    return x, at


class AttentionScorer:
    """Weights of the encoder, the gated attention and the output; gradients are written out by hand."""

    NAMES = ("w", "b", "v", "u", "a", "c", "c0")

    def __init__(self, features: int, spec: BagSpec):
        rng = np.random.default_rng(3)
        d, g = spec.hidden, spec.gate
        self.spec, self.mean, self.std, self.prior = spec, np.zeros(features), np.ones(features), None
        self.p = {"w": rng.normal(0, 1 / np.sqrt(features), (features, d)), "b": np.zeros(d), "v": rng.normal(0, 0.3, (d, g)), "u": rng.normal(0, 0.3, (d, g)), "a": rng.normal(0, 0.3, g), "c": rng.normal(0, 0.3, d), "c0": np.zeros(1)}

    def forward(self, x, at):
        p = self.p
        h = np.tanh((x - self.mean) / self.std @ p["w"] + p["b"])
        t, s = np.tanh(h @ p["v"]), 1 / (1 + np.exp(-(h @ p["u"])))
        e = (t * s) @ p["a"]
        n = np.diff(at)
        e = np.exp(e - np.repeat(np.maximum.reduceat(e, at[:-1]), n))
        weight = e / np.repeat(np.add.reduceat(e, at[:-1]), n)
        z = np.add.reduceat(h * weight[:, None], at[:-1], axis=0)
        y = 1 / (1 + np.exp(-np.clip(z @ p["c"] + p["c0"], -50, 50)))
        return y, (h, t, s, weight, z, n)

    def score(self, x, at):
        if len(at) < 2:
            return np.zeros(0)
        return np.full(len(at) - 1, self.prior) if self.prior is not None else self.forward(x, at)[0]

    def gradients(self, x, at, label):
        p = self.p
        y, (h, t, s, weight, z, n) = self.forward(x, at)
        d = (y - label) / len(label)
        dz = d[:, None] * p["c"]
        each = np.repeat(dz, n, axis=0)
        dweight = (each * h).sum(1)
        de = weight * (dweight - np.repeat(np.add.reduceat(weight * dweight, at[:-1]), n))
        dt, ds = de[:, None] * p["a"] * s * (1 - t * t), de[:, None] * p["a"] * t * s * (1 - s)
        dh = (each * weight[:, None] + dt @ p["v"].T + ds @ p["u"].T) * (1 - h * h)
        return {"w": ((x - self.mean) / self.std).T @ dh, "b": dh.sum(0), "v": h.T @ dt, "u": h.T @ ds, "a": (t * s).T @ de, "c": z.T @ d, "c0": d.sum(keepdims=True)}

    def fit(self, x, at, label):
        if len(set(label.tolist())) < 2:
            self.prior = (label.sum() + 1) / (len(label) + 2)
            return self
        self.mean, self.std = x.mean(0), x.std(0) + 1e-3
        m, v = ({k: np.zeros_like(w) for k, w in self.p.items()} for _ in range(2))
        for r in range(1, self.spec.rounds + 1):
            for k, g in self.gradients(x, at, label).items():
                g = g + self.spec.decay * self.p[k]
                m[k], v[k] = 0.9 * m[k] + 0.1 * g, 0.999 * v[k] + 0.001 * g * g
                self.p[k] = self.p[k] - self.spec.rate * (m[k] / (1 - 0.9**r)) / (np.sqrt(v[k] / (1 - 0.999**r)) + 1e-8)
        return self


def fit_sample(docs: DataFrame, labels: DataFrame, spec: BagSpec) -> AttentionScorer:
    """docs(doc_id, text), labels(doc_id, label): a scorer fitted on a bounded sample of labelled texts."""
    scorer = AttentionScorer(len(KINDS) + 9, spec)
    labels = labels.where(F.col("label").isNotNull())
    n = labels.count()
    share = min(1 << 30, int(1.2 * spec.sample_texts / max(1, n) * (1 << 30)) + 1)
    some = labels.where(F.pmod(F.xxhash64(F.lit(9), "doc_id"), F.lit(1 << 30)) < share).orderBy(F.xxhash64(F.lit(9), "doc_id"), "label").limit(spec.sample_texts)
    # the sample's size is bounded by sample_texts, so it may go to every task
    rows = docs.join(F.broadcast(some), "doc_id").orderBy(F.xxhash64(F.lit(9), "doc_id"), "label", "text").select("label", F.coalesce("text", F.lit("")).alias("text")).toArrow()
    xs, ats, ys, total = [], [np.zeros(1, np.int64)], [], 0
    for batch in rows.to_batches():
        y = batch.column(0).to_numpy(zero_copy_only=False).astype(np.float64)
        for lo, hi, data, offsets in text_blocks(batch, "text"):
            x, at = encode_passages(data, offsets, spec)
            xs.append(x), ats.append(at[1:] + total), ys.append(y[lo:hi])
            total += int(at[-1])
    if not xs:
        scorer.prior = 0.5
        return scorer
    return scorer.fit(np.concatenate(xs), np.concatenate(ats), np.concatenate(ys))


def scored(docs: DataFrame, scorer: AttentionScorer, keep: tuple[str, ...] = ("doc_id",), text: str = "text") -> DataFrame:
    """keep columns, score, predicted, n_passages. No shuffle."""
    bounded_batches(docs.sparkSession)
    held = docs.sparkSession.sparkContext.broadcast(scorer)

    def run(batches):
        s = held.value
        for batch in batches:
            for lo, hi, data, offsets in text_blocks(batch, "_text"):
                x, at = encode_passages(data, offsets, s.spec)
                y = s.score(x, at)
                yield pa.RecordBatch.from_arrays([*(c.slice(lo, hi - lo) for c in batch.columns[:-1]), pa.array(y), pa.array((y >= 0.5).astype(np.int32)), pa.array(np.diff(at))], names=[*batch.schema.names[:-1], "score", "predicted", "n_passages"])

    kinds = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)
    return docs.select(*keep, F.col(text).alias("_text")).mapInArrow(run, f"{kinds}, score double, predicted int, n_passages long")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "text")
    docs = docs.withColumn("held_out", F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(3)) == 1)
    labels = read_table(spark, sf_dir, "labels").select("doc_id", F.col("quality").cast("double").alias("label"))
    labels = labels.where(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(3)) != 1)
    scorer = fit_sample(docs.where(~F.col("held_out")).select("doc_id", "text"), labels, BagSpec())
    return scored(docs, scorer, keep=("doc_id", "held_out"))
