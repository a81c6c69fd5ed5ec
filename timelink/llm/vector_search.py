"""Exact top-k by inner product with multi-resolution segment statistics.

A vector is summarised by the mean and deviation of 1, 2, 4, ... equal segments. For a query q and a vector x, segment by
segment, q.x is at most length * (mean_q * mean_x + dev_q * dev_x), which is a lower bound of their distance: with
|q - x|^2 = |q|^2 + |x|^2 - 2 q.x. Coarse bounds discard most pairs against the k-th best score so far, finer ones most of
the rest, and only survivors get the exact integer product.

Queries go to the tasks in blocks of bounded size; each block scans the vectors once, and every task sends on k rows a query. Scores
beyond the range of a long are held to it.

Defined results: vectors that are null, empty, or hold a null or non-finite component take no part, nor does a null id;
only vectors of one length are compared; ties go to the smaller id; a repeated row is a candidate each time, a repeated
query id asks once for each distinct vector; fewer candidates than k give fewer rows.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import Workspace, read_table


@dataclass(frozen=True)
class SearchSpec:
    k: int = 5
    scale: int = 256
    levels: tuple[int, ...] = (1, 4, 16)
    query_block: int = 16_384  # queries that one scan carries to its tasks, if they
    query_bytes: int = 96 << 20  # take no more memory than this
    rows: int = 2048  # vectors compared at a time


def grids(vectors: DataFrame, spec: SearchSpec, key: str, vector: str) -> DataFrame:
    """id and floor(scale * component) as doubles, of vectors that take part."""
    v = F.col(vector)
    ok = v.isNotNull() & F.col(key).isNotNull() & (F.size(v) > 0) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < float("inf")))
    return vectors.where(ok).select(F.col(key).cast("long").alias("id"), F.transform(v, lambda x: F.floor(x.cast("double") * spec.scale).cast("double")).alias("v"))


def segment_stats(x: np.ndarray, parts: int) -> np.ndarray:
    """sqrt(length) * (mean, deviation) of each segment: products of these rows are upper bounds of inner products."""
    edges = np.linspace(0, x.shape[1], min(parts, x.shape[1]) + 1).astype(int)
    out = []
    for a, b in zip(edges[:-1], edges[1:], strict=True):
        s = x[:, a:b]
        m = s.mean(axis=1)
        d = np.sqrt(np.maximum((s * s).mean(axis=1) - m * m, 0))
        out += [m * np.sqrt(b - a), d * np.sqrt(b - a)]
    return np.stack(out, axis=1)


def exact_products(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Integer inner products of row pairs: doubles where they can't round, longs where these can't overflow, and Python integers, held
    to the range of a long, for the single pairs that need them."""
    if not len(q):
        return np.zeros(0, dtype=np.int64)
    most = np.abs(q).max(axis=1) * np.abs(x).max(axis=1) * q.shape[1]
    out = np.rint(np.einsum("ij,ij->i", q, x)) if most.max() < 2**53 else np.zeros(len(q))
    out = out.astype(np.int64)
    if most.max() >= 2**53:
        small = np.flatnonzero(most < 2**62)
        whole = lambda v: np.clip(v, -(2.0**62), 2.0**62).astype(np.int64)
        out[small] = np.einsum("ij,ij->i", whole(q[small]), whole(x[small]))
        for i in np.flatnonzero(most >= 2**62):
            full = sum(int(a) * int(b) for a, b in zip(q[i], x[i], strict=True))
            out[i] = min(max(full, -(2**63)), 2**63 - 1)
    return out


class Best:
    """The k best (score, id) of each query so far."""

    def __init__(self, n: int, k: int):
        self.k = k
        self.score = np.full((n, k), np.iinfo(np.int64).min)
        self.id = np.full((n, k), np.iinfo(np.int64).max)
        self.filled = np.zeros(n, dtype=np.int64)

    def floor(self) -> np.ndarray:
        return np.where(self.filled >= self.k, self.score[:, -1].astype(np.float64), -np.inf)

    def add(self, q: np.ndarray, score: np.ndarray, ids: np.ndarray) -> None:
        hit = np.unique(q)
        old = np.repeat(hit, self.k)
        have = (np.arange(self.k)[None, :] < self.filled[hit][:, None]).ravel()
        q = np.concatenate([old[have], q])
        score = np.concatenate([self.score[hit].ravel()[have], score])
        ids = np.concatenate([self.id[hit].ravel()[have], ids])
        order = np.lexsort((ids, ~score, q))  # the complement falls as the score rises, and never overflows
        q, score, ids = q[order], score[order], ids[order]
        first = np.searchsorted(q, q)
        rank = np.arange(len(q)) - first
        keep = rank < self.k
        self.score[q[keep], rank[keep]], self.id[q[keep], rank[keep]] = score[keep], ids[keep]
        self.filled[hit] = np.minimum(self.k, np.searchsorted(q, hit, side="right") - np.searchsorted(q, hit))


def search_block(queries: np.ndarray, query_ids: np.ndarray, best: Best, x: np.ndarray, ids: np.ndarray, spec: SearchSpec, stats: list[np.ndarray], tally: np.ndarray) -> None:
    """Merge a block of vectors into the best of all queries, coarse bounds first. tally counts the pairs that each level is asked
    about, and those that get an exact product."""
    tally[0] += len(queries) * len(x)
    floor = best.floor()
    if not np.isfinite(floor).all():  # no threshold yet: a few vectors set one
        a, b = np.repeat(np.arange(len(queries)), min(len(x), 4 * spec.k)), np.tile(np.arange(min(len(x), 4 * spec.k)), len(queries))
        ok = query_ids[a] != ids[b]
        best.add(a[ok], exact_products(queries[a[ok]], x[b[ok]]), ids[b[ok]])
        tally[-1] += ok.sum()
        floor, x, ids = best.floor(), x[4 * spec.k :], ids[4 * spec.k :]
        if not len(x):
            return
    own = [segment_stats(x, p) for p in spec.levels]
    bound = stats[0] @ own[0].T
    slack = 1e-9 * (np.abs(queries).max() * np.abs(x).max() * x.shape[1] + 1)
    q, c = np.nonzero(bound >= floor[:, None] - slack)
    for level, (s, o) in enumerate(zip(stats[1:], own[1:], strict=True), 1):
        if not len(q):
            break
        tally[level] += len(q)
        if len(q) * 4 > bound.size:  # most pairs survive: one product of matrices is cheaper than pairs
            fine = (s @ o.T)[q, c]
        else:
            fine = np.einsum("ij,ij->i", s[q], o[c])
        keep = fine >= floor[q] - slack
        q, c = q[keep], c[keep]
    keep = query_ids[q] != ids[c]
    q, c = q[keep], c[keep]
    tally[-1] += len(q)
    for k in range(0, len(q), 200_000):
        a, b = q[k : k + 200_000], c[k : k + 200_000]
        score = exact_products(queries[a], x[b])
        ok = score >= best.floor()[a]
        best.add(a[ok], score[ok], ids[b[ok]])


def search(candidates: DataFrame, queries: DataFrame, spec: SearchSpec, work: Workspace) -> tuple[DataFrame, DataFrame]:
    """candidates and queries of (id, v) -> query_id, rank, vec_id, score; and level, pairs: how many pairs each level of bounds was asked
    about (0 .. ), and how many got an exact product (the last). A block of queries is read, sent to the tasks, searched and let go
    before the next one, so the driver holds one block, of at most `query_bytes`."""
    spark = candidates.sparkSession
    queries = work.write(queries.distinct(), "queries")
    size = queries.agg(F.coalesce(F.sum(F.size("v")), F.lit(0)).alias("n")).first().n * 8 * 3  # a vector, its place in frames, its statistics
    blocks = max(1, -(-size // spec.query_bytes), -(-queries.count() // spec.query_block))
    queries = queries.withColumn("block", F.pmod(F.xxhash64("id"), F.lit(blocks)))
    levels = len(spec.levels) + 1
    found = []
    for k in range(blocks):
        f = queries.where(F.col("block") == k).select("id", "v").toPandas()
        by_length = {}
        for n, g in f.groupby(f.v.map(len)) if len(f) else ():
            x = np.array(g.v.tolist(), dtype=np.float64)
            by_length[n] = (g.id.to_numpy(dtype=np.int64), x, [segment_stats(x, p) for p in spec.levels])
        held = spark.sparkContext.broadcast(by_length)

        def run(frames, held=held):
            best, tally = {n: Best(len(q[0]), spec.k) for n, q in held.value.items()}, np.zeros(levels, dtype=np.int64)
            for f in frames:
                size = f.v.map(len)
                for n in size.unique():
                    if n in best:
                        g = f[size == n]
                        ids, x = g.id.to_numpy(dtype=np.int64), np.array(g.v.tolist(), dtype=np.float64)
                        qid, q, stats = held.value[n]
                        for i in range(0, len(x), spec.rows):
                            search_block(q, qid, best[n], x[i : i + spec.rows], ids[i : i + spec.rows], spec, stats, tally)
            for n, b in best.items():
                rows, at = np.nonzero(np.arange(spec.k)[None, :] < b.filled[:, None])
                yield pd.DataFrame({"query_id": held.value[n][0][rows], "ask": rows + (int(n) << 32), "vec_id": b.id[rows, at], "score": b.score[rows, at], "level": -1})
            if tally.any():
                yield pd.DataFrame({"query_id": 0, "ask": 0, "vec_id": 0, "score": tally, "level": np.arange(levels)})

        found.append(work.write(candidates.mapInPandas(run, "query_id long, ask long, vec_id long, score long, level int"), f"hits{k}"))
        held.unpersist()
    out = reduce(lambda a, b: a.union(b), found)
    order = Window.partitionBy("query_id", "ask").orderBy(F.desc("score"), "vec_id")
    best = out.where("level < 0").withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= spec.k).select("query_id", "rank", "vec_id", "score")
    return best, out.where("level >= 0").groupBy("level").agg(F.sum("score").alias("pairs"))


def nearest(candidates: DataFrame, queries: DataFrame, spec: SearchSpec, work: Workspace) -> DataFrame:
    """candidates and queries of (id, v) -> query_id, rank, vec_id, score."""
    return search(candidates, queries, spec, work)[0]


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    spec = SearchSpec()
    vectors = grids(read_table(spark, sf_dir, "embeddings"), spec, "vec_id", "embedding")
    return nearest(vectors, vectors.where(F.col("id") % 50 == 0), spec, Workspace(spark, "search"))


def sql() -> str:
    return """
WITH g AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * CAST(x AS DOUBLE))) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.v, c.v) AS BIGINT) AS score
  FROM g q JOIN g c ON q.vec_id % 50 = 0 AND q.vec_id <> c.vec_id AND len(q.v) = len(c.v)),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 5"""
