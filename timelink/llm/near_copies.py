"""Near-duplicate documents by HyperMinHash sketches.

A document's set holds its distinct shingles of five words. One hash per shingle picks a bucket; each bucket keeps its
smallest value as a register of a leading-zero count and mantissa bits. Bands of registers give candidate groups; the share
of equal registers, corrected for accidental equality, estimates the Jaccard similarity; survivors are confirmed on the full
sets. Sketches are made for octaves of set size, and small sets give several values for each shingle, so bands of short texts
are as telling as those of long ones. Copies (equal sets) are collapsed before banding. Groups are not expanded into pairs: a first round compares each
member with the smallest ids of its groups; a second round compares only members that still lie in different components, in
blocks of bounded size, so no link that banding can find between two components is left out. Links are confirmed on full sets by two
independent hashes of 61 bits modulo a prime; words are told apart by their bytes before they are hashed.

Defined results: null, empty and white-space texts have an empty set, link with nothing, and are kept; fewer words than
five are one shingle; equal texts link; a row with a null id links with nothing that has an id and is kept; repeated rows of one doc_id count as one document.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .components import connected_components
from .shared import Workspace, read_table, release_shuffles, with_row_keys
from .textbytes import U, Words, lower_ascii, mix, ragged, text_blocks


@dataclass(frozen=True)
class SketchSpec:
    words: int = 5
    percent: int = 75
    bands: int = 40  # a pair at the threshold meets in none of them once in four million
    rows: int = 4  # registers in a band
    mantissa: int = 10
    fine: int = 480  # more registers of 8 bits for the estimate
    fill: int = 4  # values a bucket
    slack: float = 4.5  # standard deviations below the threshold at which an estimate still goes to verification
    heads: int = 3  # smallest heads that a member meets first; the second round covers all that this leaves
    block: int = 1500  # members of a candidate group that one task compares with as many others

    @property
    def buckets(self) -> int:
        return self.bands * self.rows


def shingle_sets(data: np.ndarray, offsets: np.ndarray, words: int, which: int = 0) -> Iterator[np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text; hashes of another `which` are independent of them."""
    w = Words(lower_ascii(data), offsets)
    first, h = w.first, mix(w.hashes(which))[w.code]
    s = np.zeros(max(0, len(h) - words + 1), dtype=np.uint64)
    for k in range(words):
        s = mix(s * U(0xD6E8FEB86659FD93) + h[k : k + len(s)])
    for i in range(len(offsets) - 1):
        a, b = int(first[i]), int(first[i + 1])
        if b - a >= words:
            yield np.unique(s[a : b - words + 1])
        elif b > a:
            x = np.array([b - a], dtype=np.uint64)
            for k in range(a, b):
                x = mix(x * U(0xA0761D6478BD642F) + h[k : k + 1])
            yield x
        else:
            yield np.zeros(0, dtype=np.uint64)


def levels_of(n: int, spec: SketchSpec) -> list[int]:
    """Octave of a set's size, and the next one if a set that reaches the threshold with it can lie there: two sets that may
    link always share the octave of the larger one."""
    own = n.bit_length() - 1
    return [own] if (n * 100 // spec.percent).bit_length() - 1 == own else [own, own + 1]


def registers(values: np.ndarray, level: int, spec: SketchSpec) -> tuple[np.ndarray, np.ndarray]:
    """Coarse and fine registers: of each bucket's smallest value the number of leading zeros and, below it, mantissa bits; 0 is
    empty. Coarse ones (16 bits) make the bands; fine ones (8 bits, the zeros modulo 8) only sharpen the estimate. Sets of small
    octaves give several values for each shingle, so that few buckets stay empty."""
    buckets = spec.buckets + spec.fine
    times = max(1, -(-spec.fill * buckets >> level))
    v = mix((values[:, None] + np.arange(times, dtype=np.uint64)[None, :] * U(0x9E3779B97F4A7C15)).reshape(-1) ^ U(level))
    low = np.full(buckets, -1.0)
    v = np.sort(v)[::-1]  # falling: the last write to a bucket is its smallest
    low[((v & U(0xFFFFF)) % U(buckets)).astype(np.int64)] = (v >> U(20)).astype(np.float64)
    x = np.maximum(low, 1.0)
    top = np.floor(np.log2(x))
    part, zeros, has = x / np.exp2(top) - 1, (44 - top).astype(np.int64), low >= 0
    k = spec.buckets
    coarse = np.where(has[:k], zeros[:k] << spec.mantissa | np.floor(part[:k] * (1 << spec.mantissa)).astype(np.int64), 0)
    fine = np.where(has[k:], np.maximum(1, (zeros[k:] & 7) << 5 | np.floor(part[k:] * 32).astype(np.int64)), 0)
    return coarse.astype(np.uint16), fine.astype(np.uint8)


def sketches(docs: DataFrame, spec: SketchSpec, text: str = "text", key: str = "doc_id") -> DataFrame:
    """key, n_shingles, f1 and f2 (sum of the set's hashes and xor of its other hashes), and an array of (level, regs, fine), registers
    as binary."""
    kind = pa.list_(pa.struct([("level", pa.int32()), ("regs", pa.binary()), ("fine", pa.binary())]))

    def row(s, level):
        coarse, fine = registers(s, level, spec)
        return {"level": level, "regs": coarse.tobytes(), "fine": fine.tobytes()}

    def run(batches):
        for batch in batches:
            for lo, hi, data, offsets in text_blocks(batch, "_text"):
                n = hi - lo
                size, f1, f2 = np.zeros(n, np.int64), np.zeros(n, np.uint64), np.zeros(n, np.uint64)
                regs: list = []
                for i, (s, t) in enumerate(zip(shingle_sets(data, offsets, spec.words), shingle_sets(data, offsets, spec.words, 1), strict=True)):
                    if len(s):
                        size[i], f1[i], f2[i] = len(s), np.add.reduce(s), np.bitwise_xor.reduce(t)
                    regs.append([row(s, k) for k in levels_of(len(s), spec)] if len(s) else [])
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, n), pa.array(size), pa.array(f1.view(np.int64)), pa.array(f2.view(np.int64)), pa.array(regs, kind)], names=["id", "n_shingles", "f1", "f2", "regs"])

    return docs.select(F.col(key).cast("long").alias("_id"), F.col(text).cast("string").alias("_text")).mapInArrow(run, "id long, n_shingles long, f1 long, f2 long, regs array<struct<level:int,regs:binary,fine:binary>>")


def full_sets(docs: DataFrame, spec: SketchSpec, text: str = "text", key: str = "doc_id") -> DataFrame:
    """id, s and t: the whole set by either of two independent hashes."""

    def lists(sets):
        at = np.concatenate([[0], np.cumsum([len(x) for x in sets])]).astype(np.int32)
        return pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(sets).view(np.int64) if sets else np.zeros(0, np.int64)))

    def run(batches):
        for batch in batches:
            for lo, hi, data, offsets in text_blocks(batch, "_text"):
                both = [lists(list(shingle_sets(data, offsets, spec.words, k))) for k in (0, 1)]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), *both], names=["id", "s", "t"])

    return docs.select(F.col(key).cast("long").alias("_id"), F.col(text).cast("string").alias("_text")).mapInArrow(run, "id long, s array<long>, t array<long>")


def accidental(na: np.ndarray, nb: np.ndarray, mantissa: int, spec: SketchSpec) -> np.ndarray:
    """Chance that the registers of two unrelated sets of these sizes are equal in a bucket that both fill."""
    octave = np.exp2(-np.arange(0, 40, dtype=np.float64))

    def share(n):
        per = np.maximum(n / (spec.buckets + spec.fine), spec.fill)
        p = np.diff(np.exp(-np.outer(per, octave)), axis=1)  # smallest value between 2**-k-1 and 2**-k
        return p / np.maximum(p.sum(axis=1, keepdims=True), 1e-12)

    return (share(na) * share(nb)).sum(axis=1) / (1 << mantissa)


def plausible(parts: list[tuple[np.ndarray, np.ndarray, int]], na: np.ndarray, nb: np.ndarray, spec: SketchSpec) -> np.ndarray:
    """Pairs that may reach the threshold: by set sizes exactly, and by the collision-corrected estimate with `slack` standard
    deviations. parts: register rows of both sides and their mantissa bits."""
    num, den, filled = 0.0, 0.0, 0
    for a, b, mantissa in parts:
        g = accidental(na, nb, mantissa, spec)
        f = ((a | b) > 0).sum(axis=1)
        num = num + ((a == b) & (a > 0)).sum(axis=1) - g * f
        den, filled = den + (1 - g) * f, filled + f
    t = spec.percent / 100
    j = num / np.maximum(den, 1e-9)
    sizes = 100 * np.minimum(na, nb) >= spec.percent * np.maximum(na, nb)
    return sizes & (j >= t - spec.slack * np.sqrt(t * (1 - t) / np.maximum(filled, 1)))


def _rows(regs: pd.Series, kind=np.uint16) -> np.ndarray:
    return np.frombuffer(b"".join(regs), dtype=kind).reshape(len(regs), -1)


def cross_pairs(frames: Iterator[pd.DataFrame], spec: SketchSpec, most: int = 40_000) -> Iterator[pd.DataFrame]:
    """Plausible pairs of different components inside each cell, from rows sorted by (key, p, q, ask): asking rows against the
    cell's other rows. Pairs are index pairs of a few thousand rows at a time, never rows of a table."""

    def solve(f: pd.DataFrame) -> pd.DataFrame:
        group = f[["key", "p", "q"]].to_numpy()
        head = np.flatnonzero(np.append(True, (group[1:] != group[:-1]).any(axis=1)))
        which = np.repeat(np.arange(len(head)), np.diff(np.append(head, len(f))))
        ask = f.ask.to_numpy()
        targets = np.bincount(which, weights=~ask, minlength=len(head)).astype(np.int64)
        rows = np.flatnonzero(ask)
        band, regs, fine, n, c, ids = f.band.to_numpy(), _rows(f.regs), _rows(f.fine, np.uint8), f.n_shingles.to_numpy(), f.c.to_numpy(), f.id.to_numpy()
        count = targets[which[rows]]
        edge = np.concatenate([[0], np.cumsum(count)])
        found, k = [], 0
        while k < len(rows):
            j = max(k + 1, int(np.searchsorted(edge, edge[k] + most, side="right")) - 1)
            x = np.repeat(rows[k:j], count[k:j])
            y = ragged(head[which[rows[k:j]]], count[k:j])
            ok = c[x] != c[y]
            x, y = x[ok], y[ok]
            if len(x):  # a pair counts in the first band in which it agrees: at least one of the two asks there, too
                same = ((regs[x] == regs[y]) & (regs[x] > 0)).reshape(len(x), spec.bands, spec.rows)
                ok = same.all(axis=2).argmax(axis=1) == band[x]
                x, y = x[ok], y[ok]
            if len(x):
                ok = plausible([(regs[x], regs[y], spec.mantissa), (fine[x], fine[y], 5)], n[x], n[y], spec)
                found.append(np.stack([np.minimum(ids[x[ok]], ids[y[ok]]), np.maximum(ids[x[ok]], ids[y[ok]])], axis=1))
            k = j
        out = np.unique(np.concatenate(found), axis=0) if found else np.zeros((0, 2), np.int64)
        return pd.DataFrame({"a": out[:, 0], "b": out[:, 1]})

    held = None
    for f in frames:
        f = f if held is None else pd.concat([held, f], ignore_index=True)
        if not len(f):
            continue
        last = (f.key == f.key.iloc[-1]) & (f.p == f.p.iloc[-1]) & (f.q == f.q.iloc[-1])
        cut = int(np.argmax(last.to_numpy()))  # the last cell may go on in the next frame
        held = f.iloc[cut:].reset_index(drop=True)
        if cut:
            yield solve(f.iloc[:cut].reset_index(drop=True))
    if held is not None and len(held):
        yield solve(held)


def verified(pairs: DataFrame, docs: DataFrame, spec: SketchSpec, work: Workspace, tag: str) -> DataFrame:
    """The pairs (a, b) whose full sets reach the threshold. Only texts of ids in pairs are read again; hot ids are left to
    the adaptive split of skewed joins."""
    ids = pairs.select(F.col("a").alias("doc_id")).union(pairs.select("b")).distinct()
    sets = work.write(full_sets(docs.join(ids.hint("merge"), "doc_id", "left_semi").dropDuplicates(["doc_id"]), spec), f"{tag}-sets")
    sa = sets.select(F.col("id").alias("a"), F.col("s").alias("xs"), F.col("t").alias("xt"))
    sb = sets.select(F.col("id").alias("b"), F.col("s").alias("ys"), F.col("t").alias("yt"))
    both = pairs.join(sa.hint("merge"), "a").join(sb.hint("merge"), "b")
    for k in ("s", "t"):  # the second hash only sees pairs that pass by the first
        i = F.size(F.array_intersect(f"x{k}", f"y{k}"))
        both = both.where(i * (100 + spec.percent) >= spec.percent * (F.size(f"x{k}") + F.size(f"y{k}")))  # of the union
    out = work.write(both.select("a", "b"), f"{tag}-links")
    work.drop(f"{tag}-sets")
    release_shuffles(pairs.sparkSession)
    return out


def near_copies(docs: DataFrame, spec: SketchSpec = SketchSpec(), work: Workspace | None = None) -> DataFrame:
    """docs(doc_id, text) -> doc_id, n_shingles, class_id (smallest id with the same set), n_copies, component_id, kept."""
    spark = docs.sparkSession
    work = work or Workspace(spark, "nearcopies")
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    sk = work.write(sketches(docs, spec), "sketches")
    print_of = ["n_shingles", "f1", "f2"]
    classes = sk.where("n_shingles > 0").groupBy(*print_of).agg(F.min("id").alias("class_id"), F.count("*").alias("n_copies"))
    classes = work.write(classes, "classes")
    reps = sk.join(classes.select(F.col("class_id").alias("id"), F.col("n_shingles").alias("_n")), "id").where("n_shingles = _n").dropDuplicates(["id"])
    reps = work.write(reps.select("id", "n_shingles", F.explode("regs").alias("e")).select("id", "n_shingles", "e.level", "e.regs", "e.fine"), "reps")

    width = spec.rows * 2
    band = F.transform(F.sequence(F.lit(0), F.lit(spec.bands - 1)), lambda k: F.struct(k.alias("k"), F.substring("regs", k * width + 1, F.lit(width)).alias("r")))
    keys = reps.select("id", "level", F.explode(band).alias("e")).where(F.col("e.r") != F.lit(bytes(width))).select("id", "level", F.col("e.k").alias("band"), F.xxhash64("level", "e.k", "e.r").alias("key"))
    shared = work.write(keys.groupBy("key").agg(F.min("id").alias("head"), F.count("*").alias("n")).where("n > 1"), "groups")
    members = work.write(keys.join(shared, "key"), "members")

    def side(name):
        return reps.select(F.col("id").alias(name), "level", F.col("n_shingles").alias(f"n{name}"), F.col("regs").alias(f"r{name}"), F.col("fine").alias(f"f{name}"))

    def compare(frames):
        for f in frames:
            if len(f):
                f = f[plausible([(_rows(f.ra), _rows(f.rb), spec.mantissa), (_rows(f.fa, np.uint8), _rows(f.fb, np.uint8), 5)], f.na.to_numpy(), f.nb.to_numpy(), spec)]
            yield f[["a", "b"]]

    def likely(pairs):
        """Distinct pairs (a, b, level) that the registers of their level let pass."""
        both = pairs.distinct().join(side("b").hint("merge"), ["b", "level"]).join(side("a").hint("merge"), ["a", "level"])
        return both.select("a", "b", "na", "nb", "ra", "rb", "fa", "fb").mapInPandas(compare, "a long, b long").distinct()

    # first round: each member with the few smallest heads of its groups
    heads = members.where("id <> head").groupBy("id", "level").agg(F.slice(F.sort_array(F.collect_set("head")), 1, spec.heads).alias("heads"))
    star = likely(heads.select(F.explode("heads").alias("a"), F.col("id").alias("b"), "level"))
    links = verified(work.write(star, "star"), docs, spec, work, "star")
    comp = work.write(connected_components(links, work, "cc1"), "comp1")

    # second round: members of a group outside its head's component, against the whole group in cells of bounded size
    own = members.join(comp.withColumnRenamed("component", "c"), "id", "left").withColumn("c", F.coalesce("c", "id"))
    own = own.join(comp.select(F.col("id").alias("head"), F.col("component").alias("hc")), "head", "left").withColumn("hc", F.coalesce("hc", "head"))
    own = work.write(own.select("key", "band", "level", "id", "c", (F.col("c") != F.col("hc")).alias("minor")), "own")
    mixed = own.groupBy("key").agg(F.sum(F.col("minor").cast("long")).alias("m"), F.count("*").alias("n")).where("m > 0")
    own = work.write(own.join(mixed.hint("merge"), "key"), "mixed")
    asks, parts = F.ceil(F.col("m") / spec.block).cast("int"), F.ceil(F.col("n") / spec.block).cast("int")
    at = lambda n: F.pmod(F.xxhash64("id"), n).cast("int")
    cell = lambda p, q, ask: F.struct(p.cast("int").alias("p"), q.cast("int").alias("q"), F.lit(ask).alias("ask"))
    every = lambda n: F.sequence(F.lit(0), n - 1)
    target = F.transform(every(asks), lambda p: cell(p, at(parts), False))
    cells = F.when(F.col("minor"), F.concat(target, F.transform(every(parts), lambda q: cell(at(asks), q, True)))).otherwise(target)
    placed = own.join(reps.hint("merge"), ["id", "level"]).select("key", "band", "id", "c", "n_shingles", "regs", "fine", F.explode(cells).alias("e")).select("key", "e.p", "e.q", "e.ask", "band", "id", "c", "n_shingles", "regs", "fine")
    placed = placed.repartition("key", "p", "q").sortWithinPartitions("key", "p", "q", "ask")
    pairs = placed.mapInPandas(lambda frames: cross_pairs(frames, spec), "a long, b long").distinct()
    more = verified(work.write(pairs, "cross"), docs, spec, work, "cross")
    comp = work.write(connected_components(links.union(more), work, "cc2"), "comp2")
    work.drop("reps", "groups", "members", "star", "star-links", "comp1", "own", "mixed", "cross", "cross-links")

    classes = classes.join(comp.select(F.col("id").alias("class_id"), "component"), "class_id", "left").withColumn("component", F.coalesce("component", "class_id"))
    out = sk.select("id", *print_of).join(classes, print_of, "left")
    out = out.select(F.col("id").alias("doc_id"), "n_shingles", F.coalesce("class_id", "id").alias("class_id"), F.coalesce("n_copies", F.lit(1)).alias("n_copies"), F.coalesce("component", "id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_copies(read_table(spark, sf_dir, "documents")).select("doc_id", "n_shingles", "component_id", "kept")


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies, whether its doc_id repeats or is null."""
    rows = with_row_keys(docs, "nearcopies-rows")
    keep = near_copies(rows.select(F.col("__row").alias("doc_id"), "text")).where("kept").select(F.col("doc_id").alias("__row"))
    return rows.join(keep, "__row", "left_semi").select(*docs.columns)


def sql(source: str = "documents", spec: SketchSpec = SketchSpec()) -> str:
    k = spec.words
    shingle = " || ' ' || ".join(f"w[i + {j}]" for j in range(k))
    return rf"""
WITH RECURSIVE src AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM {source}),
sh AS MATERIALIZED (SELECT DISTINCT doc_id, g FROM (
  SELECT doc_id, hash({shingle}) AS g FROM (SELECT doc_id, w, unnest(range(1, len(w) - {k - 2})) AS i FROM src WHERE len(w) >= {k})
  UNION ALL SELECT doc_id, hash(array_to_string(w, ' ')) FROM src WHERE len(w) BETWEEN 1 AND {k - 1})),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
link AS MATERIALIZED (SELECT a.doc_id AS x, b.doc_id AS y FROM sh a JOIN sh b ON a.g = b.g AND a.doc_id <> b.doc_id
  JOIN n na ON na.doc_id = a.doc_id JOIN n nb ON nb.doc_id = b.doc_id
  GROUP BY a.doc_id, b.doc_id, na.n, nb.n HAVING 100 * count(*) >= {spec.percent} * (na.n + nb.n - count(*))),
reach AS (SELECT doc_id AS id, doc_id AS c FROM src UNION SELECT l.y, r.c FROM reach r JOIN link l ON l.x = r.id AND r.c < l.y),
comp AS (SELECT id, min(c) AS c FROM reach GROUP BY id)
SELECT src.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, comp.c AS component_id, src.doc_id = comp.c AS kept
FROM src LEFT JOIN n ON n.doc_id = src.doc_id JOIN comp ON comp.id = src.doc_id"""
