"""What parties can learn: visibility checks, k-anonymity levels, and the frequency attack."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import bits
from ..functions.scalar import qgrams
from ..operators.decay import check_support
from ..sources.tables import handed_over
from ..spec import LinkSpec

#: Artifacts that each receiver may see in each model; the matcher never gets values, keys or the order of bits.
ALLOWED = {
    "matcher": {"matcher": {"encrypted counts", "filters", "stamps", "veils"}, "owner": {"sealed comparison", "encrypted sums", "average lengths", "matched ids"}},
    "peer": {"owner": {"sealed comparison", "average lengths", "block keys", "encrypted veiled filters", "horizon of pair", "Hamming weights", "matched ids and similarities"}},
}


def violations(transcript: DataFrame, model: str) -> DataFrame:
    """Messages that the model doesn't allow: what a message is was told from the frame itself."""
    spark = transcript.sparkSession
    rows = [(r, a) for r, names in ALLOWED[model].items() for a in names]
    return transcript.join(F.broadcast(spark.createDataFrame(rows, "receiver string, artifact string")), ["receiver", "artifact"], "left_anti")


def assert_visibility(transcript: DataFrame, model: str) -> None:
    if bad := violations(transcript, model).collect():
        raise AssertionError(f"not allowed: {[(r.receiver, r.artifact) for r in bad]}")


def traffic(transcript: DataFrame) -> DataFrame:
    return transcript.groupBy("step", "sender", "receiver").agg(F.count("*").alias("messages"), F.sum("rows").alias("rows"), F.sum("bytes").alias("bytes"))


def k_levels(reg: DataFrame, horizons: tuple[int, ...], keys: DataFrame) -> DataFrame:
    """kind, least: fewest entities behind a horizon, fewest records in a block, and records by blocks."""
    h = check_support(reg, horizons, 1).agg(F.min("entities").cast("double").alias("least")).select(F.lit("entities of a horizon").alias("kind"), "least")
    sizes = keys.groupBy("round", "key").agg(F.count("*").alias("n"))
    b = sizes.agg(F.min("n").cast("double").alias("least")).select(F.lit("records of a block").alias("kind"), "least")
    a = sizes.agg(F.round(F.avg("n"), 6).alias("least")).select(F.lit("records by blocks").alias("kind"), "least")
    return h.union(b).union(a)


def most_frequent(counts: DataFrame, key: str, top: int, ties: str = "skip") -> DataFrame:
    """key, n, rank of the most frequent, from a row with n for each key; with skip, frequencies that several keys share are left out,
    since they align nothing."""
    if ties == "skip":
        counts = counts.groupBy("n").agg(F.count("*").alias("same"), F.min(key).alias(key)).where("same = 1").select(key, "n")
    best = counts.orderBy(F.desc("n"), F.col(key).cast("string")).limit(top)  # the top-n is the attack's parameter
    return best.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("n"), F.col(key).cast("string"))))


def joined_value(attrs: tuple[str, ...]):
    return F.concat_ws("\x1f", *attrs)


def code_of(words: list) -> Column:
    """A filter as text."""
    return F.concat_ws(",", *(w.cast("string") for w in words))


def align(enc: DataFrame, public: DataFrame, top: int, attrs: tuple[str, ...], spec: LinkSpec, ties: str = "skip") -> DataFrame:
    """rank, enc (text of the filter), value, n_enc, n_value. enc has f; public has the attributes. Filters are counted as words, which
    are half the bytes of their text."""
    words = bits.names(spec.bits)
    n = enc.groupBy(*(F.col("f")[w].alias(w) for w in words)).agg(F.count("*").alias("n")).select(code_of([F.col(w) for w in words]).alias("enc"), "n")
    e = most_frequent(n, "enc", top, ties).withColumnRenamed("n", "n_enc")
    n = public.groupBy(joined_value(attrs).alias("value")).agg(F.count("*").alias("n"))
    v = most_frequent(n, "value", top, ties).withColumnRenamed("n", "n_value")
    return e.join(v, "rank").select("rank", "enc", "value", "n_enc", "n_value")


def _ones(code):
    """Positions set in a filter given as text."""
    words = F.transform(F.split(code, ","), lambda x: x.cast("long"))
    at = F.flatten(F.transform(words, lambda w, i: F.transform(F.filter(F.sequence(F.lit(0), F.lit(bits.WIDTH - 1)), lambda b: F.call_function("shiftright", w, b).bitwiseAND(F.lit(1).cast("long")) == 1), lambda b: b + i * bits.WIDTH)))
    return at


def value_grams(value, spec: LinkSpec):
    """Grams of all parts of a joined value."""
    return F.array_distinct(F.flatten(F.transform(F.split(value, "\x1f"), lambda v: qgrams(v, spec.q))))


def gram_sets(aligned: DataFrame, spec: LinkSpec) -> DataFrame:
    """pos, gram: grams that a set bit can stand for. A gram is possible at a position if it occurs in aligned values whose filter has
    the bit, and in none whose filter lacks it."""
    rows = aligned.select("rank", _ones(F.col("enc")).alias("ones"), value_grams(F.col("value"), spec).alias("grams"))
    n = rows.select(F.explode("grams").alias("gram")).groupBy("gram").agg(F.count("*").alias("n"))
    hit = rows.select(F.explode("ones").alias("pos"), "grams").select("pos", F.explode("grams").alias("gram")).groupBy("pos", "gram").agg(F.count("*").alias("c"))
    return hit.join(n, "gram").where("c = n").select("pos", "gram")


def reidentify(aligned: DataFrame, sets: DataFrame, public: DataFrame, attrs: tuple[str, ...], spec: LinkSpec, batch: int = 2000) -> DataFrame:
    """rank, enc, guess: values of the public table all of whose known grams fit the filter, with the most set bits explained. What is
    known of each gram and rank is a matrix bounded by the top-n of the attack; values stream past it, and none is paired with a rank
    that it doesn't fit."""
    fits = aligned.select("rank", F.explode(_ones(F.col("enc"))).alias("pos")).join(sets, "pos").groupBy("rank", "gram").agg(F.count("*").alias("bits")).collect()
    known = pa.array(sorted(r.gram for r in sets.select("gram").distinct().collect()), pa.string())
    ranks = sorted({r.rank for r in fits})
    row, column = {g: i for i, g in enumerate(known.to_pylist())}, {r: i for i, r in enumerate(ranks)}
    explained = np.zeros((len(row), len(ranks)))
    for r in fits:
        explained[row[r.gram], column[r.rank]] = r.bits
    unfit = (explained == 0).astype(np.float64)

    def best(batches):
        for t in batches:
            for at in range(0, t.num_rows, batch):
                part = t.slice(at, batch)
                first = np.sort(np.unique(part.column("value").dictionary_encode().indices.to_numpy(), return_index=True)[1])
                part = part.take(pa.array(first))
                lists = part.column("grams")
                found = pc.index_in(lists.flatten(), value_set=known)
                hit = np.flatnonzero(found.is_valid().to_numpy(zero_copy_only=False))
                has = np.zeros((len(part), len(known)))
                has[np.repeat(np.arange(len(part)), np.diff(lists.offsets.to_numpy()))[hit], found.fill_null(0).to_numpy()[hit]] = 1
                fit = (has @ unfit == 0) & has.any(axis=1)[:, None]
                score = np.where(fit, has @ explained, -1)  # whole numbers far below 2**53
                v, r = np.nonzero(fit & (score == score.max(axis=0, initial=-1)))
                yield pa.record_batch([pa.array(np.array(ranks, dtype=np.int32)[r]), part.column("value").take(pa.array(v)), pa.array(score[v, r].astype(np.int64))], names=["rank", "guess", "score"])

    if not ranks:
        return aligned.select("rank", "enc", F.col("value").alias("guess")).limit(0)
    values = public.select(joined_value(attrs).alias("value")).select("value", value_grams(F.col("value"), spec).alias("grams"))
    rows = values.mapInArrow(best, "rank int, guess string, score long").distinct()
    rows = rows.withColumn("most", F.max("score").over(Window.partitionBy("rank"))).where("score = most")
    return rows.join(F.broadcast(aligned.select("rank", "enc")), "rank").select("rank", "enc", "guess")  # a row a rank


def grade(aligned: DataFrame, guesses: DataFrame, truth: DataFrame) -> DataFrame:
    """rank, outcome: one-to-one, one-to-many, wrong or none. truth(enc, value) are the values behind each filter."""
    g = guesses.groupBy("rank").agg(F.collect_set("guess").alias("guesses"))
    t = truth.distinct().groupBy("enc").agg(F.collect_set("value").alias("values"))
    j = aligned.select("rank", "enc").join(g, "rank", "left").join(t, "enc", "left")
    hit = F.arrays_overlap("guesses", "values")
    outcome = F.when(F.col("guesses").isNull(), "none").when(hit & (F.size("guesses") == 1), "one-to-one").when(hit, "one-to-many").otherwise("wrong")
    return j.select("rank", outcome.alias("outcome"))


def attack_rates(graded: DataFrame) -> DataFrame:
    """outcome, percent; the four sum to 100."""
    total = F.sum("n").over(Window.partitionBy())
    return graded.groupBy("outcome").agg(F.count("*").alias("n")).withColumn("percent", F.round(100 * F.col("n") / total, 6))


def attack_counts(graded: DataFrame, tops: tuple[int, ...] = (10, 20, 50, 100)) -> DataFrame:
    """top, one_to_one, one_to_many among the most frequent values."""
    rows = graded.select("outcome", "rank", F.explode(F.array(*map(F.lit, tops))).alias("top")).where("rank <= top")
    return rows.groupBy("top").agg(F.count_if(F.col("outcome") == "one-to-one").alias("one_to_one"), F.count_if(F.col("outcome") == "one-to-many").alias("one_to_many"))


def weight_attack(hist: DataFrame) -> DataFrame:
    """h_id, overlap: share of records whose weight is as common after veiling as before - what weights still tell."""
    total = hist.groupBy("h_id").agg(F.sum("n").alias("total"))
    p = hist.join(total, "h_id").select("h_id", "weight", (F.col("n") / F.col("total")).alias("p"))
    plain = p.where("h_id = -1").select("weight", F.col("p").alias("p0"))
    return p.where("h_id >= 0").join(plain, "weight", "left").groupBy("h_id").agg(F.round(F.sum(F.least("p", F.coalesce("p0", F.lit(0.0)))), 6).alias("overlap"))


def attack(enc: DataFrame, reg: DataFrame, attrs: tuple[str, ...], top: int, spec: LinkSpec, ties: str = "skip") -> DataFrame:
    """The whole attack with the register itself as the public table: graded guesses. enc has owner, rid and f."""
    aligned = handed_over(align(enc, reg, top, attrs, spec, ties), "aligned")  # a few rows that many steps read
    sets = handed_over(gram_sets(aligned, spec), "gram-sets")
    guesses = reidentify(aligned, sets, reg, attrs, spec)
    seen = enc.select("owner", "rid", code_of([F.col("f")[w] for w in bits.names(spec.bits)]).alias("enc"))
    seen = seen.join(F.broadcast(aligned.select("enc")), "enc", "left_semi")  # a row a rank
    truth = seen.join(reg, ["owner", "rid"]).select("enc", joined_value(attrs).alias("value"))
    return grade(aligned, guesses, truth)
