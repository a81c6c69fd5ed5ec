"""Streams of records: incremental changes, windows, and linkage against stored encodings."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import block, compare
from ..spec import LinkSpec


def as_register(events: DataFrame) -> DataFrame:
    """Events as records: entity, time and two attributes, long form."""
    k = F.from_json("props", "map<string,int>")["k"].cast("string")
    e = events.select(F.col("user_id").alias("entity"), "event_id", "ts", F.explode(F.array(F.struct(F.lit("event_type").alias("attr"), F.col("event_type").alias("value")), F.struct(F.lit("k").alias("attr"), k.alias("value")))).alias("e"))
    return e.select("entity", "event_id", "ts", "e.attr", "e.value")


TRANSITION = "entity long, attr string, seconds long, changed boolean"


def transitions(records: DataFrame) -> DataFrame:
    """Transitions as records arrive in order of time within (entity, attr): the state holds the last value and its time only. Works on
    streams; a micro-batch is sorted by time before it updates the state."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(frames), ignore_index=True).sort_values(["ts", "event_id"])
        last = state.get if state.exists else None
        out = []
        for ts, value in zip(rows.ts, rows.value, strict=True):
            now = int(ts.timestamp())
            if last is not None:
                out.append((key[0], key[1], now - last[0], value != last[1]))
            last = (now, value)
        state.update(last)
        yield pd.DataFrame(out, columns=["entity", "attr", "seconds", "changed"])

    return records.groupBy("entity", "attr").applyInPandasWithState(step, TRANSITION, "seconds long, value string", "append", GroupStateTimeout.NoTimeout)


def tumbling(events: DataFrame, size: str = "1 day", late: str = "1 hour") -> DataFrame:
    w = F.window("ts", size)
    return events.withWatermark("ts", late).groupBy(w, "event_type").agg(F.count("*").alias("n"), F.min("value").alias("low")).select(F.col("window.start").alias("start"), "event_type", "n", "low")


def sliding(events: DataFrame, size: str = "2 days", step: str = "1 day", late: str = "1 hour") -> DataFrame:
    w = F.window("ts", size, step)
    return events.withWatermark("ts", late).groupBy(w, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "1 hour") -> DataFrame:
    w = F.session_window("ts", gap)
    return events.withWatermark("ts", late).groupBy(w, "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("start"), "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def stored_matches(new: DataFrame, stored: DataFrame, veils: DataFrame, spec: LinkSpec) -> DataFrame:
    """Matches of new encodings (a stream or a batch of owner, rid, day, f) with stored ones of other owners."""
    side = lambda df, s: block.hamming(df, spec).select(F.col("owner").alias(f"owner_{s}"), F.col("rid").alias(f"rid_{s}"), "round", "key")
    held = stored.select(F.col("owner").alias("owner_b"), F.col("rid").alias("rid_b"), F.col("day").alias("day_b"), F.col("f").alias("fb"))
    arriving = block.hamming(new, spec, keep=("owner", "rid", "day", "f")).select(F.col("owner").alias("owner_a"), F.col("rid").alias("rid_a"), F.col("day").alias("day_a"), F.col("f").alias("fa"), "round", "key")
    j = arriving.join(side(stored, "b"), ["round", "key"]).where(F.col("owner_a") != F.col("owner_b"))
    j = j.join(held, ["owner_b", "rid_b"]).where(block.first_round(F.col("fa"), F.col("fb"), spec) == F.col("round"))
    j = compare.with_horizon(j, spec).join(F.broadcast(veils), "h_id")  # a row a horizon
    return compare.classify(compare.scores(j, spec, "dice", F.col("m"), F.col("m")), spec.threshold)


def interval_pairs(a: DataFrame, b: DataFrame, within: str = "1 hour", late: str = "1 hour") -> DataFrame:
    """Pairs of two streams' records of one user at most so far apart in time."""
    x = a.withWatermark("ts", late).select(F.col("user_id").alias("ua"), F.col("event_id").alias("event_a"), F.col("ts").alias("ta"))
    y = b.withWatermark("ts", late).select(F.col("user_id").alias("ub"), F.col("event_id").alias("event_b"), F.col("ts").alias("tb"))
    return x.join(y, F.expr(f"ua = ub and tb >= ta and tb <= ta + interval {within}")).select(F.col("ua").alias("user_id"), "event_a", "event_b")


def drain(df: DataFrame, path: str, mode: str = "append", name: str = "out") -> DataFrame:
    """Run a stream over what is there, into Parquet, and read the result. Aggregates in append mode leave out windows that the
    watermark hasn't closed."""
    spark: SparkSession = df.sparkSession
    q = df.writeStream.outputMode(mode).format("parquet").option("path", f"{path}/{name}").option("checkpointLocation", f"{path}/{name}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{path}/{name}")


def drain_whole(df: DataFrame, path: str, name: str = "out") -> DataFrame:
    """The same for results that are whole in every batch: the last one, written by the tasks."""
    spark: SparkSession = df.sparkSession

    def keep(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/{name}")

    q = df.writeStream.outputMode("complete").foreachBatch(keep).option("checkpointLocation", f"{path}/{name}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{path}/{name}")


def drain_latest(df: DataFrame, path: str, keys: list[str], name: str = "out") -> DataFrame:
    """The same for updates: the last version of each key, kept by foreachBatch."""
    spark: SparkSession = df.sparkSession

    def keep(batch: DataFrame, epoch: int) -> None:
        batch.withColumn("_epoch", F.lit(epoch)).write.mode("append").parquet(f"{path}/{name}")

    q = df.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", f"{path}/{name}-state").trigger(availableNow=True).start()
    q.awaitTermination()
    rows = spark.read.parquet(f"{path}/{name}")
    others = [c for c in rows.columns if c not in keys and c != "_epoch"]
    return rows.groupBy(*keys).agg(*(F.max_by(c, "_epoch").alias(c) for c in others))
