"""Readers and writers."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder.rstrip('/')}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str, schema: T.StructType | str | None = None, **options: str) -> DataFrame:
    """CSV, JSON, ORC, text or Parquet; text formats want a schema instead of a pass to guess it."""
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} wants a schema")
    r = spark.read.format(fmt).options(**options)
    return (r.schema(schema) if schema is not None else r).load(path)


def read_jdbc(spark: SparkSession, url: str, name: str, column: str, low: int, high: int, parts: int, **options: str):
    """A reader that splits the range of a column over parallel connections (its driver has to be on the class path)."""
    return spark.read.format("jdbc").options(url=url, dbtable=name, partitionColumn=column, lowerBound=str(low), upperBound=str(high), numPartitions=str(parts), **options)


def stream(spark: SparkSession, path: str, schema: T.StructType | str, fmt: str = "parquet", per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).format(fmt).load(path)


def rate(spark: SparkSession, per_second: int) -> DataFrame:
    return spark.readStream.format("rate").option("rowsPerSecond", per_second).load()


def write(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite", by: list[str] | None = None, **options: str) -> None:
    w = df.write.mode(mode).options(**options)
    (w.partitionBy(*by) if by else w).format(fmt).save(path)


def handed_over(df: DataFrame, name: str) -> DataFrame:
    """The frame as a Parquet table in the shared folder: what one party sends to another, computed once."""
    spark = df.sparkSession
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("timelink.handover.dir", None)
    if not root:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
        root = "file://" + tempfile.mkdtemp(prefix="timelink-")
        spark.conf.set("timelink.handover.dir", root)
    path = f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, by: list[str], mode: str = "overwrite") -> None:
    """A table of encodings in buckets of their block key: later joins on the key move nothing."""
    df.write.mode(mode).bucketBy(buckets, *by).sortBy(*by).saveAsTable(name)


def quarantine(df: DataFrame, *keys: str) -> tuple[DataFrame, DataFrame]:
    """Rows with all keys and stamps, and rows that lack one."""
    ok = F.lit(True)
    for k in keys:
        ok = ok & F.col(k).isNotNull()
    return df.where(ok), df.where(~ok)
