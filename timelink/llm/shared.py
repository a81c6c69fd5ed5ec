"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import contextlib
import gc
import os
import re
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The words of every contract here: runs of bytes other than ASCII white space.
WORD_SPLIT = r"[\x20\x09-\x0D]+"


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def shared_root(spark: SparkSession) -> str:
    """The cluster's checkpoint folder; only a local session without one (tests) gets a temporary folder."""
    root = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("timelink.shared.dir", None)
    if not root:
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
        root = "file://" + tempfile.mkdtemp(prefix="timelink-")
        spark.conf.set("timelink.shared.dir", root)
    return root.rstrip("/")


def bounded_batches(spark: SparkSession, most: int = 4 << 20) -> None:
    """Arrow batches of at most so many bytes between Spark and Python, whatever the length of texts: a runtime setting."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = spark.conf.get(name, None)
    if now is None or not now.isdigit() or int(now) > most:
        spark.conf.set(name, str(most))


def release_shuffles(spark: SparkSession) -> None:
    """Let go of the shuffle files of finished jobs: Spark deletes them when the driver has collected the frames they belong to,
    which it would otherwise do late."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def _drop(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def ship_package(spark: SparkSession) -> None:
    """Send this package to the executors once a session, so that their Python workers can import it wherever they start."""
    sc = spark.sparkContext
    if getattr(sc, "_timelink_shipped", False):
        return
    root = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
    path = os.path.join(tempfile.mkdtemp(), "timelink_package.zip")
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for folder, _, names in os.walk(os.path.join(root, "timelink")):
            for n in names:
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.relpath(full, root))
    sc.addPyFile(path)
    sc._timelink_shipped = True


class Workspace:
    """Tables that one run of an operator writes. Written tables cut the lineage, survive lost executors, and unlike a
    cache need no memory. A table goes as soon as ``drop`` says so; those that the lazy result still reads stay."""

    def __init__(self, spark: SparkSession, tag: str):
        self.spark, self.root = spark, f"{shared_root(spark)}/{tag}-{uuid.uuid4().hex}"
        bounded_batches(spark)

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def write(self, df: DataFrame, name: str) -> DataFrame:
        df.write.mode("overwrite").option("compression", "zstd").parquet(self.path(name))
        return self.spark.read.schema(df.schema).parquet(self.path(name))

    def drop(self, *names: str) -> None:
        for name in names:
            with contextlib.suppress(Exception):
                _drop(self.spark, self.path(name))


def with_row_keys(docs: DataFrame, tag: str) -> DataFrame:
    """docs with __row, a long of each row's own that grows with doc_id: doc_id itself, or, where one repeats or is null, the row's
    number in the order of doc_id and text. Only then rows are written once more."""
    return keyed_rows(docs, tag)[0]


def keyed_rows(docs: DataFrame, tag: str) -> tuple[DataFrame, bool]:
    """with_row_keys, and whether doc_id itself is the key."""
    ids = docs.select(F.col("doc_id").cast("long").alias("i"))
    if ids.groupBy("i").count().where("i is null or count > 1").isEmpty():
        return docs.withColumn("__row", F.col("doc_id").cast("long")), True
    work = Workspace(docs.sparkSession, tag)
    order = [F.col("doc_id").asc_nulls_last(), F.xxhash64("text").asc()]
    rows = docs.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__n", F.monotonically_increasing_id())
    rows = work.write(rows, "rows")
    part, at = F.shiftright("__n", 33), F.col("__n").bitwiseAND(F.lit((1 << 33) - 1))  # partition and place in it
    before, total = [], 0
    for r in rows.groupBy(part.alias("p")).count().orderBy("p").collect():  # a row a partition
        before.append((r.p, total))
        total += r["count"]
    before = docs.sparkSession.createDataFrame(before, "__p long, __before long")
    rows = rows.withColumn("__p", part.cast("long")).join(F.broadcast(before), "__p").withColumn("__row", F.col("__before") + at)
    return rows.select(*docs.columns, "__row"), False


def words(col):
    """Array of the words of a text; empty for null."""
    return F.array_remove(F.split(F.coalesce(col, F.lit("")), WORD_SPLIT), "")


def let(value, body):
    """body(value) with value computed once for each row, however often the body names it."""
    return F.transform(F.array(value), body)[0]
