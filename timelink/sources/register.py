"""A register of persons with changing values, derived from orders, customers' nations and the words of documents.

Every attribute has versions of a fixed length in days, shifted by entity, and a version's value comes from integer arithmetic, so
the register is the same in any engine."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.scalar import snapshot
from .tables import table

EPOCH = "1995-01-01"
WORDS = 1000


@dataclass(frozen=True)
class Version:
    shift: int
    days: int
    factor: int
    offset: int

    def seed(self, k: str, day: str) -> str:
        """SQL of the number from which a version's value is made; the same text in Spark and DuckDB but for the division sign."""
        v = f"(({day} + ({k} * {self.shift}) % {self.days}) DIV {self.days})"
        return f"(({k} * {self.factor} + {v} * 1299709 + {self.offset}) % 1000003)"


#: Shift and length in days, factor and offset of each attribute.
VERSIONS = {
    "first_name": Version(101, 16000, 7919, 11),
    "last_name": Version(211, 8000, 15485, 23),
    "street": Version(307, 1500, 27644, 37),
    "city": Version(401, 3000, 49979, 41),
    "zipcode": Version(503, 2200, 86028, 53),
}


def vocabulary(spark: SparkSession, folder: str, most: int = WORDS) -> DataFrame:
    """The most frequent words of 4 to 10 letters in English documents, numbered from 0: a bounded table."""
    words = table(spark, folder, "documents").where("lang = 'en'").select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("word"))
    counts = words.where(F.length("word").between(4, 10)).groupBy("word").agg(F.count("*").alias("n"))
    top = counts.orderBy(F.desc("n"), "word").limit(most).agg(F.array_sort(F.collect_list(F.struct((-F.col("n")).alias("n"), "word"))).alias("top"))
    return top.select(F.posexplode("top").alias("id", "e")).select(F.col("id").cast("long").alias("id"), "e.word")


def register(spark: SparkSession, folder: str, owners: int = 2, typos: bool = False, copies: int = 1) -> DataFrame:
    """owner, rid, entity, t, day, snapshot and the attributes. copies repeats the records with other entities, for load tests."""
    orders = table(spark, folder, "orders")
    base = orders.select(F.col("o_orderkey").alias("rid"), F.col("o_custkey").alias("entity"), F.to_date("o_orderdate").alias("t"))
    base = base.withColumn("day", F.datediff("t", F.lit(EPOCH).cast("date")))
    if copies > 1:
        base = base.withColumn("_c", F.explode(F.sequence(F.lit(0), F.lit(copies - 1)))).select((F.col("rid") * copies + F.col("_c")).alias("rid"), (F.col("entity") * copies + F.col("_c")).alias("entity"), "t", "day")
    seeds = base.select("*", *(F.expr(v.seed("entity", "day")).alias(f"h_{a}") for a, v in VERSIONS.items()))
    voc = vocabulary(spark, folder)
    nation = table(spark, folder, "nation").select(F.col("n_nationkey").cast("long").alias("n"), F.lower("n_name").alias("nation"))
    out = seeds
    for attr, mod in (("first_name", 200), ("last_name", 1000), ("street", 500), ("city", 60)):
        side = voc.select(F.col("id").alias(f"i_{attr}"), F.col("word").alias(f"w_{attr}"))
        out = out.join(F.broadcast(side), F.col(f"h_{attr}") % mod == F.col(f"i_{attr}"))  # at most 1,000 words
    out = out.join(F.broadcast(nation), F.col("h_city") % 25 == F.col("n"))  # 25 nations
    out = out.select(
        (F.expr("day div 61") % owners).cast("int").alias("owner"), "rid", "entity", "t", "day", snapshot("day").cast("int").alias("snapshot"),
        F.col("w_first_name").alias("first_name"), F.col("w_last_name").alias("last_name"),
        F.concat((F.col("h_street") % 199 + 1).cast("string"), F.lit(" "), F.col("w_street"), F.lit(" street")).alias("street"),
        F.concat("w_city", F.lit(" "), "nation").alias("city"),
        F.lpad(((F.col("h_zipcode") % 900) * 100 + 10000 + F.col("h_zipcode") % 97).cast("string"), 5, "0").alias("zipcode"),
    )
    return with_typos(out) if typos else out


def with_typos(reg: DataFrame, attrs: tuple[str, ...] = ("first_name", "last_name", "street", "city"), every: int = 20) -> DataFrame:
    """Drops one character of each attribute in every so manyth record."""
    def drop(a):
        at = F.pmod(F.col("rid"), F.length(a)).cast("int")
        return F.when(F.col("rid") % every == 0, F.concat(F.substring(F.col(a), F.lit(1), at), F.substring(F.col(a), at + 2, F.length(a)))).otherwise(F.col(a))

    return reg.withColumns({a: drop(a) for a in attrs})


def native_orders(spark: SparkSession, folder: str, owners: int = 2) -> DataFrame:
    """Orders of a customer with priority and status, which change nearly always, and the customer's own values, which never do."""
    o, c, n = (table(spark, folder, x) for x in ("orders", "customer", "nation"))
    day = F.datediff(F.to_date("o_orderdate"), F.lit(EPOCH).cast("date"))
    j = o.join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), c.c_nationkey == n.n_nationkey)  # 25 nations
    return j.select((F.col("o_orderkey") % owners).cast("int").alias("owner"), F.col("o_orderkey").alias("rid"), F.col("o_custkey").alias("entity"), day.alias("day"), F.col("o_orderpriority").alias("priority"), F.col("o_orderstatus").alias("status"), F.col("c_name").alias("name"), F.col("c_mktsegment").alias("segment"), F.col("n_name").alias("nation"))


def native_events(spark: SparkSession, folder: str, owners: int = 2) -> DataFrame:
    """Events of a user with type and the property k."""
    k = F.from_json("props", "map<string,int>")["k"].cast("string")
    return table(spark, folder, "events").select((F.col("event_id") % owners).cast("int").alias("owner"), F.col("event_id").alias("rid"), F.col("user_id").alias("entity"), F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("day"), "event_type", k.alias("k"))


def native_conversations(spark: SparkSession, folder: str) -> DataFrame:
    """Turns of a conversation: ordinal time."""
    return table(spark, folder, "conversations").select(F.lit(0).alias("owner"), (F.col("conv_id") * 1000 + F.col("turn")).alias("rid"), F.col("conv_id").alias("entity"), F.col("turn").cast("int").alias("day"), "role", F.length("text").cast("string").alias("size"))


def native_parts(spark: SparkSession, folder: str, owners: int = 2) -> DataFrame:
    """Line items of a part: return flag and line status over shipping days."""
    day = F.datediff(F.to_date("l_shipdate"), F.lit(EPOCH).cast("date"))
    rid = F.xxhash64("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
    return table(spark, folder, "lineitem").select((F.col("l_orderkey") % owners).cast("int").alias("owner"), rid.alias("rid"), F.col("l_partkey").alias("entity"), day.alias("day"), F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"))
