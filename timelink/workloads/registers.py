"""Registers and mixes."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..sources.register import native_conversations, native_events, native_orders, native_parts, vocabulary
from ..sources.workload import classified, mix_fifth_exact, mix_no_exact, true_pairs
from ..spec import ATTRIBUTES
from .base import REG, VOC, reg, with_

_COLS = ["owner", "rid", "entity", "t", "day", "snapshot", *ATTRIBUTES]
_SAME = " AND ".join(f"{a} IS NOT DISTINCT FROM lag({a}) OVER w" for a in ATTRIBUTES)
CLASSES = f"""cls AS (SELECT *, CASE WHEN min(snapshot) OVER (PARTITION BY entity) = max(snapshot) OVER (PARTITION BY entity) THEN 'unique'
  WHEN {_SAME} AND lag(rid) OVER w IS NOT NULL THEN 'exact' ELSE 'updated' END AS kind FROM reg WINDOW w AS (PARTITION BY entity ORDER BY day, rid))"""


def _true_pairs(spark, d):
    r = reg(spark, d)
    parts = [true_pairs(r.withColumn("owner", F.col("snapshot") % n)).select(F.lit(n).alias("owners"), "true_pairs") for n in (2, 3, 5, 7, 10)]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


QUERIES = {
    "vocabulary_words": lambda s, d: vocabulary(s, d),
    "reg_build": lambda s, d: reg(s, d).select(*_COLS),
    "reg_snapshots": lambda s, d: reg(s, d).groupBy("snapshot").agg(F.count("*").alias("n"), F.count_distinct("entity").alias("entities")),
    "reg_owner_split_d3": lambda s, d: reg(s, d, 3).groupBy("owner").agg(F.count("*").alias("n"), F.count_distinct("entity").alias("entities")),
    "reg_classes": lambda s, d: classified(reg(s, d)).groupBy("kind").agg(F.count("*").alias("n")),
    "reg_mix_no_exact": lambda s, d: mix_no_exact(reg(s, d)).select(*_COLS, "kind"),
    "reg_mix_20": lambda s, d: mix_fifth_exact(reg(s, d)).select(*_COLS, "kind"),
    "reg_true_pairs": _true_pairs,
    "native_orders_register": lambda s, d: native_orders(s, d),
    "native_events_register": lambda s, d: native_events(s, d),
    "native_conversations_register": lambda s, d: native_conversations(s, d),
    "native_parts_register": lambda s, d: native_parts(s, d).groupBy("owner", "entity", "flag", "status").agg(F.count("*").alias("n"), F.min("day").alias("first"), F.max("day").alias("last")),
}

SQL = {
    "vocabulary_words": with_(VOC) + "SELECT id, w AS word FROM voc",
    "reg_build": with_(REG()) + f"SELECT {', '.join(_COLS)} FROM reg",
    "reg_snapshots": with_(REG()) + "SELECT snapshot, count(*) AS n, count(DISTINCT entity) AS entities FROM reg GROUP BY snapshot",
    "reg_owner_split_d3": with_(REG(3)) + "SELECT owner, count(*) AS n, count(DISTINCT entity) AS entities FROM reg GROUP BY owner",
    "reg_classes": with_(REG(), CLASSES) + "SELECT kind, count(*) AS n FROM cls GROUP BY kind",
    "reg_mix_no_exact": with_(REG(), CLASSES) + f"SELECT {', '.join(_COLS)}, kind FROM cls WHERE kind <> 'exact'",
    "reg_mix_20": with_(REG(), CLASSES) + f"SELECT {', '.join(_COLS)}, kind FROM cls WHERE kind <> 'exact' OR rid % 5 = 0",
    "reg_true_pairs": with_(REG()) + """SELECT CAST(d AS INTEGER) AS owners, CAST(count(*) AS BIGINT) AS true_pairs FROM reg a JOIN reg b ON a.entity = b.entity
  JOIN (SELECT unnest([2, 3, 5, 7, 10]) AS d) ON a.snapshot % d < b.snapshot % d GROUP BY d""",
    "native_orders_register": """SELECT CAST(o_orderkey % 2 AS INTEGER) AS owner, o_orderkey AS rid, o_custkey AS entity, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS day,
  o_orderpriority AS priority, o_orderstatus AS status, c_name AS name, c_mktsegment AS segment, n_name AS nation
  FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey""",
    "native_events_register": """SELECT CAST(event_id % 2 AS INTEGER) AS owner, event_id AS rid, user_id AS entity, CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INTEGER) AS day,
  event_type, CAST(CAST(json_extract_string(props, '$.k') AS INTEGER) AS VARCHAR) AS k FROM events""",
    "native_conversations_register": "SELECT 0 AS owner, conv_id * 1000 + turn AS rid, conv_id AS entity, CAST(turn AS INTEGER) AS day, role, CAST(length(text) AS VARCHAR) AS size FROM conversations",
    "native_parts_register": """SELECT CAST(l_orderkey % 2 AS INTEGER) AS owner, l_partkey AS entity, l_returnflag AS flag, l_linestatus AS status, count(*) AS n,
  CAST(min(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))) AS INTEGER) AS first, CAST(max(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))) AS INTEGER) AS last
  FROM lineitem GROUP BY 1, 2, 3, 4""",
}
