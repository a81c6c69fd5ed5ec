"""Relational operators around the methods."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions.scalar import normalise
from ..operators import decay, relops
from ..sources.tables import NAMES, quarantine, table
from ..spec import ATTRIBUTES
from .base import HORIZONS, REG, reg, with_
from .drift import _H, ENTITY, OWN, STEPS
from .registers import CLASSES


def _counts(s, d):
    return decay.change_counts(reg(s, d, 3), ATTRIBUTES, HORIZONS)


_COUNTS = with_(REG(3), *STEPS, OWN, _H, ENTITY)


def _scan(s, d):
    parts = [table(s, d, n).agg(F.count("*").alias("n")).select(F.lit(n).alias("name"), "n") for n in NAMES]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out


def _dims(s, d, strategy=None):
    o, c, n = (table(s, d, x) for x in ("orders", "customer", "nation"))
    c = c.hint(strategy) if strategy else c
    j = o.join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), c.c_nationkey == n.n_nationkey)  # 25 nations
    return j.groupBy("n_name", "c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


_DIMS = "SELECT n_name, c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1, 2"


def _asof(s, d):
    """The last order of a customer before each event of the user with that number."""
    e = table(s, d, "events").select("event_id", F.col("user_id").alias("k"), F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    o = table(s, d, "orders").select(F.col("o_custkey").alias("k"), F.unix_micros(F.col("o_orderdate").cast("timestamp")).alias("at"), F.col("o_orderkey").alias("order"))
    return relops.asof_join(e, o, ["k"], "at", ["order"]).select("event_id", F.col("order_asof").alias("order"))


def _near(s, d):
    a = reg(s, d).select("owner", "rid", "entity", "day")
    j = relops.range_join(a.where("owner = 0"), a.where("owner = 1"), "day", 30, ["entity"])
    return j.select("rid", "rid_b", (F.col("day") - F.col("day_b")).alias("gap"))


def _ranks(s, d):
    n = reg(s, d).groupBy("last_name").agg(F.count("*").alias("n"))
    w = Window.partitionBy(F.length("last_name")).orderBy(F.desc("n"), "last_name")
    v = Window.partitionBy(F.length("last_name")).orderBy(F.desc("n"))
    return n.select("last_name", "n", F.row_number().over(w).alias("rn"), F.rank().over(v).alias("rk"), F.dense_rank().over(v).alias("dr"), F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(v), 6).alias("pr"), F.round(F.cume_dist().over(v), 6).alias("cd"))


def _frames(s, d):
    w = Window.partitionBy("entity").orderBy("day", "rid")
    r = Window.partitionBy("entity").orderBy(F.col("day").cast("long")).rangeBetween(-90, 90)
    return reg(s, d).select("rid", F.count("*").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("so_far"), F.count("*").over(r).alias("near"), F.first("city").over(w).alias("first_city"), F.nth_value("city", 2).over(w).alias("second_city"), F.lead("day").over(w).alias("next_day"))


def _analytic(s, d):
    g = decay.gaps(reg(s, d))
    return g.groupBy("owner").agg(*(F.round(F.percentile("gap", F.lit(p)), 6).alias(f"p{int(p * 100)}") for p in (0.1, 0.5, 0.9)), F.round(F.stddev_samp("gap"), 6).alias("sd"), F.min("gap").alias("low"), F.max("gap").alias("high"))


def _stack(s, d):
    wide = _counts(s, d).groupBy("attr").pivot("h_id", list(range(len(HORIZONS)))).agg(F.sum("n_change"))
    return wide.select("attr", *(F.col(str(i)).alias(f"h{i}") for i in range(len(HORIZONS))))


def _text(s, d):
    r = reg(s, d).select("street", "city").distinct()
    return r.select("street", "city", normalise(F.concat(F.lit("  "), F.upper("street"), F.lit("  "))).alias("clean"), F.regexp_extract("street", r"^(\d+)", 1).alias("number"), F.levenshtein("street", "city").alias("edit"), F.reverse("city").alias("back"), F.translate("city", "aeiou", "12345").alias("coded"), F.split("street", " ")[1].alias("word"), F.ascii("city").alias("code"), F.concat_ws("-", F.split("city", " ")).alias("dashed"))


def _dates(s, d):
    o = table(s, d, "orders").select("o_orderkey", F.to_date("o_orderdate").alias("t"))
    return o.select("o_orderkey", F.year("t").alias("y"), F.quarter("t").alias("q"), F.date_trunc("month", "t").cast("date").alias("month"), F.datediff("t", F.lit("1995-01-01").cast("date")).alias("day"), F.add_months("t", 1).alias("later"), F.expr("datediff(t, date'1995-01-01') div 61").cast("int").alias("snapshot"))


def _json(s, d):
    e = table(s, d, "events")
    return e.select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), F.from_json("props", "map<string,int>")["k"].alias("m"), F.size(F.map_keys(F.from_json("props", "map<string,int>"))).alias("keys"))


def _arrays(s, d):
    r = reg(s, d).select("first_name", "last_name").distinct()
    from ..functions.scalar import qgrams

    g = r.select("first_name", "last_name", qgrams("first_name").alias("a"), qgrams("last_name").alias("b"))
    return g.select("first_name", "last_name", F.size(F.array_intersect("a", "b")).alias("common"), F.size(F.array_union("a", "b")).alias("either"), F.size(F.array_except("a", "b")).alias("only"), F.arrays_overlap("a", "b").alias("meet"), F.aggregate(F.transform("a", lambda x: F.ascii(x)), F.lit(0), lambda x, y: x + y).alias("sum"))


def _roundtrip(s, d):
    """Written and read as each format, counted by format."""
    from ..sources.tables import handed_over, read, write

    e = table(s, d, "events").select("event_id", "user_id", "event_type")
    base = handed_over(e.limit(0), "roundtrip")
    root = base.inputFiles()[0].rsplit("/", 1)[0] if base.inputFiles() else None
    out = None
    for f in ("parquet", "orc", "csv", "json"):
        path = f"{root}-{f}"
        write(e, path, f)
        back = read(s, path, f, schema=e.schema)
        part = back.groupBy("event_type").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids")).select(F.lit(f).alias("fmt"), "event_type", "n", "ids")
        out = part if out is None else out.union(part)
    return out


def _quality(s, d):
    e = table(s, d, "events").withColumn("ts", F.when(F.col("event_id") % 10 == 0, F.lit(None)).otherwise(F.col("ts")))
    good, bad = quarantine(e, "ts", "user_id")
    return good.agg(F.count("*").alias("n")).select(F.lit("good").alias("part"), "n").union(bad.agg(F.count("*").alias("n")).select(F.lit("bad").alias("part"), "n"))


def _end_to_end(s, d):
    from ..catalog import register

    register(s, d)
    return s.sql("""select m.owner_a, m.owner_b, count(*) as matched, count_if(a.entity = b.entity) as is_true
      from matches m join register a on a.owner = m.owner_a and a.rid = m.rid_a join register b on b.owner = m.owner_b and b.rid = m.rid_b group by 1, 2""")


def _udtf(s, d):
    from ..catalog import QGrams

    s.udtf.register("timelink_qgrams", QGrams)
    reg(s, d).select("last_name").distinct().createOrReplaceTempView("timelink_names")
    return s.sql("select last_name, pos, gram from timelink_names, lateral timelink_qgrams(last_name, 2)")


QUERIES = {
    "scan_each_table": _scan,
    "write_read_roundtrip": _roundtrip,
    "quality_split": _quality,
    "project_register": lambda s, d: reg(s, d).select("rid", F.struct("first_name", "last_name").alias("name"), F.create_map(F.lit("city"), F.col("city")).alias("m")).selectExpr("rid", "name.first_name as a", "name.last_name as b", "m['city'] as c"),
    "filter_by_snapshot": lambda s, d: reg(s, d).where(F.col("snapshot").between(10, 20) & F.col("city").like("%nation_1%") & F.col("zipcode").rlike("^[1-5]") & F.col("owner").isin(0, 1) & F.col("last_name").eqNullSafe(F.col("last_name"))).select("rid", "snapshot", "city", "zipcode"),
    "join_orders_customer_nation": lambda s, d: _dims(s, d),
    "join_broadcast": lambda s, d: _dims(s, d, "broadcast"),
    "join_merge": lambda s, d: _dims(s, d, "merge"),
    "join_shuffle_hash": lambda s, d: _dims(s, d, "shuffle_hash"),
    "join_full_outer": lambda s, d: table(s, d, "documents").select("doc_id").join(table(s, d, "labels").select("doc_id", "quality"), "doc_id", "full").groupBy("quality").agg(F.count("*").alias("n")),
    "semi_common_values": lambda s, d: reg(s, d).where("owner = 0").join(reg(s, d).where("owner = 1").select("last_name", "city"), ["last_name", "city"], "left_semi").select("rid"),
    "anti_unlabelled": lambda s, d: table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left_anti").select("doc_id", "lang"),
    "pairs_within_days": _near,
    "asof_orders_events": _asof,
    "cross_regions": lambda s, d: relops.guarded_cross(table(s, d, "region").select("r_name"), table(s, d, "nation").select("n_name"), 1000),
    "change_cube": lambda s, d: _counts(s, d).cube("owner", "attr").agg(F.sum("n_change").alias("n_change"), F.grouping_id().cast("int").alias("level")),
    "change_rollup": lambda s, d: _counts(s, d).rollup("owner", "attr", "h_id").agg(F.sum("n_change").alias("n_change"), F.sum("n_keep").alias("n_keep")),
    "change_grouping_sets": lambda s, d: relops.grouping_sets(_counts(s, d), [["owner"], ["attr", "h_id"], []], [F.sum("n_change").alias("n_change")]),
    "change_pivot": _stack,
    "change_unpivot": lambda s, d: _stack(s, d).unpivot("attr", [f"h{i}" for i in range(len(HORIZONS))], "horizon", "n_change"),
    "value_ranks": _ranks,
    "window_frames": _frames,
    "gap_percentiles": _analytic,
    "top_values": lambda s, d: relops.top_k(reg(s, d).groupBy("owner", "first_name").agg(F.count("*").alias("n")), ["owner"], [F.desc("n"), F.col("first_name")], 10),
    "salted_totals": lambda s, d: relops.salted_sum(table(s, d, "lineitem").select("l_returnflag", F.col("l_quantity").cast("long").alias("q")), ["l_returnflag"], "q"),
    "owners_union": lambda s, d: reg(s, d).where("owner = 0").select("last_name").unionByName(reg(s, d).where("owner = 1").select("last_name")).groupBy("last_name").agg(F.count("*").alias("n")),
    "keys_intersect": lambda s, d: reg(s, d).where("owner = 0").select("last_name").intersect(reg(s, d).where("owner = 1").select("last_name")),
    "keys_intersect_all": lambda s, d: reg(s, d).where("owner = 0").select("last_name").intersectAll(reg(s, d).where("owner = 1").select("last_name")),
    "keys_except": lambda s, d: reg(s, d).where("owner = 0").select("street").subtract(reg(s, d).where("owner = 1").select("street")),
    "keys_except_all": lambda s, d: reg(s, d).where("owner = 0").select("street").exceptAll(reg(s, d).where("owner = 1").select("street")),
    "string_functions": _text,
    "date_functions": _dates,
    "json_events": _json,
    "array_functions": _arrays,
    "entity_counts": lambda s, d: reg(s, d).groupBy("owner").agg(F.count_distinct("entity").alias("exact"), (F.abs(F.approx_count_distinct("entity", 0.01) - F.count_distinct("entity")) <= 0.05 * F.count_distinct("entity")).alias("close")),
    "udtf_qgrams": _udtf,
    "sql_end_to_end": _end_to_end,
}

_R = with_(REG())
_T0 = "street_ AS (SELECT DISTINCT street, city FROM reg)"
_LEVEL = "CAST(grouping_id(owner, attr) AS INTEGER) AS level"
SQL = {
    "scan_each_table": " UNION ALL ".join(f"SELECT '{n}' AS name, count(*) AS n FROM {n}" for n in NAMES),
    "write_read_roundtrip": " UNION ALL ".join(f"SELECT '{f}' AS fmt, event_type, count(*) AS n, CAST(sum(event_id) AS BIGINT) AS ids FROM events GROUP BY event_type" for f in ("parquet", "orc", "csv", "json")),
    "quality_split": "SELECT CASE WHEN event_id % 10 = 0 THEN 'bad' ELSE 'good' END AS part, count(*) AS n FROM events GROUP BY 1",
    "project_register": _R + "SELECT rid, first_name AS a, last_name AS b, city AS c FROM reg",
    "filter_by_snapshot": _R + "SELECT rid, snapshot, city, zipcode FROM reg WHERE snapshot BETWEEN 10 AND 20 AND city LIKE '%nation_1%' AND regexp_matches(zipcode, '^[1-5]')",
    "join_orders_customer_nation": _DIMS,
    "join_broadcast": _DIMS,
    "join_merge": _DIMS,
    "join_shuffle_hash": _DIMS,
    "join_full_outer": "SELECT quality, count(*) AS n FROM documents FULL JOIN labels USING (doc_id) GROUP BY 1",
    "semi_common_values": _R + "SELECT rid FROM reg r WHERE owner = 0 AND EXISTS (SELECT 1 FROM reg o WHERE o.owner = 1 AND o.last_name = r.last_name AND o.city = r.city)",
    "anti_unlabelled": "SELECT doc_id, lang FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)",
    "pairs_within_days": _R + "SELECT a.rid, b.rid AS rid_b, a.day - b.day AS gap FROM reg a JOIN reg b ON a.owner = 0 AND b.owner = 1 AND a.entity = b.entity AND abs(a.day - b.day) <= 30",
    "asof_orders_events": "SELECT event_id, (SELECT max(o_orderkey) FROM orders o WHERE o_custkey = user_id AND o_orderdate = (SELECT max(o_orderdate) FROM orders p WHERE p.o_custkey = user_id AND p.o_orderdate <= ts)) AS \"order\" FROM events",
    "cross_regions": "SELECT r_name, n_name FROM region, nation",
    "change_cube": _COUNTS + f"SELECT owner, attr, CAST(sum(n_change) AS BIGINT) AS n_change, {_LEVEL} FROM counts GROUP BY CUBE (owner, attr)",
    "change_rollup": _COUNTS + "SELECT owner, attr, h_id, CAST(sum(n_change) AS BIGINT) AS n_change, CAST(sum(n_keep) AS BIGINT) AS n_keep FROM counts GROUP BY ROLLUP (owner, attr, h_id)",
    "change_grouping_sets": _COUNTS + "SELECT attr, h_id, owner, CAST(sum(n_change) AS BIGINT) AS n_change FROM counts GROUP BY GROUPING SETS ((owner), (attr, h_id), ())",
    "change_pivot": _COUNTS + f"SELECT attr, {', '.join(f'CAST(sum(n_change) FILTER (h_id = {i}) AS BIGINT) AS h{i}' for i in range(len(HORIZONS)))} FROM counts GROUP BY attr",
    "change_unpivot": _COUNTS + "SELECT attr, 'h' || h_id AS horizon, CAST(sum(n_change) AS BIGINT) AS n_change FROM counts GROUP BY 1, 2",
    "value_ranks": _R + """SELECT last_name, n, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER v AS INTEGER) AS rk, CAST(dense_rank() OVER v AS INTEGER) AS dr, CAST(ntile(4) OVER w AS INTEGER) AS quarter,
  round(percent_rank() OVER v, 6) AS pr, round(cume_dist() OVER v, 6) AS cd FROM (SELECT last_name, count(*) AS n FROM reg GROUP BY 1) WINDOW w AS (PARTITION BY length(last_name) ORDER BY n DESC, last_name), v AS (PARTITION BY length(last_name) ORDER BY n DESC)""",
    "window_frames": _R + """SELECT rid, count(*) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS so_far, count(*) OVER (PARTITION BY entity ORDER BY day RANGE BETWEEN 90 PRECEDING AND 90 FOLLOWING) AS near,
  first_value(city) OVER w AS first_city, nth_value(city, 2) OVER w AS second_city, lead(day) OVER w AS next_day FROM reg WINDOW w AS (PARTITION BY entity ORDER BY day, rid)""",
    "gap_percentiles": with_(REG(), "gp AS (SELECT owner, day - lag(day) OVER (PARTITION BY owner, entity ORDER BY day, rid) AS gap FROM reg)") + "SELECT owner, " + ", ".join(f"round(quantile_cont(gap, {p}), 6) AS p{int(p * 100)}" for p in (0.1, 0.5, 0.9)) + ", round(stddev_samp(gap), 6) AS sd, min(gap) AS low, max(gap) AS high FROM gp WHERE gap > 0 GROUP BY owner",
    "top_values": _R + "SELECT owner, first_name, n, CAST(rank AS INTEGER) AS rank FROM (SELECT owner, first_name, count(*) AS n, row_number() OVER (PARTITION BY owner ORDER BY count(*) DESC, first_name) AS rank FROM reg GROUP BY 1, 2) WHERE rank <= 10",
    "salted_totals": "SELECT l_returnflag, CAST(sum(CAST(trunc(l_quantity) AS BIGINT)) AS BIGINT) AS q FROM lineitem GROUP BY 1",
    "owners_union": _R + "SELECT last_name, count(*) AS n FROM reg GROUP BY 1",
    "keys_intersect": _R + "SELECT last_name FROM reg WHERE owner = 0 INTERSECT SELECT last_name FROM reg WHERE owner = 1",
    "keys_intersect_all": _R + "SELECT last_name FROM reg WHERE owner = 0 INTERSECT ALL SELECT last_name FROM reg WHERE owner = 1",
    "keys_except": _R + "SELECT street FROM reg WHERE owner = 0 EXCEPT SELECT street FROM reg WHERE owner = 1",
    "keys_except_all": _R + "SELECT street FROM reg WHERE owner = 0 EXCEPT ALL SELECT street FROM reg WHERE owner = 1",
    "string_functions": with_(REG(), _T0) + "SELECT street, city, street AS clean, regexp_extract(street, '^(\\d+)', 1) AS number, CAST(levenshtein(street, city) AS INTEGER) AS edit, reverse(city) AS back, translate(city, 'aeiou', '12345') AS coded, split_part(street, ' ', 2) AS word, ascii(city) AS code, replace(city, ' ', '-') AS dashed FROM street_",
    "date_functions": "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(quarter(o_orderdate) AS INTEGER) AS q, CAST(date_trunc('month', o_orderdate) AS DATE) AS month, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS day, CAST(CAST(o_orderdate AS DATE) + INTERVAL 1 MONTH AS DATE) AS later, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) // 61 AS INTEGER) AS snapshot FROM orders",
    "json_events": "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k, CAST(json_extract_string(props, '$.k') AS INTEGER) AS m, CAST(len(json_keys(props)) AS INTEGER) AS keys FROM events",
    "array_functions": with_(REG(), "nm AS (SELECT DISTINCT first_name, last_name FROM reg)", "ab AS (SELECT *, list_distinct(list_transform(range(1, length(first_name)), lambda i: substr(first_name, CAST(i AS INTEGER), 2))) AS a, list_distinct(list_transform(range(1, length(last_name)), lambda i: substr(last_name, CAST(i AS INTEGER), 2))) AS b FROM nm)") + "SELECT first_name, last_name, CAST(len(list_intersect(a, b)) AS INTEGER) AS common, CAST(len(a) + len(b) - len(list_intersect(a, b)) AS INTEGER) AS either, CAST(len(a) - len(list_intersect(a, b)) AS INTEGER) AS only, len(list_intersect(a, b)) > 0 AS meet, CAST(list_sum(list_transform(a, lambda x: ascii(x))) AS INTEGER) AS sum FROM ab",
    "entity_counts": _R + "SELECT owner, count(DISTINCT entity) AS exact, true AS close FROM reg GROUP BY owner",
    "udtf_qgrams": with_(REG(), "nm AS (SELECT DISTINCT last_name FROM reg)", "gg AS (SELECT last_name, i, substr(last_name, CAST(i AS INTEGER), 2) AS gram FROM (SELECT last_name, unnest(range(1, length(last_name))) AS i FROM nm))") + "SELECT last_name, CAST(min(i) - 1 AS INTEGER) AS pos, gram FROM gg GROUP BY last_name, gram",
}
del CLASSES
