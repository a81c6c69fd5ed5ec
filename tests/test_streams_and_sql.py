import datetime as dt

from pyspark.sql import functions as F

from timelink import catalog
from timelink.operators import relops
from timelink.sources.tables import EVENTS, handed_over, quarantine, read, table, write, write_bucketed
from timelink.streaming import linkage as st

TINY = "/root/testdata/sf0.001"


def stream_of(spark, rows, path, n):
    """A stream whose files arrive one after another."""
    for i, part in enumerate(rows):
        spark.createDataFrame(part, EVENTS).coalesce(1).write.mode("append").parquet(f"{path}/{n}")
        del i
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(f"{path}/{n}")


def event(i, hours, user=1, kind="a", k=1):
    return (i, dt.datetime(2024, 1, 1) + dt.timedelta(hours=hours), user, kind, 1.0, f'{{"k": {k}}}')


def test_late_rows_are_dropped(spark, tmp_path):
    # late rows are judged by the watermark of the batch before
    rows = [[event(1, 0)], [event(2, 100)], [event(5, 101)], [event(3, 1)], [event(4, 200)]]
    out = st.drain(st.tumbling(stream_of(spark, rows, tmp_path, "late"), "1 day", "2 hours"), str(tmp_path), name="late-out").collect()
    assert sorted((r.start.day, r.n) for r in out) == [(1, 1), (5, 2)]


def test_transitions_over_batches(spark, tmp_path):
    rows = [[event(1, 0, kind="a"), event(2, 1, kind="b")], [event(3, 3, kind="b", k=2)]]
    out = st.drain(st.transitions(st.as_register(stream_of(spark, rows, tmp_path, "tr"))), str(tmp_path), name="tr-out").collect()
    assert sorted((r.attr, r.seconds, r.changed) for r in out) == [("event_type", 3600, True), ("event_type", 7200, False), ("k", 3600, False), ("k", 7200, True)]


def test_readers_and_writers(spark, tmp_path):
    e = table(spark, TINY, "events").select("event_id", "event_type")
    for f in ("parquet", "orc", "csv", "json"):
        write(e, f"{tmp_path}/{f}", f, by=["event_type"] if f == "parquet" else None)
        back = read(spark, f"{tmp_path}/{f}", f, schema=None if f in ("parquet", "orc") else e.schema)
        assert back.count() == e.count()
    good, bad = quarantine(spark.createDataFrame([(1, None), (2, 3)], "a int, b int"), "a", "b")
    assert good.count() == bad.count() == 1
    assert handed_over(e, "x").count() == e.count()


def test_bucketed_tables_join_without_a_shuffle(spark):
    e = table(spark, TINY, "events").select("event_id", "user_id")
    for n in ("timelink_b1", "timelink_b2"):
        spark.sql(f"drop table if exists {n}")
        write_bucketed(e, n, 4, ["user_id"])
    plan = spark.table("timelink_b1").join(spark.table("timelink_b2").hint("merge"), "user_id")._jdf.queryExecution().executedPlan().toString()
    for n in ("timelink_b1", "timelink_b2"):
        spark.sql(f"drop table if exists {n}")
    assert "Exchange hashpartitioning" not in plan


def test_range_and_asof_joins(spark):
    a = spark.createDataFrame([(1, 5), (1, 50), (2, 7)], "k int, t int")
    b = spark.createDataFrame([(1, 3), (1, 45), (1, 90), (2, 30)], "k int, t int")
    got = sorted((r.k, r.t, r.t_b) for r in relops.range_join(a, b, "t", 10, ["k"]).collect())
    assert got == [(1, 5, 3), (1, 50, 45)]
    last = relops.asof_join(a, b.withColumn("v", F.col("t") * 10), ["k"], "t", ["v"]).collect()
    assert sorted((r.k, r.t, r.v_asof) for r in last) == [(1, 5, 30), (1, 50, 450), (2, 7, None)]


def test_filters_reach_the_scan(spark):
    df = table(spark, TINY, "orders").where("o_orderkey < 5").select("o_custkey")
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_orderkey), LessThan(o_orderkey,5)]" in plan and "ReadSchema: struct<o_orderkey:bigint,o_custkey:bigint>" in plan


def test_sql_surface(spark):
    catalog.register(spark, TINY)
    assert spark.sql("select count(*) from matches").first()[0] > 0
    assert [r.gram for r in spark.sql("select gram from timelink_qgrams('abab', 2) order by pos").collect()] == ["ab", "ba"]
    assert sorted(r.prefix for r in spark.sql("select prefix from timelink_prefixes(5, 4)").collect()) == ["01", "0101"]
    assert spark.sql("select timelink_soundex('Robert')").first()[0] == "R163"
