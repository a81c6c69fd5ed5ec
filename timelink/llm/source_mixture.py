"""Mixing sources to target weights by a min-cost flow.

Documents are summed by membership pattern (the set of sources that hold them). A flow carries words from patterns to source
quotas: each pattern may be used up to `repeats` times, and every further use costs more, so the flow first spreads over what is
unused and repeats only where a quota asks for it. Within a pattern, the flow is dealt to documents in a seeded order: all take
the whole repetitions, and a prefix of the order takes one more. Where a document that is too large ends the prefix, the fill goes
on: of the next `tail` documents in the order, each that still fits is taken, and one more if that comes nearer. The order is summed by ranges of the seeded key, so a
source with a third of all rows is no single task's work.

Targets: sources share the total by weight; a target above `repeats` times its source's size is cut to that, and the excess is
shared again by weight among the others until none is above.

Defined results: null and empty texts have size 0 and take 0; null is a source of its own, last in the order of code points;
repeated rows are documents of their own; no rows give no rows.
"""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .shared import Workspace, read_table, with_row_keys, words


@dataclass(frozen=True)
class MixSpec:
    weights: tuple[int, ...] = (1, 2, 3)  # of the sources in order, again and again
    repeats: int = 3
    seed: int = 20
    digits: int = 3  # hexadecimal digits of the seeded key by which sums are taken
    tail: int = 64  # documents after the prefix that may fill what it leaves


def shared_targets(sizes: list[int], weights: list[int], repeats: int) -> list[float]:
    """Target of each source: the total by weight, none above repeats times its size."""
    left, open_ = Fraction(sum(sizes)), list(range(len(sizes)))
    target = [Fraction(0)] * len(sizes)
    while open_:
        total = sum(weights[i] for i in open_)
        over = [i for i in open_ if left * weights[i] > repeats * sizes[i] * total]
        for i in over or open_:
            target[i] = Fraction(repeats * sizes[i]) if over else left * weights[i] / total
        left -= sum(target[i] for i in over)
        open_ = [i for i in open_ if i not in set(over)] if over else []
    return [float(t) for t in target]


class Flow:
    """Successive cheapest paths on a small integer network."""

    def __init__(self, n: int):
        self.out: list[list[int]] = [[] for _ in range(n)]
        self.to, self.room, self.cost = [], [], []

    def arc(self, a: int, b: int, room: int, cost: int) -> int:
        for x, y, r, c in ((a, b, room, cost), (b, a, 0, -cost)):
            self.out[x].append(len(self.to))
            self.to.append(y), self.room.append(r), self.cost.append(c)
        return len(self.to) - 2

    def push(self, source: int, sink: int) -> int:
        total = 0
        while True:
            far, via = {source: 0}, {}
            queue = deque([source])
            while queue:
                x = queue.popleft()
                for e in self.out[x]:
                    d = far[x] + self.cost[e]
                    if self.room[e] > 0 and d < far.get(self.to[e], 1 << 60):
                        far[self.to[e]], via[self.to[e]] = d, e
                        queue.append(self.to[e])
            if sink not in far:
                return total
            path, x = [], sink
            while x != source:
                path.append(via[x])
                x = self.to[via[x] ^ 1]
            amount = min(self.room[e] for e in path)
            for e in path:
                self.room[e] -= amount
                self.room[e ^ 1] += amount
            total += amount


def plan_flow(patterns: list[tuple[tuple[int, ...], int]], quotas: list[int], repeats: int) -> list[dict[int, int]]:
    """patterns: (member sources, size). For each pattern the words that go to each source."""
    n, k = len(patterns), len(quotas)
    net = Flow(n + k + 2)
    s, t = n + k, n + k + 1
    for i, (_, size) in enumerate(patterns):
        for r in range(repeats):
            net.arc(s, i, size, r)
    ways = [{j: net.arc(i, n + j, repeats * size, 0) for j in members} for i, (members, size) in enumerate(patterns)]
    for j, q in enumerate(quotas):
        net.arc(n + j, t, q, 0)
    net.push(s, t)
    return [{j: net.room[e ^ 1] for j, e in way.items()} for way in ways]


def mixture(docs: DataFrame, spec: MixSpec = MixSpec(), work: Workspace | None = None) -> DataFrame:
    """docs(doc_id, sources, size), sources an array, and name, if doc_id isn't what the order is drawn from -> doc_id, sources, size, source_size and target (arrays in the order of
    sources), copies, taken. The patterns and sources, not the documents, go through the driver."""
    spark = docs.sparkSession
    work = work or Workspace(spark, "mixture")
    key = F.md5(F.concat_ws(":", F.lit(spec.seed), F.col("name" if "name" in docs.columns else "doc_id").cast("string")))
    rows = docs.select("doc_id", F.array_sort(F.array_distinct("sources")).alias("sources"), "size", key.alias("key")).withColumn("bin", F.substring("key", 1, spec.digits)).withColumn("row", F.monotonically_increasing_id())
    rows = work.write(rows, "rows")
    sums = work.write(rows.groupBy("sources", "bin").agg(F.sum("size").alias("s"), F.count("*").alias("n")), "sums")
    found = [(tuple(r.sources), int(r.s)) for r in sums.groupBy("sources").agg(F.sum("s").alias("s")).collect()]
    names = sorted({x for members, _ in found for x in members}, key=lambda x: (x is None, x or ""))
    index = {x: i for i, x in enumerate(names)}
    found.sort(key=lambda p: [index[x] for x in p[0]])  # of equally cheap flows, reruns take the same
    sizes = [0] * len(names)
    for members, s in found:
        for x in members:
            sizes[index[x]] += s
    weights = [spec.weights[i % len(spec.weights)] for i in range(len(names))]
    targets = shared_targets(sizes, weights, spec.repeats)
    flows = plan_flow([(tuple(index[x] for x in members), s) for members, s in found], [round(t) for t in targets], spec.repeats)
    plan = []
    for (members, s), flow in zip(found, flows, strict=True):
        words_ = sum(flow.values())
        whole = min(spec.repeats, words_ // s) if s else 0
        plan.append((list(members), [sizes[index[x]] for x in members], [targets[index[x]] for x in members], whole, words_ - whole * s))
    plan = spark.createDataFrame(plan, "sources array<string>, source_size array<long>, target array<double>, whole int, rest long")
    # by range of the key: what stands before it, and whether the one more use ends in it
    order = Window.partitionBy("sources").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    bins = sums.withColumn("skip", F.coalesce(F.sum("s").over(order), F.lit(0))).join(F.broadcast(plan), "sources")
    run = Window.partitionBy("sources", "bin").orderBy("key", "doc_id", "size", "row").rowsBetween(Window.unboundedPreceding, -1)
    out = rows.join(bins.drop("s", "n"), ["sources", "bin"]).withColumn("start", F.col("skip") + F.coalesce(F.sum("size").over(run), F.lit(0)))
    out = out.withColumn("open", (F.col("rest") > 0) & (F.col("whole") < spec.repeats)).withColumn("more", F.col("open") & (F.col("start") + F.col("size") <= F.col("rest")))
    out = work.write(out, "dealt")
    # what follows the prefix: the range in which it ends, and further ones until they hold enough documents
    ends = bins.where(F.col("skip") + F.col("s") > F.col("rest")).withColumn("before", F.coalesce(F.sum("n").over(order), F.lit(0)))
    first = Window.partitionBy("sources").orderBy("bin")
    ends = ends.withColumn("own", F.first("n").over(first)).where((F.col("before") == 0) | (F.col("before") - F.col("own") < spec.tail))
    rank = F.row_number().over(Window.partitionBy("sources").orderBy("key", "doc_id", "size", "row"))
    near = out.where("open and not more").join(ends.select("sources", "bin"), ["sources", "bin"]).withColumn("k", rank).where(F.col("k") <= spec.tail)
    lists = near.groupBy("sources").agg(F.sort_array(F.collect_list(F.struct("k", "size", "row"))).alias("docs"), F.min(F.struct("k", (F.col("rest") - F.col("start")).alias("gap"))).alias("at"))
    fits = lambda acc, x: x["size"] <= acc["gap"]
    step = lambda acc, x: F.when(fits(acc, x), F.struct((acc["gap"] - x["size"]).alias("gap"), F.concat(acc["rows"], F.array(x["row"])).alias("rows"))).otherwise(acc)
    filled = lists.select("docs", F.aggregate("docs", F.struct(F.col("at.gap").alias("gap"), F.array().cast("array<long>").alias("rows")), step).alias("end"))
    # of those that don't fit, the smallest one, if that comes nearer to the quota
    over = F.array_min(F.transform(F.filter("docs", lambda x: ~F.array_contains("end.rows", x["row"])), lambda x: F.struct(x["size"].alias("size"), x["k"].alias("k"), x["row"].alias("row"))))
    filled = filled.select("end", over.alias("over")).select(F.explode(F.when(F.col("over.size") < 2 * F.col("end.gap"), F.concat("end.rows", F.array("over.row"))).otherwise(F.col("end.rows"))).alias("row"))
    filled = filled.withColumn("fills", F.lit(True))
    out = out.join(filled, "row", "left")
    out = out.withColumn("copies", F.col("whole") + (F.col("more") | F.coalesce("fills", F.lit(False))).cast("int"))
    return out.select("doc_id", "sources", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).cast("long").alias("taken"))


def mixed(docs: DataFrame, spec: MixSpec = MixSpec()) -> DataFrame:
    """docs(doc_id, source, text), and name as in mixture: each document is in one source."""
    rows = docs.select("doc_id", *(c for c in ("name",) if c in docs.columns), F.array(F.col("source").cast("string")).alias("sources"), F.size(words(F.col("text"))).cast("long").alias("size"))
    out = mixture(rows, spec)
    return out.select("doc_id", F.col("sources")[0].alias("source"), "size", F.col("source_size")[0].alias("source_size"), F.col("target")[0].alias("target"), "taken", "copies")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixed(read_table(spark, sf_dir, "documents").select("doc_id", "source", "text"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """docs as often as the mix takes them: none, once, or repeated."""
    rows = with_row_keys(docs, "mixture-rows")
    name = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("row "), "__row")).alias("name")
    take = mixed(rows.select(F.col("__row").alias("doc_id"), name, "source", "text")).where("copies > 0").select(F.col("doc_id").alias("__row"), F.col("copies").alias("__copies"))
    out = rows.join(take, "__row").withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__copies"))))
    return out.select(*docs.columns)


def sql(source: str = "documents", spec: MixSpec = MixSpec()) -> str:
    ws = ", ".join(map(str, spec.weights))
    return rf"""
WITH RECURSIVE d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
    md5('{spec.seed}:' || CAST(doc_id AS VARCHAR)) AS key FROM {source}),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS ss, row_number() OVER (ORDER BY source NULLS LAST) AS k FROM d GROUP BY source),
w AS (SELECT *, [{ws}][(k - 1) % {len(spec.weights)} + 1] AS w FROM s),
r AS (SELECT *, {spec.repeats} * ss AS cap, sum(ss) OVER () AS total, sum(w) OVER () AS tw,
    coalesce(sum({spec.repeats} * ss) OVER (ORDER BY {spec.repeats} * ss / w, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS full_before,
    coalesce(sum(w) OVER (ORDER BY {spec.repeats} * ss / w, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS w_before FROM w),
l AS (SELECT *, row_number() OVER (ORDER BY {spec.repeats} * ss / w, k) AS ord, (total - full_before) / (tw - w_before) AS level, cap <= (total - full_before) * w / (tw - w_before) AS full_ FROM r),
t AS (SELECT source, ss, CASE WHEN cap <= w * lv THEN CAST(cap AS DOUBLE) ELSE w * lv END AS target
    FROM l, (SELECT coalesce(arg_min(level, ord) FILTER (NOT full_), arg_max(level, ord)) AS lv FROM l)),
p AS (SELECT *, CAST(round_even(target, 0) AS BIGINT) AS quota FROM t),
q AS (SELECT *, CASE WHEN ss = 0 THEN 0 ELSE least({spec.repeats}, quota // ss) END AS whole, CASE WHEN ss = 0 THEN 0 ELSE quota - least({spec.repeats}, quota // ss) * ss END AS rest FROM p),
c AS MATERIALIZED (SELECT d.doc_id, d.source, d.size, d.key, q.ss AS source_size, q.target, q.whole, q.rest, rest > 0 AND whole < {spec.repeats} AS open_,
    coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY d.key, d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS own
  FROM d JOIN q ON q.source IS NOT DISTINCT FROM d.source),
nx AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY source ORDER BY key, doc_id, size) AS k FROM c WHERE open_ AND own + size > rest),
f AS (SELECT source, 0 AS k, CAST(rest - own AS BIGINT) AS gap, FALSE AS got FROM nx WHERE k = 1
  UNION ALL SELECT f.source, n.k, CAST(CASE WHEN n.size <= f.gap THEN f.gap - n.size ELSE f.gap END AS BIGINT), n.size <= f.gap FROM f JOIN nx n ON n.source IS NOT DISTINCT FROM f.source AND n.k = f.k + 1 AND n.k <= {spec.tail}),
g0 AS MATERIALIZED (SELECT nx.doc_id FROM f JOIN nx ON nx.source IS NOT DISTINCT FROM f.source AND nx.k = f.k WHERE f.got),
eg AS (SELECT source, arg_max(gap, k) AS gap FROM f GROUP BY source),
ov AS (SELECT nx.doc_id, nx.size, eg.gap, row_number() OVER (PARTITION BY nx.source ORDER BY nx.size, nx.k) AS j FROM nx JOIN eg ON eg.source IS NOT DISTINCT FROM nx.source LEFT JOIN g0 ON g0.doc_id = nx.doc_id WHERE g0.doc_id IS NULL AND nx.k <= {spec.tail}),
g AS (SELECT doc_id FROM g0 UNION ALL SELECT doc_id FROM ov WHERE j = 1 AND size < 2 * gap),
n AS (SELECT c.*, CAST(whole + CASE WHEN open_ AND own + size <= rest OR g.doc_id IS NOT NULL THEN 1 ELSE 0 END AS INTEGER) AS copies FROM c LEFT JOIN g ON g.doc_id = c.doc_id)
SELECT doc_id, source, size, source_size, target, CAST(copies * size AS BIGINT) AS taken, copies FROM n"""
