import hashlib
from itertools import accumulate, product

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from timelink.llm import components, contiguous_shards, source_mixture, vector_search
from timelink.llm.shared import Workspace


def fill(sizes, capacity, shards):
    k, s = 1, 0
    for x in sizes:
        if x > capacity:
            return False
        if s + x > capacity:
            k, s = k + 1, 0
        s += x
    return k <= shards


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 50), min_size=1, max_size=40), st.integers(1, 9))
def test_capacity_is_the_smallest(sizes, shards):
    groups = [(i * 37 + 5, s) for i, s in enumerate(sizes)]

    def divide(cells):
        out = []
        for c in cells:
            inside = [g for g in groups if c.low <= g[0] <= c.high]
            half = len(inside) // 2
            out += [contiguous_shards.Cell(p[0][0], p[-1][0], sum(x for _, x in p), 0, 0) for p in (inside[:half], inside[half:]) if p]
        return out

    order = contiguous_shards.Order([contiguous_shards.Cell(groups[0][0], groups[-1][0], sum(sizes), 0, 0)], divide)
    capacity, cuts = order.best(shards, max(sizes))
    want = next(c for c in range(max(sizes), sum(sizes) + 1) if fill(sizes, c, shards))
    assert capacity == want
    load = [0] * shards
    for g, s in groups:
        load[sum(g >= c for c in cuts)] += s
    assert max(load) <= capacity


def test_shards_keep_copies_together(spark):
    texts = [None, "", *(f"text {i % 40}" * (1 + i % 7) for i in range(300)), *["copy"] * 200]
    docs = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, shard string")
    got = contiguous_shards.sharded(docs.select("doc_id", "text")).collect()
    assert len(got) == len(texts)
    where = {}
    for r in got:
        assert r.size == len((texts[r.doc_id] or "").encode()) + 1 and r.law == "bytes" and r.grown_shard is None
        assert where.setdefault(texts[r.doc_id] or "", r.shard) == r.shard
    for s in range(8):
        slots = sorted(r.slot for r in got if r.shard == s)
        assert slots == list(range(len(slots)))
    sizes = {}
    for r in got:
        sizes[r.group] = sizes.get(r.group, 0) + r.size
    loads = [sum(r.size for r in got if r.shard == s) for s in range(8)]
    ordered = [sizes[g] for g in sorted(sizes)]
    assert max(loads) == next(c for c in range(max(ordered), sum(ordered) + 1) if fill(ordered, c, 8))
    assert contiguous_shards.sharded(docs.select("doc_id", "text").limit(0)).count() == 0


def test_targets_never_exceed_three_times():
    t = source_mixture.shared_targets([10, 1000, 10], [1, 2, 3], 3)
    assert t == [30.0, 960.0, 30.0]
    assert source_mixture.shared_targets([0, 0], [1, 1], 3) == [0.0, 0.0]
    assert source_mixture.shared_targets([60, 60, 60], [1, 2, 3], 3) == [30.0, 60.0, 90.0]


def test_flow_shares_overlapping_patterns():
    # the shared pattern goes to the source that has nothing else, before anything is repeated
    plan = source_mixture.plan_flow([((0,), 100), ((0, 1), 100)], [100, 100], 3)
    assert plan == [{0: 100}, {0: 0, 1: 100}]
    plan = source_mixture.plan_flow([((0,), 100), ((0, 1), 50)], [100, 120], 3)
    assert plan[0][0] + plan[1][0] == 100 and plan[1][1] == 120
    assert sum(plan[1].values()) <= 150


def test_mixture_meets_targets(spark):
    rng = np.random.default_rng(1)
    rows = [(i, None if i % 11 == 0 else f"s{i % 4}" if i % 3 else "s0", " ".join(["w"] * int(rng.integers(0, 30))) if i % 17 else None) for i in range(900)]
    docs = spark.createDataFrame(rows, "doc_id long, source string, text string")
    got = source_mixture.mixed(docs).collect()
    again = source_mixture.mixed(docs.repartition(7)).collect()
    assert sorted(map(str, got)) == sorted(map(str, again))
    assert len(got) == 900 and all(0 <= r.taken <= 3 * r.size for r in got)
    assert abs(sum({r.source: r.target for r in got}.values()) - sum(r.size for r in got)) < 1e-6
    for s in {r.source for r in got}:
        own = [r for r in got if r.source == s]
        assert abs(sum(r.taken for r in own) - own[0].target) <= 3
        assert own[0].source_size == sum(r.size for r in own)
    assert source_mixture.mixed(docs.limit(0)).count() == 0


def test_flow_is_the_cheapest_of_the_largest():
    """Against every integer flow of small networks: as many words as can go, and among those the fewest repetitions."""
    rng = np.random.default_rng(6)
    for _ in range(25):
        n, k, repeats = int(rng.integers(1, 4)), 2, 2
        patterns = [(tuple(sorted(rng.choice(k, int(rng.integers(1, k + 1)), replace=False).tolist())), int(rng.integers(0, 3))) for _ in range(n)]
        quotas = [int(x) for x in rng.integers(0, 7, k)]
        arcs = [(i, j, repeats * s) for i, (members, s) in enumerate(patterns) for j in members]
        price = lambda used, s: max(0, used - s)  # noqa: E731  words beyond the first use
        best = None
        for flow in product(*(range(c + 1) for _, _, c in arcs)):
            used = [sum(f for f, (i, _, _) in zip(flow, arcs, strict=True) if i == p) for p in range(n)]
            sent = [sum(f for f, (_, j, _) in zip(flow, arcs, strict=True) if j == q) for q in range(k)]
            if all(u <= repeats * s for u, (_, s) in zip(used, patterns, strict=True)) and all(x <= q for x, q in zip(sent, quotas, strict=True)):
                score = (-sum(sent), sum(price(u, s) for u, (_, s) in zip(used, patterns, strict=True)))
                best = score if best is None else min(best, score)
        got = source_mixture.plan_flow(patterns, quotas, repeats)
        assert all(sum(g.get(j, 0) for g in got) <= q for j, q in enumerate(quotas))
        assert (-sum(sum(g.values()) for g in got), sum(price(sum(g.values()), s) for g, (_, s) in zip(got, patterns, strict=True))) == best


def test_mixture_of_overlapping_sources(spark):
    rng = np.random.default_rng(8)
    kinds = [["a"], ["a", "b"], ["b", "c"], ["c"], [None, "c"]]
    rows = [(i, kinds[i % 5], int(rng.integers(1, 40))) for i in range(400)]
    got = source_mixture.mixture(spark.createDataFrame(rows, "doc_id long, sources array<string>, size long")).collect()
    assert len(got) == 400 and all(r.taken == r.copies * r.size and r.copies <= 3 for r in got)
    names = ["a", "b", "c", None]
    sizes = [sum(n for _, k, n in rows if x in k) for x in names]
    targets = source_mixture.shared_targets(sizes, [1, 2, 3, 1], 3)
    patterns = [(tuple(sorted(names.index(x) for x in k)), sum(n for _, own, n in rows if own == k)) for k in kinds]
    order = sorted(range(len(kinds)), key=lambda i: patterns[i][0])
    flow = dict(zip(order, source_mixture.plan_flow([patterns[i] for i in order], [round(t) for t in targets], 3), strict=True))
    for i, (k, (members, _)) in enumerate(zip(kinds, patterns, strict=True)):
        f = flow[i]
        own = [r for r in got if set(r.sources) == set(k)]
        assert len(own) == 80 and all(r.target == [targets[m] for m in members] and r.source_size == [sizes[m] for m in members] for r in own)
        assert abs(sum(f.values()) - sum(r.taken for r in own)) <= 3


def test_the_fill_goes_on_after_a_large_document(spark):
    rows = [(i, "s", " ".join(["w"] * (1000 if i % 7 == 0 else 5))) for i in range(70)] + [(100 + i, "t", " ".join(["w"] * 9)) for i in range(300)]
    got = source_mixture.mixed(spark.createDataFrame(rows, "doc_id long, source string, text string")).collect()
    for s in "st":
        own = [r for r in got if r.source == s]
        assert abs(sum(r.taken for r in own) - own[0].target) <= (500 if s == "s" else 4)  # half a document of the large ones at most


def test_repeated_and_null_ids_are_documents_of_their_own(spark):
    rows = [(1, "s", "a b c"), (1, "s", "a b c"), (None, "s", "d e"), (None, None, "f g h"), (2, None, None)]
    got = source_mixture.mixed(spark.createDataFrame(rows, "doc_id long, source string, text string")).collect()
    assert sorted((r.doc_id or 0, r.size) for r in got) == [(0, 2), (0, 3), (1, 3), (1, 3), (2, 0)]


def test_search_matches_brute_force(spark):
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.normal(size=16)]) for i in range(400)]
    rows += [(400, None), (401, [float("nan")] * 16), (402, [float("inf")] + [0.0] * 15), (403, [None] + [1.0] * 15), (404, []), (450, [1.0, 2.0]), (500, [3.0, 4.0]), (None, [1.0] * 16), (50, rows[50][1]), (7, rows[8][1])]
    vectors = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    for spec in (vector_search.SearchSpec(), vector_search.SearchSpec(query_block=3, rows=37)):
        grid = vector_search.grids(vectors, spec, "vec_id", "embedding")
        got = vector_search.nearest(grid, grid.where("id % 50 = 0"), spec, Workspace(spark, "search")).collect()
        data = [(r.id, np.array(r.v, dtype=np.int64)) for r in grid.collect()]
        for q, v in {i: v for i, v in data if i % 50 == 0}.items():
            want = sorted((-int(v @ w), j) for j, w in data if j != q and len(w) == len(v))[:5]
            mine = sorted((r.rank, r.vec_id, r.score) for r in got if r.query_id == q)
            assert [(-s, i) for _, i, s in mine] == want, q
        assert vector_search.nearest(grid.limit(0), grid.limit(0), spec, Workspace(spark, "search")).count() == 0


def test_bounds_hold():
    rng = np.random.default_rng(0)
    q, x = rng.normal(size=(20, 24)) * 100, rng.normal(size=(30, 24)) * 100
    last = np.full((20, 30), np.inf)
    for parts in (1, 2, 4, 8, 24):
        bound = vector_search.segment_stats(q, parts) @ vector_search.segment_stats(x, parts).T
        assert (bound >= q @ x.T - 1e-6).all() and (bound <= last + 1e-6).all()
        last = bound


def test_huge_components_are_exact():
    q = np.array([[2.0**40, 3.0]])
    assert vector_search.exact_products(q, np.array([[2.0**20, 5.0]])).tolist() == [2**60 + 15]
    q = np.array([[2.0**40, 3.0], [3.0, 4.0], [2.0**60, 1.0], [-(2.0**60), 1.0], [2.0**52, 1.0]])
    x = np.array([[2.0**20, 5.0], [7.0, 2.0], [2.0**60, 5.0], [2.0**60, 5.0], [2.0**9, 1.0]])
    assert vector_search.exact_products(q, x).tolist() == [2**60 + 15, 29, 2**63 - 1, -(2**63), 2**61 + 1]
    best = vector_search.Best(1, 3)
    best.add(np.zeros(5, np.int64), np.array([2**60 + 1, -(2**63), 2**63 - 1, 2**60, 2**60 + 1]), np.arange(5))
    assert best.score[0].tolist() == [2**63 - 1, 2**60 + 1, 2**60 + 1] and best.id[0].tolist() == [2, 0, 4]


def test_bounds_discard_pairs(spark):
    rng = np.random.default_rng(5)
    centres = rng.normal(size=(8, 16)) * 10
    rows = [(i, [float(x) for x in centres[i % 8] + rng.normal(size=16) * 0.3]) for i in range(1600)]
    grid = vector_search.grids(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), vector_search.SearchSpec(), "vec_id", "embedding")
    _, tally = vector_search.search(grid, grid.where("id % 50 = 0"), vector_search.SearchSpec(rows=100), Workspace(spark, "search"))
    n = {r.level: r.pairs for r in tally.collect()}
    assert n[0] == 32 * 1600 and n[3] < 0.5 * n[0] and n[2] <= n[1] <= n[0]


def test_components_of_a_chain(spark):
    links = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(200, 100), (7, 7)], "a long, b long")
    got = {r.id: r.component for r in components.connected_components(links, Workspace(spark, "cc")).collect()}
    assert got == {i: 0 for i in range(61)} | {100: 100, 200: 100}
    assert components.connected_components(links.limit(0), Workspace(spark, "cc")).count() == 0


def test_seed_key_is_stable(spark):
    key = spark.range(1).select(F.md5(F.concat_ws(":", F.lit(20), F.lit(5)))).first()[0]
    assert key == hashlib.md5(b"20:5").hexdigest() and list(accumulate([1, 2])) == [1, 3]
