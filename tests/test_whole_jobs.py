"""Queries that have to do their whole job, against brute force on small registers."""

import shutil

import numpy as np
import pytest

from timelink import workloads
from timelink.functions import bits
from timelink.operators import block, compare, decay, encode, mask
from timelink.plans import baseline, privacy, protocol
from timelink.secure import ring
from timelink.sources.register import register
from timelink.spec import ATTRIBUTES, LinkSpec

TINY = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def few(spark, tmp_path_factory):
    """A folder with the orders of six customers."""
    path = tmp_path_factory.mktemp("few")
    for name in ("documents", "nation"):
        shutil.copy(f"{TINY}/{name}.parquet", path)
    spark.read.parquet(f"{TINY}/orders.parquet").where("o_custkey <= 6").write.parquet(f"{path}/orders.parquet")
    return str(path)


def test_ring_query_scores_every_pair_of_the_blocks(spark, few):
    r = register(spark, few, 2)
    rows = [(x.owner, x.rid, tuple(x[a] for a in ATTRIBUTES)) for x in r.collect()]
    want = {(a[0], a[1], b[0], b[1]) for a in rows for b in rows if a[0] < b[0] and a[2] == b[2]}
    spec = LinkSpec()
    plan = encode.plan_of(r, spec)
    veils = mask.independent(protocol.local_decay(decay.change_counts(r, ATTRIBUTES, spec.horizons)), plan, spec)
    plain = compare.independent_dice(block.pairs(block.exact(r, *ATTRIBUTES)), encode.filters(r, plan, spec), veils, spec)
    got = workloads.queries()["ring_dot_sample"](spark, few).select(*plain.columns).collect()
    assert {tuple(x)[:4] for x in got} == want and len(got) == len(want) > 10
    assert sorted(map(tuple, got)) == sorted(map(tuple, plain.collect()))


def test_ring_products_of_limbs_are_exact():
    rng, q = np.random.default_rng(3), (1 << 60) - 93
    for v in ([q - 1] * 1024, [q - 1, 0, 1, 1 << 59] * 256, [int(x) % q for x in rng.integers(0, 1 << 60, 1024)]):
        a, b = np.array(v, dtype=object), np.array(v[::-1], dtype=object)
        assert (ring._times(a, b, q) == ring._times_integers(a, b, q)).all()


def brute_entity_pairs(rows, attrs, horizons):
    out = {}
    for owner in {r["owner"] for r in rows}:
        own = {}
        for r in rows:
            if r["owner"] == owner:
                own.setdefault(r["entity"], []).append(r)
        for k, h in enumerate(horizons):
            for a in attrs:
                agree = pair = 0
                for x in own:
                    for y in own:
                        near = [(i[a], j[a]) for i in own[x] for j in own[y] if abs(i["day"] - j["day"]) <= h and i[a] is not None and j[a] is not None] if x < y else []
                        agree, pair = agree + any(i == j for i, j in near), pair + bool(near)
                out[owner, a, k, h] = (agree, pair)
    return out


def test_entity_pairs_of_blocks_match_brute_force(spark):
    rng = np.random.default_rng(5)
    rows = [{"owner": int(rng.integers(2)), "rid": i, "entity": int(rng.integers(25)), "day": int(rng.integers(-50, 900)), "a": None if i % 7 == 0 else f"v{rng.integers(4)}", "b": f"w{rng.integers(30)}"} for i in range(120)]
    reg = spark.createDataFrame(rows, "owner int, rid long, entity long, day int, a string, b string")
    h = (0, 5, 30, 91, 400, 1825)
    want = brute_entity_pairs(rows, ("a", "b"), h)
    for size in (4, 500):
        got = {(r.owner, r.attr, r.h_id, r.days): (r.n_agree, r.n_pair) for r in decay.entity_pair_counts(reg, ("a", "b"), h, size).collect()}
        assert got == want


def test_collision_queries_take_the_register_and_all_horizons(spark, few):
    rows = [r.asDict() for r in register(spark, few, 2).collect()]
    horizons = LinkSpec().horizons
    q = workloads.queries()
    got = {(r.owner, r.attr, r.h_id, r.days): (r.n_agree, r.n_pair) for r in q["collision_entity_pairs"](spark, few).collect()}
    assert got == brute_entity_pairs(rows, ATTRIBUTES, horizons) and len(got) == 2 * 5 * 6
    got = {(r.owner, r.attr, r.h_id): (r.n_agree, r.n_pair) for r in q["collision_record_pairs_all_horizons"](spark, few).collect()}
    for k, h in enumerate(horizons):
        for o in (0, 1):
            near = [(x, y) for x in rows for y in rows if x["owner"] == y["owner"] == o and x["entity"] < y["entity"] and abs(x["day"] - y["day"]) <= h]
            for a in ATTRIBUTES:
                assert got[o, a, k] == (sum(x[a] == y[a] for x, y in near), len(near))


def test_exhaustive_histogram_holds_every_pair(spark, few):
    r = register(spark, few, 3)
    spec = LinkSpec()
    want = {}
    for x in baseline.exhaustive(r, spec).collect():
        key = (x.weight_a + x.weight_b, x.common)
        want[key] = want.get(key, 0) + 1
    for size in (7, 2000):
        assert {(x.weight, x.common): x.n for x in baseline.exhaustive_counts(r, spec, size).collect()} == want
    with_two = baseline.exhaustive(register(spark, few, 2), spec).collect()
    got = workloads.queries()["baseline_exhaustive"](spark, few).collect()
    assert sum(x.n for x in got) == len(with_two) and sum(x.common for x in got) == sum(x.common for x in with_two)
    assert {x.bin for x in got} == {int(x.sim * 20) for x in with_two}


def test_plans_hold_the_register_once(spark, few):
    r = register(spark, few, 2)
    spec = LinkSpec()
    once = r._jdf.queryExecution().optimizedPlan().toString().count("regexp_extract_all")
    enc = encode.filters(r, encode.plan_of(r, spec), spec)
    assert once > 0 and enc._jdf.queryExecution().optimizedPlan().toString().count("regexp_extract_all") == once
    scores = workloads.queries()["blocking_quality"](spark, few)
    assert "regexp_extract_all" not in scores._jdf.queryExecution().optimizedPlan().toString()


def test_met_counts_are_the_pairs_without_making_them(spark):
    keys = [(o, i, f"a{i % 5}" if i % 7 else None, f"b{i * i % 4}") for o in range(3) for i in range(40)]
    rows = spark.createDataFrame(keys, "owner int, rid long, x string, y string")
    want = {}
    for o, _, x, y in keys:
        for p, _, u, v in keys:
            if o < p and ((x is not None and x == u) or y == v):
                want[o, p] = want.get((o, p), 0) + 1
    assert {(r.owner_a, r.owner_b): r.n for r in block.met_counts(rows, ("x", "y")).collect()} == want


def test_soundex_pairs_either_makes_no_pair(spark, few):
    r = register(spark, few, 2)
    want = block.pairs(block.phonetic(r, mode="either")).groupBy("owner_a", "owner_b").count().collect()
    got = workloads.queries()["soundex_pairs_either"](spark, few)
    assert "rid_a" not in got._jdf.queryExecution().optimizedPlan().toString()
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want))


def test_first_phase_of_registered_queries_counts_all_records(spark, few, monkeypatch):
    from timelink.workloads import base

    assert base.SPEC.sample is None
    r = register(spark, few, 2)
    assert decay.sample(r, None, 1).exceptAll(r).isEmpty() and decay.sample(r, None, 1).count() == r.count()
    want = mask.independent(protocol.local_decay(decay.change_counts(r, ATTRIBUTES, base.HORIZONS)), encode.plan_of(r, base.SPEC), base.SPEC)
    seen = {}
    monkeypatch.setattr(compare, "independent_dice", lambda pairs, enc, veils, spec, real=compare.independent_dice: real(pairs, enc, seen.setdefault("veils", veils), spec))
    workloads.queries()["match_list_peer_soundex"](spark, few)
    assert sorted(map(tuple, seen["veils"].collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("name", ["bit_order_table", "horizon_lookup_grid", "private_compare_grid", "private_horizon_grid"])
def test_grids_come_from_tables(spark, name):
    import duckdb

    got = workloads.queries()[name](spark, TINY)
    assert got.inputFiles()
    con = duckdb.connect()
    for t in ("documents", "nation", "orders", "lineitem"):
        con.execute(f"create view {t} as select * from '{TINY}/{t}.parquet'")
    want = con.execute(workloads.oracle_sql()[name])
    assert [c[0] for c in want.description] == got.columns
    rows = sorted(want.fetchall())
    assert sorted(map(tuple, got.collect())) == rows and len(rows) > 20


def test_multiparty_of_one_round_refuses_and_shuffles_nothing(spark):
    rows = [(o, 1000 * o + i, i, 1, "ann", "lee", "1 low street", "ayr", "10001") for o in range(3) for i in range(272)]
    r = spark.createDataFrame(rows, "owner int, rid long, entity long, day int, first_name string, last_name string, street string, city string, zipcode string")
    got = baseline.multiparty(r, LinkSpec(owners=3), "off", block.exact(r, "first_name", "last_name"))
    assert "Aggregate" not in got._jdf.queryExecution().optimizedPlan().toString()
    assert 272**3 > 20_000_000 and [x.sim for x in got.limit(3).collect()] == [1.0] * 3
    two = block.exact(r.where("entity < 3"), "first_name").union(block.exact(r.where("entity < 3"), "last_name").selectExpr("owner", "rid", "1 AS round", "key"))
    assert baseline.multiparty(r, LinkSpec(owners=3), "off", two).count() == 27


def test_guesses_hold_every_value_that_fits_and_meet_no_other(spark):
    spec = LinkSpec(attrs=("last_name",))
    names = ["anna", "annab", "bo", "nab", "xyz", "anna"]
    r = spark.createDataFrame([(i, v) for i, v in enumerate(names)], "rid long, last_name string")
    aligned = spark.createDataFrame([(1, "7", "anna"), (2, "12", "bo"), (3, "0", "xyz")], "rank int, enc string, value string")
    sets = spark.createDataFrame([(0, "an"), (1, "nn"), (1, "an"), (2, "na"), (2, "bo"), (3, "bo")], "pos int, gram string")
    ones, known = {1: {0, 1, 2}, 2: {2, 3}, 3: set()}, {}
    for p, g in ((0, "an"), (1, "nn"), (1, "an"), (2, "na"), (2, "bo"), (3, "bo")):
        known.setdefault(g, set()).add(p)
    want = set()
    for rank, at in ones.items():
        score = {}
        for v in set(names):
            grams = {v[i : i + 2] for i in range(len(v) - 1)} & set(known)
            if grams and all(known[g] & at for g in grams):
                score[v] = sum(len(known[g] & at) for g in grams)
        want |= {(rank, v) for v, s in score.items() if s == max(score.values())}
    for batch in (1, 2, 2000):
        got = privacy.reidentify(aligned, sets, r, spec.attrs, spec, batch)
        assert {(x.rank, x.guess) for x in got.collect()} == want and got.count() == len(want)
    assert got._jdf.queryExecution().optimizedPlan().toString().count("Join") == 1  # values aren't joined with what fits


def test_one_filter_travels_from_join_to_join(spark, few):
    r = register(spark, few, 2)
    spec = LinkSpec()
    plan = encode.filters(r, encode.plan_of(r, spec), spec)._jdf.queryExecution().optimizedPlan()

    def nodes(p):
        yield p
        for i in range(p.children().size()):
            yield from nodes(p.children().apply(i))

    joins = [[n.output().apply(i).dataType().typeName() for i in range(n.output().size())] for n in nodes(plan) if n.nodeName() == "Join"]
    assert sum("struct" in x for x in joins) == len(ATTRIBUTES)
    assert max(x.count("struct") for x in joins) == 2  # the union so far and the value's own


def test_blocks_of_the_exhaustive_baseline_meet_without_a_shuffle(spark, few):
    got = baseline.exhaustive_counts(register(spark, few, 3), LinkSpec(), 7)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" in got and "FlatMapGroups" not in got
    assert got.count("Exchange") == 1  # of the counts of weights; blocks are read again, not copied to each other


def test_copies_of_a_text_are_one_record_that_counts_often(spark, tmp_path, monkeypatch):
    from timelink.plans import experiments

    texts = ["one text that others copy word by word " * 5] * 40 + ["One text that others copy word by word " * 5] * 10 + ["quite different words stand here alone " * 5, None]
    spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    made, pairs = [], block.pairs
    monkeypatch.setattr(experiments.block, "pairs", lambda keys: made.append(pairs(keys)) or made[0])
    got = experiments.near_copy_texts(spark, str(tmp_path), LinkSpec()).first()
    assert (got.matches, got.same_head, got.candidates) == (25 * 25, 20 * 20 + 5 * 5, 25 * 25)
    assert made[0].count() == 4  # two spellings at each of two owners


def test_pairs_of_one_round_meet_with_filters_and_entities(spark, few):
    r = register(spark, few, 3).persist()
    spec = LinkSpec(owners=3, sample=None)
    names = block.exact(r, "first_name", "last_name", keep=("entity",))
    entity = {(x.owner, x.rid): x.entity for x in r.collect()}
    plain = protocol.peer(r, spec, blocks=names.drop("entity")).scores
    got = protocol.peer(r, spec, blocks=names, tags=("entity",)).scores
    rows = got.collect()
    assert sorted(tuple(x[c] for c in plain.columns) for x in rows) == sorted(map(tuple, plain.collect())) and len(rows) > 100
    assert all((x.entity_a, x.entity_b) == (entity[x.owner_a, x.rid_a], entity[x.owner_b, x.rid_b]) for x in rows)
    assert "hashpartitioning(owner_" not in got._jdf.queryExecution().executedPlan().toString()
    for x in baseline.multiparty(r, spec, "off", names).collect():
        assert [x[f"entity_{o}"] for o in range(3)] == [entity[o, x[f"rid_{o}"]] for o in range(3)]
    cells = block.met(names, 3, ("entity",))
    assert sorted(map(tuple, cells.collect())) == sorted(map(tuple, block.met(names, carry=("entity",)).collect()))
    r.unpersist()


def test_settings_of_the_accuracy_runs_take_turns(spark, few, monkeypatch):
    import threading

    from timelink.plans import experiments

    now, most, lock, real = [], [], threading.Lock(), experiments.encoded_sides

    def watched(*args):
        with lock:
            now.append(1)
            most.append(len(now))
        try:
            return real(*args)
        finally:
            with lock:
                now.pop()

    monkeypatch.setattr(experiments, "encoded_sides", watched)
    got = experiments.accuracy_runs(register(spark, few, 2).persist(), (2, 3), LinkSpec(sample=None), ("no exact",), (1, 2), ("matcher, pooled",))
    assert [x[:3] for x in got] == [(n, "no exact", k) for n in (2, 3) for k in (1, 2)] and max(most) == 1


@pytest.mark.parametrize("run", [lambda r: baseline.pooled(r, LinkSpec()), lambda r: baseline.segmented_plain(r, LinkSpec()), lambda r: (x := protocol.with_matcher(r, LinkSpec(sample=None))) and (x.matches, x.scores, x.candidates)])
def test_candidates_are_made_once(spark, few, run):
    matches, scores, pairs = run(register(spark, few, 2))
    for frame, joins in ((pairs, 0), (scores, 3)):  # a side's filter each, and the veil
        plan = frame._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("Join") <= joins and "xxhash64" not in plan
    assert scores.count() == pairs.count() and matches.exceptAll(pairs).isEmpty()


def longest_method(df):
    """Bytes of the longest method that the JVM would have to interpret or compile for the frame's stages."""
    import re

    debug = getattr(getattr(df.sparkSession._jvm.org.apache.spark.sql.execution.debug, "package$"), "MODULE$")
    return max(map(int, re.findall(r"maxMethodCodeSize:(\d+)", debug.codegenString(df._jdf.queryExecution().executedPlan()))))


def test_candidates_of_many_parties_are_counted_in_compiled_code(spark, few):
    held = spark.conf.get("spark.sql.adaptive.enabled")
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        r = register(spark, few, 3)
        got = baseline.multiparty(r, LinkSpec(owners=3), "off", block.exact(r, "first_name", "last_name"))
        assert longest_method(got) <= bits.METHOD
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", held)


def test_long_methods_are_left_to_the_operators(spark, few):
    spark.conf.unset("spark.sql.codegen.hugeMethodLimit")
    r = register(spark, few, 2)
    protocol.peer(r, LinkSpec(sample=None))
    assert int(spark.conf.get("spark.sql.codegen.hugeMethodLimit")) <= bits.METHOD


def test_pairs_that_sound_alike_meet_with_their_filters(spark, few):
    r = register(spark, few, 2).persist()
    got = protocol.peer(r, LinkSpec(sample=None))
    plain = protocol.peer(r, LinkSpec(sample=None), blocks=block.phonetic(r))
    rows = got.scores.collect()
    assert sorted(map(tuple, rows)) == sorted(map(tuple, plain.scores.collect())) and len(rows) > 50 and got.candidates.columns == list(compare.PAIR)
    assert "hashpartitioning(owner_" not in got.scores._jdf.queryExecution().executedPlan().toString()
    r.unpersist()
