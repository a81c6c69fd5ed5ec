import numpy as np
import pytest
from pyspark.sql import functions as F
from tests_data import register_rows

from timelink.functions import bits
from timelink.functions.hashing import positions
from timelink.functions.scalar import qgrams
from timelink.operators import block, compare, decay, encode, mask
from timelink.plans import baseline, measures, privacy, protocol
from timelink.secure import additive, compare as order
from timelink.secure.ring import RingScheme
from timelink.secure.ringsum import ringsum
from timelink.sources.register import register
from timelink.sources.workload import classified, mix_fifth_exact, true_pairs
from timelink.spec import ATTRIBUTES, LinkSpec, horizon_days, paper_grid

TINY = "/root/testdata/sf0.001"
H = (91, 182, 365, 730, 1095, 1825, 2555)


@pytest.fixture(scope="module")
def reg(spark):
    return register(spark, TINY).persist()


# parameters


def test_spec_checks_its_values():
    assert LinkSpec.paper().horizons == paper_grid() and len(paper_grid()) == 14
    assert horizon_days(2, "year") == 730 and horizon_days(3, "month") == 90
    for bad in ({"horizons": (5, 3)}, {"threshold": 2}, {"bits": 2000}, {"owners": 1}):
        with pytest.raises(ValueError):
            LinkSpec(**bad)


def test_spec_wants_typed_columns(spark, reg):
    LinkSpec().validate(reg)
    with pytest.raises(TypeError):
        LinkSpec().validate(reg.withColumn("city", F.lit(1)))


# register


def test_register_golden_values(reg):
    rows = {r.rid: r for r in reg.where("rid < 2").collect()}
    assert (rows[0].entity, str(rows[0].t), rows[0].day, rows[0].first_name, rows[0].last_name, rows[0].street, rows[0].city, rows[0].zipcode) == (85, "1997-01-15", 745, "onha", "esen", "129 ount street", "thha nation_19", "21272")
    assert (rows[1].entity, rows[1].day, rows[1].street) == (134, 938, "48 thin street")
    assert [reg.select(a).distinct().count() for a in ATTRIBUTES] == [127, 185, 342, 172, 282]
    kinds = {r.kind: r.n for r in classified(reg).groupBy("kind").agg(F.count("*").alias("n")).collect()}
    # one entity's two records fall in one snapshot, so it is unique here; among all 1,500 records 967 repeat the one before
    assert kinds == {"exact": 966, "updated": 532, "unique": 2}
    assert mix_fifth_exact(reg).count() == 534 + classified(reg).where("kind = 'exact' and rid % 5 = 0").count()


@pytest.mark.parametrize(("owners", "pairs"), [(2, 3755), (3, 4988), (5, 5944), (7, 6431), (10, 6732)])
def test_true_pairs_golden(reg, owners, pairs):
    assert true_pairs(reg.withColumn("owner", F.col("snapshot") % owners)).first().true_pairs == pairs


# drift


def two_entities(spark):
    return register_rows(spark, [(0, 1, 1, 0, "a"), (0, 2, 1, 100, "b"), (0, 3, 2, 0, "a"), (0, 4, 2, 400, "a")])


def test_drift_of_two_entities(spark):
    got = {r.days: (r.n_change, r.n_keep) for r in decay.change_counts(two_entities(spark), ("last_name",), (100, 500)).collect()}
    assert got == {100: (1, 1), 500: (1, 0)}


def test_lifespan_of_a_run(spark):
    runs = decay.lifespans(register_rows(spark, [(0, 1, 1, 0, "a"), (0, 2, 1, 100, "a"), (0, 3, 1, 300, "b")]), ("last_name",)).collect()
    assert sorted((r.span, r.ended) for r in runs) == [(0, False), (300, True)]


def test_lifespan_golden(reg):
    one = reg.withColumn("owner", F.lit(0))
    got = [(r.n_change, r.n_keep) for r in decay.change_counts(one, ("last_name",), H, "lifespan").orderBy("days").collect()]
    assert got == [(0, 179), (0, 177), (0, 174), (6, 159), (12, 141), (30, 85), (35, 0)]


@pytest.mark.parametrize("mode", ["entity", "transition", "lifespan"])
def test_drift_grows_with_the_horizon(reg, mode):
    rates = decay.decays(decay.change_counts(reg, ATTRIBUTES, H, mode), guard="carry").orderBy("attr", "h_id").collect()
    for a in ATTRIBUTES:
        own = [r.rate for r in rates if r.attr == a]
        assert own == sorted(own)


def test_global_decay_adds_up(reg):
    r = reg.withColumn("owner", F.col("snapshot") % 3)
    counts = decay.change_counts(r, ATTRIBUTES, H[:3], "transition")
    keys = additive.keygen(96, seed=1)
    plain = sorted(map(str, protocol.global_decay(counts).collect()))
    assert sorted(map(str, protocol.global_decay(counts, keys).collect())) == plain


def test_guards(spark):
    counts = spark.createDataFrame([("a", 0, 10, 0, 0), ("a", 1, 20, 1, 3), ("a", 2, 30, 0, 0)], "attr string, h_id int, days int, n_change long, n_keep long")
    rate = lambda g: [r.rate for r in decay.decays(counts, guard=g).orderBy("h_id").collect()]
    assert rate("carry") == [0.0, 0.25, 0.25] and rate("one") == [1.0, 0.25, 1.0] and rate("null") == [None, 0.25, None]


def test_collision_golden(reg):
    one = reg.withColumn("owner", F.lit(0))
    got = {(r.attr, r.days): (r.n_agree, r.n_pair) for r in decay.pair_counts(one, ("first_name", "city", "zipcode"), (91, 365, 1825)).collect()}
    assert [got["first_name", h] for h in (91, 365, 1825)] == [(32, 10995), (37, 11170), (37, 11175)]
    assert [got["city", h][0] for h in (91, 365, 1825)] == [54, 61, 80] and got["zipcode", 1825][0] == 0


def test_record_pairs_match_a_join(reg):
    rows = [(r.owner, r.entity, r.day, r.city) for r in reg.collect()]
    got = {(r.owner, r.days): (r.n_agree, r.n_pair) for r in decay.pair_counts(reg, ("city",), (30, 365), "record").collect()}
    for owner in (0, 1):
        own = [x for x in rows if x[0] == owner]
        for h in (30, 365):
            near = [(x, y) for i, x in enumerate(own) for y in own[:i] if x[1] != y[1] and abs(x[2] - y[2]) <= h]
            assert got[owner, h] == (sum(x[3] == y[3] for x, y in near), len(near))


def test_horizons(reg):
    assert decay.gen_horizons(reg, 6, 10**6, 10, rule="tight") == [4, 9, 15, 22, 28, 39]
    q = decay.gen_horizons(reg, 5, 10**6, 10)
    assert q == sorted(set(q)) and len(q) == 5
    assert decay.gen_horizons(reg, 5, 10**6, 10_000) == []
    with pytest.raises(ValueError):
        decay.fixed_horizons([3, 3])


def test_horizon_lookup(spark):
    gaps = spark.createDataFrame([(0,), (10,), (11,), (20,), (25,)], "gap int")
    assert [r[0] for r in gaps.select(decay.horizon_of("gap", (10, 20))).collect()] == [0, 0, 1, 1, 1]


def test_samples_are_stable(reg):
    for unit in ("record", "entity"):
        a = sorted(r.rid for r in decay.sample(reg, 100, 3, unit).collect())
        b = sorted(r.rid for r in decay.sample(reg.repartition(7), 100, 3, unit).collect())
        assert a == b and 150 <= len(a) <= 260
    assert decay.sample(reg, 100, 3, "record").groupBy("owner").count().where("count <> 100").count() == 0


def test_expert_decays(spark):
    assert decay.expert_decays(spark, [("a", 0, 10, 0.3)]).first().num == 300_000
    with pytest.raises(ValueError):
        decay.expert_decays(spark, [("a", 0, 10, 1.3)])


# encodings


def test_qgrams(spark):
    df = spark.createDataFrame([(None,), ("",), ("a",), ("abab",)], "v string")
    assert [r[0] for r in df.select(qgrams("v")).collect()] == [[], [], ["a"], ["ab", "ba"]]
    assert df.select(qgrams("v", 2, True)).collect()[2][0] == ["_a", "a_"]


def test_lengths_count_owners_alike(spark):
    r = register_rows(spark, [(0, 1, 1, 0, "abcd"), (0, 2, 1, 1, "abcd"), (1, 3, 2, 0, "abcdef")])
    assert encode.global_lengths(encode.avg_lengths(r, ("last_name",))).first().avg_len == 5


def test_bit_plan(reg):
    plan = encode.plan_of(reg, LinkSpec())
    assert [s.length for s in plan] == [102, 120, 345, 317, 116] and sum(s.length for s in plan) == 1000
    tight = encode.bit_plan(dict.fromkeys(ATTRIBUTES, 0.0) | {"street": 99.0}, LinkSpec(bits=10, positions=2))
    assert min(s.length for s in tight) >= 1 and sum(s.length for s in tight) == 10


def python_filter(values, plan, spec, order_):
    import hashlib

    out = set()
    for a, v in values.items():
        s = next(x for x in plan if x.attr == a)
        grams = {v} if 0 < len(v or "") < spec.q else {v[i : i + spec.q] for i in range(len(v or "") - spec.q + 1)}
        for g in grams:
            h = hashlib.sha256(f"{spec.secret}|{a}|{g}".encode()).hexdigest()
            u, w = int(h[:8], 16), int(h[8:16], 16)
            out |= {order_[s.offset + (u + j * w) % s.length] for j in range(spec.hashes)}
    return out


def test_filters_match_plain_python(reg):
    spec = LinkSpec()
    plan, order_ = encode.plan_of(reg, spec), encode.order_list(spec)
    assert sorted(order_) == list(range(1000))
    rows = encode.filters(reg.where("rid < 40"), plan, spec, keep=("rid", *ATTRIBUTES)).select("rid", *ATTRIBUTES, bits.set_positions(F.col("f"), 1000).alias("ones"), bits.weight(F.col("f"), 1000).alias("w")).collect()
    for r in rows:
        want = python_filter({a: r[a] for a in ATTRIBUTES}, plan, spec, order_)
        assert set(r.ones) == want and r.w == len(want)


def test_words_survive_binary(reg):
    spec = LinkSpec()
    enc = encode.filters(reg.where("rid < 10"), encode.plan_of(reg, spec), spec)
    back = enc.select("f", bits.from_binary(bits.to_binary(F.col("f"), 1000), 1000).alias("g"))
    assert all(tuple(r.f) == tuple(r.g) for r in back.collect())


def test_null_values_set_no_bits(spark):
    spec = LinkSpec(attrs=("last_name",))
    r = register_rows(spark, [(0, 1, 1, 0, None), (0, 2, 1, 1, ""), (1, 3, 2, 0, "x")])
    got = {x.rid: x.w for x in encode.filters(r, [encode.Segment("last_name", 1000, 0)], spec).select("rid", bits.weight(F.col("f"), 1000).alias("w")).collect()}
    assert got[1] == got[2] == 0 and 0 < got[3] <= 30


def test_hash_positions_are_in_range(spark):
    p = spark.range(1).select(positions(F.lit("ab"), F.lit("city"), 30, 117, "s").alias("p")).first().p
    assert len(p) == 30 and all(0 <= x < 117 for x in p)


# veils


def test_veil_counts(spark):
    rates = spark.createDataFrame([("a", h, h, n, 10) for h, n in ((0, 0), (1, 3), (2, 10))], "attr string, h_id int, days int, num long, den long")
    assert [r.n1 for r in mask.bit_counts(rates, [encode.Segment("a", 10, 0)]).orderBy("h_id").collect()] == [10, 7, 0]


def test_veils_hold_their_counts_and_nest(reg):
    spec = LinkSpec()
    plan = encode.plan_of(reg, spec)
    rates = decay.decays(decay.change_counts(reg, ATTRIBUTES, spec.horizons))
    counts = mask.bit_counts(rates, plan).collect()
    masks = encode.segment_masks(plan, spec)
    for nested in (False, True):
        veils = mask.veil_words(counts, plan, spec, 1, nested)
        for c in counts:
            assert sum((x & y).bit_count() for x, y in zip(veils[c.h_id], masks[c.attr], strict=True)) == c.n1
    for h in range(1, len(spec.horizons)):
        assert all(x & ~y == 0 for x, y in zip(veils[h], veils[h - 1], strict=True))


# blocking and comparison


def test_identical_filters_always_meet(reg):
    spec = LinkSpec()
    same = reg.where("owner = 0").limit(50)
    two = same.unionByName(same.withColumn("owner", F.lit(1)))
    enc = encode.filters(two, encode.plan_of(reg, spec), spec).persist()
    for mode in ("sampled", "split"):
        pairs = block.pairs(block.hamming(enc, spec.but(rounds=4), mode))
        assert pairs.where("rid_a = rid_b").count() == 50
        assert sorted(map(str, pairs.collect())) == sorted(map(str, block.pairs(block.hamming(enc, spec.but(rounds=4), mode), "distinct").collect()))
    masks = block.round_masks(spec, "split")
    assert len(masks) == 200 and all(sum(m[i] for m in masks[:10]) == (1 << 63) - 1 for i in range(15))
    sims = compare.dice(pairs.where("rid_a = rid_b"), enc, spec)
    assert {r.sim for r in sims.collect()} == {1.0}


def test_dice_values(spark):
    spec = LinkSpec(bits=63, attrs=("a",), positions=1)
    row = lambda x: (x,)
    df = spark.createDataFrame([(row(0b111111), row(0b1110000 >> 1)), (row(0), row(0))], "fa struct<w0:long>, fb struct<w0:long>")
    got = [(r.common, r.sim) for r in compare.scores(df, spec).collect()]
    assert got[0] == (3, round(6 / 9, 6)) and got[1] == (0, 0.0)


def test_soundex_examples(spark):
    from timelink.catalog import _soundex

    names = ["Robert", "Rupert", "Tymczak"]
    got = [r[0] for r in spark.createDataFrame([(n,) for n in names], "n string").select(F.soundex("n")).collect()]
    assert got == ["R163", "R163", "T522"] == [_soundex(n) for n in names]


def test_zero_drift_equals_no_veil(reg):
    spec = LinkSpec(rounds=4)
    plan = encode.plan_of(reg, spec)
    enc = encode.filters(reg, plan, spec)
    pairs = block.pairs(block.exact(reg, "last_name", "city", "street"))
    none = decay.expert_decays(reg.sparkSession, [(a, i, h, 0.0) for a in ATTRIBUTES for i, h in enumerate(spec.horizons)])
    all_ = decay.expert_decays(reg.sparkSession, [(a, i, h, 1.0) for a in ATTRIBUTES for i, h in enumerate(spec.horizons)])
    plain = {(r.rid_a, r.rid_b): r.sim for r in compare.dice(pairs, enc, spec).collect()}
    veiled = {(r.rid_a, r.rid_b): r.sim for r in compare.veiled_dice(pairs, enc, mask.shared(none, plan, spec), spec).collect()}
    assert plain == veiled and plain
    assert {r.sim for r in compare.veiled_dice(pairs, enc, mask.shared(all_, plan, spec), spec).collect()} == {0.0}


def test_weight_bound_keeps_all_matches(reg):
    spec = LinkSpec()
    plan = encode.plan_of(reg, spec)
    enc = encode.filters(reg, plan, spec)
    veils = mask.shared(decay.decays(decay.change_counts(reg, ATTRIBUTES, spec.horizons)), plan, spec)
    pairs = block.pairs(block.exact(reg, "last_name"))
    a, b = (compare.classify(compare.veiled_dice(pairs, enc, veils, spec, bound=x), spec.threshold) for x in (False, True))
    assert sorted(map(str, a.collect())) == sorted(map(str, b.collect()))


def test_worked_example(spark):
    """Six records in the shape of the worked example: time tells the true pair from a look-alike."""
    cols = ("first_name", "last_name", "street")
    rows = [  # owner, rid, entity, day, values
        (0, 1, 1, 0, ("martha", "kovacs", "12 elm road")),
        (1, 4, 1, 3000, ("martha", "linden", "84 harbour lane")),
        (1, 6, 3, 20, ("marthe", "kovacs", "12 elm rode")),
        (0, 2, 2, 10, ("jonas", "petrov", "5 mill street")),
        (1, 3, 2, 1500, ("jonas", "petrov", "77 castle square")),
        (0, 5, 2, 2900, ("jonas", "petrov", "77 castle square")),
    ]
    df = spark.createDataFrame([(o, r, e, d, *v) for o, r, e, d, v in rows], "owner int, rid long, entity long, day int, " + ", ".join(f"{c} string" for c in cols))
    spec = LinkSpec(attrs=cols, horizons=(365, 3650))
    experts = decay.expert_decays(spark, [(a, i, h, p) for a, ps in (("first_name", (0.0, 0.02)), ("last_name", (0.05, 0.95)), ("street", (0.1, 0.97))) for i, (h, p) in enumerate(zip(spec.horizons, ps, strict=True))])
    blocks = block.exact(df.withColumn("all", F.lit("x")), "all")
    timed = {(r.rid_a, r.rid_b): r.sim for r in protocol.with_matcher(df, spec, decays=experts, blocks=blocks).scores.collect()}
    plain = {(r.rid_a, r.rid_b): r.sim for r in baseline.pooled(df, spec, blocks)[1].collect()}
    assert timed[1, 4] > spec.threshold > plain[1, 4]
    assert timed[1, 4] > timed[1, 6] and plain[1, 6] > plain[1, 4]
    assert timed[2, 3] > spec.threshold


# secure building blocks


def test_additive_scheme():
    public, secret = additive.keygen(128, seed=3)
    c = additive.add(public, *(additive.encrypt(public, x) for x in (5, 7, 900)))
    assert additive.decrypt(secret, c) == 912
    assert additive.encrypt(public, 5) != additive.encrypt(public, 5)


def test_private_order():
    keys = additive.keygen(64, seed=2)
    for x in range(16):
        for y in range(16):
            assert order.greater(x, y, 4) == (x > y)
    for x, y in ((3, 9), (9, 3), (7, 7), (0, 0), (15, 14)):
        assert order.greater(x, y, 4, keys) == (x > y)
    assert order.maximum([3, 11, 7], 4, keys) == 11
    for a, b in ((0, 0), (5, 15), (20, 5), (0, 25)):
        want = next((i for i, h in enumerate((10, 20)) if abs(a - b) <= h), 1)
        assert order.private_horizon(a, b, (10, 20), 8) == want
    assert order.private_horizon(0, 15, (10, 20), 8, keys) == 1


def test_ring_dot():
    scheme = RingScheme(n=64, t=128)
    ones = lambda s: [i for i, c in enumerate(s) if c == "1"]
    dot = lambda a, b: scheme.dot(scheme.encrypt(scheme.pack_forward(a)), scheme.encrypt(scheme.pack_backward(b)))
    assert dot(ones("1011"), ones("1101")) == 2
    rng = np.random.default_rng(0)
    for _ in range(5):
        a, b = (sorted(rng.choice(64, 40, replace=False).tolist()) for _ in range(2))
        assert dot(a, b) == len(set(a) & set(b))


def test_secure_sum():
    assert ringsum([5, 7, 9]) == 21
    with pytest.raises(ValueError):
        ringsum([5, 7])


def test_private_dice_equals_plain(reg):
    spec = LinkSpec()
    plan = encode.plan_of(reg, spec)
    enc = encode.filters(reg, plan, spec)
    veils = mask.independent(protocol.local_decay(decay.change_counts(reg, ATTRIBUTES, spec.horizons)), plan, spec)
    pairs = block.pairs(block.exact(reg, *ATTRIBUTES)).limit(6).persist()
    a = sorted(map(str, compare.independent_dice(pairs, enc, veils, spec).collect()))
    assert sorted(map(str, protocol.private_dice(pairs, enc, veils, spec).select(*compare.PAIR, "h_id", "common", "weight_a", "weight_b", "sim").collect())) == a and len(a) == 6


# baselines, measures, privacy


def test_multiparty_rules(spark, reg):
    r = reg.withColumn("owner", F.col("snapshot").cast("int") % 3)
    spec = LinkSpec(owners=3)
    blocks = block.exact(r, "first_name", "last_name")
    off, all_, any_ = ({(x.rid_0, x.rid_1, x.rid_2): x.sim for x in baseline.multiparty(r, spec, rule, blocks).collect()} for rule in ("off", "all", "any"))
    hit = lambda d: {k for k, s in d.items() if s >= spec.threshold}
    assert hit(off) == hit(all_) and set(any_) <= set(all_) <= set(off) and off
    with pytest.raises(ValueError):
        baseline.multiparty(reg, LinkSpec(owners=2))
    with pytest.raises(ValueError):
        baseline.multiparty(r, spec, "off", blocks, most=3)


def test_accuracy_counts(reg):
    spec = LinkSpec()
    res = protocol.with_matcher(reg, spec)
    row = measures.accuracy(res.matches, res.candidates, reg).first()
    assert row.true_pairs == 3755 and row.matched <= row.compared
    truth = {(r.owner, r.rid): r.entity for r in reg.collect()}
    got = res.matches.collect()
    assert row.matched_true == sum(truth[r.owner_a, r.rid_a] == truth[r.owner_b, r.rid_b] for r in got)


def test_student_p_values():
    # published two-sided critical values
    for t, df, p in ((12.706, 1, 0.05), (2.776, 4, 0.05), (2.228, 10, 0.05), (3.169, 10, 0.01), (1.96, 100000, 0.05)):
        assert abs(measures.student_p(t, df) - p) < 2e-4
    assert abs(measures.student_p(0.0, 5) - 1) < 1e-12


def test_visibility(reg):
    spark, spec = reg.sparkSession, LinkSpec()
    res = protocol.with_matcher(reg, spec, rounds=3)
    table = res.transcript.table(spark)
    privacy.assert_visibility(table, "matcher")
    assert {r.artifact for r in table.collect()} >= {"sealed comparison", "encrypted counts", "encrypted sums", "filters", "veils"}
    few = block.exact(reg.where("entity < 40"), *ATTRIBUTES)
    sealed = protocol.peer(reg, spec, secure=True, blocks=few)
    privacy.assert_visibility(sealed.transcript.table(spark), "peer")
    assert sealed.transcript.table(spark, sizes=True).where("artifact = 'encrypted veiled filters' and rows > 0").count() == 1
    with pytest.raises(AssertionError):  # the plain twin passes filters on, and the transcript says so
        privacy.assert_visibility(protocol.peer(reg, spec, blocks=few).transcript.table(spark), "peer")
    with pytest.raises(ValueError):
        protocol.release(res.matches, reg, ("entity",))


def test_leaks_have_no_allowed_name(reg):
    """What a message is comes from its frame, so plain data can't travel under another name."""
    spec = LinkSpec()
    counts = decay.change_counts(reg, spec.attrs, spec.horizons)
    keys = additive.keygen(128, seed=1)
    sealed = protocol.sealed_counts(counts, keys[0])
    for leak in (counts, decay.decays(counts), reg, reg.select("owner", "rid", "last_name"), sealed.join(counts, ["owner", "attr", "h_id", "days"])):
        log = protocol.Transcript()
        log.send("decay", "owner", "matcher", sealed)
        privacy.assert_visibility(log.table(reg.sparkSession), "matcher")
        log.send("decay", "owner", "matcher", leak)
        with pytest.raises(AssertionError):
            privacy.assert_visibility(log.table(reg.sparkSession), "matcher")
    log = protocol.Transcript()
    log.send("encode", "owner", "owner", reg.select("owner", "rid", "day"))  # stamps are for the matcher only
    with pytest.raises(AssertionError):
        privacy.assert_visibility(log.table(reg.sparkSession), "peer")


def test_ciphertexts_change_no_match(reg):
    spec = LinkSpec()
    rates = decay.decays(decay.change_counts(decay.sample(reg, spec.sample, spec.seed), spec.attrs, spec.horizons))
    a, b = (sorted(map(str, protocol.with_matcher(reg, spec, decays=d).matches.collect())) for d in (rates, None))
    assert a == b and a
    few = block.exact(reg.where("entity < 60"), *ATTRIBUTES)
    a, b = (sorted(map(str, protocol.peer(reg, spec, secure=x, blocks=few).scores.select(*compare.PAIR, "h_id", "common", "sim").collect())) for x in (False, True))
    assert a == b and a


def test_agreed_horizons_are_the_largest_proposals(reg):
    spec = LinkSpec()
    keys = additive.keygen(64, seed=4)
    r3 = reg.withColumn("owner", F.col("snapshot").cast("int") % 3)
    assert protocol.agreed_horizons(r3, spec, 4, keys) == decay.gen_horizons(r3, 4, None, spec.min_entities)


def test_private_horizon_columns(spark):
    g = spark.range(0, 40).selectExpr("cast(id as int) as day_a").crossJoin(spark.range(0, 40).selectExpr("cast(id as int) as day_b"))
    hs = (5, 12, 20)
    got = g.select("day_a", "day_b", order.horizon_column(F.col("day_a"), F.col("day_b"), hs, 8).alias("h")).collect()
    assert all(r.h == order.private_horizon(r.day_a, r.day_b, hs, 8) for r in got)
    few = g.where("day_a % 13 = 0 and day_b % 7 = 0")
    table = order.horizon_table(few, hs, additive.keygen(64, seed=2), 8).collect()
    assert len(table) == few.count() and all(r.h_id == order.private_horizon(r.day_a, r.day_b, hs, 8) for r in table)


def test_ring_noise_differs_between_processes():
    import pickle

    scheme = RingScheme(n=64, t=128)
    a, b = (pickle.loads(pickle.dumps(scheme)) for _ in range(2))
    m = a.pack_forward([1, 5])
    x, y = a.encrypt(m), b.encrypt(m)
    assert any((p != q).any() for p, q in zip(x.parts, y.parts, strict=True))
    assert scheme.dot(x, b.encrypt(b.pack_backward([5, 9]))) == 1
    assert (RingScheme(n=64, t=128).secret != scheme.secret).any() and (RingScheme(n=64, t=128, seed=1).secret == RingScheme(n=64, t=128, seed=1).secret).all()


def test_large_blocks_are_met_in_cells(reg):
    keys = block.exact(reg, "city")
    whole = sorted(map(str, block.pairs(keys).collect()))
    assert sorted(map(str, block.pairs(keys, cell=3).collect())) == whole == sorted(map(str, block.pairs(keys, "distinct", cell=7).collect()))
    assert len(whole) == len(set(whole)) > 100


def test_first_round_of_two_filters(reg):
    spec = LinkSpec(rounds=6, positions=20)
    enc = encode.filters(reg.where("rid < 200"), encode.plan_of(reg, spec), spec)
    keys = {}
    for r in block.hamming(enc, spec).collect():
        keys.setdefault((r.owner, r.rid), {})[r.round] = r.key
    pairs = compare.attach(block.pairs(block.hamming(enc, spec)), enc).select(*compare.PAIR, block.first_round(F.col("fa"), F.col("fb"), spec).alias("k")).collect()
    assert pairs
    for p in pairs:
        a, b = keys[p.owner_a, p.rid_a], keys[p.owner_b, p.rid_b]
        assert p.k == min(r for r in a if a[r] == b[r])


def test_tiny_attack_succeeds(spark):
    spec = LinkSpec(attrs=("last_name",), hashes=3)
    values = ["aaaa"] * 3 + ["bbbb"] * 2 + ["cccc"]
    r = register_rows(spark, [(0, i, i, 0, v) for i, v in enumerate(values)])
    enc = encode.filters(r, [encode.Segment("last_name", 1000, 0)], spec)
    graded = privacy.attack(enc.select("owner", "rid", "f"), r, ("last_name",), 10, spec).collect()
    assert [g.outcome for g in graded] == ["one-to-one"] * 3
    rates = privacy.attack_rates(spark.createDataFrame(graded)).collect()
    assert sum(x.percent for x in rates) == 100


def test_plans_are_what_they_should_be(reg):
    spec = LinkSpec()
    plan = encode.plan_of(reg, spec)
    enc = encode.filters(reg, plan, spec)
    veils = mask.shared(decay.decays(decay.change_counts(reg, ATTRIBUTES, spec.horizons)), plan, spec)
    text = compare.veiled_dice(block.pairs(block.hamming(enc, spec)), enc, veils, spec)._jdf.queryExecution().explainString(reg.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("simple"))
    assert "CartesianProduct" not in text and "Python" not in text and "BroadcastNestedLoop" not in text and "BroadcastHashJoin" in text
