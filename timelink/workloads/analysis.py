"""Measures, costs, privacy and secure building blocks."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from ..operators import block, encode
from ..plans import baseline, cost, experiments, measures, privacy, protocol
from ..secure import additive, compare as order
from ..secure.ring import RingScheme
from ..secure.ringsum import ringsum_column
from ..sources.tables import handed_over, table
from ..spec import ATTRIBUTES
from .base import HORIZONS, REG, SPEC, reg, stacked, stored, with_
from .drift import _H, _RATE, DEC, ENTITY, NEAR_PAIRS, OWN, SAMPLED, STEPS
from .encodings import ENCODED, INDEPENDENT, POOLED, SHARED, W, _rates, encoded
from .linkage import _CHAIN, JOINED, MATCH, NAMED, OWNED, P, PLAIN, SAME, VEILED, _count, _named, _qgram_sql, accuracy_sql

ONE = ("first_name",)  # frequencies of pairs of attributes tie throughout on a small register
TWO = ("first_name", "last_name")
SPEC1, SPEC2 = SPEC.but(attrs=ONE), SPEC.but(attrs=TWO)
TOPS = (10, 20, 50, 100)
#: Numbers of owners in the registered experiments; python -m timelink.plans.experiments runs 2, 3, 5, 7 and 10, and every combination of attributes.
OWNERS, TESTED, PARTIES = (2, 5, 10), (2, 3), (3, 5)
CURVE_SIZES = (750, 7500)
_CODE = " || ',' || ".join(f"CAST({w} AS VARCHAR)" for w in W)


def ATTACK(attrs: tuple[str, ...], ties: str = "skip") -> list[str]:
    value = " || chr(31) || ".join(f"r.{a}" for a in attrs)
    once = "GROUP BY n HAVING count(*) = 1"
    return [
        *ENCODED(2, attrs),
        f"code AS MATERIALIZED (SELECT e.owner, e.rid, {_CODE} AS enc, {value} AS value FROM enc e JOIN reg r ON r.owner = e.owner AND r.rid = e.rid)",
        *(f"{n}0 AS (SELECT {k}, count(*) AS n FROM code GROUP BY {k}), {n}1 AS (SELECT n, {f'min({k}) AS {k}' if ties == 'skip' else k} FROM {n}0 {once if ties == 'skip' else ''}), {n}2 AS (SELECT *, row_number() OVER (ORDER BY n DESC, {k}) AS rank FROM {n}1 ORDER BY n DESC, {k} LIMIT 100)" for n, k in (("fe", "enc"), ("fv", "value"))),
        "al AS MATERIALIZED (SELECT CAST(e.rank AS INTEGER) AS rank, enc, value, e.n AS n_enc, v.n AS n_value FROM fe2 e JOIN fv2 v ON v.rank = e.rank)",
        "wd AS (SELECT rank, unnest(string_split(enc, ','))::BIGINT AS w, generate_subscripts(string_split(enc, ','), 1) - 1 AS i FROM al)",
        "ob AS MATERIALIZED (SELECT rank, CAST(i * 63 + b AS INTEGER) AS pos FROM (SELECT *, unnest(range(0, 63)) AS b FROM wd) WHERE (w >> b) & 1 = 1)",
        "vt AS MATERIALIZED (SELECT DISTINCT value FROM code)",
        "vp AS (SELECT value, unnest(string_split(value, chr(31))) AS v FROM vt)",
        "vg AS MATERIALIZED (SELECT DISTINCT value, gram FROM (SELECT value, CASE WHEN length(v) < 2 THEN v ELSE substr(v, CAST(i AS INTEGER), 2) END AS gram FROM (SELECT value, v, unnest(range(1, greatest(length(v) - 1, 1) + 1)) AS i FROM vp)) WHERE gram <> '')",
        "ag AS (SELECT al.rank, gram FROM al JOIN vg ON vg.value = al.value)",
        "gs AS MATERIALIZED (SELECT h.pos, h.gram FROM (SELECT pos, gram, count(*) AS c FROM ob JOIN ag ON ag.rank = ob.rank GROUP BY 1, 2) h JOIN (SELECT gram, count(*) AS n FROM ag GROUP BY 1) t ON t.gram = h.gram AND t.n = h.c)",
    ]


ATTACKED = ATTACK(ONE)
GRADED = [
    "fit AS (SELECT o.rank, g.gram, count(*) AS bits FROM ob o JOIN gs g ON g.pos = o.pos GROUP BY 1, 2)",
    "kg AS (SELECT value, gram FROM vg WHERE gram IN (SELECT gram FROM gs))",
    "need AS (SELECT value, count(*) AS need FROM kg GROUP BY 1)",
    "sco AS (SELECT f.rank, k.value, count(*) AS have, sum(bits) AS score FROM fit f JOIN kg k ON k.gram = f.gram GROUP BY 1, 2)",
    "gue AS (SELECT rank, value AS guess FROM (SELECT s.rank, s.value, s.score, max(s.score) OVER (PARTITION BY s.rank) AS most FROM sco s JOIN need n ON n.value = s.value AND n.need = s.have) WHERE score = most)",
    "grd AS (SELECT al.rank, CASE WHEN g.k IS NULL THEN 'none' WHEN g.hit AND g.k = 1 THEN 'one-to-one' WHEN g.hit THEN 'one-to-many' ELSE 'wrong' END AS outcome FROM al LEFT JOIN (SELECT gue.rank, count(*) AS k, bool_or(EXISTS (SELECT 1 FROM code c JOIN al a ON a.enc = c.enc WHERE a.rank = gue.rank AND c.value = gue.guess)) AS hit FROM gue GROUP BY gue.rank) g ON g.rank = al.rank)",
]


def _filters(s, d, spec):
    r = reg(s, d)
    return r, handed_over(encode.filters(r, encode.plan_of(r, spec), spec, keep=("owner", "rid")), "attacked")


def _aligned(s, d):
    r, enc = _filters(s, d, SPEC1)
    return privacy.align(enc, r, 100, ONE, SPEC1)


def _gram_sets(s, d):
    return privacy.gram_sets(_aligned(s, d), SPEC1)


def _graded(s, d):
    r, enc = _filters(s, d, SPEC1)
    return privacy.attack(enc, r, ONE, 100, SPEC1)


def _graded_two(s, d):
    r, enc = _filters(s, d, SPEC2)
    return privacy.attack_counts(privacy.attack(enc, r, TWO, 100, SPEC2, ties="keep"), TOPS)


def _weights(s, d):
    r, plan, enc = encoded(s, d)
    from ..operators import mask

    return measures.weight_histogram(enc, SPEC, mask.shared(_rates(r), plan, SPEC))


def _weight_attack(s, d):
    return privacy.weight_attack(_weights(s, d))


def _keys():
    return additive.keygen(SPEC.key_bits, seed=5)


def _sealed(s, d):
    from ..operators import decay

    counts = decay.change_counts(reg(s, d, 3), ATTRIBUTES, HORIZONS, "transition")
    return protocol.global_decay(counts, _keys())


def _compare_grid(s, d):
    """Quantity against the day of the month it was shipped, one comparison for each two values that some line item has."""
    g = table(s, d, "lineitem").select(F.col("l_quantity").cast("long").alias("x"), F.dayofmonth("l_shipdate").alias("y")).dropna().distinct()
    return g.select("x", "y", order.greater_column(F.col("x"), F.col("y"), 6).alias("greater"))


def _private_max(s, d):
    from ..operators import decay

    g = decay.gaps(reg(s, d, 3)).groupBy("owner").agg(F.max("gap").alias("m")).orderBy("owner").collect()
    return s.createDataFrame([(order.maximum([r.m for r in g], 16, _keys()),)], "private_max long")


def _private_horizons(s, d):
    """The horizon of the stamps of an entity's neighbouring records by id, in steps of 150 days, once for each two stamps that some entity has."""
    w = Window.partitionBy("entity").orderBy("rid")
    g = reg(s, d).select(F.lag("day").over(w).alias("a"), F.col("day").alias("b")).where("a is not null").selectExpr("a div 150 * 150 AS a", "b div 150 * 150 AS b").distinct()

    @F.pandas_udf("int")
    def horizon(a: pd.Series, b: pd.Series) -> pd.Series:
        return pd.Series([order.private_horizon(int(x), int(y), HORIZONS, 12) for x, y in zip(a, b, strict=True)], dtype="int32")

    return g.select("a", "b", horizon("a", "b").alias("h_id"))


def _ring(s, d):
    """Encrypted inner products of all pairs of the register's exact blocks (all attributes equal): the ring path on what blocking left."""
    r, plan, enc = encoded(s, d)
    from ..operators import mask

    local = _rates(r, ("owner", "attr"))
    pairs = block.pairs(block.common(block.exact(r, "first_name", "last_name", "street", "city", "zipcode")))
    return protocol.private_dice(pairs, enc, mask.independent(local, plan, SPEC), SPEC, RingScheme())


def _secure_sum(s, d):
    r = reg(s, d, 3).groupBy("entity").pivot("owner", [0, 1, 2]).count().na.fill(0)
    return r.select("entity", ringsum_column([F.col("0"), F.col("1"), F.col("2")], F.col("entity")).cast("long").alias("total"))


def _significance(s, d):
    """Paired t-tests of the time-aware scheme against pooled filters, on precision and recall over 2 to 5 attributes."""
    t = experiments.significance(handed_over(reg(s, d), "register"), TESTED, SPEC, "no exact")
    return t.select("owners", "metric", "n", F.round("t", 6).alias("t"), F.round("df", 6).alias("df"), F.round("p", 6).alias("p"))


def _by_owners(s, d):
    """Accuracy of veiled and pooled filters by a matcher for each number of owners and mix."""
    rows = experiments.accuracy_runs(handed_over(reg(s, d), "register"), OWNERS, SPEC, tuple(experiments.MIXES), (len(ATTRIBUTES),), ("matcher, veiled", "matcher, pooled"))
    names = ("matched", "matched_true", "compared", "true_pairs", "precision_classified", "recall")
    return s.createDataFrame([(n, mix, scheme, *(row[x] for x in names)) for n, mix, _, scheme, row in rows], "owners int, mix string, scheme string, matched long, matched_true long, compared long, true_pairs long, precision_classified double, recall double")


def _multiparty(s, d):
    return experiments.multiparty_accuracy(handed_over(reg(s, d), "register"), PARTIES, SPEC)


def _attack_scenarios(s, d):
    """All five attributes in the four scenarios, by the most frequent 10, 20, 50 and 100 values; ties are ranked by the value itself."""
    return experiments.attacks(handed_over(reg(s, d), "register"), SPEC, ATTRIBUTES)


def _curves(s, d):
    """Drift and collision by horizon in samples of two sizes: where a curve falls, and where it ends."""
    from ..operators import decay

    r, curves = reg(s, d), []
    for n in CURVE_SIZES:
        some = handed_over(decay.sample(r, n, "curve"), "curve")
        curves.append(("drift", n, decay.decays(decay.change_counts(some, ATTRIBUTES, HORIZONS))))
        pairs = decay.pair_counts(some, ATTRIBUTES, HORIZONS).withColumn("n_other", F.col("n_pair") - F.col("n_agree"))
        curves.append(("collision", n, decay.decays(pairs, "n_agree", "n_other")))
    return measures.decay_curves(curves).groupBy("kind", "size", "attr").agg(F.count_if("falls").alias("falls"), F.min("rate").alias("least"), F.max("rate").alias("most"))


def _curves_sql() -> str:
    parts, ctes = [], [REG(), _H]
    for n in CURVE_SIZES:
        smp = [SAMPLED(n, "curve"), *(c.replace("FROM reg ", "FROM smp ") for c in STEPS), OWN, ENTITY, DEC]
        near = [SAMPLED(n, "curve"), *NEAR_PAIRS("smp"), "counts AS (SELECT owner, attr, h_id, days, n_agree AS n_change, n_pair - n_agree AS n_keep FROM pc)", DEC]
        for kind, chain in (("drift", smp), ("collision", near)):
            falls = "rate < lag(rate) OVER (PARTITION BY attr ORDER BY h_id) AS falls"
            parts.append(f"(WITH {', '.join(chain)} SELECT '{kind}' AS kind, CAST({n} AS INTEGER) AS size, attr, count(*) FILTER (falls) AS falls, min(rate) AS least, max(rate) AS most FROM (SELECT attr, rate, {falls} FROM (SELECT attr, h_id, {_RATE} FROM dec)) GROUP BY attr)")
    return with_(*ctes) + " UNION ALL ".join(parts)


def _visibility(s, d):
    log = protocol.with_matcher(reg(s, d), SPEC).transcript.table(s)
    return log.select("step", "sender", "receiver", "artifact").unionAll(privacy.violations(log, "matcher").select("step", "sender", "receiver", F.concat(F.lit("not allowed: "), "artifact")))


def _visibility_peer(s, d):
    """What owners send each other on the path with encrypted products, and the one message of the plain twin that they mustn't."""
    r = reg(s, d)
    blocks = block.exact(r, *ATTRIBUTES)
    out = None
    for name, secure in (("sealed", True), ("plain twin", False)):
        log = protocol.peer(r, SPEC, secure=secure, blocks=blocks, sealed_stamps=False).transcript.table(s)
        rows = log.select(F.lit(name).alias("run"), "step", "artifact", F.lit(True).alias("allowed")).join(privacy.violations(log, "peer").select("step", "artifact", F.lit(True).alias("bad")), ["step", "artifact"], "left")
        rows = rows.select("run", "step", "artifact", F.col("bad").isNull().alias("allowed"))
        out = rows if out is None else out.unionAll(rows)
    return out


def _traffic(s, d):
    return privacy.traffic(protocol.with_matcher(stored(s, d), SPEC).transcript.table(s, sizes=True))


def _encoding_error(s, d):
    r, _, enc = encoded(s, d)
    from ..operators import compare

    pairs = _named(r)
    pooled = baseline.pooled_filters(r, SPEC)
    return measures.encoding_error(compare.dice(pairs, pooled, SPEC), baseline.plain_qgram(pairs, r, SPEC))


QUERIES = {
    "change_overview": lambda s, d: measures.change_overview(reg(s, d)),
    "weight_histogram": _weights,
    "weight_attack_overlap": _weight_attack,
    "cost_counters": lambda s, d: cost.counters(reg(s, d), SPEC),
    "k_levels": lambda s, d: privacy.k_levels(reg(s, d), HORIZONS, block.exact(reg(s, d), "last_name")),
    "decay_curves": _curves,
    "encoding_error": _encoding_error,
    "attack_alignment": _aligned,
    "attack_gram_sets": _gram_sets,
    "attack_grades": _graded,
    "attack_rates": lambda s, d: privacy.attack_rates(_graded(s, d)),
    "attack_counts_topn": lambda s, d: privacy.attack_counts(_graded(s, d), TOPS),
    "attack_two_attributes": _graded_two,
    "additive_sum_decrypted": _sealed,
    "private_compare_grid": _compare_grid,
    "private_max": _private_max,
    "private_horizon_grid": _private_horizons,
    "ring_dot_sample": _ring,
    "secure_sum_check": _secure_sum,
    "ttest_precision_recall": _significance,
    "accuracy_by_owners_matcher": _by_owners,
    "accuracy_by_owners_peer": _multiparty,
    "attack_scenarios": _attack_scenarios,
    "near_copy_texts": lambda s, d: experiments.near_copy_texts(s, d, SPEC),
    "transcript_matcher": _visibility,
    "transcript_peer": _visibility_peer,
    "transcript_traffic": _traffic,
}

_TR = "counts AS (SELECT owner, attr, h_id, days, count(*) FILTER (changed AND gap <= days) AS n_change, count(*) FILTER (NOT changed AND gap >= days) AS n_keep FROM tr, hz GROUP BY 1, 2, 3, 4)"
_OVER = " UNION ALL ".join(f"SELECT CAST({n} AS INTEGER) AS owners, snapshot % {n} AS owner, * FROM reg" for n in (2, 3, 5, 7, 10))
_CELLS = len(ATTRIBUTES) * len(HORIZONS)
_SENT = [
    ("decay", "owner", "matcher", "encrypted counts"), ("decay", "matcher", "owner", "encrypted sums"), ("encode", "owner", "owner", "average lengths"), ("encode", "owner", "matcher", "filters"),
    ("encode", "owner", "matcher", "stamps"), ("encode", "owner", "matcher", "veils"), ("compare", "matcher", "owner", "matched ids"),
]
_LEAK = "unnamed: owner int, rid bigint, day int, f struct"
_PEER = [f"('{run}', '{step}', '{what}', {what != _LEAK})" for run, more in (("sealed", ["horizon of pair", "encrypted veiled filters", "Hamming weights"]), ("plain twin", [_LEAK])) for step, what in [("encode", "average lengths"), ("block", "block keys"), *(("compare", m) for m in more), ("compare", "matched ids and similarities")]]


def _significance_sql() -> str:
    runs = " UNION ALL ".join(f"SELECT {n} AS owners, {k} AS run, '{scheme}' AS scheme, precision_classified, recall FROM ({accuracy_sql(scheme, n, 'no exact', ATTRIBUTES[:k])})" for n in TESTED for k in (2, 3, 4, 5) for scheme in ("veiled", "pooled"))
    long = " UNION ALL ".join(f"SELECT owners, run, '{m}' AS metric, max({m}) FILTER (scheme = 'veiled') - max({m}) FILTER (scheme = 'pooled') AS x FROM runs GROUP BY 1, 2" for m in ("precision_classified", "recall"))
    # four runs leave three degrees of freedom, for which the distribution has a closed form
    return with_(f"runs AS MATERIALIZED ({runs})", f"df0 AS ({long})", "tt AS (SELECT owners, metric, count(*) AS n, CASE WHEN stddev_samp(x) > 0 THEN avg(x) / (stddev_samp(x) / sqrt(count(*))) END AS t FROM df0 GROUP BY 1, 2)") + "SELECT CAST(owners AS INTEGER) AS owners, metric, n, round(t, 6) AS t, round(CAST(n - 1 AS DOUBLE), 6) AS df, round(1 - 2 / pi() * (atan(abs(t) / sqrt(3)) + abs(t) / sqrt(3) / (1 + t * t / 3)), 6) AS p FROM tt"


_SPLIT = """SELECT 'value grams' AS step, count(*) AS units FROM gr UNION ALL SELECT 'distinct grams', count(*) FROM (SELECT DISTINCT attr, gram FROM gr)"""
_HIST = f"SELECT h_id, weight, count(*) AS n FROM (SELECT -1 AS h_id, {_count('e')} AS weight FROM enc e UNION ALL SELECT m.h_id, {_count('e', 'm')} FROM enc e, veil m) GROUP BY 1, 2"
SQL = {
    "change_overview": with_(REG(), f"dl AS (SELECT owners, owner, entity, {', '.join(f'min({a}) <> max({a}) AS {a}' for a in ATTRIBUTES)} FROM ({_OVER.replace('* FROM', 'entity, ' + ', '.join(ATTRIBUTES) + ' FROM')}) GROUP BY 1, 2, 3)", f"pr AS (SELECT owners, owner, {', '.join(f'count(*) FILTER ({a}) AS {a}' for a in ATTRIBUTES)} FROM dl GROUP BY 1, 2)") + " UNION ALL ".join(f"SELECT owners, '{a}' AS attr, round(avg({a}), 6) AS avg_changed FROM pr GROUP BY 1" for a in ATTRIBUTES),
    "weight_histogram": with_(*ENCODED(), *SHARED) + _HIST,
    "cost_counters": with_(*_CHAIN) + f"SELECT 'records' AS step, count(*) AS units FROM reg UNION ALL SELECT 'values', count(*) FROM dv UNION ALL {_SPLIT} UNION ALL SELECT 'block keys', count(*) FROM bk",
    "k_levels": with_(REG(), "gp AS (SELECT owner, entity, day - lag(day) OVER (PARTITION BY owner, entity ORDER BY day, rid) AS gap FROM reg)", "own AS (SELECT owner, entity, min(gap) AS gap FROM gp WHERE gap > 0 GROUP BY 1, 2)", _H, "bl AS (SELECT count(*) AS n FROM reg GROUP BY last_name)")
    + "SELECT 'entities of a horizon' AS kind, CAST(min(e) AS DOUBLE) AS least FROM (SELECT owner, h_id, count(*) FILTER (gap <= days) AS e FROM own, hz GROUP BY 1, 2) UNION ALL SELECT 'records of a block', CAST(min(n) AS DOUBLE) FROM bl UNION ALL SELECT 'records by blocks', round(avg(n), 6) FROM bl",
    "attack_alignment": with_(*ATTACKED) + "SELECT rank, enc, value, n_enc, n_value FROM al",
    "attack_gram_sets": with_(*ATTACKED) + "SELECT pos, gram FROM gs",
    "attack_grades": with_(*ATTACKED, *GRADED) + "SELECT rank, outcome FROM grd",
    "attack_rates": with_(*ATTACKED, *GRADED) + "SELECT outcome, count(*) AS n, round(100 * count(*) / sum(count(*)) OVER (), 6) AS percent FROM grd GROUP BY 1",
    "attack_counts_topn": with_(*ATTACKED, *GRADED) + "SELECT CAST(t AS INTEGER) AS top, count(*) FILTER (outcome = 'one-to-one') AS one_to_one, count(*) FILTER (outcome = 'one-to-many') AS one_to_many FROM grd JOIN (SELECT unnest([10, 20, 50, 100]) AS t) ON rank <= t GROUP BY 1",
    "additive_sum_decrypted": with_(REG(3), *STEPS, _H, _TR, DEC) + f"SELECT attr, h_id, days, num, den, {_RATE}, supported FROM dec",
    "private_compare_grid": "SELECT x, CAST(y AS INTEGER) AS y, x > y AS greater FROM (SELECT DISTINCT CAST(l_quantity AS BIGINT) AS x, day(l_shipdate) AS y FROM lineitem WHERE l_quantity IS NOT NULL AND l_shipdate IS NOT NULL)",
    "private_max": with_(REG(3), "gp AS (SELECT owner, entity, day - lag(day) OVER (PARTITION BY owner, entity ORDER BY day, rid) AS gap FROM reg)") + "SELECT CAST(max(gap) AS BIGINT) AS private_max FROM gp",
    "private_horizon_grid": with_(REG(), "st AS (SELECT DISTINCT CAST(a // 150 * 150 AS BIGINT) AS a, CAST(day // 150 * 150 AS BIGINT) AS b FROM (SELECT day, lag(day) OVER (PARTITION BY entity ORDER BY rid) AS a FROM reg) WHERE a IS NOT NULL)", _H) + f"SELECT a, b, coalesce((SELECT min(h_id) FROM hz WHERE days >= abs(a - b)), {len(HORIZONS) - 1}) AS h_id FROM st",
    "secure_sum_check": with_(REG(3)) + "SELECT entity, count(*) AS total FROM reg GROUP BY entity",
    "ring_dot_sample": with_(*ENCODED(), SAME, *INDEPENDENT, JOINED, OWNED) + "SELECT * FROM sc",
    "decay_curves": _curves_sql(),
    "weight_attack_overlap": with_(*ENCODED(), *SHARED, f"ht AS MATERIALIZED ({_HIST})", "pr AS (SELECT h_id, weight, n / sum(n) OVER (PARTITION BY h_id) AS p FROM ht)") + "SELECT a.h_id, round(sum(least(a.p, coalesce(b.p, 0.0))), 6) AS overlap FROM pr a LEFT JOIN pr b ON b.h_id = -1 AND b.weight = a.weight WHERE a.h_id >= 0 GROUP BY a.h_id",
    "encoding_error": with_(*POOLED(), NAMED, PLAIN, f"pq AS (SELECT * FROM ({_qgram_sql()}))") + f"SELECT count(*) AS n, round(avg(abs(sc.sim - pq.sim)), 6) AS mean_error, round(avg(sc.sim - pq.sim), 6) AS mean_difference FROM sc JOIN pq USING ({P})",
    "attack_two_attributes": with_(*ATTACK(TWO, "keep"), *GRADED) + "SELECT CAST(t AS INTEGER) AS top, count(*) FILTER (outcome = 'one-to-one') AS one_to_one, count(*) FILTER (outcome = 'one-to-many') AS one_to_many FROM grd JOIN (SELECT unnest([10, 20, 50, 100]) AS t) ON rank <= t GROUP BY 1",
    "transcript_matcher": "SELECT * FROM (VALUES " + ", ".join(str(x) for x in _SENT) + ") t(step, sender, receiver, artifact)",
    "transcript_peer": "SELECT * FROM (VALUES " + ", ".join(_PEER) + ") t(run, step, artifact, allowed)",
    "transcript_traffic": with_(*_CHAIN, *SHARED, JOINED, VEILED, MATCH, "q AS (SELECT (SELECT count(*) FROM reg) AS n, (SELECT count(*) FROM mt) AS m, (SELECT count(DISTINCT owner) FROM reg) AS d)") + f"""SELECT 'decay' AS step, 'owner' AS sender, 'matcher' AS receiver, 1 AS messages, d * {_CELLS} AS rows, d * {_CELLS} * {4 + 16 + 4 + 4 + 32} AS bytes FROM q
  UNION ALL SELECT 'decay', 'matcher', 'owner', 1, {_CELLS}, {_CELLS} * {16 + 4 + 4 + 32} FROM q
  UNION ALL SELECT 'encode', 'owner', 'owner', 1, d * {len(ATTRIBUTES)}, d * {len(ATTRIBUTES)} * {4 + 16 + 8} FROM q
  UNION ALL SELECT 'encode', 'owner', 'matcher', 3, 2 * n + {len(HORIZONS)}, n * {4 + 8 + 8 * len(W)} + n * {4 + 8 + 4} + {len(HORIZONS) * (4 + 8 * len(W))} FROM q
  UNION ALL SELECT 'compare', 'matcher', 'owner', 1, m, m * {4 + 8 + 4 + 8} FROM q""",
    "ttest_precision_recall": _significance_sql(),
    "accuracy_by_owners_matcher": " UNION ALL ".join(f"SELECT CAST({n} AS INTEGER) AS owners, '{mix}' AS mix, 'matcher, {scheme}' AS scheme, matched, matched_true, compared, true_pairs, precision_classified, recall FROM ({accuracy_sql(scheme, n, mix)})" for n in OWNERS for mix in experiments.MIXES for scheme in ("veiled", "pooled")),
}
del stacked
