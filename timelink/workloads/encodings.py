"""Encodings and veils."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import bits
from ..functions.scalar import qgrams
from ..operators import decay, encode, mask
from ..sources.tables import handed_over
from ..spec import ATTRIBUTES
from .base import HORIZONS, REG, SPEC, reg, stacked, stored, with_
from .drift import _H, DEC, DEC_OWNER, ENTITY, OWN, STEPS

W = bits.names(SPEC.bits)
L, K = SPEC.bits, SPEC.hashes

def LENGTHS(attrs=ATTRIBUTES) -> list[str]:
    return [
        "ol AS (SELECT owner, " + ", ".join(f"avg(length({a})) AS {a}" for a in attrs) + " FROM reg GROUP BY owner)",
        stacked("oln", "ol", {"avg_len": "{a}"}, "owner", attrs),
        "gl AS (SELECT attr, avg(avg_len) AS avg_len FROM oln GROUP BY attr)",
        "ps AS (SELECT attr, CASE attr " + " ".join(f"WHEN '{a}' THEN {i}" for i, a in enumerate(attrs)) + " END AS k FROM gl)",
    ]


LEN = LENGTHS()
PLAN = f"""sh AS (SELECT gl.attr, k, {L} * avg_len / sum(avg_len) OVER () AS s FROM gl JOIN ps ON ps.attr = gl.attr),
fl AS (SELECT *, CAST(floor(s) AS INTEGER) AS b, round(s - floor(s), 9) AS r FROM sh),
ex AS (SELECT *, row_number() OVER (ORDER BY r DESC, k) AS rk, {L} - sum(b) OVER () AS more FROM fl),
pl AS MATERIALIZED (SELECT attr, k, CAST(b + CASE WHEN rk <= more THEN 1 ELSE 0 END AS INTEGER) AS seg_len FROM ex),
plan AS MATERIALIZED (SELECT attr, seg_len, CAST(coalesce(sum(seg_len) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS INTEGER) AS seg_off FROM pl)"""
POOL = f"plan AS (SELECT unnest({list(ATTRIBUTES)}) AS attr, {L} AS seg_len, 0 AS seg_off)"
ORD = f"ord AS MATERIALIZED (SELECT CAST(p AS INTEGER) AS pos, CAST(row_number() OVER (ORDER BY sha256('{SPEC.secret}|' || CAST(p AS VARCHAR)), p) - 1 AS INTEGER) AS new_pos FROM (SELECT unnest(range(0, {L})) AS p))"


def VALUES(attrs=ATTRIBUTES) -> list[str]:
    return [
        stacked("vl", "reg", {"value": "{a}"}, "owner, rid, day", attrs),
        "dv AS MATERIALIZED (SELECT DISTINCT attr, value FROM vl WHERE value IS NOT NULL AND value <> '')",
        f"gr AS MATERIALIZED (SELECT DISTINCT attr, value, gram FROM (SELECT attr, value, CASE WHEN length(value) < {SPEC.q} THEN value ELSE substr(value, CAST(i AS INTEGER), {SPEC.q}) END AS gram FROM (SELECT attr, value, unnest(range(1, greatest(length(value) - {SPEC.q} + 1, 1) + 1)) AS i FROM dv)))",
    ]


VAL = VALUES()


def POSN(pooled: bool = False) -> str:
    key = f"'{SPEC.secret}|' || {chr(39) + '*' + chr(39) if pooled else 'attr'} || '|' || gram"
    return f"""hh AS (SELECT attr, gram, sha256({key}) AS x FROM (SELECT DISTINCT attr, gram FROM gr)),
gp AS MATERIALIZED (SELECT h.attr, gram, CAST(j AS INTEGER) AS j, CAST(seg_off + (('0x' || substr(x, 1, 8))::BIGINT + j * ('0x' || substr(x, 9, 8))::BIGINT) % seg_len AS INTEGER) AS pos
  FROM hh h JOIN plan p ON p.attr = h.attr, (SELECT unnest(range(0, {K})) AS j))"""


FOLD = ", ".join(f"coalesce(bit_or(CASE WHEN new_pos // 63 = {i} THEN 1::BIGINT << (new_pos % 63) END), 0::BIGINT) AS {w}" for i, w in enumerate(W))
GW = f"gw AS MATERIALIZED (SELECT attr, gram, {FOLD} FROM gp JOIN ord ON ord.pos = gp.pos GROUP BY 1, 2)"
VW = "vw AS MATERIALIZED (SELECT gr.attr, gr.value, " + ", ".join(f"bit_or({w}) AS {w}" for w in W) + " FROM gr JOIN gw ON gw.attr = gr.attr AND gw.gram = gr.gram GROUP BY 1, 2)"


def ENCODE(attrs=ATTRIBUTES) -> str:
    words = ", ".join("(" + " | ".join(f"coalesce({a}.{w}, 0::BIGINT)" for a in attrs) + f") AS {w}" for w in W)
    return f"enc AS MATERIALIZED (SELECT r.owner, r.rid, r.day, {words} FROM reg r " + " ".join(f"LEFT JOIN vw {a} ON {a}.attr = '{a}' AND {a}.value = r.{a}" for a in attrs) + ")"


def ENCODED(owners: int = 2, attrs=ATTRIBUTES) -> list[str]:
    return [REG(owners), *LENGTHS(attrs), PLAN, ORD, *VALUES(attrs), POSN(), GW, VW, ENCODE(attrs)]


def POOLED(owners: int = 2, attrs=ATTRIBUTES) -> list[str]:
    return [REG(owners), POOL.replace(str(list(ATTRIBUTES)), str(list(attrs))), ORD, *VALUES(attrs), POSN(True), GW, VW, ENCODE(attrs)]


def MIXED(chain: list[str], mix: str) -> list[str]:
    """A chain that begins with REG, over the records of a mix only."""
    from .registers import CLASSES

    keep = {"no exact": "kind <> 'exact'", "fifth exact": "kind <> 'exact' OR rid % 5 = 0"}[mix]
    return [chain[0].replace("reg AS MATERIALIZED", "r0 AS MATERIALIZED"), CLASSES.replace("FROM reg ", "FROM r0 "), f"reg AS MATERIALIZED (SELECT * EXCLUDE (kind) FROM cls WHERE {keep})", *chain[1:]]


N1 = "n1 AS (SELECT {k}d.attr, h_id, days, seg_len, CAST(seg_len * (den - num) // den AS INTEGER) AS n1, seg_off FROM dec d JOIN plan p ON p.attr = d.attr)"


def VEIL(seed: str, owner: bool = False, nested: bool = False) -> str:
    """CTEs vr and veil: veil(h_id[, owner], words). seed: SQL text of the seed."""
    k = "owner, " if owner else ""
    name = f"{seed} || '|' || attr || '|' || CAST(p AS VARCHAR)" if nested else f"{seed} || '|' || CAST(h_id AS VARCHAR) || '|' || attr || '|' || CAST(p AS VARCHAR)"
    return f"""vr AS (SELECT {k}attr, h_id, n1, seg_off + p AS pos, row_number() OVER (PARTITION BY {k}attr, h_id ORDER BY sha256({name}), p) AS r FROM (SELECT *, unnest(range(0, seg_len)) AS p FROM n1)),
veil AS MATERIALIZED (SELECT {k}h_id, {FOLD} FROM (SELECT {k}h_id, new_pos FROM vr JOIN ord ON ord.pos = vr.pos WHERE r <= n1 UNION ALL SELECT DISTINCT {k}h_id, NULL FROM n1) GROUP BY {k}h_id)"""


_DRIFT = [*STEPS, OWN, _H, ENTITY]
SHARED = [*_DRIFT, DEC, N1.format(k=""), VEIL(f"'{SPEC.seed}'")]
INDEPENDENT = [*_DRIFT, DEC_OWNER, N1.format(k="owner, "), VEIL(f"'{SPEC.seed}-' || CAST(owner AS VARCHAR)", owner=True)]


def flat(df, column: str = "f", *keep: str):
    return df.select(*keep, *(F.col(f"{column}.{w}").alias(w) for w in W))


def encoded(s, d, owners: int = 2):
    r = stored(s, d, owners)
    plan = encode.plan_of(r, SPEC)
    return r, plan, handed_over(encode.filters(r, plan, SPEC), "encodings")


def _rates(r, keys=("attr",)):
    return decay.decays(decay.change_counts(r, ATTRIBUTES, HORIZONS), keys=keys)


def _order(s, d):
    """The places in the secret order of all positions that the grams of the register's values set."""
    r = stored(s, d)
    grams = encode.distinct_values(r, ATTRIBUTES).select("attr", F.explode(qgrams("value", SPEC.q)).alias("gram")).distinct()
    set_ = encode.gram_positions(grams, encode.plan_of(r, SPEC), SPEC).select("pos").distinct()
    return set_.join(F.broadcast(encode.bit_order(s, SPEC)), "pos")  # a row a bit


def _plan(mode):
    return lambda s, d: encode.plan_table(s, encode.plan_of(reg(s, d), SPEC, mode))


def _positions(s, d):
    r = reg(s, d)
    grams = encode.distinct_values(r, ATTRIBUTES).select("attr", F.explode(qgrams("value", SPEC.q)).alias("gram")).distinct()
    return encode.gram_positions(grams, encode.plan_of(r, SPEC), SPEC)


def _words(s, d):
    r = reg(s, d)
    return encode.value_words(r, encode.plan_of(r, SPEC), SPEC)


def _fill(s, d):
    _, plan, enc = encoded(s, d)
    return encode.fill_rates(enc, plan, SPEC)


def _veil_counts(s, d):
    r = reg(s, d)
    return mask.bit_counts(_rates(r), encode.plan_of(r, SPEC))


def _veils(nested=False):
    def run(s, d):
        r = reg(s, d)
        return flat(mask.shared(_rates(r), encode.plan_of(r, SPEC), SPEC, nested), "m", "h_id")

    return run


def _veils_owner(s, d):
    r = reg(s, d)
    return flat(mask.independent(_rates(r, ("owner", "attr")), encode.plan_of(r, SPEC), SPEC), "m", "owner", "h_id")


QUERIES = {
    "avg_lengths_global": lambda s, d: encode.global_lengths(encode.avg_lengths(reg(s, d), ATTRIBUTES)).select("attr", F.round("avg_len", 6).alias("avg_len")),
    "bit_plan_proportional": _plan("proportional"),
    "bit_plan_equal": _plan("equal"),
    "qgrams_values": lambda s, d: encode.distinct_values(reg(s, d), ATTRIBUTES).select("attr", "value", F.explode(qgrams("value", SPEC.q)).alias("gram")),
    "gram_positions": _positions,
    "bit_order_table": _order,
    "value_words": _words,
    "record_filters_segmented": lambda s, d: flat(encoded(s, d)[2], "f", "owner", "rid", "day"),
    "record_filters_pooled": lambda s, d: flat(encode.filters(reg(s, d), encode.pooled_plan(SPEC), SPEC, pooled=True), "f", "owner", "rid", "day"),
    "fill_rates": _fill,
    "veil_counts": _veil_counts,
    "veil_words_shared": _veils(),
    "veil_words_nested": _veils(True),
    "veil_words_owner": _veils_owner,
}

_SEL = ", ".join(W)
_MASK_ONES = " + ".join(f"bit_count(e.{w} & s.{w})::INTEGER" for w in W)
SQL = {
    "avg_lengths_global": with_(REG(), *LEN) + "SELECT attr, round(avg_len, 6) AS avg_len FROM gl",
    "bit_plan_proportional": with_(REG(), *LEN, PLAN) + "SELECT * FROM plan",
    "bit_plan_equal": f"SELECT unnest({list(ATTRIBUTES)}) AS attr, {L // 5} :: INTEGER AS seg_len, CAST(unnest(range(0, {L}, {L // 5})) AS INTEGER) AS seg_off",
    "qgrams_values": with_(REG(), *VAL) + "SELECT attr, value, gram FROM gr",
    "gram_positions": with_(REG(), *LEN, PLAN, *VAL, POSN()) + "SELECT attr, gram, j, pos FROM gp",
    "bit_order_table": with_(REG(), *LEN, PLAN, ORD, *VAL, POSN()) + "SELECT pos, new_pos FROM ord WHERE pos IN (SELECT pos FROM gp)",
    "value_words": with_(REG(), *LEN, PLAN, ORD, *VAL, POSN(), GW, VW) + "SELECT * FROM vw",
    "record_filters_segmented": with_(*ENCODED()) + "SELECT * FROM enc",
    "record_filters_pooled": with_(*POOLED()) + "SELECT * FROM enc",
    "fill_rates": with_(*ENCODED(), f"sg AS (SELECT attr, seg_len, {FOLD} FROM (SELECT p.attr, p.seg_len, new_pos FROM plan p JOIN ord ON ord.pos >= seg_off AND ord.pos < seg_off + seg_len) GROUP BY attr, seg_len)") + f"SELECT attr, CAST(sum({_MASK_ONES}) AS BIGINT) AS ones, CAST(count(*) * any_value(seg_len) AS BIGINT) AS cells FROM enc e, sg s GROUP BY attr",
    "veil_counts": with_(REG(), *LEN, PLAN, *_DRIFT, DEC, N1.format(k="")) + "SELECT attr, h_id, days, seg_len, n1 FROM n1",
    "veil_words_shared": with_(REG(), *LEN, PLAN, ORD, *SHARED) + f"SELECT h_id, {_SEL} FROM veil",
    "veil_words_nested": with_(REG(), *LEN, PLAN, ORD, *_DRIFT, DEC, N1.format(k=""), VEIL(f"'{SPEC.seed}'", nested=True)) + f"SELECT h_id, {_SEL} FROM veil",
    "veil_words_owner": with_(REG(), *LEN, PLAN, ORD, *INDEPENDENT) + f"SELECT owner, h_id, {_SEL} FROM veil",
}
