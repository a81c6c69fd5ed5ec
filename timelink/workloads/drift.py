"""Drift, collision and horizons."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import decay
from ..spec import ATTRIBUTES, paper_grid
from .base import HORIZONS, REG, reg, stacked, with_



def LIST(days) -> str:
    """A CTE of fixed horizons."""
    return "hz AS (SELECT CAST(i - 1 AS INTEGER) AS h_id, CAST(h[i] AS INTEGER) AS days FROM (SELECT h, unnest(range(1, len(h) + 1)) AS i FROM (SELECT [" + ", ".join(map(str, days)) + "] AS h)))"


_H = LIST(HORIZONS)
_LAG = ", ".join(f"{a} IS DISTINCT FROM lag({a}) OVER w AS {a}" for a in ATTRIBUTES)
STEPS = [
    f"st AS (SELECT owner, entity, day - lag(day) OVER w AS gap, {_LAG} FROM reg WINDOW w AS (PARTITION BY owner, entity ORDER BY day, rid))",
    stacked("tr", "st WHERE gap IS NOT NULL", {"changed": "{a}"}, "owner, entity, gap"),
]
OWN = "own AS (SELECT owner, entity, attr, min(gap) FILTER (changed) AS c_min, max(gap) FILTER (changed) AS c_max, max(gap) FILTER (NOT changed) AS k_max, min(gap) FILTER (NOT changed) AS k_min FROM tr GROUP BY 1, 2, 3)"
ENTITY = f"counts AS (SELECT owner, attr, h_id, days, count(*) FILTER (c_min <= days) AS n_change, count(*) FILTER (k_max >= days) AS n_keep FROM own, hz GROUP BY 1, 2, 3, 4)"
GUARDED = """dec0 AS (SELECT {k}attr, h_id, days, CAST(sum(n_change) AS BIGINT) AS n0, CAST(sum(n_change + n_keep) AS BIGINT) AS d0 FROM counts GROUP BY {k}attr, h_id, days),
dec AS (SELECT {k}attr, h_id, days, coalesce(last_value(CASE WHEN d0 > 0 THEN n0 END IGNORE NULLS) OVER w, 0) AS num, coalesce(last_value(CASE WHEN d0 > 0 THEN d0 END IGNORE NULLS) OVER w, 1) AS den, d0 > 0 AS supported
  FROM dec0 WINDOW w AS (PARTITION BY {k}attr ORDER BY h_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))"""
DEC = GUARDED.format(k="")
DEC_OWNER = GUARDED.format(k="owner, ")
_RUNS = [
    stacked("long", "reg", {"value": "{a}"}, "owner, entity, rid, day"),
    "nw AS (SELECT *, CASE WHEN lag(rid) OVER w IS NULL OR value IS DISTINCT FROM lag(value) OVER w THEN 1 ELSE 0 END AS new FROM long WINDOW w AS (PARTITION BY owner, entity, attr ORDER BY day, rid))",
    "rn AS (SELECT *, sum(new) OVER (PARTITION BY owner, entity, attr ORDER BY day, rid ROWS UNBOUNDED PRECEDING) AS run FROM nw)",
    "rr AS (SELECT owner, entity, attr, run, min(day) AS a, max(day) AS b FROM rn GROUP BY 1, 2, 3, 4)",
    "sp AS (SELECT owner, entity, attr, coalesce(lead(a) OVER w, b) - a AS span, lead(a) OVER w IS NOT NULL AS ended FROM rr WINDOW w AS (PARTITION BY owner, entity, attr ORDER BY run))",
]
PAIR_SAMPLE, PAIR_SEED = 1500, "pairs"
def SAMPLED(size: int, seed: str, source: str = "reg", name: str = "smp") -> str:
    """A CTE of the records of so many sampled entities that they make up about `size` records an owner."""
    return f"""{name} AS MATERIALIZED (SELECT r.* FROM {source} r JOIN (SELECT owner, entity, dense_rank() OVER (PARTITION BY owner ORDER BY sha256('{seed}|' || CAST(entity AS VARCHAR)), entity) AS k FROM (SELECT DISTINCT owner, entity FROM {source})) x ON x.owner = r.owner AND x.entity = r.entity
  JOIN (SELECT owner, count(*) AS n, count(DISTINCT entity) AS e FROM {source} GROUP BY owner) y ON y.owner = r.owner WHERE x.k <= ceil({size} * e / n))"""


def NEAR_PAIRS(source: str = "reg") -> list[str]:
    """CTEs of entity pairs by smallest gaps, and of their counts by horizon."""
    same = ", ".join(f"min(abs(a.day - b.day)) FILTER (a.{x} = b.{x}) AS d_{x}" for x in ATTRIBUTES)
    counts = " UNION ALL ".join(f"SELECT owner, '{x}' AS attr, h_id, days, count(*) FILTER (d_{x} <= days) AS n_agree, count(*) FILTER (d <= days) AS n_pair FROM np, hz GROUP BY owner, h_id, days" for x in ATTRIBUTES)
    return [
        f"np AS MATERIALIZED (SELECT a.owner, a.entity AS e1, b.entity AS e2, min(abs(a.day - b.day)) AS d, {same} FROM {source} a JOIN {source} b ON a.owner = b.owner AND a.entity < b.entity GROUP BY 1, 2, 3)",
        f"pc AS MATERIALIZED ({counts})",
    ]


def _tight(s, d):
    values = decay.gen_horizons(reg(s, d), 6, None, 10, rule="tight")
    return s.createDataFrame([(i, v) for i, v in enumerate(values)], "h_id int, days int")


def _quantile(s, d):
    values = decay.gen_horizons(reg(s, d), 6, None, 10)
    return s.createDataFrame([(i, v) for i, v in enumerate(values)], "h_id int, days int")


def ROUNDS(rule: str, n: int = 6) -> list[str]:
    """CTEs of agreed horizons: hz(h_id, days)."""
    ctes = ["g0 AS MATERIALIZED (SELECT owner, entity, day - lag(day) OVER (PARTITION BY owner, entity ORDER BY day, rid) AS gap FROM reg)", "g AS MATERIALIZED (SELECT * FROM g0 WHERE gap > 0)", "hr0 AS (SELECT 0 AS days)"]
    for i in range(1, n + 1):
        aim = f"greatest(s.gap, (SELECT CAST(trunc(quantile_cont(gap, {i / n!r})) AS BIGINT) FROM g q WHERE q.owner = s.owner))" if rule == "quantile" else "s.gap"
        ctes.append(f"hr{i} AS MATERIALIZED (SELECT max({aim}) AS days FROM (SELECT owner, gap, row_number() OVER (PARTITION BY owner ORDER BY gap, entity) AS r FROM (SELECT owner, entity, min(gap) AS gap FROM g WHERE gap > (SELECT days FROM hr{i - 1}) GROUP BY 1, 2)) s WHERE r = 10)")
    return [*ctes, "hz AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT CAST({i - 1} AS INTEGER) AS h_id, CAST(days AS INTEGER) AS days FROM hr{i}" for i in range(1, n + 1)) + ")"]


def _grid(s, d):
    """The horizon of every gap between consecutive records of an entity at an owner."""
    g = decay.gaps(reg(s, d)).select("gap").distinct()
    return g.select("gap", decay.horizon_of("gap", HORIZONS).alias("h_id"))


QUERIES = {
    "transitions_long": lambda s, d: decay.transitions(reg(s, d), ATTRIBUTES).groupBy("attr", "gap", "changed").agg(F.count("*").alias("n")),
    "drift_entity_counts": lambda s, d: decay.change_counts(reg(s, d), ATTRIBUTES, HORIZONS),
    "drift_transition_counts": lambda s, d: decay.change_counts(reg(s, d), ATTRIBUTES, HORIZONS, "transition"),
    "drift_strict_counts": lambda s, d: decay.change_counts(reg(s, d), ATTRIBUTES, HORIZONS, "strict"),
    "drift_lifespan_counts": lambda s, d: decay.change_counts(reg(s, d), ATTRIBUTES, HORIZONS, "lifespan"),
    "drift_decays_guarded": lambda s, d: decay.decays(decay.change_counts(reg(s, d), ATTRIBUTES, HORIZONS)),
    "drift_decays_owner_local": lambda s, d: decay.decays(decay.change_counts(reg(s, d, 3), ATTRIBUTES, HORIZONS), keys=("owner", "attr")),
    "drift_decays_global_sum": lambda s, d: decay.decays(decay.change_counts(reg(s, d, 3), ATTRIBUTES, HORIZONS, "transition")),
    "collision_entity_pairs": lambda s, d: decay.pair_counts(reg(s, d), ATTRIBUTES, HORIZONS),
    "collision_record_pairs_histogram": lambda s, d: decay.pair_counts(reg(s, d), ATTRIBUTES, HORIZONS[:3], "record"),  # as far as its SQL, which joins records, goes
    "collision_record_pairs_all_horizons": lambda s, d: decay.pair_counts(reg(s, d), ATTRIBUTES, HORIZONS, "record"),
    "collision_by_value": lambda s, d: decay.value_collision(reg(s, d), "last_name"),
    "horizon_tight_rounds": _tight,
    "horizon_quantile_rounds": _quantile,
    "horizon_support": lambda s, d: decay.check_support(reg(s, d), HORIZONS, 10),
    "horizon_support_fixed_grid": lambda s, d: decay.check_support(reg(s, d), paper_grid(), 10),
    "horizon_lookup_grid": _grid,
    "sample_counts": lambda s, d: decay.sample(reg(s, d), PAIR_SAMPLE, PAIR_SEED, "record").select("owner", "rid"),
}

_RATE = "CASE WHEN den > 0 THEN round(num / den, 6) END AS rate"
SQL = {
    "transitions_long": with_(REG(), *STEPS) + "SELECT attr, gap, changed, count(*) AS n FROM tr GROUP BY 1, 2, 3",
    "drift_entity_counts": with_(REG(), *STEPS, OWN, _H, ENTITY) + "SELECT * FROM counts",
    "drift_transition_counts": with_(REG(), *STEPS, _H) + "SELECT owner, attr, h_id, days, count(*) FILTER (changed AND gap <= days) AS n_change, count(*) FILTER (NOT changed AND gap >= days) AS n_keep FROM tr, hz GROUP BY 1, 2, 3, 4",
    "drift_strict_counts": with_(REG(), *STEPS, OWN, _H) + "SELECT owner, attr, h_id, days, count(*) FILTER (k_max IS NULL AND c_max <= days) AS n_change, count(*) FILTER (c_max IS NULL AND k_min >= days) AS n_keep FROM own, hz GROUP BY 1, 2, 3, 4",
    "drift_lifespan_counts": with_(REG(), *_RUNS, _H) + "SELECT owner, attr, h_id, days, count(*) FILTER (ended AND span <= days) AS n_change, count(*) FILTER ((ended AND span > days) OR (NOT ended AND span >= days)) AS n_keep FROM sp, hz GROUP BY 1, 2, 3, 4",
    "drift_decays_guarded": with_(REG(), *STEPS, OWN, _H, ENTITY, DEC) + f"SELECT attr, h_id, days, num, den, {_RATE}, supported FROM dec",
    "drift_decays_owner_local": with_(REG(3), *STEPS, OWN, _H, ENTITY, DEC_OWNER) + f"SELECT owner, attr, h_id, days, num, den, {_RATE}, supported FROM dec",
    "drift_decays_global_sum": with_(REG(3), *STEPS, _H, "counts AS (SELECT owner, attr, h_id, days, count(*) FILTER (changed AND gap <= days) AS n_change, count(*) FILTER (NOT changed AND gap >= days) AS n_keep FROM tr, hz GROUP BY 1, 2, 3, 4)", DEC) + f"SELECT attr, h_id, days, num, den, {_RATE}, supported FROM dec",
    "collision_record_pairs_histogram": with_(REG(), stacked("long", "reg", {"value": "{a}"}, "owner, entity, rid, day"))
    + " UNION ALL ".join(
        f"SELECT a.owner, a.attr, CAST({i} AS INTEGER) AS h_id, CAST({h} AS INTEGER) AS days, count(*) FILTER (a.value = b.value) AS n_agree, count(*) AS n_pair FROM long a JOIN long b ON a.owner = b.owner AND a.attr = b.attr AND a.rid < b.rid AND a.entity <> b.entity AND abs(a.day - b.day) <= {h} GROUP BY 1, 2"
        for i, h in enumerate(HORIZONS[:3])
    ),
    "collision_record_pairs_all_horizons": with_(REG(), stacked("long", "reg", {"value": "{a}"}, "owner, entity, rid, day"), "gp AS MATERIALIZED (SELECT a.owner, a.attr, abs(a.day - b.day) AS gap, count(*) FILTER (a.value = b.value) AS same, count(*) AS n FROM long a JOIN long b ON a.owner = b.owner AND a.attr = b.attr AND a.rid < b.rid AND a.entity <> b.entity GROUP BY 1, 2, 3)", _H)
    + "SELECT owner, attr, h_id, days, CAST(coalesce(sum(same) FILTER (gap <= days), 0) AS BIGINT) AS n_agree, CAST(coalesce(sum(n) FILTER (gap <= days), 0) AS BIGINT) AS n_pair FROM gp, hz GROUP BY 1, 2, 3, 4",
    "collision_entity_pairs": with_(REG(), _H, *NEAR_PAIRS()) + "SELECT owner, attr, h_id, days, n_agree, n_pair FROM pc",
    "collision_by_value": with_(REG()) + "SELECT last_name AS value, count(*) AS n, sum(count(*)) OVER () :: BIGINT AS n_all, round(count(*) / sum(count(*)) OVER (), 6) AS collision FROM reg WHERE last_name IS NOT NULL GROUP BY 1",
    "horizon_tight_rounds": with_(REG(), *ROUNDS("tight")) + "SELECT h_id, days FROM hz",
    "horizon_quantile_rounds": with_(REG(), *ROUNDS("quantile")) + "SELECT h_id, days FROM hz",
    "horizon_support": with_(REG(), "gp AS (SELECT owner, entity, day - lag(day) OVER (PARTITION BY owner, entity ORDER BY day, rid) AS gap FROM reg)", "own AS (SELECT owner, entity, min(gap) AS gap FROM gp WHERE gap > 0 GROUP BY 1, 2)", _H) + "SELECT owner, h_id, days, count(*) FILTER (gap <= days) AS entities, count(*) FILTER (gap <= days) >= 10 AS ok FROM own, hz GROUP BY 1, 2, 3",
    "horizon_support_fixed_grid": with_(REG(), "gp AS (SELECT owner, entity, day - lag(day) OVER (PARTITION BY owner, entity ORDER BY day, rid) AS gap FROM reg)", "own AS (SELECT owner, entity, min(gap) AS gap FROM gp WHERE gap > 0 GROUP BY 1, 2)", LIST(paper_grid())) + "SELECT owner, h_id, days, count(*) FILTER (gap <= days) AS entities, count(*) FILTER (gap <= days) >= 10 AS ok FROM own, hz GROUP BY 1, 2, 3",
    "horizon_lookup_grid": with_(REG(), "gp AS (SELECT DISTINCT gap FROM (SELECT day - lag(day) OVER (PARTITION BY owner, entity ORDER BY day, rid) AS gap FROM reg) WHERE gap > 0)", _H) + f"SELECT CAST(gap AS INTEGER) AS gap, coalesce((SELECT min(h_id) FROM hz WHERE days >= gap), {len(HORIZONS) - 1}) AS h_id FROM gp",
    "sample_counts": with_(REG(), f"rk AS (SELECT owner, rid, row_number() OVER (PARTITION BY owner ORDER BY sha256('{PAIR_SEED}|' || CAST(rid AS VARCHAR)), rid) AS r FROM reg)") + f"SELECT owner, rid FROM rk WHERE r <= {PAIR_SAMPLE}",
}
