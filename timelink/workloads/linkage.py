"""Blocks, similarities, protocols and baselines."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import block, compare, decay, encode, mask
from ..plans import baseline, measures, protocol
from ..sources.tables import handed_over
from ..sources.workload import mix_no_exact
from ..spec import ATTRIBUTES
from .base import HORIZONS, REG, SPEC, reg, stored, with_
from .drift import _H, ROUNDS
from .encodings import ENCODED, INDEPENDENT, MIXED, POOLED, SHARED, W, _rates, encoded

R, MU, L = SPEC.rounds, SPEC.positions, SPEC.bits
P = ", ".join(compare.PAIR)
SPEC3 = SPEC.but(owners=3)
_FOLD = ", ".join(f"coalesce(bit_or(CASE WHEN p // 63 = {i} THEN 1::BIGINT << (p % 63) END), 0::BIGINT) AS m{i}" for i in range(len(W)))
_RANKED = f"rp AS (SELECT r, p, row_number() OVER (PARTITION BY r ORDER BY sha256('{SPEC.seed}|' || CAST(r AS VARCHAR) || '|' || CAST(p AS VARCHAR)), p) AS k FROM (SELECT unnest(range(0, {L})) AS p), (SELECT unnest(range(0, {R})) AS r))"
MASKS = [_RANKED, f"mk AS MATERIALIZED (SELECT CAST(r AS INTEGER) AS round, {_FOLD} FROM rp WHERE k <= {MU} GROUP BY r)"]
SPLIT = [_RANKED, f"mk AS MATERIALIZED (SELECT CAST(r * {L // MU} + (k - 1) // {MU} AS INTEGER) AS round, {_FOLD} FROM rp GROUP BY 1)"]
BK = "bk AS MATERIALIZED (SELECT owner, rid, round, " + ", ".join(f"{w} & m{i} AS k{i}" for i, w in enumerate(W)) + " FROM enc, mk)"
_KEYS = ", ".join(f"k{i}" for i in range(len(W)))
CAND = "cand AS MATERIALIZED (SELECT DISTINCT a.owner AS owner_a, a.rid AS rid_a, b.owner AS owner_b, b.rid AS rid_b FROM bk a JOIN bk b ON a.round = b.round AND a.owner < b.owner AND " + " AND ".join(f"a.k{i} = b.k{i}" for i in range(len(W))) + ")"
NAMED = "cand AS MATERIALIZED (SELECT a.owner AS owner_a, a.rid AS rid_a, b.owner AS owner_b, b.rid AS rid_b FROM reg a JOIN reg b ON a.last_name = b.last_name AND a.owner < b.owner)"


def _count(*sides: str) -> str:
    return " + ".join(f"bit_count({' & '.join(f'{x}.{w}' for x in sides)})::INTEGER" for w in W)


_HID = f"coalesce((SELECT min(h_id) FROM hz WHERE days >= abs(a.day - b.day)), {len(HORIZONS) - 1})"
JOINED = f"jn AS MATERIALIZED (SELECT {P}, CAST({_HID} AS INTEGER) AS h_id FROM cand c JOIN enc a ON a.owner = owner_a AND a.rid = rid_a JOIN enc b ON b.owner = owner_b AND b.rid = rid_b)"
_SIDES = "JOIN enc a ON a.owner = owner_a AND a.rid = rid_a JOIN enc b ON b.owner = owner_b AND b.rid = rid_b"
_DICE = "CASE WHEN weight_a + weight_b > 0 THEN round(2 * common / (weight_a + weight_b), 6) ELSE 0.0 END AS sim"
PLAIN = f"sc AS MATERIALIZED (SELECT *, {_DICE} FROM (SELECT {P}, {_count('a', 'b')} AS common, {_count('a')} AS weight_a, {_count('b')} AS weight_b FROM cand {_SIDES}))"
VEILED = f"sc AS MATERIALIZED (SELECT *, {_DICE} FROM (SELECT {P}, jn.h_id, {_count('a', 'b', 'm')} AS common, {_count('a', 'm')} AS weight_a, {_count('b', 'm')} AS weight_b FROM jn {_SIDES} JOIN veil m ON m.h_id = jn.h_id))"
OWNED = f"sc AS MATERIALIZED (SELECT *, {_DICE} FROM (SELECT {P}, jn.h_id, {_count('a', 'ma', 'b', 'mb')} AS common, {_count('a', 'ma')} AS weight_a, {_count('b', 'mb')} AS weight_b FROM jn {_SIDES} JOIN veil ma ON ma.h_id = jn.h_id AND ma.owner = owner_a JOIN veil mb ON mb.h_id = jn.h_id AND mb.owner = owner_b))"
MATCH = f"mt AS MATERIALIZED (SELECT {P} FROM sc WHERE sim >= {SPEC.threshold})"
TRUE = "tp AS (SELECT CAST(count(*) AS BIGINT) AS true_pairs FROM reg a JOIN reg b ON a.entity = b.entity AND a.owner < b.owner)"
_LAB = "JOIN reg ra ON ra.owner = owner_a AND ra.rid = rid_a JOIN reg rb ON rb.owner = owner_b AND rb.rid = rid_b"
ACC = f"""SELECT matched, matched_true, compared, true_pairs, round(CASE WHEN compared > 0 THEN matched_true / compared END, 6) AS precision_compared,
  round(CASE WHEN matched > 0 THEN matched_true / matched END, 6) AS precision_classified, round(CASE WHEN true_pairs > 0 THEN matched_true / true_pairs END, 6) AS recall
  FROM (SELECT count(*) AS matched, count(*) FILTER (ra.entity = rb.entity) AS matched_true FROM mt {_LAB}), (SELECT count(*) AS compared FROM cand), tp"""
SAME = "cand AS MATERIALIZED (SELECT a.owner AS owner_a, a.rid AS rid_a, b.owner AS owner_b, b.rid AS rid_b FROM reg a JOIN reg b ON a.owner < b.owner AND " + " AND ".join(f"a.{x} = b.{x}" for x in ATTRIBUTES) + ")"


def SOUNDEX(col: str) -> str:
    """The phonetic code: first letter, then the codes of the others without h and w, runs of one code as one, without vowels."""
    code = f"translate(lower({col}), 'abcdefghijklmnopqrstuvwxyz', '01230127022455012623017202')"
    runs = f"(substr({code}, 1, 1) || replace(substr({code}, 2), '7', ''))"
    for d in "0123456":
        runs = f"regexp_replace({runs}, '{d}+', '{d}', 'g')"
    return f"(upper(substr({col}, 1, 1)) || rpad(substr(replace(substr({runs}, 2), '0', ''), 1, 3), 3, '0'))"


SOUND = [f"sx AS MATERIALIZED (SELECT w, {SOUNDEX('w')} AS s FROM (SELECT DISTINCT unnest([first_name, last_name]) AS w FROM reg))", "so AS MATERIALIZED (SELECT r.owner, r.rid, f.s AS fs, l.s AS ls FROM reg r JOIN sx f ON f.w = r.first_name JOIN sx l ON l.w = r.last_name)"]
SOUNDING = "cand AS MATERIALIZED (SELECT a.owner AS owner_a, a.rid AS rid_a, b.owner AS owner_b, b.rid AS rid_b FROM so a JOIN so b ON a.fs = b.fs AND a.ls = b.ls AND a.owner < b.owner)"


def accuracy_sql(scheme: str, owners: int = 2, mix: str | None = None, attrs=ATTRIBUTES) -> str:
    """The accuracy row of a scheme by the matcher."""
    chain = POOLED(owners, attrs) if scheme == "pooled" else ENCODED(owners, attrs)
    chain = MIXED(chain, mix) if mix else chain
    score = [*SHARED, JOINED, VEILED] if scheme == "veiled" else [PLAIN]
    return with_(*chain, *MASKS, BK, CAND, *score, MATCH, TRUE) + ACC


def _keys(mode="sampled"):
    def run(s, d):
        k = block.hamming(encoded(s, d)[2], SPEC, mode)
        return k.groupBy("round", "key").agg(F.count("*").alias("n")).groupBy("round").agg(F.count("*").alias("blocks"), F.max("n").alias("largest"), F.sum("n").alias("records"))

    return run


def _candidates(s, d):
    r, plan, enc = encoded(s, d)
    return block.pairs(block.hamming(enc, SPEC)), enc, plan, r


def _veils(r, plan):
    return mask.shared(_rates(r), plan, SPEC)


def _veiled(s, d):
    pairs, enc, plan, r = _candidates(s, d)
    return compare.veiled_dice(pairs, enc, _veils(r, plan), SPEC)


def _forms(s, d):
    pairs, enc, _, _ = _candidates(s, d)
    j = compare.scores(compare.attach(pairs, enc), SPEC)
    forms = [compare.ratio(F.col("common"), F.col("weight_a"), F.col("weight_b"), f).alias(f) for f in ("jaccard", "cosine", "overlap")]
    return j.select(*compare.PAIR, *forms, compare.hamming_similarity(F.col("fa"), F.col("fb"), SPEC).alias("hamming"))


def _segments(s, d):
    pairs, enc, plan, _ = _candidates(s, d)
    return compare.by_segment(pairs, enc, plan, SPEC)


def _named(r):
    return block.pairs(block.exact(r, "last_name"))


def _independent(s, d):
    r, plan, enc = encoded(s, d)
    return compare.independent_dice(_named(r), enc, mask.independent(_rates(r, ("owner", "attr")), plan, SPEC), SPEC)


def _soundex(s, d):
    r = reg(s, d)
    return block.phonetic(r).groupBy("round", "key").agg(F.count("*").alias("n"))


def _soundex_either(s, d):
    codes = ("first_code", "last_code")
    r = stored(s, d).select("owner", F.soundex("first_name").alias(codes[0]), F.soundex("last_name").alias(codes[1]))
    return block.met_counts(r, codes)


def _multiparty(rule):
    def run(s, d):
        r = stored(s, d, 3)
        return baseline.multiparty(r, SPEC3, rule, block.exact(r, "first_name", "last_name"))

    return run


def _accuracy(kind):
    def run(s, d):
        r = stored(s, d)
        if kind == "temporal":
            res = protocol.with_matcher(r, SPEC)
            return measures.accuracy(res.matches, res.candidates, r)
        m, _, c = baseline.pooled(r, SPEC) if kind == "pooled" else baseline.segmented_plain(r, SPEC)
        return measures.accuracy(m, c, r)

    return run


def _release(s, d):
    r = stored(s, d)
    return protocol.release(protocol.with_matcher(r, SPEC).matches, r, ("last_name", "city"))


def _plain_qgram(s, d):
    return baseline.plain_qgram(_named(reg(s, d)), reg(s, d), SPEC)


def _no_exact(s, d):
    r = handed_over(mix_no_exact(stored(s, d)).drop("kind"), "mix")
    res = protocol.with_matcher(r, SPEC)
    return measures.accuracy(res.matches, res.candidates, r)


def _blocking(s, d):
    pairs, _, _, r = _candidates(s, d)
    return measures.blocking(pairs, r)


def _exhaustive(s, d):
    """Histogram of the similarity of all cross-owner pairs by pooled filters."""
    n = baseline.exhaustive_counts(reg(s, d), SPEC)
    sim = compare.ratio(F.col("common"), F.col("weight"), F.lit(0))
    return n.groupBy(F.floor(sim * 20).cast("int").alias("bin")).agg(F.sum("n").alias("n"), F.sum(F.col("n") * F.col("common")).alias("common"))


def _ring_matches(s, d):
    """The protocol between owners as written: sampled counts, private horizons by ciphertexts, encrypted products."""
    r = reg(s, d)
    return protocol.peer(r, SPEC, secure=True, blocks=block.exact(r, *ATTRIBUTES)).matches


QUERIES = {
    "hamming_blocks_sampled": _keys(),
    "hamming_blocks_split": _keys("split"),
    "candidate_pairs": lambda s, d: _candidates(s, d)[0],
    "candidate_pairs_distinct": lambda s, d: block.pairs(block.hamming(encoded(s, d)[2], SPEC), "distinct"),
    "block_sizes": lambda s, d: block.size_guard(block.exact(reg(s, d), "last_name"), 2).groupBy("n", "ok").agg(F.count("*").alias("blocks")),
    "common_blocks": lambda s, d: block.common(block.exact(reg(s, d), "last_name", "city")).select("owner", "rid", "key"),
    "blocking_quality": _blocking,
    "soundex_blocks": _soundex,
    "soundex_pairs": lambda s, d: block.pairs(block.common(block.phonetic(reg(s, d)))).groupBy("owner_a", "owner_b").agg(F.count("*").alias("n")),
    "soundex_pairs_either": _soundex_either,
    "veiled_dice_scores": _veiled,
    "plain_dice_scores": lambda s, d: compare.dice(*_candidates(s, d)[:2], SPEC),
    "jaccard_cosine_overlap_scores": _forms,
    "segment_scores": _segments,
    "independent_veil_scores": _independent,
    "match_list_with_matcher": lambda s, d: protocol.with_matcher(stored(s, d), SPEC).matches,
    "match_list_with_matcher_rounds": lambda s, d: protocol.with_matcher(stored(s, d), SPEC, rounds=6).matches,
    "match_list_peer_ring": _ring_matches,
    "match_list_peer_plain": lambda s, d: protocol.peer(reg(s, d), SPEC, blocks=block.exact(reg(s, d), "last_name")).matches,
    "match_list_peer_soundex": lambda s, d: protocol.peer(stored(s, d), SPEC).matches,
    "baseline_pooled_matches": lambda s, d: baseline.pooled(stored(s, d), SPEC)[0],
    "baseline_segmented_plain": lambda s, d: baseline.segmented_plain(stored(s, d), SPEC)[0],
    "baseline_plain_qgram": _plain_qgram,
    "baseline_exhaustive": _exhaustive,
    "multiparty_dice_d3": _multiparty("off"),
    "multiparty_segment_any": _multiparty("any"),
    "multiparty_segment_all": _multiparty("all"),
    "precision_recall_temporal": _accuracy("temporal"),
    "precision_recall_pooled": _accuracy("pooled"),
    "precision_recall_segmented": _accuracy("segmented"),
    "precision_recall_no_exact": _no_exact,
    "release_columns": _release,
}

_BLOCKS = "SELECT round, count(*) AS blocks, max(n) AS largest, CAST(sum(n) AS BIGINT) AS records FROM (SELECT round, count(*) AS n FROM bk GROUP BY round, " + _KEYS + ") GROUP BY round"
_CHAIN = [*ENCODED(), *MASKS, BK, CAND]
_PCHAIN = [*POOLED(), *MASKS, BK, CAND]


def _segment_sql() -> str:
    seg = f"sg AS MATERIALIZED (SELECT attr, {_FOLD.replace('p // 63', 'new_pos // 63').replace('p % 63', 'new_pos % 63')} FROM (SELECT p.attr, new_pos FROM plan p JOIN ord ON ord.pos >= seg_off AND ord.pos < seg_off + seg_len) GROUP BY attr)"
    bitsum = lambda expr: " + ".join(f"bit_count({expr.format(w=w, m=f'm{i}')})::INTEGER" for i, w in enumerate(W))
    one = f"SELECT {P}, attr, {bitsum('a.{w} & b.{w} & s.{m}')} AS c, {bitsum('a.{w} & s.{m}')} + {bitsum('b.{w} & s.{m}')} AS t FROM cand {_SIDES}, sg s"
    cols = ", ".join(f"max(CASE WHEN attr = '{a}' THEN CASE WHEN t > 0 THEN round(2 * c / t, 6) ELSE 0.0 END END) AS sim_{a}" for a in ATTRIBUTES)
    return with_(*_CHAIN, seg) + f"SELECT {P}, {cols} FROM ({one}) GROUP BY {P}"


def _multi_sql(rule: str) -> str:
    edge = [L * i // 3 for i in range(4)]
    masks = [[sum(1 << (p - 63 * i) for p in range(max(a, 63 * i), min(b, 63 * i + 63))) for i in range(len(W))] for a, b in zip(edge, edge[1:], strict=False)]
    cnt = lambda sides, m: " + ".join(f"bit_count({' & '.join(f'{x}.{w}' for x in sides)} & {v}::BIGINT)::INTEGER" for w, v in zip(W, m, strict=True) if v) or "0"
    cs = ", ".join(f"{cnt('abc', m)} AS c{o}, {' + '.join(cnt(x, m) for x in 'abc')} AS t{o}" for o, m in enumerate(masks))
    low = [f"CASE WHEN t{o} > 0 THEN 3 * c{o} < {SPEC.threshold} * t{o} ELSE TRUE END" for o in range(3)]
    where = {"off": "", "any": "WHERE NOT (" + " OR ".join(low) + ")", "all": "WHERE NOT (" + " AND ".join(low) + ")"}[rule]
    tri = "tri AS MATERIALIZED (SELECT x.rid AS rid_0, y.rid AS rid_1, z.rid AS rid_2 FROM reg x JOIN reg y ON x.owner = 0 AND y.owner = 1 AND x.first_name = y.first_name AND x.last_name = y.last_name JOIN reg z ON z.owner = 2 AND z.first_name = x.first_name AND z.last_name = x.last_name)"
    return with_(*POOLED(3), tri) + f"""SELECT rid_0, rid_1, rid_2, CAST(c0 + c1 + c2 AS BIGINT) AS common, CAST(t0 + t1 + t2 AS BIGINT) AS total, CASE WHEN t0 + t1 + t2 > 0 THEN round(3 * (c0 + c1 + c2) / (t0 + t1 + t2), 6) ELSE 0.0 END AS sim
  FROM (SELECT rid_0, rid_1, rid_2, {cs} FROM tri JOIN enc a ON a.rid = rid_0 AND a.owner = 0 JOIN enc b ON b.rid = rid_1 AND b.owner = 1 JOIN enc c ON c.rid = rid_2 AND c.owner = 2) {where}"""


def _qgram_sql() -> str:
    num = " + ".join(f"2 * len(list_intersect({a}_a, {a}_b))" for a in ATTRIBUTES)
    den = " + ".join(f"(len({a}_a) + len({a}_b))" for a in ATTRIBUTES)
    gram = "CASE WHEN length({a}) < 2 THEN [{a}] ELSE list_distinct(list_transform(range(1, length({a})), lambda i: substr({a}, CAST(i AS INTEGER), 2))) END"
    g = "g AS MATERIALIZED (SELECT owner, rid, " + ", ".join(f"{gram.format(a=a)} AS {a}" for a in ATTRIBUTES) + " FROM reg)"
    sel = ", ".join(f"x.{a} AS {a}_a, y.{a} AS {a}_b" for a in ATTRIBUTES)
    return with_(REG(), NAMED, g) + f"SELECT {P}, CASE WHEN {den} > 0 THEN round(({num}) / ({den}), 6) ELSE 0.0 END AS sim FROM (SELECT {P}, {sel} FROM cand JOIN g x ON x.owner = owner_a AND x.rid = rid_a JOIN g y ON y.owner = owner_b AND y.rid = rid_b)"


_XOR = " + ".join(f"bit_count(xor(a.{w}, b.{w}))::INTEGER" for w in W)
SQL = {
    "hamming_blocks_sampled": with_(*ENCODED(), *MASKS, BK) + _BLOCKS,
    "hamming_blocks_split": with_(*ENCODED(), *SPLIT, BK) + _BLOCKS,
    "candidate_pairs": with_(*_CHAIN) + "SELECT * FROM cand",
    "candidate_pairs_distinct": with_(*_CHAIN) + "SELECT * FROM cand",
    "block_sizes": with_(REG()) + "SELECT n, n >= 2 AS ok, count(*) AS blocks FROM (SELECT count(*) AS n FROM reg GROUP BY last_name) GROUP BY 1, 2",
    "common_blocks": with_(REG()) + "SELECT owner, rid, last_name || '|' || city AS key FROM reg r WHERE EXISTS (SELECT 1 FROM reg o WHERE o.owner <> r.owner AND o.last_name = r.last_name AND o.city = r.city)",
    "blocking_quality": with_(*_CHAIN, TRUE) + f"""SELECT candidates, true_found, true_pairs, all_pairs, round(true_found / true_pairs, 6) AS completeness, round(1 - candidates / all_pairs, 6) AS reduction, round(candidates / true_pairs, 6) AS per_true
  FROM (SELECT count(*) AS candidates, count(*) FILTER (ra.entity = rb.entity) AS true_found FROM cand {_LAB}), tp, (SELECT CAST((sum(n) * sum(n) - sum(n * n)) // 2 AS BIGINT) AS all_pairs FROM (SELECT count(*) AS n FROM reg GROUP BY owner))""",
    "veiled_dice_scores": with_(*_CHAIN, *SHARED, JOINED, VEILED) + "SELECT * FROM sc",
    "plain_dice_scores": with_(*_CHAIN, PLAIN) + "SELECT * FROM sc",
    "jaccard_cosine_overlap_scores": with_(*_CHAIN, PLAIN) + f"""SELECT {P}, round(common / (weight_a + weight_b - common), 6) AS jaccard, round(common / sqrt(CAST(weight_a AS DOUBLE) * weight_b), 6) AS cosine, round(common / least(weight_a, weight_b), 6) AS overlap, round(1 - x / {float(L)}, 6) AS hamming
  FROM sc JOIN (SELECT {P}, {_XOR} AS x FROM cand {_SIDES}) USING ({P})""",
    "segment_scores": _segment_sql(),
    "independent_veil_scores": with_(*ENCODED(), NAMED, *INDEPENDENT, JOINED, OWNED) + "SELECT * FROM sc",
    "match_list_with_matcher": with_(*_CHAIN, *SHARED, JOINED, VEILED, MATCH) + "SELECT * FROM mt",
    "match_list_with_matcher_rounds": lambda s, d: protocol.with_matcher(reg(s, d), SPEC, rounds=6).matches,
    "match_list_peer_ring": _ring_matches,
    "match_list_peer_plain": with_(*ENCODED(), NAMED, *INDEPENDENT, JOINED, OWNED) + f"SELECT {P}, sim FROM sc WHERE sim >= {SPEC.threshold}",
    "baseline_pooled_matches": with_(*_PCHAIN, PLAIN, MATCH) + "SELECT * FROM mt",
    "baseline_segmented_plain": with_(*_CHAIN, PLAIN, MATCH) + "SELECT * FROM mt",
    "baseline_plain_qgram": _qgram_sql(),
    "match_list_with_matcher_rounds": with_(*_CHAIN, *ROUNDS("quantile"), *(c for c in SHARED if c is not _H), JOINED, VEILED, MATCH) + "SELECT * FROM mt",
    "match_list_peer_ring": with_(*ENCODED(), SAME, *INDEPENDENT, JOINED, OWNED) + f"SELECT {P}, sim FROM sc WHERE sim >= {SPEC.threshold}",
    "match_list_peer_soundex": with_(*ENCODED(), *SOUND, SOUNDING, *INDEPENDENT, JOINED, OWNED) + f"SELECT {P}, sim FROM sc WHERE sim >= {SPEC.threshold}",
    "soundex_blocks": with_(REG(), *SOUND) + "SELECT 0 AS round, fs || '|' || ls AS key, count(*) AS n FROM so GROUP BY fs, ls",
    "soundex_pairs": with_(REG(), *SOUND, SOUNDING) + "SELECT owner_a, owner_b, count(*) AS n FROM cand GROUP BY 1, 2",
    "soundex_pairs_either": with_(REG(), *SOUND) + "SELECT a.owner AS owner_a, b.owner AS owner_b, CAST(sum(a.n * b.n) AS BIGINT) AS n FROM (SELECT owner, fs, ls, count(*) AS n FROM so GROUP BY 1, 2, 3) a JOIN (SELECT owner, fs, ls, count(*) AS n FROM so GROUP BY 1, 2, 3) b ON a.owner < b.owner AND (a.fs = b.fs OR a.ls = b.ls) GROUP BY 1, 2",
    "baseline_exhaustive": with_(*POOLED(), f"wt AS MATERIALIZED (SELECT {', '.join(W)}, owner, {_count('e')} AS w, count(*) AS n FROM enc e GROUP BY ALL)") + f"""SELECT CAST(floor(CASE WHEN w > 0 THEN round(2 * common / w, 6) ELSE 0.0 END * 20) AS INTEGER) AS bin, CAST(sum(n) AS BIGINT) AS n, CAST(sum(n * common) AS BIGINT) AS common
  FROM (SELECT a.n * b.n AS n, a.w + b.w AS w, {_count('a', 'b')} AS common FROM wt a JOIN wt b ON a.owner < b.owner) GROUP BY 1""",
    "precision_recall_no_exact": accuracy_sql("veiled", mix="no exact"),
    "multiparty_dice_d3": _multi_sql("off"),
    "multiparty_segment_any": _multi_sql("any"),
    "multiparty_segment_all": _multi_sql("all"),
    "precision_recall_temporal": with_(*_CHAIN, *SHARED, JOINED, VEILED, MATCH, TRUE) + ACC,
    "precision_recall_pooled": with_(*_PCHAIN, PLAIN, MATCH, TRUE) + ACC,
    "precision_recall_segmented": with_(*_CHAIN, PLAIN, MATCH, TRUE) + ACC,
    "release_columns": with_(*_CHAIN, *SHARED, JOINED, VEILED, MATCH) + f"SELECT {P}, ra.last_name AS last_name_a, ra.city AS city_a, rb.last_name AS last_name_b, rb.city AS city_b FROM mt {_LAB}",
}
del decay, encode
