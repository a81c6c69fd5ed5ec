"""The experiments: schemes against baselines over owners, mixes, attributes and parameters.

python -m timelink.plans.experiments FOLDER [accuracy|sweep|scaling|attack ...] prints tables."""

from __future__ import annotations

import sys
import time
from concurrent.futures import ThreadPoolExecutor
from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bits
from ..operators import block, compare, decay, encode, mask
from ..sources.register import register
from ..sources.tables import handed_over, table
from ..sources.workload import dealt, mix_fifth_exact, mix_no_exact
from ..spec import LinkSpec
from . import baseline, measures, privacy, protocol

MIXES = {"fifth exact": mix_fifth_exact, "no exact": mix_no_exact}
SCHEMES = ("matcher, veiled", "matcher, no veil", "matcher, pooled", "peer, veiled", "peer, pooled")


def encoded_sides(reg: DataFrame, spec: LinkSpec, mode: str) -> dict:
    """What the schemes share on one register: filters of both kinds, veils, blocks."""
    plan = encode.plan_of(reg, spec)
    counts = handed_over(decay.change_counts(reg, spec.attrs, spec.horizons, mode), "counts")
    return {
        "segmented": handed_over(encode.filters(reg, plan, spec), "segmented"),
        "pooled": baseline.pooled_filters(reg, spec),
        "shared": mask.shared(decay.decays(counts), plan, spec),
        "independent": mask.independent(protocol.local_decay(counts), plan, spec),
    }


def scheme_scores(reg: DataFrame, spec: LinkSpec, sides: dict, scheme: str) -> tuple[DataFrame, DataFrame]:
    """(candidates, scores) of a scheme."""
    who, how = scheme.split(", ")
    enc = sides["pooled" if how == "pooled" else "segmented"]
    keys = block.hamming(enc, spec) if who == "matcher" else block.common(block.phonetic(reg))
    pairs = block.pairs(keys)
    if how == "veiled":
        return pairs, compare.veiled_dice(pairs, enc, sides["shared"], spec) if who == "matcher" else compare.independent_dice(pairs, enc, sides["independent"], spec)
    return pairs, compare.dice(pairs, enc, spec)


def accuracy(reg: DataFrame, spec: LinkSpec, mode: str = "entity", schemes: tuple[str, ...] = SCHEMES, mixes: tuple[str, ...] = tuple(MIXES)) -> DataFrame:
    """mix, scheme and the accuracy of each. Set thresholds and parameters by spec."""
    out = []
    for mix in mixes:
        r = handed_over(MIXES[mix](reg).drop("kind"), "mix")
        sides = encoded_sides(r, spec, mode)
        for scheme in schemes:
            pairs, scores = scheme_scores(r, spec, sides, scheme)
            row = measures.accuracy(compare.classify(scores, spec.threshold), pairs, r)
            out.append(row.select(F.lit(mix).alias("mix"), F.lit(scheme).alias("scheme"), "*"))
    return reduce(lambda a, b: a.union(b), out)


def by_owners(spark: SparkSession, folder: str, owners: tuple[int, ...], spec: LinkSpec, **options) -> DataFrame:
    """accuracy for each number of owners."""
    reg = handed_over(register(spark, folder), "register")
    parts = [accuracy(dealt(reg, n), spec.but(owners=n), **options).select(F.lit(n).alias("owners"), "*") for n in owners]
    return reduce(lambda a, b: a.union(b), parts)


def sweep(reg: DataFrame, specs: list[tuple[str, LinkSpec]], scheme: str = "matcher, veiled", mode: str = "entity") -> DataFrame:
    """Accuracy of one scheme as parameters move; one set of records for all."""
    parts = []
    for name, spec in specs:
        pairs, scores = scheme_scores(reg, spec, encoded_sides(reg, spec, mode), scheme)
        parts.append(measures.accuracy(compare.classify(scores, spec.threshold), pairs, reg).select(F.lit(name).alias("setting"), "*"))
    return reduce(lambda a, b: a.union(b), parts)


def side_by_side(jobs: list, threads: int = 6) -> list:
    """Results of functions that each run small Spark jobs of their own, a few at a time, in the order of the list."""
    with ThreadPoolExecutor(threads) as pool:
        return [f.result() for f in [pool.submit(j) for j in jobs]]


def accuracy_runs(reg: DataFrame, owners: tuple[int, ...], spec: LinkSpec, mixes: tuple[str, ...], counts: tuple[int, ...], schemes: tuple[str, ...]) -> list[tuple]:
    """(owners, mix, attributes, scheme, accuracy row) for each combination; attributes are the first so many."""

    def one(n, mix, k):
        s = spec.but(owners=n, attrs=spec.attrs[:k])
        r = handed_over(MIXES[mix](dealt(reg, n)).drop("kind"), "mix")
        sides = encoded_sides(r, s, "entity")
        rows = []
        for scheme in schemes:
            pairs, scores = scheme_scores(r, s, sides, scheme)
            pairs = handed_over(pairs, "pairs")
            rows.append((n, mix, k, scheme, measures.accuracy(compare.classify(scores, s.threshold), pairs, r).first()))
        return rows

    jobs = [lambda n=n, m=m, k=k: one(n, m, k) for n in owners for m in mixes for k in counts]
    return [x for rows in side_by_side(jobs, 1) for x in rows]  # two at once fill the driver


def significance(reg: DataFrame, owners: tuple[int, ...], spec: LinkSpec, mix: str = "no exact", schemes: tuple[str, str] = ("matcher, veiled", "matcher, pooled"), counts: tuple[int, ...] = (2, 3, 4, 5)) -> DataFrame:
    """owners, metric, n, t, df, p: paired t-tests of two schemes' precision and recall over numbers of attributes, for each number of
    owners."""
    spark, rows = reg.sparkSession, {}
    for n, _, k, scheme, row in accuracy_runs(reg, owners, spec, (mix,), counts, schemes):
        rows.setdefault((n, k), {})[scheme] = row
    out = []
    for metric in ("precision_classified", "recall"):
        runs = [(n, k, got[schemes[0]][metric], got[schemes[1]][metric]) for (n, k), got in rows.items()]
        out.append(measures.t_test(spark.createDataFrame(runs, "owners int, run int, x double, y double")).select(F.lit(metric).alias("metric"), "*"))
    return reduce(lambda a, b: a.union(b), out)


def multiparty_accuracy(reg: DataFrame, owners: tuple[int, ...], spec: LinkSpec, mixes: tuple[str, ...] = tuple(MIXES), most: int | None = None) -> DataFrame:
    """owners, mix, scheme, matched, matched_true, precision: the matcher-free protocol against the multi-party baseline, both on equal
    full names. A candidate of the baseline is one record at each owner, and is true if all are of one entity. Entities travel with the
    records' keys and are compared where pairs and candidates come out of their join, so neither is shuffled."""

    def one(n, mix):
        s = spec.but(owners=n)
        r = handed_over(MIXES[mix](dealt(reg, n)).drop("kind"), "mix")
        blocks = block.exact(r, "first_name", "last_name", keep=("entity",))
        hits = {"peer, veiled": (protocol.peer(r, s, blocks=blocks, tags=("entity",)).scores, F.col("entity_a") == F.col("entity_b"))}
        if n > 2:
            same = reduce(lambda a, b: a & b, (F.col("entity_0") == F.col(f"entity_{o}") for o in range(1, n)))
            hits["multi-party, pooled"] = (baseline.multiparty(r, s, "off", blocks, most), same)
        rows = []
        for scheme, (scores, same) in hits.items():
            x = scores.where(F.col("sim") >= s.threshold).agg(F.count("*").alias("m"), F.count_if(same).alias("t")).first()
            rows.append((n, mix, scheme, x.m, x.t, round(x.t / x.m, 6) if x.m else None))
        return rows

    jobs = [lambda n=n, m=m: one(n, m) for n in owners for m in mixes]
    rows = [x for rows in side_by_side(jobs, 2) for x in rows]  # plans and shuffles of more settings at once fill the driver and the disk
    return reg.sparkSession.createDataFrame(rows, "owners int, mix string, scheme string, matched long, matched_true long, precision double")


def scaling(spark: SparkSession, folder: str, copies: tuple[int, ...] = (1, 2, 4), spec: LinkSpec | None = None) -> DataFrame:
    """phase, n, seconds as records are repeated with other entities; the first phase keeps its sample size."""
    spec = spec or LinkSpec(sample=2000)
    rows = []
    for c in copies:
        reg = handed_over(register(spark, folder, copies=c), "scaled")
        n, took = reg.count(), {}
        with measures.phase_timer("decay", took):
            rates = handed_over(decay.decays(decay.change_counts(decay.sample(reg, spec.sample, 1), spec.attrs, spec.horizons)), "rates")
        with measures.phase_timer("encoding", took):
            plan = encode.plan_of(reg, spec)
            enc = handed_over(encode.filters(reg, plan, spec), "enc")
        with measures.phase_timer("comparison", took):
            pairs = block.pairs(block.hamming(enc, spec))
            measures.run_to_nowhere(compare.classify(compare.veiled_dice(pairs, enc, mask.shared(rates, plan, spec), spec), spec.threshold))
        rows += [(p, n, s) for p, s in took.items()]
    return spark.createDataFrame(rows, "phase string, n long, seconds double")


def attack_views(reg: DataFrame, spec: LinkSpec) -> dict[str, DataFrame]:
    """owner, rid, f: what the receiver of filters sees in each of the four scenarios. matcher: segmented filters, or pooled ones of the
    non-temporal baseline; peer: filters under their owners' veils of the shortest horizon, or an owner's segment of the multi-party
    baseline."""
    sides = encoded_sides(reg, spec, "entity")
    first = handed_over(sides["independent"].where("h_id = 0").select("owner", "m"), "veils")
    veiled = sides["segmented"].join(F.broadcast(first), "owner").select("owner", "rid", F.struct(*bits.both([F.col("f"), F.col("m")], spec.bits)).alias("f"))  # a row an owner
    words = baseline.party_masks(spec, max(3, spec.owners))[0]
    part = F.struct(*(F.col("f")[w].bitwiseAND(F.lit(m).cast("long")).alias(w) for w, m in zip(bits.names(spec.bits), words, strict=True)))
    return {
        "matcher, temporal": sides["segmented"].select("owner", "rid", "f"),
        "matcher, pooled": sides["pooled"].select("owner", "rid", "f"),
        "peer, temporal": veiled,
        "peer, multi-party": sides["pooled"].select("owner", "rid", part.alias("f")),
    }


def attacks(reg: DataFrame, spec: LinkSpec, attrs: tuple[str, ...], top: int = 100, ties: str = "keep") -> DataFrame:
    """view, top, one_to_one, one_to_many: what frequencies give away in each scenario."""
    s = spec.but(attrs=attrs)
    parts = []
    for v, e in attack_views(reg, s).items():  # one view after the other, so that neither plans nor shuffles of the four stand side by side
        counts = privacy.attack_counts(privacy.attack(e, reg, attrs, top, s, ties)).select(F.lit(v).alias("view"), "*")
        parts.append(handed_over(counts.coalesce(1), "attack"))
    return reduce(lambda a, b: a.union(b), parts)


def attack_grid(reg: DataFrame, spec: LinkSpec, sizes: tuple[int, ...] = (2, 3, 4, 5), top: int = 100, ties: str = "keep") -> DataFrame:
    """attributes, n_attrs, view, top, one_to_one, one_to_many over all combinations of so many attributes."""
    reg = handed_over(reg, "attacked")
    combos = [c for k in sizes for c in combinations(spec.attrs, k)]
    runs = side_by_side([lambda c=c: attacks(reg, spec, c, top, ties).collect() for c in combos])
    rows = [("+".join(c), len(c), r.view, r.top, r.one_to_one, r.one_to_many) for c, got in zip(combos, runs, strict=True) for r in got]
    return reg.sparkSession.createDataFrame(rows, "attributes string, n_attrs int, view string, top int, one_to_one long, one_to_many long")


def near_copy_texts(spark: SparkSession, folder: str, spec: LinkSpec) -> DataFrame:
    """owners 0 and 1 hold the even and odd documents; words of their beginnings are attributes: candidates, matches, and matches whose
    texts share their first hundred characters, for the encodings on texts that have near copies. An owner's documents that begin alike
    are one record that counts as often as they occur, so a group of copies makes one pair and not the square of its size."""
    d = table(spark, folder, "documents").where("text is not null")
    w = F.split(F.lower("text"), r"\s+")
    cols = {a: F.concat_ws(" ", F.slice(w, 1 + 3 * i, 3)) for i, a in enumerate(spec.attrs)}
    rows = d.select((F.col("doc_id") % 2).cast("int").alias("owner"), F.col("doc_id"), F.substring("text", 1, 100).alias("head"), *(c.alias(a) for a, c in cols.items()))
    reg = handed_over(rows.groupBy("owner", "head", *spec.attrs).agg(F.min("doc_id").alias("rid"), F.count("*").alias("n")), "texts")
    enc = handed_over(encode.filters(reg, encode.pooled_plan(spec), spec, pooled=True, keep=("owner", "rid", "n", "head")), "pooled")
    side = lambda s: enc.select(F.col("owner").alias(f"owner_{s}"), F.col("rid").alias(f"rid_{s}"), F.col("n").alias(f"n_{s}"), F.col("head").alias(f"h_{s}"), F.col("f").alias(f"f{s}"))
    j = block.pairs(block.hamming(enc, spec)).join(side("a"), ["owner_a", "rid_a"]).join(side("b"), ["owner_b", "rid_b"])
    hit, n = F.col("sim") >= spec.threshold, F.col("n_a") * F.col("n_b")
    total = lambda cond: F.coalesce(F.sum(F.when(cond, n)), F.lit(0).cast("long"))
    return compare.scores(j, spec).agg(total(hit).alias("matches"), total(hit & (F.col("h_a") == F.col("h_b"))).alias("same_head"), total(F.lit(True)).alias("candidates"))


def main(folder: str, *names: str) -> None:
    from ..session import session

    spark = session(master="local[*]", **{"spark.sql.shuffle.partitions": "8", "spark.driver.memory": "8g", "spark.ui.enabled": "false"})
    spark.sparkContext.setLogLevel("ERROR")
    wide = LinkSpec(positions=20)
    reg = handed_over(register(spark, folder), "register")
    runs = {
        "accuracy": lambda: by_owners(spark, folder, (2, 3, 5, 7, 10), wide),
        "sweep": lambda: sweep(mix_no_exact(reg).drop("kind"), [(f"hashes {k}, positions {m}, threshold {t}", LinkSpec(hashes=k, positions=m, threshold=t)) for k in (10, 30) for m in (20, 100) for t in (0.7, 0.9)]),
        "scaling": lambda: scaling(spark, folder),
        "attack": lambda: attacks(reg, LinkSpec(), ("first_name",), ties="skip").union(attacks(reg, LinkSpec(), ("first_name", "last_name"))),
        "significance": lambda: significance(reg, (2, 3, 5, 7, 10), wide),
        "multiparty": lambda: multiparty_accuracy(reg, (2, 3, 5, 7, 10), wide),
        "attacks": lambda: attack_grid(reg, LinkSpec()),
        "texts": lambda: near_copy_texts(spark, folder, wide),
    }
    for name in names or runs:
        t = time.time()
        rows = runs[name]().collect()
        print(f"\n{name} ({time.time() - t:.0f} s)")
        for r in rows:
            print("  " + ", ".join(f"{k}={v}" for k, v in r.asDict().items()))


if __name__ == "__main__":
    main(*sys.argv[1:])
