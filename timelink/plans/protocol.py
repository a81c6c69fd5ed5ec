"""The two protocols, with a transcript of what each party sends to which."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bits
from ..operators import block, compare, decay, encode, mask
from ..secure import additive
from ..secure import compare as order
from ..secure.ring import RingScheme
from ..sources.tables import handed_over
from ..spec import LinkSpec

SEALED = ("sealed_change", "sealed_keep")

#: What a message is, by its columns and their types. A message that is none of these has no name that a model allows.
ARTIFACTS = {
    "sealed comparison": {"sealed_order": "string"},
    "encrypted counts": {"owner": "int", "attr": "string", "h_id": "int", "days": "int", "sealed_change": "string", "sealed_keep": "string"},
    "encrypted sums": {"attr": "string", "h_id": "int", "days": "int", "sealed_change": "string", "sealed_keep": "string"},
    "average lengths": {"owner": "int", "attr": "string", "avg_len": "double"},
    "filters": {"owner": "int", "rid": "bigint", "f": "struct"},
    "stamps": {"owner": "int", "rid": "bigint", "day": "int"},
    "veils": {"h_id": "int", "m": "struct"},
    "matched ids": {"owner_a": "int", "rid_a": "bigint", "owner_b": "int", "rid_b": "bigint"},
    "matched ids and similarities": {"owner_a": "int", "rid_a": "bigint", "owner_b": "int", "rid_b": "bigint", "sim": "double"},
    "block keys": {"owner": "int", "round": "int", "key": "string"},
    "horizon of pair": {"owner_a": "int", "rid_a": "bigint", "owner_b": "int", "rid_b": "bigint", "h_id": "int"},
    "encrypted veiled filters": {"owner": "int", "sealed_filter": "binary"},
    "Hamming weights": {"owner": "int", "weight": "int"},
}


def artifact_of(what: DataFrame) -> str:
    """Name of a message, told from the frame that is sent and nothing else."""
    kinds = {f.name: f.dataType.simpleString().split("<")[0] for f in what.schema.fields}
    return next((name for name, want in ARTIFACTS.items() if want == kinds), "unnamed: " + ", ".join(f"{k} {v}" for k, v in kinds.items()))


@dataclass
class Transcript:
    """step, sender, receiver, artifact, and the frame that was sent."""

    rows: list[tuple[str, str, str, str, DataFrame]] = field(default_factory=list)

    def send(self, step: str, sender: str, receiver: str, what: DataFrame) -> DataFrame:
        """Note the message and hand it on: the receiver works with what this returns."""
        self.rows.append((step, sender, receiver, artifact_of(what), what))
        return what

    def table(self, spark: SparkSession, sizes: bool = False) -> DataFrame:
        """With sizes, also rows and bytes of each message; that runs the frames."""
        out = []
        for step, a, b, artifact, what in self.rows:
            n = what.count() if sizes else None
            out.append((step, a, b, artifact, n, None if n is None else n * _row_bytes(what)))
        return spark.createDataFrame(out, "step string, sender string, receiver string, artifact string, rows long, bytes long")


def _row_bytes(df: DataFrame) -> int:
    kinds = {"int": 4, "long": 8, "bigint": 8, "double": 8, "date": 4, "boolean": 1}
    size = lambda t: sum(size(f.dataType) for f in t.fields) if hasattr(t, "fields") else kinds.get(t.simpleString(), 16)
    return size(df.schema)


def sealed_counts(counts: DataFrame, public: additive.PublicKey) -> DataFrame:
    """What an owner sends: its counts as ciphertexts."""
    out = additive.encrypt_counts(additive.encrypt_counts(counts, "n_change", public, SEALED[0]), "n_keep", public, SEALED[1])
    return out.select("owner", "attr", "h_id", "days", *SEALED)


def sealed_sums(sealed: DataFrame, public: additive.PublicKey) -> DataFrame:
    """What the matcher makes of the ciphertexts without a key to open them."""
    return sealed.groupBy("attr", "h_id", "days").agg(*(additive.sum_ciphertexts(public)(c).alias(c) for c in SEALED))


def opened(sums: DataFrame, secret: additive.SecretKey, guard: str = "carry") -> DataFrame:
    """What owners make of the matcher's sums: decays of all owners."""
    plain = additive.decrypt_column(additive.decrypt_column(sums, SEALED[0], secret, "n_change"), SEALED[1], secret, "n_keep")
    return decay.decays(plain, guard=guard)


def global_decay(counts: DataFrame, keys: tuple | None = None, yes: str = "n_change", no: str = "n_keep", guard: str = "carry") -> DataFrame:
    """Decays of all owners' summed counts. With keys, owners encrypt, the matcher multiplies ciphertexts, owners decrypt."""
    if keys is None:
        return decay.decays(counts, yes, no, guard=guard)
    return opened(sealed_sums(sealed_counts(counts.withColumnsRenamed({yes: "n_change", no: "n_keep"}), keys[0]), keys[0]), keys[1], guard)


def agreed_horizons(reg: DataFrame, spec: LinkSpec, rounds: int, keys: tuple, log: Transcript | None = None, bits_: int = 16) -> list[int]:
    """Horizons by rounds among owners: each proposes one from its sample, and the largest is found by encrypted comparisons."""

    def largest(values: list[int]) -> int:
        if log is not None:  # of each comparison, one owner's encrypted bits reach another
            one = reg.sparkSession.createDataFrame([(format(additive.encrypt(keys[0], v), "x"),) for v in values], "sealed_order string")
            log.send("horizons", "owner", "owner", one)
        return order.maximum(values, bits_, keys)

    return decay.gen_horizons(reg, rounds, spec.sample, spec.min_entities, spec.seed, agree=largest)


def first_phase(reg: DataFrame, spec: LinkSpec, mode: str, keys: tuple, rounds: int | None, log: Transcript) -> tuple[LinkSpec, DataFrame]:
    """The spec with the agreed horizons (those of the spec, or found in so many rounds), and change counts of each owner's sample."""
    if rounds is not None:
        spec = spec.but(horizons=tuple(agreed_horizons(reg, spec, rounds, keys, log)))
    return spec, decay.change_counts(decay.sample(reg, spec.sample, spec.seed), spec.attrs, spec.horizons, mode)


def local_decay(counts: DataFrame, guard: str = "carry") -> DataFrame:
    return decay.decays(counts, keys=("owner", "attr"), guard=guard)


@dataclass
class Result:
    matches: DataFrame
    scores: DataFrame
    candidates: DataFrame
    transcript: Transcript


def with_matcher(reg: DataFrame, spec: LinkSpec, mode: str = "entity", keys: tuple | None = None, decays: DataFrame | None = None, blocks: DataFrame | None = None, nested: bool = False, rounds: int | None = None) -> Result:
    """Linkage through a matcher: owners count changes in a sample of their records, the matcher adds the encrypted counts, owners open
    the sums and make shared veils; Hamming blocks and veiled Dice follow. keys replaces a fresh pair, decays the estimate, blocks the
    blocking; with rounds, owners find the horizons instead of taking the spec's."""
    log, keys = Transcript(), keys or additive.keygen(spec.key_bits)
    if decays is None:
        spec, counts = first_phase(reg, spec, mode, keys, rounds, log)
        sealed = log.send("decay", "owner", "matcher", handed_over(sealed_counts(counts, keys[0]), "sealed-counts"))
        sums = log.send("decay", "matcher", "owner", handed_over(sealed_sums(sealed, keys[0]), "sealed-sums"))
        decays = opened(sums, keys[1])
    log.send("encode", "owner", "owner", encode.avg_lengths(reg, spec.attrs))
    plan = encode.plan_of(reg, spec)
    enc = handed_over(encode.filters(reg, plan, spec), "encodings")
    veils = mask.shared(decays, plan, spec, nested)
    log.send("encode", "owner", "matcher", enc.select("owner", "rid", "f"))
    log.send("encode", "owner", "matcher", enc.select("owner", "rid", "day"))
    log.send("encode", "owner", "matcher", veils)
    keyed = block.hamming(enc, spec) if blocks is None else blocks
    pairs = handed_over(block.pairs(keyed), "pairs")  # read by scores and by measures of them
    scores = compare.veiled_dice(pairs, enc, veils, spec)
    matches = log.send("compare", "matcher", "owner", compare.classify(scores, spec.threshold))
    return Result(matches, scores, pairs, log)


def peer(reg: DataFrame, spec: LinkSpec, mode: str = "entity", secure: bool = False, blocks: DataFrame | None = None, scheme: RingScheme | None = None, keys: tuple | None = None, rounds: int | None = None, sealed_stamps: bool = True, tags: tuple[str, ...] = ()) -> Result:
    """Linkage between owners: own decays (from a sample) and veils, common phonetic blocks, private horizons (by ciphertexts, or with
    sealed_stamps off by the prefix sets that these stand for) and encrypted inner products. Without secure, the plain result of the
    same steps; its transcript then holds what an owner mustn't see. tags: columns that `blocks`, which then is one round, brings for a
    measure; they stand in the scores alone (tag_a, tag_b). With them, or with the phonetic blocks, which are one round, pairs of the plain
    result meet with their filters, so none is shuffled."""
    log, keys = Transcript(), keys or additive.keygen(spec.key_bits)
    spec, counts = first_phase(reg, spec, mode, keys, rounds, log)
    local = local_decay(counts)
    log.send("encode", "owner", "owner", encode.avg_lengths(reg, spec.attrs))
    plan = encode.plan_of(reg, spec)
    enc = handed_over(encode.filters(reg, plan, spec), "encodings")
    veils = mask.independent(local, plan, spec)
    keyed = block.common(block.phonetic(reg) if blocks is None else blocks)
    log.send("block", "owner", "owner", keyed.select("owner", "round", "key"))
    meet = tags or (blocks is None and not secure)
    pairs = block.pairs(keyed) if not meet else block.met(keyed.join(enc, ["owner", "rid"]), carry=("day", "f", *tags)).withColumnsRenamed({"f_a": "fa", "f_b": "fb"})
    if secure and tags:
        raise ValueError("tags are for the plain result")
    if tags:
        scores = compare.independent_scores(pairs, veils, spec, tuple(f"{t}_{s}" for s in "ab" for t in tags))
        pairs = pairs.select(*compare.PAIR)
        log.send("compare", "owner", "owner", enc)
    elif secure:
        scores = private_dice(pairs, enc, veils, spec, scheme, keys if sealed_stamps else None, log.send)
    else:
        scores = compare.independent_dice(pairs, enc, veils, spec)
        pairs = pairs.select(*compare.PAIR)
        log.send("compare", "owner", "owner", enc)
    matches = log.send("compare", "owner", "owner", compare.classify(scores, spec.threshold, keep_sim=True))
    return Result(matches, scores, pairs, log)


def _ones(v: bytes) -> np.ndarray:
    """Positions set in packed words: a word is 8 bytes, its highest bit unused."""
    words = np.unpackbits(np.frombuffer(v, dtype=np.uint8)).reshape(-1, 64)
    return np.flatnonzero(words[:, ::-1][:, : bits.WIDTH])


def private_dice(pairs: DataFrame, enc: DataFrame, veils: DataFrame, spec: LinkSpec, scheme: RingScheme | None = None, keys: tuple | None = None, send: Callable | None = None) -> DataFrame:
    """Dice of filters under their owners' veils, with the horizon of a pair found by encrypted comparisons of its stamps (with keys; else
    by the prefix sets that these stand for), and the common bits from one encrypted product for each two veiled filters that some
    pair brings together: pairs of equal stamps or filters share the work. Equals compare.independent_dice; costs a ring product in
    place of a bit count, so use it on pairs that blocking has thinned. send notes what owners pass on."""
    scheme = scheme or RingScheme()
    both = compare.attach(pairs, enc)
    if keys is None:
        joined = both.withColumn("h_id", order.horizon_column(F.col("day_a"), F.col("day_b"), spec.horizons))
    else:
        joined = both.join(handed_over(order.horizon_table(both, spec.horizons, keys), "horizons"), ["day_a", "day_b"])
    for s in ("a", "b"):
        side = veils.select(F.col("owner").alias(f"owner_{s}"), "h_id", F.col("m").alias(f"m{s}"))
        joined = joined.join(F.broadcast(side), [f"owner_{s}", "h_id"])  # a row an owner and horizon
    veiled = lambda s: bits.to_binary(F.struct(*bits.both([F.col(f"f{s}"), F.col(f"m{s}")], spec.bits)), spec.bits).alias(f"v{s}")
    rows = joined.select(*compare.PAIR, "h_id", veiled("a"), veiled("b"))
    key = ["owner_a", "owner_b", "va", "vb"]
    parts = int(pairs.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # a fixed number: rows are few bytes and much work
    apart = rows.select(*key).distinct().repartition(parts, "owner_a", "va")

    def pack(v, forward):
        return scheme.encrypt(scheme.pack_forward(_ones(v)) if forward else scheme.pack_backward(_ones(v)))

    def run(frames):
        packed: dict = {}

        def sealed(owner, v, forward):
            k = (owner, v, forward)
            if k not in packed:
                if len(packed) > 2000:
                    packed.clear()
                packed[k] = pack(v, forward)
            return packed[k]

        for f in frames:
            common = [scheme.dot(sealed(r.owner_a, r.va, True), sealed(r.owner_b, r.vb, False)) for r in f.itertuples(index=False)]
            yield f[key].assign(common=common, weight_a=[len(_ones(v)) for v in f.va], weight_b=[len(_ones(v)) for v in f.vb])

    if send is not None:

        @F.pandas_udf("binary")
        def seal(v):
            return v.map(lambda x: b"".join(int(c).to_bytes(8, "little") for p in pack(x, True).parts for c in p))

        @F.pandas_udf("int")
        def weigh(v):
            return v.map(lambda x: len(_ones(x))).astype("int32")

        send("compare", "owner", "owner", rows.select(*compare.PAIR, "h_id"))
        send("compare", "owner", "owner", apart.select(F.col("owner_a").alias("owner"), "va").distinct().select("owner", seal("va").alias("sealed_filter")))
        send("compare", "owner", "owner", apart.select(F.col("owner_b").alias("owner"), "vb").distinct().select("owner", weigh("vb").alias("weight")))
    kinds = ", ".join(f"{c} {apart.schema[c].dataType.simpleString()}" for c in key)
    products = apart.mapInPandas(run, f"{kinds}, common int, weight_a int, weight_b int")
    out = rows.join(products.hint("merge"), key)
    return out.select(*compare.PAIR, "h_id", "common", "weight_a", "weight_b", compare.ratio(F.col("common"), F.col("weight_a"), F.col("weight_b")).alias("sim"))


def release(matches: DataFrame, reg: DataFrame, cols: tuple[str, ...]) -> DataFrame:
    """Agreed columns of matched records, for a consumer."""
    if bad := set(cols) & {"entity"}:
        raise ValueError(f"{bad} never leaves an owner")
    side = lambda s: reg.select(F.col("owner").alias(f"owner_{s}"), F.col("rid").alias(f"rid_{s}"), *(F.col(c).alias(f"{c}_{s}") for c in cols))
    return matches.select(*compare.PAIR).join(side("a"), ["owner_a", "rid_a"]).join(side("b"), ["owner_b", "rid_b"])
