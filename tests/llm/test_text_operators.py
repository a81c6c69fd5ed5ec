import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from timelink.llm import byte_pairs, hidden_markov, language_id, near_copies, passage_attention, quality_rules
from timelink.llm.textbytes import text_blocks

WORDS = re.compile("[^\x20\x09-\x0d]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def frame(spark, texts, start=0):
    return spark.createDataFrame([(start + i, t, "en", f"s{i % 2}", len(t or "")) for i, t in enumerate(texts)], SCHEMA)


def prose(n, seed=0, vocab=400):
    rng = np.random.default_rng(seed)
    return " ".join(f"w{x}" for x in rng.integers(0, vocab, n)) + "."


def parity(n, flip=False):
    """A word over two letters by the parity of its index's bits: sums of powers modulo 2**64 don't tell it from its flipped twin."""
    return "".join("ab"[bin(i).count("1") % 2 ^ flip] for i in range(n))


ODD = [None, "", "   ", "\n\n", "one", "a b c", "é" * 50, "x" * 5000, " ".join(["same"] * 3000)]


# quality rules


def brute_repeat(text):
    w = WORDS.findall(text or "")
    tri = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
    c = Counter(tri)
    return len({i + k for i, t in enumerate(tri) if c[t] > 1 for k in range(3)})


def test_quality_statistics_match_brute_force(spark):
    texts = [*ODD, prose(80), "a b c a b c d\nx | y | z | q\na b c a b c d", prose(60) + "\n" + prose(60) + "\n" + prose(60), "p q p q p q p"]
    got = {r.doc_id: r for r in quality_rules.judge(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        w = WORDS.findall(t or "")
        lines = [x for x in (t or "").split("\n") if WORDS.search(x)]
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_repeat_words) == (len(w), sum(map(len, w)), brute_repeat(t)), t
        assert r.n_dup_lines == len(lines) - len(set(lines))
        assert r.base_failed == (len(w) < 50 or 100 * brute_repeat(t) > 50 * len(w))
        assert not (r.kept and r.base_failed)


def test_quality_drops_navigation_and_keeps_prose(spark):
    nav = "\n".join(" | ".join(f"item{i}{j}" for j in range(8)) for i in range(10))
    good = "\n".join(prose(30, s) for s in range(4))
    mixed_doc = good + "\n" + "home | news | about | contact"
    got = {r.doc_id: r for r in quality_rules.judge(frame(spark, [nav, good, mixed_doc])).collect()}
    assert not got[0].kept and got[1].kept and got[2].kept
    assert got[2].clean_text == good and got[2].n_lines_removed == 1


def test_quality_long_text_path(spark):
    rules = quality_rules.repeat_words
    text = prose(500, 3, 60)
    assert frame(spark, [text]).select(rules(quality_rules.words(F.col("text"))).alias("n")).first().n == brute_repeat(text)


def test_quality_plan_is_native(spark):
    plan = quality_rules.judge(frame(spark, ["x"]))._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow|Exchange", plan)


# language identification


def test_language_parse_counts_match_a_plain_parser():
    refs = {"a": "abra cadabra abracadabra", "b": "hocus pocus fidibus"}
    parser = language_id.Parser.build(refs, language_id.ParseSpec())
    lookup = parser.lookup()

    def symbols(t):
        s = lookup[language_id.points(t.lower())]
        return s[language_id.Alphabet.squeeze(s)].tolist()

    def phrases(text, ref):
        n, i = 0, 0
        subs = {tuple(ref[i:j]) for i in range(len(ref)) for j in range(i + 1, len(ref) + 1)}
        while i < len(text):
            j = i
            while j < len(text) and tuple(text[i : j + 1]) in subs:
                j += 1
            n, i = n + 1, max(j, i + 1)
        return n

    for text in ("cadabra hocus", "fidibus abra zzz", "q", "abracadabra", "zabz cad"):
        s = np.array(symbols(text), dtype=np.uint8)
        want = [phrases(s.tolist(), symbols(refs[name])) for name in parser.languages]
        for block in (1, 2, 3, 5, 100):
            edge = np.arange(0, len(s), block)
            got = parser.phrases(s, edge, np.minimum(edge + block, len(s)), np.zeros(len(edge), np.int64))
            assert got.sum(axis=0).tolist() == want, (text, block)


def test_language_of_long_texts_does_not_depend_on_blocks(spark):
    refs = {"a": "abra cadabra abracadabra " * 20, "b": "hocus pocus fidibus " * 20}
    parser = language_id.Parser.build(refs, language_id.ParseSpec())
    texts = ["cadabra hocus pocus " * 300, "fidibus", None, "ABRA zz " * 1000, "1 2 3"]
    whole = parser.judge(texts, language_id.ParseSpec(block=10**9))
    for spec in (language_id.ParseSpec(block=7), language_id.ParseSpec(block=64, chunk=100)):
        assert all(np.array_equal(x, y) for x, y in zip(whole, parser.judge(texts, spec), strict=True))


def test_language_predicts_and_handles_odd_texts(spark):
    de, en = "und der die das nicht ein " * 40, "the and of that with not " * 40
    train = spark.createDataFrame([(de, "de"), (en, "en"), (None, "en"), ("12 34", "en"), (de, None)], "text string, lang string")
    docs = frame(spark, [*ODD, "das ist nicht der ein", "that and the of", "123 456 !!"])
    got = {r.doc_id: r for r in language_id.identify(docs, train).collect()}
    assert [got[i].lang_pred for i in (9, 10)] == ["de", "en"]
    assert all(got[i].lang_pred == "und" and got[i].score == 0 for i in (0, 1, 2, 3, 11))
    assert all(0 <= r.score <= 1 for r in got.values())
    assert {r.lang_pred for r in language_id.identify(docs, train.limit(0)).collect()} == {"und"}


def test_language_held_out_accuracy(spark):
    import timelink.llm.registry as registry

    d = "/root/testdata/sf0.01"
    got = registry.queries()["op1_cross_parsing_language"](spark, d).join(spark.read.parquet(f"{d}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out")
    assert got.where("lang = lang_pred").count() / got.count() > 0.97


# quality classifier


def plain_passages(text, spec):
    """The rows that describe a text's passages, word by word."""
    import math

    raw = text.encode()
    found = [(m.start(), m.end()) for m in re.finditer(rb"[^\x20\x09-\x0d]+", raw)]
    kinds = [set(v if not isinstance(v, bytes) else list(v)) for v in passage_attention.KINDS.values()]
    if not found:
        return [[0.0] * (len(kinds) + 9)]
    low = [raw[a:b].lower() if raw[a:b].isascii() else bytes(x + 32 if 65 <= x <= 90 else x for x in raw[a:b]) for a, b in found]
    out, pairs = [], set()
    for k in range(0, len(found), spec.words):
        part = range(k, min(k + spec.words, len(found)))
        a, b = found[part[0]][0], found[part[-1]][1]
        row = [sum(x in kind for x in raw[a:b]) / (b - a) for kind in kinds]
        n, words = len(part), set()
        same = fresh = new_pairs = shout = upper = all_caps = single = 0
        for i in part:
            w, s = raw[found[i][0] : found[i][1]], low[i]
            same += i > 0 and low[i - 1] == s
            fresh += s not in words
            words.add(s)
            pair = (low[i - 1] if i else None, s)
            new_pairs += pair not in pairs
            pairs.add(pair)
            shout += w[-1] in b"!"
            cap = 65 <= w[0] <= 90
            upper += cap
            all_caps += cap and len(w) > 1 and w[1] < 97
            single += len(w) == 1
        out.append([*row, *(x / n for x in (same, fresh, new_pairs, shout, upper, all_caps, single)), math.log1p((b - a) / n), n / spec.words])
    return out


def test_passage_rows_and_scores_match_a_plain_model(spark):
    texts = ["", " \n ", "One two two THREE. five! | 6 <b> x", prose(90, 1), "LOUD!! " * 40 + prose(70, 2, 30), "é A b A b A b\n" * 20, prose(64, 3).title()]
    spec = passage_attention.BagSpec(rounds=30)
    data = np.frombuffer("".join(texts).encode(), dtype=np.uint8)
    x, at = passage_attention.encode_passages(data, np.concatenate([[0], np.cumsum([len(t.encode()) for t in texts])]), spec)
    for i, t in enumerate(texts):
        assert np.allclose(x[at[i] : at[i + 1]], plain_passages(t, spec)), (i, t[:30])
    m = passage_attention.AttentionScorer(x.shape[1], spec).fit(x, at, (np.arange(len(texts)) % 2).astype(float))
    got = {r.doc_id: r for r in passage_attention.scored(frame(spark, texts), m).collect()}
    for i, t in enumerate(texts):
        p, hs, es = m.p, [], []
        for row in plain_passages(t, spec):
            h = np.tanh((np.array(row) - m.mean) / m.std @ p["w"] + p["b"])
            hs.append(h)
            es.append(float((np.tanh(h @ p["v"]) / (1 + np.exp(-(h @ p["u"])))) @ p["a"]))
        weight = np.exp(np.array(es) - max(es))
        z = (weight / weight.sum()) @ np.array(hs)
        want = 1 / (1 + np.exp(-(z @ p["c"] + p["c0"][0])))
        assert abs(got[i].score - want) < 1e-9 and got[i].n_passages == len(hs) and got[i].predicted == int(want >= 0.5)


def test_attention_gradients_match_differences():
    spec = passage_attention.BagSpec(hidden=3, gate=2)
    m = passage_attention.AttentionScorer(4, spec)
    rng = np.random.default_rng(0)
    x, at, y = rng.normal(size=(7, 4)), np.array([0, 2, 3, 7]), np.array([1.0, 0.0, 1.0])

    def loss():
        p = m.forward(x, at)[0]
        return -np.mean(y * np.log(p) + (1 - y) * np.log(1 - p))

    g = m.gradients(x, at, y)
    for k in m.p:
        for i in np.ndindex(m.p[k].shape):
            old = m.p[k][i]
            m.p[k][i] = old + 1e-6
            up = loss()
            m.p[k][i] = old - 1e-6
            down = loss()
            m.p[k][i] = old
            assert abs((up - down) / 2e-6 - g[k][i]) < 1e-5, k


def test_attention_scores_odd_texts_and_learns(spark):
    good, bad = [prose(100, s) for s in range(40)], ["SHOUT!! " * 60 for _ in range(40)]
    docs = frame(spark, good + bad)
    labels = docs.select("doc_id", (F.col("doc_id") < 40).cast("double").alias("label"))
    m = passage_attention.fit_sample(docs, labels, passage_attention.BagSpec(rounds=60))
    got = {r.doc_id: r for r in passage_attention.scored(frame(spark, [*ODD, prose(90, 99), "LOUD!! " * 50]), m).collect()}
    assert len(got) == len(ODD) + 2 and all(0 <= r.score <= 1 for r in got.values())
    assert got[len(ODD)].predicted == 1 and got[len(ODD) + 1].predicted == 0
    none = passage_attention.fit_sample(docs, labels.limit(0), passage_attention.BagSpec())
    assert {r.score for r in passage_attention.scored(docs, none).collect()} == {0.5}


# near copies


def shingles(text):
    w = [re.sub("[A-Z]", lambda m: m[0].lower(), x) for x in WORDS.findall(text or "")]
    return {tuple(w)} if 0 < len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def brute_components(texts):
    sets, comp = [shingles(t) for t in texts], list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]):
                a, b = sorted((comp[i], comp[j]))
                comp = [a if c == b else c for c in comp]
    return comp, [len(s) for s in sets]


def edited(words, seed, share):
    rng = np.random.default_rng(seed)
    return " ".join(f"z{rng.integers(1000)}" if rng.random() < share else w for w in words)


def test_near_copies_match_brute_force(spark):
    base = [f"v{x}" for x in np.random.default_rng(5).integers(0, 3000, 260)]
    texts = [*ODD, *ODD[3:], " ".join(base)] + [edited(base, s, 0.004 * (s % 12)) for s in range(60)] + [prose(40, s) for s in range(10)] * 2
    texts += [" ".join(f"q{(i + k) % 300}" for i in range(200)) for k in range(0, 90, 6)]  # a chain: neighbours link, ends don't
    comp, sizes = brute_components(texts)
    small = near_copies.SketchSpec(block=7, heads=1)
    for spec in (near_copies.SketchSpec(), small):
        got = {r.doc_id: r for r in near_copies.near_copies(frame(spark, texts), spec).collect()}
        assert [got[i].component_id for i in range(len(texts))] == comp
        assert [got[i].n_shingles for i in range(len(texts))] == sizes
        assert all(r.kept == (r.doc_id == r.component_id) for r in got.values())


def test_register_estimate_is_close():
    spec = near_copies.SketchSpec()
    rng = np.random.default_rng(1)
    for n in (3, 40, 700):
        pool = rng.integers(0, 2**63, 2 * n, dtype=np.uint64)
        a, b = np.unique(pool[:n]), np.unique(pool[: n - n // 8])
        k = near_copies.levels_of(len(a), spec)[0]
        (ca, fa), (cb, fb) = near_copies.registers(a, k, spec), near_copies.registers(b, k, spec)
        same = np.concatenate([ca == cb, fa == fb]).mean()
        assert abs(same - len(b) / len(a)) < 0.12
        assert near_copies.plausible([(ca[None], cb[None], 10), (fa[None], fb[None], 5)], np.array([len(a)]), np.array([len(b)]), spec)[0]


def test_like_words_link_nothing(spark):
    got = {r.doc_id: r for r in near_copies.near_copies(frame(spark, [parity(1024), parity(1024, True), parity(1024)])).collect()}
    assert [got[i].component_id for i in range(3)] == [0, 1, 0]


def test_levels_meet():
    spec = near_copies.SketchSpec()
    for n in range(1, 400):
        for m in range(n, n * 100 // 75 + 1):
            assert set(near_copies.levels_of(n, spec)) & {near_copies.levels_of(m, spec)[0]}


# language model


def test_markov_scores_match_a_plain_model(spark):
    texts = [*ODD, *(prose(60, s, 40) for s in range(25)), prose(20, 999, 10_000), parity(1024), parity(1024, True) + " " + parity(1024, True)]
    docs = frame(spark, texts).withColumn("held_out", F.col("doc_id") % 7 == 2)
    spec = hidden_markov.ModelSpec(listed=40, own_classes=20)
    train = docs.where("not held_out").select("text")
    counts = hidden_markov.word_counts(train.select(F.coalesce("text", F.lit("")).alias("text")), spec)
    lex, model = hidden_markov.train(train.select(F.coalesce("text", F.lit("")).alias("text")), counts, spec)
    words = {i: [re.sub("[A-Z]", lambda m: m[0].lower(), w) for w in WORDS.findall(t or "")] for i, t in enumerate(texts)}
    c = Counter(w for i in words if i % 7 != 2 for w in words[i])
    kinds = sorted({w for ws in words.values() for w in ws})
    raw = np.frombuffer(" ".join(kinds).encode(), dtype=np.uint8)
    seq, _, _ = lex.sequences(raw, np.array([0, len(raw)]))
    kind = dict(zip(kinds, seq.tolist(), strict=False))
    ends = sum(1 for i in words if i % 7 != 2)
    mass = np.ones(spec.classes)
    for w, n in c.items():
        mass[kind[w]] += n + 1
    mass[-1] += ends + 1
    assert np.allclose(mass, lex.mass)
    got = {r.doc_id: r for r in hidden_markov.scored(docs, spec).collect()}
    for i, ws in words.items():
        states, total = None, 0.0
        for k, n in [*((kind[w], c[w]) for w in ws), (spec.classes - 1, ends)]:
            a = (model.start if states is None else states @ model.move) * model.emit[:, k]
            total += np.log10(a.sum()) + np.log10((n + 1) / mass[k])
            states = a / a.sum()
        assert abs(got[i].score - total) < 1e-6 * (len(ws) + 1), i
    assert c[parity(1024)] == 1 and got[len(texts) - 1].n_known == 3  # words of which some hashes would be equal stay apart


def test_markov_rows_with_one_id_stay_apart(spark):
    rows = [(1, False, "a b c rare"), (1, False, "a b c other"), (None, False, "x y"), (None, True, "rare other z"), (1, False, "a b c rare")]
    docs = spark.createDataFrame(rows, "doc_id long, held_out boolean, text string")
    got = Counter((r.doc_id, r.n_tokens, r.n_known) for r in hidden_markov.scored(docs, hidden_markov.ModelSpec(listed=0, own_classes=0)).collect())
    assert got == Counter({(1, 5, 5): 3, (None, 3, 3): 1, (None, 4, 3): 1})


def test_markov_base_scores_and_improvement(spark):
    texts = [*ODD, *(prose(80, s, 50) for s in range(30)), prose(20, 999, 10_000)]
    docs = frame(spark, texts).withColumn("held_out", F.col("doc_id") % 7 == 2)
    spec = hidden_markov.ModelSpec(listed=40, own_classes=20)
    got = {r.doc_id: r for r in hidden_markov.scored(docs, spec).collect()}
    tokens = {i: [re.sub("[A-Z]", lambda m: m[0].lower(), w) for w in WORDS.findall(t or "")] + ["\0"] for i, t in enumerate(texts)}
    c = Counter(w for i in tokens if i % 7 != 2 for w in tokens[i])
    n, v = sum(c.values()), len(c)
    for i, t in tokens.items():
        r = got[i]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(t), sum(w in c for w in t), n)
        assert abs(r.base_score - sum(np.log10((c[w] + 1) / (n + v + 1)) for w in t)) < 1e-6 * max(1, len(t))
        assert r.score < 0
    empty = hidden_markov.scored(docs.where("held_out"), spec).collect()
    assert {r.n_known for r in empty} == {0}
    assert hidden_markov.scored(docs.limit(0), spec).count() == 0


def test_markov_start_counts_neighbours_in_all_training_texts(spark):
    texts = [prose(5 + s % 9, s, 50) for s in range(900)] + ["", "one"]
    docs = frame(spark, texts).select("text")
    spec = hidden_markov.ModelSpec(listed=40, own_classes=20, tail_classes=8)
    lex = hidden_markov.build_lexicon(hidden_markov.word_counts(docs, spec), spec, len(texts))
    first, pairs = hidden_markov.pair_counts(docs, lex, spec)
    want_first, want_pairs = np.zeros_like(first), np.zeros_like(pairs)
    for t in texts:
        raw = np.frombuffer(t.encode(), dtype=np.uint8)
        seq = lex.sequences(raw, np.array([0, len(raw)]))[0].tolist()
        want_first[seq[0]] += 1
        for a, b in zip(seq, seq[1:], strict=False):
            want_pairs[a, b] += 1
    assert (first == want_first).all() and (pairs == want_pairs).all() and first.sum() == len(texts)
    share = lex.mass / lex.mass.sum()
    start, last = hidden_markov.Model.fresh(spec, share), -np.inf
    for n in range(1, 12):  # rounds never make all the texts' neighbours less likely, up to the smoothing
        m = hidden_markov.from_pairs(start, first, pairs, share, hidden_markov.ModelSpec(listed=40, own_classes=20, tail_classes=8, pair_rounds=n, smoothing=1e-6))
        at = np.linalg.matrix_power(m.move, 200)[0]
        now = (pairs * np.log(m.emit.T @ (at[:, None] * m.move) @ m.emit)).sum()
        assert now > last - 0.02 * abs(now)
        last = now


def test_forward_matches_enumeration():
    from itertools import product

    spec = hidden_markov.ModelSpec(states=2, own_classes=2, tail_classes=1)
    m = hidden_markov.Model.fresh(spec, np.full(spec.classes, 1 / spec.classes))
    seqs = [[0, 3], [1, 2, 0, 3], [3]]
    at = np.concatenate([[0], np.cumsum([len(s) for s in seqs])])
    got = hidden_markov.forward(m, np.concatenate(seqs), at)
    for g, s in zip(got, seqs, strict=True):
        total = 0.0
        for path in product(range(2), repeat=len(s)):
            p = m.start[path[0]] * m.emit[path[0], s[0]]
            for t in range(1, len(s)):
                p *= m.move[path[t - 1], path[t]] * m.emit[path[t], s[t]]
            total += p
        assert abs(g - np.log10(total)) < 1e-9
    counts = hidden_markov.expected_counts(m, np.concatenate(seqs), at)
    assert abs(counts[:2].sum() - 3) < 1e-9 and abs(counts[2:6].sum() - 4) < 1e-9 and abs(counts[6:].sum() - 7) < 1e-9


def test_baum_welch_never_lowers_likelihood():
    spec = hidden_markov.ModelSpec(states=3, own_classes=5, tail_classes=1, smoothing=1e-6)
    rng = np.random.default_rng(2)
    seqs = [np.append(rng.integers(0, 6, 40) if i % 2 else rng.integers(0, 2, 40), 6) for i in range(20)]
    seq, at = np.concatenate(seqs), np.arange(21) * 41
    share = np.full(spec.classes, 1 / spec.classes)
    m, last = hidden_markov.Model.fresh(spec, share), -np.inf
    for _ in range(15):
        now = hidden_markov.forward(m, seq, at).sum()
        assert now >= last - 1e-3
        last, m = now, m.updated(hidden_markov.expected_counts(m, seq, at), share, spec)


# BPE


def test_bpe_matches_the_library(spark):
    alphabet = list("abzqXQ  \n\t'strevl09.,!#é àñ 　中😀 —\r\x0b\x1c\x85") + ["'s", "'ll", " '", "<|endoftext|>"]
    rng = np.random.default_rng(4)
    texts = [*ODD, *("".join(rng.choice(alphabet, rng.integers(0, 40))) for _ in range(400)), "\n \n  x", "qX" * 500]
    c = byte_pairs.coder(byte_pairs.vocabulary_path())
    got = {r.doc_id: r for r in byte_pairs.encode(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        want = c.tokenizer.encode(t or "", add_special_tokens=False).ids
        assert np.frombuffer(got[i].ids, dtype="<u4").tolist() == want, repr(t)
        assert got[i].decoded == c.tokenizer.decode(want, skip_special_tokens=False)
        assert got[i].n_tokens == len(want)


def test_bpe_tells_like_fragments_apart_and_cuts_long_texts(spark):
    texts = [parity(1024), parity(1024, True), parity(2048)]
    c = byte_pairs.coder(byte_pairs.vocabulary_path())
    c.forget()
    got = {r.doc_id: r for r in byte_pairs.encode(frame(spark, texts)).collect()}
    for i, t in enumerate(texts):
        assert np.frombuffer(got[i].ids, dtype="<u4").tolist() == c.tokenizer.encode(t, add_special_tokens=False).ids and got[i].decoded == t
    for t in (prose(3000, 8, 5000) + " é\n" + "x" * 700 + " the end", "z" * 2000, prose(300, 9) + "<|endoftext|>" + prose(300, 10)):
        raw = np.frombuffer(t.encode(), dtype=np.uint8)
        ids, at = c.encode_block(raw, np.array([0, len(raw)]), piece=100)
        assert ids.tolist() == c.tokenizer.encode(t, add_special_tokens=False).ids and at.tolist() == [0, len(ids)]
        data, ends = c.decode_block(ids, at, piece=50)
        assert data.tobytes() == t.encode() and ends.tolist() == [0, len(raw)]


def test_text_blocks_keep_whole_texts():
    batch = pa.RecordBatch.from_arrays([pa.array(["ab", None, "", "c" * 50, "é"])], names=["text"])
    rows = []
    for lo, hi, data, offsets in text_blocks(batch, "text", 10):
        rows += [bytes(data[offsets[i] : offsets[i + 1]]) for i in range(hi - lo)]
    assert rows == [b"ab", b"", b"", b"c" * 50, "é".encode()]
