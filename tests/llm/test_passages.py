import hashlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from test_text_operators import ODD, WORDS, frame, parity, prose

from timelink.llm import repeated_passages as rp
from timelink.llm.textbytes import BASES, PRIME, PrefixHash, powers, times


def brute_passages(texts, length=400):
    raw = [(t or "").encode() for t in texts]
    c = Counter(b[i : i + length] for b in raw for i in range(len(b) - length + 1))
    out = []
    for b in raw:
        gone = bytearray(len(b))
        for i in range(len(b) - length + 1):
            if c[b[i : i + length]] > 1:
                gone[i : i + length] = b"\1" * length
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        out.append((len(b), sum(gone), sum(1 for i, g in enumerate(gone) if g and not (i and gone[i - 1])), hashlib.sha256(kept).hexdigest()))
    return out


def brute_words(texts, length=50):
    """For each text: its words in windows of so many that another text holds too, and the text without them."""
    words = [WORDS.findall(t or "") for t in texts]
    at = defaultdict(set)
    for i, w in enumerate(words):
        for k in range(len(w) - length + 1):
            at[tuple(w[k : k + length])].add(i)
    out = []
    for i, (t, w) in enumerate(zip(texts, words, strict=True)):
        gone = np.zeros(len(w) + 1, dtype=bool)
        for k in range(len(w) - length + 1):
            if len(at[tuple(w[k : k + length])]) > 1:
                gone[k : k + length] = True
        kept, last, begins = "", 0, [m.start() for m in WORDS.finditer(t or "")]
        for k, b in enumerate(begins):
            end = begins[k + 1] if k + 1 < len(begins) else len(t)
            if gone[k]:
                kept += t[last:b]
                last = end
        out.append((int(gone.sum()), kept + (t or "")[last:]))
    return out


def cases():
    shared, unit = prose(120, 7, 4000), "abc " * 300
    texts = [*ODD, shared, prose(50, 1) + shared, shared[:450] + prose(60, 2), prose(60, 3) + shared[100:520], shared[5:403] + "Q", unit, unit + "tail", prose(200, 4) + "\n" + prose(200, 4), "é" * 450, shared]
    texts += [prose(30, 100 + i) + " " + shared[50 : 460 + i] + " " + prose(20, 200 + i) for i in range(25)]
    return [*texts, parity(1024), parity(1024, True), shared.replace(" ", "\n"), unit, prose(70, 300) + " " + " ".join(["same"] * 60)]


@pytest.mark.parametrize(("kinds", "piece"), [(250, 1 << 20), (1, 600)])
def test_both_laws_match_brute_force(spark, kinds, piece):
    texts = cases()
    spec = rp.PassageSpec((rp.BYTES, rp.WORDS), sort_rows=50, part_kinds=kinds, piece=piece)
    got = {r.doc_id: r for r in rp.remove_passages(frame(spark, texts), spec).collect()}
    assert len(got) == len(texts)
    for i, (b, w) in enumerate(zip(brute_passages(texts), brute_words(texts), strict=True)):
        r = got[i]
        assert (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == b, (i, texts[i] and texts[i][:40])
        assert hashlib.sha256(bytes(r.kept)).hexdigest() == r.kept_sha256
        assert r.n_words_repeated == w[0], (i, texts[i] and texts[i][:40])


def test_words_are_cut_and_other_words_stay(spark):
    texts = cases()
    got = {r.doc_id: r for r in rp.remove_passages(frame(spark, texts), rp.PassageSpec((rp.WORDS,), part_kinds=1)).collect()}
    for i, (n, kept) in enumerate(brute_words(texts)):
        assert got[i].n_words_repeated == n and bytes(got[i].kept).decode() == kept


def test_repeated_and_null_ids_are_rows_of_their_own(spark):
    rows = [(1, "abc " * 300), (1, "short"), (2, "abc " * 300), (None, prose(150, 5)), (None, prose(150, 5)), (None, None), (3, prose(150, 6))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = Counter((r.doc_id, r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in rp.remove_passages(docs).collect())
    want = brute_passages([t for _, t in rows])
    assert got == Counter((i, *w) for (i, _), w in zip(rows, want, strict=True))
    assert want[0][1] == 1200 and want[3][1] == len(rows[3][1])


def test_suffix_sort_orders_windows():
    rng = np.random.default_rng(0)
    texts = [rng.integers(97, 99, 60, dtype=np.uint8) for _ in range(5)]
    block = rp.SuffixBlock(texts, 12)
    starts = np.concatenate([np.arange(block.at[i], block.at[i + 1] - 11) for i in range(5)])
    none = np.zeros(len(starts), dtype=np.int64)
    s, _ = block.sort(starts, none)
    raw = b"".join(t.tobytes() for t in texts)
    windows = [raw[i : i + 12] for i in s]
    assert windows == sorted(windows) and sorted(s) == sorted(starts)
    c = Counter(raw[i : i + 12] for i in starts)
    assert sorted(block.repeated(starts, none)) == sorted(i for i in starts if c[raw[i : i + 12]] > 1)
    owners = defaultdict(set)
    for i in starts:
        owners[raw[i : i + 12]].add(i // 60 % 2)
    assert sorted(block.repeated(starts, none, np.array([0, 1, 0, 1, 0]))) == sorted(i for i in starts if len(owners[raw[i : i + 12]]) > 1)


def test_prefix_hash_is_the_polynomial():
    p = int(PRIME)
    rng = np.random.default_rng(1)
    x, y = rng.integers(0, p, (2, 500), dtype=np.uint64)
    assert [int(v) for v in times(x, y)] == [int(a) * int(b) % p for a, b in zip(x, y, strict=True)]
    data = rng.integers(0, 256, 3000, dtype=np.uint8)
    for symbols in (data, x):
        h = PrefixHash(symbols)
        for s, e in ((0, 3), (7, 400), (100, 500)):
            values = [int(v) + (symbols is data) for v in symbols[s:e]]
            assert int(h(np.array([s]), np.array([e]))[0]) == sum(v * pow(BASES[0], i, p) for i, v in enumerate(values)) % p
    up, down = powers(100)
    assert set(times(up[:100], down[:100]).tolist()) == {1}
    a, b = (np.frombuffer(parity(1024, f).encode(), dtype=np.uint8) for f in (False, True))
    for which in (0, 1):
        assert PrefixHash(a, which)(np.array([0]), np.array([1024])) != PrefixHash(b, which)(np.array([0]), np.array([1024]))


def test_marks_cross_to_python_as_whole_arrays():
    assert all(t in ("int", "long", "boolean") for t in rp.MARKS.values())
    law, lo, n = np.array([0, 1, 0], np.int32), np.array([3, 9, 0], np.int32), np.array([2, 1, 1], np.int32)
    marks = rp._marks(law, lo, n, rp.PassageSpec((rp.BYTES, rp.WORDS)))
    assert [x.tolist() for x in marks[0]] == [[3, 0], [2, 1]] and [x.tolist() for x in marks[1]] == [[9], [1]]
