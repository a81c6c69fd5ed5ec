import hashlib
import re
import struct
from collections import Counter

import duckdb
import pyarrow as pa
import pyarrow.parquet as pq
from test_passages import brute_words
from test_text_operators import ODD, WORDS, brute_components, edited, prose

import corpus_pipeline
from timelink.llm import byte_pairs, quality_rules, source_mixture


def clean(text):
    """text without the lines that fail the rules; unchanged if none does."""

    def fails(x):
        n = len(WORDS.findall(x))
        return (
            x.count("|") >= 3 or len(re.findall(r"[#*$%&|<>]", x)) * 100 > len(x) * 10 or x.count("!!") * 100 > n * 30
            or (n >= 12 and not re.search("[.!?:;…。！？]", x)) or (n <= 30 and bool(re.search(quality_rules.BOILERPLATE, x.lower())))
        )

    lines = [x for x in text.split("\n") if WORDS.search(x)]
    left = [x for x in lines if not fails(x)]
    return text if len(left) == len(lines) else "\n".join(left)


def test_pipeline_matches_brute_force(spark, tmp_path):
    shared = prose(110, 50, 4000)
    lines = lambda n, s: "\n".join(prose(25, s * 100 + i, 3000) for i in range(n))
    base = lines(5, 77).split(" ")
    texts = [*ODD, *(lines(3 + s % 4, s) for s in range(30)), *(lines(3, 900 + s) + "\n" + shared for s in range(6)), *(edited(base, s, 0.01) for s in range(5)), lines(4, 3), lines(4, 3), "x | y | z | u\n" * 60, lines(2, 5) + " é" * 300, *(lines(4, 700 + s) + "\nhome | news | about | more\n" + lines(1, 800 + s) for s in range(2)), lines(4, 710) + "\n\nAlle Rechte vorbehalten"]
    rows = [{"doc_id": i, "text": t, "lang": "en", "source": None if i % 9 == 0 else f"s{i % 3}", "n_chars": len(t or "")} for i, t in enumerate(texts)]
    kinds = pa.schema([("doc_id", pa.int64()), ("text", pa.string()), ("lang", pa.string()), ("source", pa.string()), ("n_chars", pa.int64())])
    pq.write_table(pa.Table.from_pylist(rows, kinds), tmp_path / "documents.parquet")

    con = duckdb.connect()
    table = lambda r: con.register("documents", pa.Table.from_pylist(r, kinds))
    table(rows)
    keep = {r[0] for r in con.execute(f"SELECT doc_id FROM ({quality_rules.sql()}) WHERE kept").fetchall()}
    docs = [r | {"text": clean(r["text"]), "n_chars": len(clean(r["text"]))} for r in rows if r["doc_id"] in keep]
    assert sum(clean(r["text"]) != r["text"] for r in rows if r["doc_id"] in keep) == 3
    comp, _ = brute_components([r["text"] for r in docs])
    docs = [r for i, r in enumerate(docs) if comp[i] == i]
    left = []
    for r, (n, kept) in zip(docs, brute_words([r["text"] for r in docs]), strict=True):
        if kept or not n:
            left.append(r | {"text": kept, "n_chars": len(kept)})
    table(left)
    copies = dict(con.execute(f"SELECT doc_id, copies FROM ({source_mixture.sql()})").fetchall())
    c = byte_pairs.coder(byte_pairs.vocabulary_path())
    want = []
    for r in left:
        ids = c.tokenizer.encode(r["text"], add_special_tokens=False).ids
        row = (r["doc_id"], r["source"], len(ids), struct.pack(f"<{len(ids)}I", *ids), hashlib.sha256(struct.pack(f"<{len(ids)}I", *ids)).hexdigest(), hashlib.sha256(r["text"].encode()).hexdigest())
        want += [row] * copies[r["doc_id"]]
    out = corpus_pipeline.run(spark, str(tmp_path))
    assert out.columns == ["doc_id", "lang", "source", "n_chars", "n_tokens", "ids", "ids_sha256", "decoded_sha256"]
    got = [(r.doc_id, r.source, r.n_tokens, bytes(r.ids), r.ids_sha256, r.decoded_sha256) for r in out.collect()]
    assert Counter(got) == Counter(want) and len(got) > 20


def test_stages_keep_the_columns_and_take_no_rows(spark):
    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, "/none")
        assert out.count() == 0
        if k < len(corpus_pipeline.STAGES) - 1:
            assert out.columns == docs.columns


def test_stages_keep_extra_columns_with_their_own_names(spark):
    text = "\n".join(prose(30, s) for s in range(4))
    names = "kept string, copies int, ids int, n_words string, law long"
    docs = spark.createDataFrame([(1, text, "en", "a", 1, "x", 2, 3, "y", 4), (1, text, "en", "a", 1, "x", 2, 3, "y", 4)], f"doc_id long, text string, lang string, source string, n_chars long, {names}")
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        out = stage(spark, docs, "/none")
        assert out.columns == docs.columns
        rows = out.collect()
        assert {(r.kept, r.copies, r.ids, r.n_words, r.law) for r in rows} == ({("x", 2, 3, "y", 4)} if k != 2 else set())  # two equal texts hold only repeated passages
        assert len(rows) == {0: 2, 1: 1, 2: 0, 3: 2}[k]
    last = corpus_pipeline.STAGES[-1][1](spark, docs, "/none")
    assert last.count() == 2 and last.columns == ["doc_id", "lang", "source", "n_chars", "kept", "copies", "n_words", "law", "n_tokens", "ids", "ids_sha256", "decoded_sha256"]
