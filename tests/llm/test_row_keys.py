import hashlib
from collections import Counter

from test_text_operators import prose

import corpus_pipeline
from timelink.llm.shared import with_row_keys

KINDS = "doc_id long, text string, lang string, source string, n_chars long"


def page(s):
    return "\n".join(prose(30, s * 10 + i, 3000) for i in range(4))


def test_one_row_of_repeated_and_null_ids_goes_through(spark, tmp_path):
    texts = [(1, page(1)), (2, page(2)), (2, page(2)), (3, page(3)), (3, page(4)), (None, page(5)), (None, page(6)), (None, page(6)), (None, page(2))]
    spark.createDataFrame([(i, t, "en", "a", len(t)) for i, t in texts], KINDS).write.parquet(str(tmp_path / "documents.parquet"))
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES[:4]):
        docs = stage(spark, docs, str(tmp_path)).persist()
        got = Counter((r.doc_id, r.text) for r in docs.collect())
        if k in (1, 2):  # one row of each group, and nothing of it is cut away
            assert got == {(1, page(1)): 1, (2, page(2)): 1, (3, page(3)): 1, (3, page(4)): 1, (None, page(5)): 1, (None, page(6)): 1}
    got = Counter(r.decoded_sha256 for r in corpus_pipeline.run(spark, str(tmp_path)).collect())
    assert got == {hashlib.sha256(page(s).encode()).hexdigest(): 1 for s in range(1, 7)}


def test_row_keys_are_numbers_in_the_order_of_ids(spark):
    rows = [(None, "x", "en", "a", 1), (7, "y", "en", "a", 1), (5, "z", "en", "a", 1), (7, "y", "en", "a", 1), (None, None, "en", "a", 0)]
    docs = spark.createDataFrame(rows, KINDS).repartition(3)
    got = sorted((r["__row"], r.doc_id) for r in with_row_keys(docs, "keys").collect())
    assert got == [(0, 5), (1, 7), (2, 7), (3, None), (4, None)]
    got = sorted((r["__row"], r.doc_id) for r in with_row_keys(docs.where("doc_id = 5"), "keys").collect())
    assert got == [(5, 5)]
