import importlib
import subprocess
import sys

import pytest

import __spark_entry__ as entry
from timelink import workloads

TINY = "/root/testdata/sf0.001"


def test_names_match():
    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and len(q) > 100


def test_entry_returns_matches(spark):
    assert entry.entry(spark).count() > 0


def test_core_imports_without_the_other_operators():
    code = "import sys; sys.modules['timelink.llm'] = None; sys.modules['corpus_pipeline'] = None; import __spark_entry__ as e; q = e.queries(); assert q and not any(n.startswith('op') for n in q) and 'pipeline' not in q"
    subprocess.run([sys.executable, "-c", code], check=True, cwd=entry.__file__.rsplit("/", 1)[0])


def test_nothing_else_imports_the_other_operators():
    from pathlib import Path

    root = Path(workloads.__file__).parent.parent
    for p in root.rglob("*.py"):
        if "llm" not in p.parts:
            assert "llm" not in p.read_text(), p


@pytest.mark.parametrize("name", ["drift_entity_counts", "bit_plan_proportional", "veil_words_shared", "candidate_pairs", "match_list_with_matcher", "multiparty_dice_d3", "asof_orders_events", "stream_transition_counts", "attack_grades"])
def test_queries_match_their_sql(spark, name):
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in importlib.import_module("timelink.sources.tables").NAMES:
        con.execute(f"create view {t} as select * from read_parquet('{TINY}/{t}.parquet')")
    df = entry.queries()[name](spark, TINY)
    cols = sorted(df.columns)
    norm = lambda v: round(v, 9) if isinstance(v, float) else v
    got = sorted(repr(tuple(norm(v) for v in r)) for r in df.select(*cols).collect())
    ref = con.execute(entry.oracle_sql()[name])
    at = [[d[0] for d in ref.description].index(c) for c in cols]
    assert got == sorted(repr(tuple(norm(r[i]) for i in at)) for r in ref.fetchall())
