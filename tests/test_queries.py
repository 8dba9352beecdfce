"""Queries against their SQL on the smallest tables, and the driver's contract."""

from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry
from segsieve.plans import catalog

SMALL = "/root/testdata/sf0.001"
SOME = """stage1_normalise stage2_text stage3_segments gold_membership gram_counts smoothed_probs dirty_diff_counts segment_logprob verdicts sieve_html
bag_prf micro_scores paired_t gain_histogram quality_auc xent_grid xent_best_q fold_complement seg_rollup events_asof events_sessions lines_exceptall""".split()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in Path(SMALL).glob("*.parquet"):
        con.execute(f"create view {f.stem} as select * from '{f}'")
    return con


def told(v):
    return f"{v:.9g}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", SOME)
def test_query(spark, duck, name):
    df = catalog.QUERIES[name](spark, SMALL)
    columns = sorted(df.columns)
    r = duck.execute(catalog.ORACLE[name])
    names = [d[0] for d in r.description]
    want = sorted(tuple(told(x[names.index(c)]) for c in columns) for x in r.fetchall())
    assert sorted(names) == columns and sorted(tuple(told(x[c]) for c in columns) for x in df.collect()) == want


def test_contract(spark):
    assert entry.entry(spark).count() == 50
    assert set(entry.oracle_sql()) <= set(entry.queries()) and len(entry.queries()) > 120
    for path in Path(entry.__file__).parent.glob("segsieve/**/*.py"):
        if "llm" not in path.parts:
            assert "segsieve.llm" not in path.read_text()
