"""Models and counts learn from every training page, however many there are."""

from pathlib import Path

import duckdb
import pytest

from segsieve.operators import model, ngrams
from segsieve.plans import catalog

LARGER = "/root/testdata/sf0.1"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in Path(LARGER).glob("*.parquet"):
        con.execute(f"create view {f.stem} as select * from '{f}'")
    return con


def told(v):
    return f"{v:.9g}" if isinstance(v, float) else str(v)


def test_all_pages_of_the_folds(spark):
    pages = spark.createDataFrame([(i, "u", "<p>menu</p><article><p>ab</p></article>") for i in range(1800)], "page_id long, url string, html string")
    assert model.training_pages(pages).count() == 900 and model.training_pages(pages, 50).count() == 50
    counts = {r.hist + r.ch: (r.raw, r.gold) for r in ngrams.count_pair(ngrams.corpus_segments(model.training_pages(pages)), 1).collect()}
    assert counts["a"] == (900, 900) and counts["m"] == (900, 0)


@pytest.mark.parametrize("name", ["gram_counts", "dirty_diff_counts", "smoothed_tuned", "tau_curve"])
def test_queries_beyond_the_former_bound(spark, duck, name):
    df = catalog.QUERIES[name](spark, LARGER)
    columns = sorted(df.columns)
    r = duck.execute(catalog.ORACLE[name])
    names = [d[0] for d in r.description]
    want = sorted(tuple(told(x[names.index(c)]) for c in columns) for x in r.fetchall())
    assert sorted(tuple(told(x[c]) for c in columns) for x in df.collect()) == want
