"""Tuning over orders to 8 from n-grams as numbers: against the relational way, on odd rows, and what it shuffles."""

import random

import numpy as np
import pytest

from segsieve.operators import held_out, ngrams, tune
from segsieve.plans import catalog

SMALL = "/root/testdata/sf0.001"


def shuffled(spark):
    """MB that the session has written for shuffles so far."""
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty(30_000)
    found = sc.statusStore().executorList(False)
    return sum(found.apply(i).totalShuffleWrite() for i in range(found.size())) / 1e6


def test_grid_against_the_relational_one(spark, monkeypatch):
    """Repeated and empty texts, texts without a fold, n-grams of one fold only; what a task holds is sent in several pieces."""
    monkeypatch.setattr(held_out, "HELD", 300)
    rng = random.Random(5)
    rows = [(rng.choice([0, 1, 1, 4, 9, None]), rng.choice(["", "a", "~", "same text " * 90, "".join(rng.choices("ab c~", k=40))])) for _ in range(60)] + [(7, "only here!")]
    segs = spark.createDataFrame(rows, "fold int, folded string")
    ns, qs = [1, 2, 3, 4, 6, 8], [0.0, 0.5, 1.0]
    got = {(r.n, r.q, r.fold): r.xent for r in held_out.grid(segs, ns, qs, 95).collect()}
    want = {(r.n, r.q, r.fold): r.xent for r in tune.grid(ngrams.count_grams(segs, 8, ["fold"]), 8, ns, qs, 95).where("fold is not null").collect()}
    assert got.keys() == want.keys() and {k[2] for k in got} == {0, 1, 4, 7, 9} and None in got.values()
    assert all(got[k] == (None if want[k] is None else pytest.approx(want[k], abs=1e-9)) for k in want)
    assert held_out.grid(segs.limit(0), ns, qs, 95).count() == 0
    assert held_out.grid(segs.where("folded = ''"), ns, qs, 95).count() == 0
    with pytest.raises(ValueError):
        held_out.grid(segs, [9], qs, 95)


def test_packed_counts_come_back():
    rng = np.random.default_rng(2)
    keys = np.unique(rng.integers(0, 1 << 60, 5000, dtype=np.uint64))
    for counts in (np.ones(len(keys), np.int64), rng.integers(1, 600, len(keys)), np.full(len(keys), 1 << 40)):
        k, c = held_out.unpacked(held_out.packed(keys, counts))
        assert (k == keys).all() and (c == counts).all()


def test_tuning_shuffles_little(spark):
    """Packed counts cross once: less than twelve bytes a character of text in all."""
    segs = ngrams.raw_segments(spark.read.parquet(f"{SMALL}/pages.parquet"))
    chars = segs.selectExpr("sum(length(folded)) as n").first().n
    before = shuffled(spark)
    assert catalog.QUERIES["w2_tuning_grid"](spark, SMALL).count() == 96
    assert shuffled(spark) - before < 12 * chars / 1e6


def test_pages_are_rendered_once(spark):
    """However often decoding uses a text, and without a second rendering that looks whether a page has segments."""
    plan = ngrams.raw_segments(spark.read.parquet(f"{SMALL}/pages.parquet"))._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("<noscript") == 1
