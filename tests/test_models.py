"""Language models, scoring, tuning: a worked example, limits, invariants, and both scoring paths against each other."""

import math
import random
from collections import Counter

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from segsieve.functions import alphabet, ordered
from segsieve.operators import baselines, evaluate, gold, model, ngrams, score, segments, tune

TABLES = "/root/testdata/sf0.001"
AB = alphabet.Alphabet("lexical", 2, alphabet.fold_tilde)


def corpus(spark, raw, gold_):
    return spark.createDataFrame([("raw", s) for s in raw] + [("gold", s) for s in gold_], "corpus string, folded string")


def pair(spark, raw, gold_, n=2, q=0.5, unseen="zero"):
    return model.pair_of(ngrams.count_pair(corpus(spark, raw, gold_), n).toPandas(), n, q, AB, unseen)


def test_worked_example(spark):
    p = pair(spark, ["abab", "bb"], ["abab"])
    clean, dirty = p.score(["abab", "bb", ""])
    bits = 1 / math.log(2)
    assert clean[0] * bits == pytest.approx(4 * math.log2(5 / 6), abs=1e-9) and round(clean[0] * bits, 4) == -1.0521
    assert round(dirty[1] * bits, 4) == -0.2511 and round(clean[1] * bits, 4) == -5.1699
    assert dirty[1] > clean[1] and clean[0] > dirty[0] and clean[2] == dirty[2] == 0
    df = spark.createDataFrame([(1, "abab"), (2, "bb")], "doc_id long, folded string")
    counts = ngrams.clean_counts(ngrams.count_pair(corpus(spark, ["abab", "bb"], ["abab"]), 2))
    got = {r.doc_id: r.lp for r in ngrams.log_prob(df, counts, 2, 0.5, 2, ["doc_id"]).collect()}
    assert got[1] == pytest.approx(clean[0]) and got[2] == pytest.approx(clean[1])


def test_negative_differences_are_clamped(spark):
    both = ngrams.count_pair(corpus(spark, ["ab"], ["ab", "ba", "bab"]), 2)
    assert tuple(ngrams.clamped(both).first()) == (3, 5)
    assert ngrams.dirty_counts(both).count() == 0
    assert pair(spark, ["ab"], ["ab", "ba", "bab"]).n_clamped == 3


def test_weights():
    assert ngrams.weights(3, 0.5) == pytest.approx([4 / 7, 2 / 7, 1 / 7])
    assert ngrams.weights(4, 0.0) == [1, 0, 0, 0] and ngrams.weights(4, 1.0) == [0.25] * 4 and ngrams.weights(1, 0.3) == [1.0]
    assert round(ngrams.weights(6, 0.6)[-1], 4) == 0.0326
    for n in range(1, 9):
        for q in (0.0, 0.1, 0.5, 0.99, 1.0):
            assert sum(ngrams.weights(n, q)) == pytest.approx(1)


@pytest.mark.parametrize("n", [1, 2, 3, 4])
def test_probabilities_sum_to_one(spark, n):
    """After every history with renormalised weights; else after histories that were seen at every length, and at most one after others."""
    rng = random.Random(n)
    texts = ["".join(rng.choice("abc ") for _ in range(30)) for _ in range(20)]
    counts = ngrams.count_pair(corpus(spark, texts, texts[:10]), n).toPandas()
    start, strange = "\x02" * (n - 1), "z" * (n - 1)
    for unseen in ("zero", "renorm"):
        p = model.pair_of(counts, n, 0.6, alphabet.LEXICAL, unseen).clean
        total = {h: p.prob(model._keys(pd.Series([h + chr(c) for c in range(32, 127)]), n)).sum() for h in (start, strange)}
        assert total[start] == pytest.approx(1)
        assert total[strange] == pytest.approx(1 if unseen == "renorm" else ngrams.weights(n, 0.6)[-1])


def test_characters_never_seen(spark):
    clean, dirty = pair(spark, ["ab"], ["ab"], 3).score(["zz"])
    assert np.isfinite(clean).all() and np.isfinite(dirty).all()
    assert pair(spark, ["ab", "x"], ["ab"], 2, 0.0).score(["zz"])[0][0] <= model.FLOOR


def test_counts_against_python(spark):
    rng = random.Random(1)
    texts = ["".join(rng.choice("ab é") for _ in range(rng.randint(0, 20))) for _ in range(30)]
    df = spark.createDataFrame([(t,) for t in texts], "folded string")
    for n in (1, 2, 3):
        want = Counter(("\x02" * (n - 1) + t)[i : i + n] for t in texts for i in range(len(t)))
        got = {r.hist + r.ch: r.cnt for r in ngrams.count_grams(df, n).collect()}
        assert got == want
    counts = ngrams.count_grams(df, 3)
    for k in (1, 2):
        want = {r.hist + r.ch: r.cnt for r in ngrams.count_grams(df, k).collect()}
        got = {r.hist + r.ch: r.cnt for r in ngrams.orders(counts, 3).where(F.col("k") == k).collect()}
        assert got == want


def test_explicit_equals_differential(spark):
    """Where the gold segments are among the raw ones, the difference is the explicit boilerplate corpus."""
    good, bad = ["the cat sat", "on the mat"], ["home | news", "the cat"]
    diff = {(r.hist, r.ch): r.cnt for r in ngrams.dirty_counts(ngrams.count_pair(corpus(spark, good + bad, good), 3)).collect()}
    explicit = {(r.hist, r.ch): r.cnt for r in ngrams.count_grams(spark.createDataFrame([(b,) for b in bad], "folded string"), 3).collect()}
    assert diff == explicit


@pytest.fixture(scope="module")
def pages(spark):
    return spark.read.parquet(f"{TABLES}/pages.parquet")


def test_both_paths_agree(spark, pages):
    counts = ngrams.count_pair(ngrams.corpus_segments(pages), 3)
    p = model.pair_of(counts.toPandas(), 3, 0.5)
    segs = segments.rows(segments.page_segments(pages)).withColumn("folded", alphabet.fold_tilde(F.col("text")))
    slow = {(r.doc_id, r.seg_no): r.lp for r in ngrams.log_prob(segs, ngrams.dirty_counts(counts), 3, 0.5, 95, ["doc_id", "seg_no"]).collect()}
    quick = {(r.doc_id, r.seg_no): r.lp_dirty for r in score.verdicts(score.scored(segments.page_segments(pages), p)).collect()}
    assert slow.keys() == quick.keys() and all(quick[k] == pytest.approx(v, abs=1e-6) for k, v in slow.items())
    sparse = model.pair_of(counts.toPandas(), 3, 0.5)
    sparse.tables = None
    texts = ["plain text", "Home | About", "a~b", ""]
    a = p.score(texts)
    logs = [m.logs(model._keys(pd.Series([("\x02\x02" + t)[i : i + 3] for i in range(len(t))]), 3)).sum() if t else 0.0 for m in (p.clean, p.dirty) for t in texts]
    assert np.concatenate(a) == pytest.approx(logs)


def test_cleaning_needs_no_shuffle(spark, pages):
    plan = score.sieve_html(pages, model.train(model.training_pages(pages)))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and plan.count("ArrowEvalPython") == 1 and "ReadSchema: struct<page_id:bigint,html:string>" in plan


def test_output_is_a_subsequence_and_text_mode_agrees(spark, pages):
    p = model.train(model.training_pages(pages))
    segmented = segments.page_segments(pages)
    kept = {r.doc_id: [s.text for s in r.segs] for r in score.scored(segmented, p).select("doc_id", score.kept().alias("segs")).collect()}
    for r in segmented.collect():
        rest = iter(s.text for s in r.segs)
        assert all(t in rest for t in kept[r.doc_id])
    dumps = segmented.select("doc_id", F.array_join(F.transform("segs", lambda s: s["text"]), "\n").alias("text"))
    again = {r.doc_id: r.text for r in score.sieve_text(dumps, p).collect()}
    assert again == {k: "\n".join(v) for k, v in kept.items()}


def test_margin_is_monotone_and_empty_inputs(spark, pages):
    p = model.train(model.training_pages(pages))
    dropped = [score.sieve_html(pages, p, tau).agg(F.sum("n_dropped")).first()[0] for tau in (0.0, 3.0, 30.0)]
    assert dropped == sorted(dropped, reverse=True)
    odd = spark.createDataFrame([(1, "u", None), (2, "u", ""), (3, "u", "<p></p>")], "page_id long, url string, html string")
    assert [(r.text, r.n_segments) for r in score.sieve_html(odd, p).orderBy("doc_id").collect()] == [("", 0)] * 3
    assert score.sieve_html(odd.limit(0), p).count() == 0


def test_routing_by_language(spark):
    a, b = pair(spark, ["aaaa", "bb"], ["aaaa"]), pair(spark, ["aa", "bbbb"], ["bbbb"])
    docs = spark.createDataFrame([(1, "aaaa\nbbbb", "x"), (2, "aaaa\nbbbb", "y"), (3, "aaaa\nbbbb", None)], "doc_id long, text string, lang string")
    got = {r.doc_id: r.text for r in score.sieve_text(docs, {"x": a, "y": b}, language="lang").collect()}
    assert got == {1: "aaaa", 2: "bbbb", 3: "aaaa\nbbbb"}


def test_save_and_load(spark, pages, tmp_path):
    counts = ngrams.count_pair(ngrams.corpus_segments(pages), 3)
    model.save(counts, str(tmp_path), 3, 0.5)
    texts = ["Some text", "Home | News"]
    a, b = model.load(spark, str(tmp_path)).score(texts), model.pair_of(counts.toPandas(), 3, 0.5).score(texts)
    assert np.allclose(a, b)
    text, raw, packed = model.export_text(counts.toPandas())
    assert raw > packed > 0 and text.count("\n") == counts.count() + 1


def test_cross_entropy_against_python(spark):
    rng = random.Random(3)
    texts = [("".join(rng.choice("ab c") for _ in range(25)), i % 3) for i in range(12)]
    segs = spark.createDataFrame([(f, "raw", t) for t, f in texts], "fold int, corpus string, folded string")
    counts = tune.fold_counts(segs, 2)
    got = {(r.n, r.q, r.fold): r.xent for r in tune.grid(counts, 2, [1, 2], [0.0, 0.5, 1.0], 95).collect()}
    for n, q, fold in got:
        c = ngrams.count_grams(spark.createDataFrame([(t,) for t, f in texts if f != fold], "folded string"), n).toPandas()
        m = model.Model.of(model._keys(c["hist"] + c["ch"], n), c["cnt"].to_numpy(), n, q, 95)
        grams = [("\x02" * (n - 1) + t)[i : i + n] for t, f in texts if f == fold for i in range(len(t))]
        p = m.prob(model._keys(pd.Series(grams), n))
        if (p > 0).all():
            assert got[n, q, fold] == pytest.approx(-np.log2(p).mean())
        else:
            assert got[n, q, fold] is None
    held = {(r.n, r.q): r.xent for r in tune.over_folds(tune.grid(counts, 2, [1, 2], [0.5], 95)).collect()}
    fit = {(r.n, r.q): r.xent for r in tune.over_folds(tune.grid(counts, 2, [1, 2], [0.5], 95, True)).collect()}
    assert all(fit[k] <= held[k] for k in held)


def test_fold_models_leave_the_fold_out(spark, pages):
    by = model.train_folds(pages, 2, 0.5)
    direct = model.train(pages.where("page_id % 10 <> 3"), 2, 0.5)
    texts = ["Some text", "Home | News", "© x"]
    assert np.allclose(by["3"].score(texts), direct.score(texts))


def test_full_system_beats_the_baseline(spark):
    pages = spark.read.parquet("/root/testdata/sf0.01/pages.parquet")
    test = pages.where("page_id % 10 >= 5")
    p = model.train(model.training_pages(pages))
    truth = gold.gold_segments(test)
    both = baselines.compared("baseline", baselines.plain(test), truth).unionByName(baselines.compared("full", baselines.full(test, p), truth))
    got = {r.system: r for r in evaluate.micro(evaluate.aligned(both)).collect()}
    assert got["full"].p > got["baseline"].p and got["baseline"].r == 1.0


def test_systems_side_by_side(spark, pages):
    """One rendering and one pass give what each system gives by itself."""
    test, key = pages.where("page_id % 10 >= 5"), F.pmod("page_id", F.lit(10)).cast("string")
    lexical, other = (model.train_folds(pages, 2, 0.5, a) for a in (alphabet.LEXICAL, alphabet.NONLEXICAL))
    single = model.train(model.training_pages(pages))
    S = baselines.System
    systems = [S("baseline"), S("heuristics", heuristics=True), S("full", lexical, True), S("nonlexical", other, True), S("dump", single, dump=True)]
    alone = {"baseline": baselines.plain(test), "heuristics": baselines.heuristics_only(test), "full": baselines.full(test, lexical, key), "nonlexical": baselines.full(test, other, key), "dump": baselines.full_text(test, single)}
    for marks in (False, True):
        got = {(r.system, r.doc_id): (r.out_words, r.gold_words) for r in baselines.side_by_side(test, systems, marks, key).collect()}
        for name, kept in alone.items():
            for r in baselines.compared(name, kept, gold.gold_segments(test), marks).collect():
                own = [w for w in r.out_words if w not in ("<p>", "<h>", "<l>")] if name == "baseline" else r.out_words
                assert got[name, r.doc_id] == (own, r.gold_words), (name, marks)


def test_running_totals(spark):
    df = spark.range(1000).select(F.col("id").alias("v"), F.md5(F.col("id").cast("string").cast("binary")).alias("lot"))
    got = ordered.running(df, ordered.hex_bucket("lot"), ["lot"], {"sum": "v"}).collect()
    total = 0
    for r in sorted(got, key=lambda r: r.lot):
        total += r.v
        assert r["sum"] == total
    ties = spark.createDataFrame([(float(i % 7), i % 3 == 0) for i in range(200)], "s double, y boolean")
    rows = [(r.s, r.y) for r in ties.collect()]
    pairs = [(a > b) + (a == b) / 2 for a, x in rows for b, y in rows if x and not y]
    assert evaluate.auc(ties, "s", F.col("y")).first().auc == pytest.approx(sum(pairs) / len(pairs))
    assert evaluate.auc(ties.limit(0), "s", F.col("y")).first().auc is None


def test_many_systems_share_one_pass(spark):
    """One worker for all pairs, each different result once: the same words and counts as each system by itself, and no row a system."""
    pages = spark.read.parquet("/root/testdata/sf0.001/pages.parquet")
    counts = ngrams.count_pair(ngrams.corpus_segments(model.training_pages(pages)), 4).toPandas()
    pairs = {f"{n}/{q}": p for (n, q), p in model.pairs_of(counts, 4, [1, 2, 4], [0.1, 0.5, 0.9]).items()}
    test = pages.where("page_id % 10 >= 5")
    got = baselines.many(test, pairs)
    assert got._jdf.queryExecution().executedPlan().toString().count("MapInPandas") == 1
    rows = got.collect()
    alone = {(r.system, r.doc_id): (r.out_words, r.gold_words) for r in baselines.side_by_side(test, [baselines.System(k, p, True) for k, p in pairs.items()]).collect()}
    assert {(k, r.doc_id): (r.out_words, r.gold_words) for r in rows for k in r.systems} == alone and sum(len(r.systems) for r in rows) == len(alone)
    assert len(rows) < len(alone)
    two = model.train(model.training_pages(pages), 2, 0.5)
    assert all((a == b).all() for m, w in ((two.clean, pairs["2/0.5"].clean), (two.dirty, pairs["2/0.5"].dirty)) for a, b in zip([*m.keys, *m.probs, m.single], [*w.keys, *w.probs, w.single], strict=True))
