"""The experiment workloads against plain Python: models from dictionaries, alignment by difflib, measures by hand, on the smallest tables."""

import difflib
import hashlib
import math
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from segsieve.functions import html, parser
from segsieve.operators import gold, score, segments
from segsieve.plans import catalog

SMALL = "/root/testdata/sf0.001"
SIZES = {"lexical": 95, "nonlexical": 35}


def fold(text, alphabet):
    if alphabet == "nonlexical":
        text = "".join("a" if c.isalpha() else "0" if c in "0123456789" else c for c in text)
    return "".join(c if " " <= c <= "~" else "~" for c in text)


def grams(texts, n, alphabet):
    out = Counter()
    for t in texts:
        padded = "\x02" * (n - 1) + fold(t, alphabet)
        out.update(padded[i : i + n] for i in range(len(padded) - n + 1))
    return out


class Plain:
    """An interpolated model from counts of the highest order."""

    def __init__(self, counts, n, q, size):
        self.n, self.size, total = n, size, sum(q**j for j in range(n))
        self.w = [q**j / total for j in range(n)]
        self.c = [Counter() for _ in range(n + 1)]
        self.t = [Counter() for _ in range(n + 1)]
        for g, c in counts.items():
            if c > 0:
                for k in range(1, n + 1):
                    self.c[k][g[n - k :]] += c
                    self.t[k][g[n - k : -1]] += c

    def p(self, g):
        out = 0.0
        for j, w in enumerate(self.w):
            k, part = self.n - j, g[j:]
            out += w * ((self.c[1][part] + 1) / (self.t[1][""] + self.size) if k == 1 else self.c[k][part] / self.t[k][part[:-1]] if self.c[k][part] else 0.0)
        return out

    def log(self, text, alphabet):
        padded = "\x02" * (self.n - 1) + fold(text, alphabet)
        return sum(math.log(p) if (p := self.p(padded[i : i + self.n])) > 0 else -1e9 for i in range(len(padded) - self.n + 1))


class World:
    """Segments of every page, as the stages give them, and everything else by hand."""

    def __init__(self, spark):
        pages = spark.read.parquet(f"{SMALL}/pages.parquet")
        text = html.to_text(html.normalise(F.col("html")))
        rows = gold.raw_and_gold(pages).join(pages.select(F.col("page_id").alias("doc_id"), score.page_language(F.col("html")).alias("lang"), segments.nested(html.plain_dump(text), "blank", False).alias("dump")), "doc_id").collect()
        self.page = {r.doc_id: r for r in rows}
        self.counts = {}

    def pair(self, ids, alphabet="lexical", n=3, q=0.5):
        raw, clean = Counter(), Counter()
        for i in ids:
            if (i, alphabet, n) not in self.counts:
                self.counts[i, alphabet, n] = tuple(grams([s.text for s in side], n, alphabet) for side in (self.page[i].raw, self.page[i].gold))
            raw.update(self.counts[i, alphabet, n][0])
            clean.update(self.counts[i, alphabet, n][1])
        return alphabet, Plain(clean, n, q, SIZES[alphabet]), Plain({g: c - clean[g] for g, c in raw.items() if c > clean[g]}, n, q, SIZES[alphabet])

    def kept(self, i, pair=None, heuristics=False, dump=False):
        out = self.page[i].dump if dump else self.page[i].raw
        if heuristics:
            out = [s for s in out if s.text.count("|") < 2 and not any(re.search(p, s.text) for _, p in segments.RULES)]
        if pair:
            alphabet, clean, dirty = pair
            out = [s for s in out if clean.log(s.text, alphabet) >= dirty.log(s.text, alphabet)]
        return out

    def half(self, first, last, ids=None):
        return [i for i in (ids or self.page) if first <= i % 10 <= last]


def words(segs):
    return [w for s in segs for w in re.split("[ \t\r\n]+", s.text) if w]


def marked(segs):
    return [w for s in segs for w in [f"<{s.kind}>", *words([s])]]


def matched(a, b):
    return sum(m.size for m in difflib.SequenceMatcher(None, a, b).get_matching_blocks())


def prf(n_match, n_out, n_gold):
    return n_match / n_out if n_out else 0.0, n_match / n_gold if n_gold else 0.0, 2 * n_match / (n_out + n_gold) if n_out + n_gold else 0.0


def counts_of(world, kept):
    """i to (match, out, gold) over words."""
    return {i: (matched(words(s), g := words(world.page[i].gold)), len(words(s)), len(g)) for i, s in kept.items()}


def pooled(counts):
    return prf(*(sum(c[k] for c in counts.values()) for k in range(3)))


@pytest.fixture(scope="module")
def world(spark):
    return World(spark)


@pytest.fixture(scope="module")
def external(world):
    """The compared systems, trained on folds 0 to 4, on the other half."""
    lexical, other = (world.pair(world.half(0, 4), a) for a in SIZES)
    test = world.half(5, 9)
    kinds = {"baseline": {}, "heuristics": {"heuristics": True}, "full": {"pair": lexical, "heuristics": True}, "nonlexical": {"pair": other, "heuristics": True}, "full_text": {"pair": lexical, "dump": True}, "nonlexical_text": {"pair": other, "dump": True}}
    return {name: {i: world.kept(i, **how) for i in test} for name, how in kinds.items()}


@pytest.fixture(scope="module")
def internal(world):
    """Four systems by cross-validation: i to (match, out, gold)."""
    pairs = {(f, a): world.pair([i for i in world.page if i % 10 != f], a) for f in range(10) for a in SIZES}
    how = {"baseline": lambda i: {}, "heuristics": lambda i: {"heuristics": True}, "full": lambda i: {"pair": pairs[i % 10, "lexical"], "heuristics": True}, "nonlexical": lambda i: {"pair": pairs[i % 10, "nonlexical"], "heuristics": True}}
    return {name: counts_of(world, {i: world.kept(i, **f(i)) for i in world.page}) for name, f in how.items()}


def run(spark, name):
    return catalog.QUERIES[name](spark, SMALL).collect()


def test_internal_scores(spark, internal):
    got = {r.system: r for r in run(spark, "w3_internal")}
    assert got.keys() == internal.keys()
    for name, counts in internal.items():
        r, each = got[name], np.array([prf(*c) for c in counts.values()])
        assert (r.p, r.r, r.f) == pytest.approx(pooled(counts)) and r.n_files == len(counts)
        assert (r.p_mean, r.r_mean, r.f_mean) == pytest.approx(tuple(each.mean(0))) and (r.p_sd, r.r_sd, r.f_sd) == pytest.approx(tuple(each.std(0, ddof=1)))


def test_significance_and_gains(spark, internal):
    def differences(a, k):
        return np.array([prf(*internal[a][i])[k] - prf(*internal["baseline"][i])[k] for i in internal[a]])

    got = {r.a: r for r in run(spark, "w4_significance")}
    for name, k in (("full", 2), ("nonlexical", 0)):
        d = differences(name, k)
        t, df = d.mean() / (d.std(ddof=1) / math.sqrt(len(d))), len(d) - 1
        x = np.linspace(0, abs(t), 200_001)
        density = math.exp(math.lgamma((df + 1) / 2) - math.lgamma(df / 2)) / math.sqrt(df * math.pi) * (1 + x * x / df) ** (-(df + 1) / 2)
        assert (got[name].t, got[name].df) == (pytest.approx(t), df)
        assert got[name].p == pytest.approx(1 - 2 * np.trapezoid(density, x), abs=1e-7)
    bins = Counter(math.floor(round(v / 0.02, 9)) for v in differences("full", 0))
    assert {r.bin: r.n for r in run(spark, "w5_precision_gain")} == bins


def test_external_scores(spark, world, external):
    got = {r.system: (r.p, r.r, r.f) for r in run(spark, "w6_external")}
    assert got.keys() == external.keys()
    for name, kept in external.items():
        assert got[name] == pytest.approx(pooled(counts_of(world, kept))), name


def test_segmentation(spark, world, external):
    got = {(r.system, r.labelled): (r.n_match, r.n_out, r.n_gold) for r in run(spark, "w7_segmentation")}
    marks = {"<p>", "<h>", "<l>"}
    for (name, labelled), found in got.items():
        total = np.zeros(3, int)
        for i, segs in external[name].items():
            a, b = words(segs) if name == "baseline" else marked(segs), marked(world.page[i].gold)
            n_out, n_gold = (sum(w in marks for w in x) for x in (a, b))
            if not labelled:
                a, b = (["<s>" if w in marks else w for w in x] for x in (a, b))
            blocks = difflib.SequenceMatcher(None, a, b, False).get_matching_blocks()
            total += [sum(w in marks or w == "<s>" for m in blocks for w in a[m.a : m.a + m.size]), n_out, n_gold]
        assert found == tuple(total), (name, labelled)


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def longest(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        last = 0
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], last + 1 if x == y else max(row[j], row[j - 1])
    return row[-1]


def test_distances_and_longest_common_sequences(spark, world, external):
    got = {r.doc_id: (r.n_out, r.n_gold, r.distance) for r in run(spark, "edit_distance_pages")}
    lcs = {r.doc_id: (r.n_difflib, r.n_lcs) for r in run(spark, "align_lcs")}
    text = []
    for i, segs in external["full"].items():
        a, f, b = words(external["baseline"][i]), words(segs), words(world.page[i].gold)
        assert got[i] == (len(a), len(b), distance(a, b)) and lcs[i] == (matched(f, b), longest(f, b))
        text.append(1 - distance(f, b) / max(len(f), len(b)))
    assert run(spark, "w1_task_score")[0].text == pytest.approx(sum(text) / len(text))


def test_learning_curve_and_accuracy_grid(spark, world):
    order = sorted(world.half(0, 4), key=lambda i: hashlib.md5(str(i).encode()).hexdigest())
    test = world.half(5, 9)

    def scored(pair):
        return pooled(counts_of(world, {i: world.kept(i, pair, True) for i in test}))

    rows = run(spark, "w8_learning_curve")
    curve = {r.n_pages: (r.p, r.r, r.f) for r in rows}
    assert all(r.n_words == sum(len(words(world.page[i].gold)) for i in order[: 1000 if r.n_pages == "all" else int(r.n_pages)]) for r in rows)
    assert set(curve) == {"0001", "0002", "0005", "0010", "0020", "0040", "0080", "0400", "all"}
    for name in ("0001", "0005", "0020", "all"):
        assert curve[name] == pytest.approx(scored(world.pair(order[: 1000 if name == "all" else int(name)]))), name
    grid = {(r.n, r.q): (r.p, r.r, r.f) for r in run(spark, "w9_accuracy_grid")}
    for n, q in ((1, 0.5), (2, 0.1), (3, 0.9), (6, 0.5)):
        assert grid[n, q] == pytest.approx(scored(world.pair(world.half(0, 4), n=n, q=q))), (n, q)


def test_random_orders_and_the_other_gold(spark, world, external):
    rows = run(spark, "w8_random_orders")
    assert {(r.seed, r.n_pages) for r in rows} == {(s, n) for s in range(5) for n in (1, 2, 5, 10, 30)}
    lots = sorted(world.half(0, 4), key=lambda i: hashlib.md5(f"order 3/{i}".encode()).hexdigest())
    few = next(r for r in rows if (r.seed, r.n_pages) == (3, 5))
    pair = world.pair(lots[:5])
    assert (few.p, few.r, few.f) == pytest.approx(pooled(counts_of(world, {i: world.kept(i, pair, True) for i in world.half(5, 9)})))
    pages = {r.page_id: r.html for r in spark.read.parquet(f"{SMALL}/pages.parquet").collect()}
    other = {i: parser.render(m[0] if (m := re.search(gold.ARTICLE, pages[i])) else "").split() for i in world.half(5, 9)}
    got = {r.system: (r.p, r.r, r.f) for r in run(spark, "w6_other_renderer")}
    for name, kept in external.items():
        assert got[name] == pytest.approx(pooled({i: (matched(words(s), other[i]), len(words(s)), len(other[i])) for i, s in kept.items()})), name


def test_sketch_of_distinct_lines(spark):
    assert all(abs(r.about - r.n_lines) <= max(2, 0.08 * r.n_lines) for r in run(spark, "lines_approx"))


def test_language_transfer(spark, world):
    got = {r.system: (r.p, r.r, r.f) for r in run(spark, "w11_language_transfer")}
    by = {lang: [i for i, r in world.page.items() if r.lang == lang] for lang in ("en", "fr", "de", "es")}
    english = world.half(0, 4, by["en"])
    for lang, ids in by.items():
        test = world.half(5, 9, ids)
        for name, pair in (("en_lexical", world.pair(english)), ("en_nonlexical", world.pair(english, "nonlexical")), ("own_lexical", world.pair(world.half(0, 4, ids)))):
            if test:
                assert got[f"{lang}/{name}"] == pytest.approx(pooled(counts_of(world, {i: world.kept(i, pair, True) for i in test}))), (lang, name)


def test_tuning_grid(spark, world):
    got = {(r.n, r.q): r for r in run(spark, "w2_tuning_grid")}
    for n, q in ((1, 0.5), (2, 0.3), (2, 1.0), (4, 0.6)):
        total = []
        for f in range(10):
            whole = {own: sum((grams([s.text for s in world.page[i].raw], n, "lexical") for i in world.page if (i % 10 == f) == own), Counter()) for own in (True, False)}
            m = Plain(whole[False], n, q, 95)
            total.append(-sum(c * math.log2(m.p(g)) for g, c in whole[True].items()) / whole[True].total())
        assert got[n, q].xent == pytest.approx(sum(total) / 10), (n, q)
    for n in range(1, 9):
        best = min(((round(r.xent, 9), r.q) for (k, _), r in got.items() if k == n and r.xent is not None))[1]
        assert [q for (k, q), r in got.items() if k == n and r.best] == [best]


def test_parameter_size(spark, world):
    counts = {}
    for i in world.half(0, 4):
        for side, segs in enumerate((world.page[i].raw, world.page[i].gold)):
            for g, c in grams([s.text for s in segs], 3, "lexical").items():
                counts.setdefault(g, [0, 0])[side] += c
    assert run(spark, "param_size")[0].n_grams == len(counts)


def test_random_orders_read_pages_few_times(spark):
    """Training pages of all seeds and sizes are rendered and counted together, not each set by itself."""
    tracker, group = spark.sparkContext.statusTracker(), "random orders"
    spark.sparkContext.setJobGroup(group, group)
    try:
        catalog.QUERIES["w8_random_orders"](spark, SMALL)
        assert len(tracker.getJobIdsForGroup(group)) < 25
    finally:
        spark.sparkContext._jsc.clearJobGroup()
