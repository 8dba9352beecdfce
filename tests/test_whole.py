"""Queries that must cover all their rows, and all of each row."""

import random
import time

from segsieve.operators import evaluate
from segsieve.plans import catalog

SMALL = "/root/testdata/sf0.001"


def test_alignment_contrast_covers_the_test_half(spark):
    got = {r.doc_id: r for r in catalog.QUERIES["align_lcs"](spark, SMALL).collect()}
    want = {r.page_id for r in spark.read.parquet(f"{SMALL}/pages.parquet").where("page_id % 10 >= 5").select("page_id").collect()}
    assert got.keys() == want and all(r.n_difflib <= r.n_lcs for r in got.values())


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_distance_of_whole_lines(spark, tmp_path):
    lines = ["abc", "a" * 40 + "the rest counts too", "short one", "long " * 30 + "end"]
    rows = [(1, "\n".join(lines[:2]), "en", "s", 0), (2, "\n".join(lines[2:]), "en", "s", 0), (3, None, "en", "s", 0)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    got = {(r.doc_id, r.seg_no): r.d for r in catalog.QUERIES["levenshtein_lines"](spark, str(tmp_path)).collect()}
    assert got == {(1 + i // 2, 1 + i % 2): distance(x, x[::-1]) for i, x in enumerate(lines)}
    assert all(got[2, 2] != distance(x[:40], x[:40][::-1]) for x in lines[3:])


def test_distances_to_the_reverse():
    """Against the whole table, texts of any characters and lengths together; a line of 12,000 characters in seconds, where the whole table has 144 million cells."""
    rng = random.Random(3)
    texts = ["".join(rng.choices("abcé漢"[: rng.randint(1, 5)], k=rng.randint(0, 60))) for _ in range(400)] + ["", "a", "ab", "abba", "x" * 300]
    assert evaluate.mirror_distances(texts).tolist() == [distance(x, x[::-1]) for x in texts]
    long = "".join(rng.choices("abcdefgh ", k=6000))
    start = time.perf_counter()
    assert evaluate.mirror_distances([long + long[::-1], long + "zz" + long[::-1][:-1] + "q"]).tolist()[0] == 0
    assert time.perf_counter() - start < 20
    assert len(evaluate.mirror_distances([])) == 0


def test_grids_are_whole(spark):
    w9 = {(r.n, r.q) for r in catalog.QUERIES["w9_accuracy_grid"](spark, SMALL).collect()}
    assert w9 == {(n, q) for n in range(1, 7) for q in (0.1, 0.3, 0.5, 0.7, 0.9)}
    w2 = {(r.n, r.q) for r in catalog.QUERIES["w2_tuning_grid"](spark, SMALL).collect()}
    assert w2 == {(n, q) for n in range(1, 9) for q in (0.0, 0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9, 0.95, 1.0)}
