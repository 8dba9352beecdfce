"""The pipeline's stages, each judged on its own input by brute force."""

import random

import corpus_pipeline
from segsieve.llm import common, line_dedup, packing, quality, tokens
from tests.llm.test_operators import brute_components, brute_hits, brute_lines, check_places
from tests.llm.test_passages import shuffled

SMALL = "/root/testdata/sf0.001"


def told(df):
    return {r.doc_id: r for r in df.collect()}


def test_stages(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    columns, labels = docs.columns, spark.read.parquet(f"{SMALL}/labels.parquet")
    stages = dict(corpus_pipeline.STAGES)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "line_dedup", "near_dup", "decontamination", "packing"]

    first = stages["quality"](spark, docs, SMALL)
    scores = {r.doc_id: r.score for r in quality.quality_report(docs, labels).collect()}
    assert first.columns == columns and set(told(first)) == {i for i, s in scores.items() if s >= 0.3}
    rejected = docs.join(labels, "doc_id").where("quality = 1").join(first, "doc_id", "left_anti").count()
    assert rejected <= 2

    second = stages["line_dedup"](spark, first, SMALL)
    want = brute_lines([(r.doc_id, r.text) for r in first.collect()])
    assert second.columns == columns and {i: r.text for i, r in told(second).items()} == want

    third = stages["near_dup"](spark, second, SMALL)
    groups = brute_components([(i, r.text) for i, r in told(second).items()], 5, 4, 5)
    assert third.columns == columns and set(told(third)) == {c for _, c in groups.values()}

    fourth = stages["decontamination"](spark, third, SMALL)
    items = [tuple(r) for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").select("item_id", "text").collect()]
    hits = {i: brute_hits(r.text, items)[:2] for i, r in told(third).items()}
    assert fourth.columns == columns and set(told(fourth)) == {i for i, (n, hit) in hits.items() if not (hit and 20 * hit >= n)}

    fifth = told(stages["packing"](spark, fourth, SMALL))
    texts = {i: r.text for i, r in told(fourth).items()}
    encoder = tokens.encoder(tokens.default_path())[0]
    check_places(list(fifth.values()), {i: len(encoder.encode(t or "", add_special_tokens=False)) for i, t in texts.items()}, packing.TOKEN_BUDGET)
    assert {tuple(r) for r in corpus_pipeline.run(spark, SMALL).collect()} == {tuple(r) for r in fifth.values()}


def test_odd_tables(spark, tmp_path):
    """Nulls, empty and long texts, repeated rows and clashing columns through all stages; then no rows at all."""
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").limit(60)
    odd = [(None, None, None, None, None), (900_000, None, "en", None, 0), (900_001, "", "en", "s", 0), (900_002, "x " * 100_000, "en", "s", 200_000), (None, "no id here but words enough", None, "s", 1)]
    rows = docs.unionByName(spark.createDataFrame(odd * 2, docs.schema)).unionByName(docs.limit(5))
    rows = rows.selectExpr("*", "1 as score", "'m' as mark", "2 as n", "'f' as found", "3L as gone", "'i' as id", "4 as n_tokens", "'l' as lot")
    labels, bench = (spark.read.parquet(f"{SMALL}/{t}.parquet") for t in ("labels", "benchmark"))
    bench = bench.unionByName(spark.createDataFrame([(None, None), (None, "a passage without a name"), (7_000, "")], bench.schema))
    labels = labels.unionByName(spark.createDataFrame([(None, 1, 1), (900_000, None, None)], labels.schema))
    for name, table in (("documents", rows), ("labels", labels), ("benchmark", bench)):
        table.write.parquet(f"{tmp_path}/{name}.parquet")
    stage, n = spark.read.parquet(f"{tmp_path}/documents.parquet"), rows.count()
    for name, f in corpus_pipeline.STAGES[:-1]:
        stage = f(spark, stage, str(tmp_path)).persist()
        kept = stage.count()
        assert stage.columns == rows.columns and kept <= n and (name != "line_dedup" or kept == n), name
        n = kept
    assert stage.groupBy("doc_id", "text").count().where("count > 1 and text rlike '[^ ]'").count() == 0
    packed = corpus_pipeline.STAGES[-1][1](spark, stage, str(tmp_path))
    assert packed.count() == n and packed.select("bucket", "batch", "slot").distinct().count() == n
    none = rows.limit(0)
    for name, f in corpus_pipeline.STAGES:
        assert f(spark, none, str(tmp_path)).count() == 0, name


def test_second_stage_beyond_the_bound(spark, monkeypatch):
    """Where keys are too many to be sent, whole texts do not ride along with their chunks."""
    rng = random.Random(41)
    lines = [" ".join(f"{rng.getrandbits(40):x}" for _ in range(12)) for _ in range(300)]
    texts = ["\n".join(lines[k:] + lines[:k]) for k in range(0, 300, 15)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4).persist()
    monkeypatch.setattr(line_dedup, "SENT_BYTES", 0)
    key = "spark.sql.autoBroadcastJoinThreshold"
    threshold, before = spark.conf.get(key), shuffled(spark)
    spark.conf.set(key, "-1")
    try:
        got = dict(corpus_pipeline.STAGES)["line_dedup"](spark, docs, SMALL).collect()
    finally:
        spark.conf.set(key, threshold)
    assert shuffled(spark) - before < 10 * sum(map(len, texts))
    assert {r.doc_id: r.text for r in got} == brute_lines(list(enumerate(texts)))


def test_memory_of_workers(spark, monkeypatch):
    """Whole texts reach Python in small batches in every stage, and a worker loads only the library that it needs."""
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").selectExpr("*", "explode(sequence(1, 8)) as copy").selectExpr("doc_id * 8 + copy as doc_id", "concat(text, ' ', copy) as text").coalesce(1)
    assert docs.count() > 3 * common.BATCH_ROWS
    plain, most = type(docs).mapInArrow, common.BATCH_ROWS

    def held(self, run, *rest):
        def small(batches):
            def each():
                for batch in batches:
                    assert len(batch) <= most, len(batch)
                    yield batch

            return run(each())

        return plain(self, small, *rest)

    monkeypatch.setattr(type(docs), "mapInArrow", held)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SMALL)
        assert out.count() > 0, name
        if name in ("quality", "decontamination"):
            assert common.written(out, name) is out
    assert spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch") == before

    monkeypatch.setattr(tokens, "_ENCODERS", {})
    got = tokens.lengths(["Plain words.", "", None], tokens.default_path(), ranks=True)
    assert got[0] > 0 and got[1:] == [0, 0] and not tokens._ENCODERS
    assert tokens.lengths(["字"], tokens.default_path(), ranks=True)[0] > 0 and tokens._ENCODERS
