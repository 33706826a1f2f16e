"""The pipeline against brute force, stage by stage, and its guards."""

import random

import pytest
from llm_helpers import hits, similar_groups
from pyspark.sql import functions as F

import corpus_pipeline
from winglattice.llm import common, quality_qda

SF = "/root/testdata/sf0.001"
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def run_stages(spark, docs, sf):
    out = [docs]
    for _, stage in corpus_pipeline.STAGES:
        out.append(common.materialise(stage(spark, out[-1], sf), "test-stage"))
    return out


def test_each_stage_decides_as_brute_force_does(spark):
    docs = common.table(spark, SF, "documents")
    tables = run_stages(spark, docs, SF)
    for before, after in zip(tables[:-2], tables[1:-1]):
        assert after.columns == docs.columns
    ids = [{r["doc_id"] for r in t.select("doc_id").collect()} for t in tables]
    scores = {r["doc_id"]: r["score"] for r in quality_qda.score_documents(docs, common.table(spark, SF, "labels")).collect()}
    assert ids[1] == {i for i, s in scores.items() if s >= 0.5}
    text = {r["doc_id"]: r["text"] for r in docs.collect()}
    groups = {}
    for i in ids[1]:
        groups.setdefault("".join((text[i] or "").translate({ord(c): None for c in common.SPACES})), []).append(i)
    assert ids[2] == {min(g, key=lambda i: (-len(text[i] or ""), i)) for g in groups.values()}
    comp = similar_groups([(i, text[i]) for i in ids[2]])  # five words and a similarity of 0.8, as the stage's rule asks
    assert ids[3] == {i for i in ids[2] if comp[i] == i} and len(ids[3]) < len(ids[2])
    bench = [(r["item_id"], r["text"]) for r in common.table(spark, SF, "benchmark").collect()]
    assert ids[4] == {r[0] for r in hits([(i, text[i]) for i in ids[3]], bench) if not r[5]}
    packed = tables[5].groupBy("doc_id").agg(F.sum("n_tokens").alias("n")).collect()
    assert {r["doc_id"]: r["n"] for r in packed} == {i: len((text[i] or "").encode().split()) for i in ids[4]}
    assert sorted(map(tuple, corpus_pipeline.run(spark, SF).collect()), key=repr) == sorted(map(tuple, tables[5].collect()), key=repr)


def test_clean_labelled_documents_stay(spark):
    """Held-out documents that labels call good pass the quality stage."""
    sf = "/root/testdata/sf0.01"
    docs, labels = common.table(spark, sf, "documents"), common.table(spark, sf, "labels")
    kept = corpus_pipeline.STAGES[0][1](spark, docs, sf).select("doc_id")
    held = labels.where(quality_qda.held_out())
    good, bad = held.where("quality = 1"), held.where("quality = 0")
    assert good.join(kept, "doc_id").count() >= 0.97 * good.count()
    assert bad.join(kept, "doc_id").count() <= 0.1 * bad.count()


@pytest.mark.parametrize("rows", ["odd", "none"])
def test_odd_rows_pass_through_every_stage(spark, tmp_path, rows):
    rng = random.Random(0)
    words = lambda n: " ".join(rng.choice(["alpha", "beta", "gamma", "delta", "of", "the"]) + str(rng.randint(0, 99)) for _ in range(n))
    long = words(30_000)
    data = [(1, None, None, None, None), (2, "", "en", "s", 0), (3, " \n", None, "s", 2), (4, long, "en", None, 1), (4, long, "en", None, 1), (5, long + " ", "en", "s", 1), (None, words(40), "en", "s", 3), (None, None, None, None, None)]
    docs = spark.createDataFrame(data if rows == "odd" else [], DOCS).withColumn("score", F.lit("x")).withColumn("count", F.lit(1)).withColumn("kept", F.lit(True)).withColumn("fp", F.lit(0))
    for t in ("labels", "benchmark"):
        common.table(spark, SF, t).write.parquet(str(tmp_path / f"{t}.parquet"))
    tables = run_stages(spark, docs, str(tmp_path))
    for t in tables[:-1]:
        assert t.columns == docs.columns
    if rows == "none":
        assert all(t.count() == 0 for t in tables)
    else:
        kept = [r["doc_id"] for r in tables[2].collect()]
        assert len([i for i in kept if i is not None]) == len({i for i in kept if i is not None})
        assert not {4, 5} <= set(kept)


def test_texts_go_to_python_in_small_batches(spark):
    """An executor holds a batch twice and its worker once more: 10,000 texts at once took too much memory."""
    keys = [f"spark.sql.execution.arrow.{k}" for k in ("maxRecordsPerBatch", "maxBytesPerBatch")]
    before = {k: spark.conf.get(k) for k in keys}

    def sizes(batches):
        import pyarrow as pa

        yield pa.RecordBatch.from_arrays([pa.array([b.num_rows for b in batches], pa.int64())], ["n"])

    docs = common.table(spark, "/root/testdata/sf0.01", "documents")
    docs = docs.unionAll(docs).unionAll(docs).unionAll(docs).coalesce(1)
    try:
        for _, stage in (corpus_pipeline.STAGES[i] for i in (0, 3)):
            for k in keys:
                spark.conf.unset(k)
            got = [r["n"] for r in stage(spark, docs, "/root/testdata/sf0.01").mapInArrow(sizes, "n bigint").collect()]
            assert sum(got) > common.BATCH_ROWS >= max(got)
        spark.conf.set(keys[0], "100")
        common.small_batches(spark)
        assert spark.conf.get(keys[0]) == "100"  # a smaller setting stays
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
