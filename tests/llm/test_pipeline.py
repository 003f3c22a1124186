"""The pipeline stage by stage against plain versions of what each one promises."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from spark_influence.llm import common, quality_classifier

from . import brute

D = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    docs, out = common.table(spark, D, "documents"), []
    for _, f in corpus_pipeline.STAGES:
        kept = common.spill(f(spark, docs, D), "stage")
        out.append((docs, kept))
        docs = kept
    return out


def test_columns(stages):
    for before, after in stages[:-1]:
        assert after.columns == before.columns == list(corpus_pipeline.COLUMNS)


def test_quality_drops_what_the_model_rejects(spark, stages):
    before, after = stages[0]
    model = quality_classifier.fit(before, common.table(spark, D, "labels"))
    score = dict(zip([r.doc_id for r in before.collect()], quality_classifier.predict(model, [(r.text or "").encode() for r in before.collect()])))
    assert {r.doc_id for r in after.collect()} == {i for i, s in score.items() if s >= 0.5}


def test_one_of_each_group_stays(stages):
    before, after = stages[1]
    want = {v[1] for v in brute.components([(r.doc_id, r.text) for r in before.collect()], 5, 80).values()}
    assert sorted(r.doc_id for r in after.collect()) == sorted(want)


def test_dedup_only_shortens(stages):
    before, after = stages[2]
    was = {r.doc_id: r.text for r in before.collect()}
    now = {r.doc_id: r.text for r in after.collect()}
    assert set(now) <= set(was) and all(len(t) <= len(was[i]) for i, t in now.items())


def test_mix_takes_whole_documents(stages):
    before, after = stages[3]
    times = {r.doc_id: r["count"] for r in after.groupBy("doc_id").count().collect()}
    assert max(times.values()) <= 2 and set(times) <= {r.doc_id for r in before.collect()}


def test_tokens_of_every_row(stages):
    before, after = stages[4]
    assert before.count() == after.count() and after.where(F.size("ids") != F.col("n_tokens")).count() == 0


def test_run_equals_the_stages(spark, stages):
    got = sorted((r.doc_id, r.ids_sha256) for r in corpus_pipeline.run(spark, D).collect())
    assert got == sorted((r.doc_id, r.ids_sha256) for r in stages[-1][1].collect())
