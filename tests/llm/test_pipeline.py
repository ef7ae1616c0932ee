"""The pipeline's stages, each against a brute-force version on its own input."""

import corpus_pipeline
import pytest
from pyspark.sql import functions as F

from silocard.llm import pieces, toxicity
from silocard.plans.materialize import stored
from tests.llm.test_operators import components, five_words


@pytest.fixture(scope="module")
def steps(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    out = [docs]
    for name, stage in corpus_pipeline.STAGES:
        out.append(stored(stage(spark, out[-1], sf), name))
    return out


def ids(table):
    return {r.doc_id for r in table.select("doc_id").collect()}


def test_stages_keep_the_columns(steps):
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "exact_dedup", "jaccard_join", "decontaminate", "sentencepiece"]
    assert all(s.columns == steps[0].columns for s in steps[:-1])


def test_toxicity_stage(spark, sf, steps):
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    scored = toxicity.toxicity(steps[0], labels)
    assert ids(steps[1]) == ids(scored.filter("predicted = 0"))


def test_exact_stage(steps):
    best = {}
    for r in steps[1].collect():
        best[r.text] = max(r.doc_id, best.get(r.text, r.doc_id))
    assert ids(steps[2]) == set(best.values())


def test_near_copy_stage(steps):
    rows = [(r.doc_id, r.text) for r in steps[2].collect()]
    assert ids(steps[3]) == {int(s.split(", ")[2].rstrip(")")) for s in components(rows, 5, 80, 100)}


def test_decontamination_stage(spark, sf, steps):
    bench = [five_words(r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    hit = {r.doc_id for r in steps[3].collect() if any(b and len(five_words(r.text) & b) >= 0.8 * len(b) for b in bench)}
    assert ids(steps[4]) == ids(steps[3]) - hit


def test_encoding_stage(steps):
    back = pieces.decode(steps[5]).join(steps[4].select("doc_id", F.col("text").alias("was")), "doc_id")
    assert back.count() == steps[4].count() and back.filter("text <> was").count() == 0


def test_run_gives_the_last_stage(spark, sf, steps):
    assert ids(corpus_pipeline.run(spark, sf)) == ids(steps[5])
