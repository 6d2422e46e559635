"""Each stage of the pipeline on a small table, held against what its operator or a plain computation says; training samples; bridges."""

import os

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from strtrend.llm import common, quality, simhash, tokenids, toxicity
from tests.llm.test_benchmarks import covered_brute

D = "/root/testdata/sf0.001"


def rows(df):
    return sorted(map(tuple, df.collect()), key=str)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{D}/documents.parquet")


def test_toxicity_stage_drops_what_the_chain_calls_toxic(spark, docs):
    toxic = {x.doc_id for x in toxicity.score_toxicity(docs, spark.read.parquet(f"{D}/labels.parquet")).where("toxic").collect()}
    assert toxic and rows(corpus_pipeline.drop_toxic(spark, docs, D)) == rows(docs.where(~F.col("doc_id").isin(list(toxic))))


def test_decontamination_stage_drops_what_brute_force_finds(spark, docs):
    few = docs.where(F.length("text") < 2500)
    items = [(x.item_id, x.text) for x in spark.read.parquet(f"{D}/benchmark.parquet").collect()]
    bad = {x[0] for x in covered_brute([(x.doc_id, x.text) for x in few.collect()], items)}
    assert bad and rows(corpus_pipeline.drop_contaminated(spark, few, D)) == rows(few.where(~F.col("doc_id").isin(list(bad))))


def test_token_stage_holds_every_text_in_order(spark, docs):
    few = docs.limit(40).cache()
    got = corpus_pipeline.write_tokens(spark, few, D).collect()
    enc = tokenids.encoder(tokenids.default_path())
    want = {x.doc_id: len(enc.encode(x.text or "")) // enc.kind.itemsize for x in few.collect()}
    have = {}
    for x in got:
        have[x.doc_id] = have.get(x.doc_id, 0) + x.n_tokens
    assert have == want and sorted(x.slot for x in got) == list(range(len(got)))


def test_run_leaves_its_result_only(spark):
    before = common.made(spark)
    out = corpus_pipeline.run(spark, D)
    assert common.made(spark) == before and out.count() > 0
    base = os.path.dirname(out.inputFiles()[0].removeprefix("file://").rpartition("/")[0])
    assert len(os.listdir(base)) == 1


def test_toxicity_on_labels_it_has_not_seen(spark):
    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    held = F.crc32(F.col("doc_id").cast("string")) % 5 == 0
    unseen = labels.where(held).select("doc_id", F.col("toxic").alias("label"))
    got = toxicity.score_toxicity(docs, labels.where(~held)).join(unseen, "doc_id").collect()
    caught = [x.toxic for x in got if x.label]
    assert len(got) > 500 and sum(int(x.toxic) == x.label for x in got) >= 0.97 * len(got) and sum(caught) >= 0.85 * len(caught)


def test_long_texts_are_learned_from(spark):
    long = "plain words go here and there " * 40_000
    docs = spark.createDataFrame([(1, long), (2, "short one"), (3, "")], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1, 1), (2, 0, 0), (3, 0, 0)], "doc_id long, quality int, toxic int")
    bags, y = quality.sample_bags(docs, labels, most_passages=16)
    assert len(bags) == 3 and sorted(len(b) for b in bags)[2] in range(12, 17) and y.sum() == 1
    assert len(toxicity.fit(docs, labels, most_features=4).links) == toxicity.KINDS + 1


def test_rows_without_id_are_bridges(spark, monkeypatch):
    prints = {"a": 0, "b": 0b111, "c": 0b111111, "d": (1 << 63) | 0b111, "e": 0xFFFF << 40, "f": (0xFFFF << 40) | 3}
    rows = [(10, "a"), (None, "b"), (20, "c"), (30, "d"), (None, "e"), (None, "f"), (5, "a")]
    made = spark.createDataFrame([(i, prints[t] - (1 << 64) if prints[t] >> 63 else prints[t]) for i, t in rows], "doc_id long, fp long")
    monkeypatch.setattr(simhash, "fingerprints", lambda docs, width: made)
    got = {(x.doc_id, x.fp): x.component_id for x in simhash.near_duplicates(made).collect()}
    assert [got[i, f] for i, f in ((5, 0), (10, 0), (None, 7), (20, 63), (30, 7 - (1 << 63)), (None, 0xFFFF << 40))] == [5, 5, 5, 5, 5, None]
    assert np.unique([str(v) for v in got.values()]).tolist() == ["5", "None"]
