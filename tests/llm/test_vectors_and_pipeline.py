"""Exact top-k, the queries against DuckDB, and the pipeline's stages."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from strtrend.llm import queries, topk

D = "/root/testdata/sf0.001"


def key(v):
    return "~" if v is None else f"{v:.9g}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", sorted(queries.ORACLE))
def test_query(spark, duck, name):
    df = queries.QUERIES[name](spark, D)
    got = duck.execute(queries.ORACLE[name])
    at = {c[0]: i for i, c in enumerate(got.description)}
    assert sorted(at) == sorted(df.columns)
    want = sorted("|".join(key(r[at[c]]) for c in sorted(at)) for r in got.fetchall())
    assert sorted("|".join(key(r[c]) for c in sorted(at)) for r in df.collect()) == want


def top_brute(rows, k):
    whole = {i: np.floor(256 * np.array(v, float)) for i, v in rows if v is not None and None not in v and np.isfinite(np.array(v, float)).all()}
    return {q: sorted(((-int(whole[q] @ x), i) for i, x in whole.items() if i != q))[:k] for q in whole if q % 3 == 0}


@pytest.mark.parametrize("n, dim", [(300, 8), (7, 3), (3, 4)])
def test_topk_brute(spark, n, dim, monkeypatch):
    monkeypatch.setattr(topk, "BLOCK_ROWS", 64)
    monkeypatch.setattr(topk, "QUERY_ROWS", 16)
    r = random.Random(n)
    rows = [(i, [r.choice([-0.5, 0.25, r.uniform(-2, 2)]) for _ in range(dim)]) for i in range(n)]
    rows += [(3000, None), (3003, [None] * dim), (3006, [float("nan")] * dim), (3009, [float("inf")] * dim)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(3)
    got = {}
    for x in topk.top_k(df, "vec_id % 3 = 0", 5).orderBy("query_id", "rank").collect():
        got.setdefault(x.query_id, []).append((-x.score, x.vec_id))
    assert got == {q: v for q, v in top_brute(rows, 5).items() if v}


def test_topk_odd(spark):
    df = spark.createDataFrame([(None, [1.0]), (0, [1.0]), (0, [1.0]), (1, [1.0, 2.0]), (2, []), (5, [2.0])], "vec_id long, embedding array<double>")
    rows = topk.top_k(df, "vec_id = 0").collect()
    assert {(x.query_id, x.vec_id) for x in rows} == {(0, 5)}
    assert topk.top_k(df.limit(0), "vec_id = 0").count() == 0


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    base, out = tmp_path_factory.mktemp("stages"), []
    docs = spark.read.parquet(f"{D}/documents.parquet")
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, D).write.parquet(str(base / str(i)))
        docs = spark.read.parquet(str(base / str(i)))
        out.append(docs)
    return out


def test_stages_keep_the_schema(spark, stages):
    columns = spark.read.parquet(f"{D}/documents.parquet").columns
    assert all(s.columns == columns for s in stages[:-1])


def test_stages_do_their_work(spark, stages):
    first = spark.read.parquet(f"{D}/documents.parquet")
    assert stages[0].count() <= first.count()
    texts = [x.text for x in stages[1].collect()]
    assert len(set(texts)) == len(texts)
    items = [x.text for x in spark.read.parquet(f"{D}/benchmark.parquet").collect()]
    assert not any(i in x.text for x in stages[2].collect() for i in items)
    assert stages[3].select("doc_id").distinct().count() <= stages[2].count()
    assert stages[4].select("doc_id").distinct().count() == stages[3].select("doc_id").distinct().count()
    slots = sorted(x.slot for x in stages[4].select("slot").collect())
    assert slots == list(range(len(slots)))


def test_stages_on_odd_documents(spark, odd, none):
    for docs in (odd, none):
        for name, stage in corpus_pipeline.STAGES:
            got = stage(spark, docs, D)
            assert got.count() >= 0, name
            if name != "token_output":
                assert got.columns == docs.columns
    kept = corpus_pipeline.drop_near_copies(spark, odd, D)
    assert kept.where("doc_id in (1, 7)").count() == 1 and kept.where("doc_id is null").count() == 2


def test_run_returns_the_last_stage(spark):
    assert corpus_pipeline.run(spark, D).where(F.col("slot") >= 0).count() > 0


def test_topk_rows_hold_one_block(spark, monkeypatch):
    monkeypatch.setattr(topk, "BLOCK_ROWS", 64)
    monkeypatch.setattr(topk, "QUERY_ROWS", 16)
    r = random.Random(5)
    rows = [(i, [r.uniform(-2, 2) for _ in range(3 + i % 2)]) for i in range(400)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("floor", F.lit(None).cast("double"))
    found = topk.met(topk.blocks(df, 64, 256.0), topk.blocks(df.where("vec_id % 40 = 0"), 16, 256.0), 3, 5)
    assert "Join" not in found._jdf.queryExecution().executedPlan().toString()
    got = {}
    for x in topk.ranked(found, 5).orderBy("query_id", "rank").collect():
        got.setdefault(x.query_id, []).append((-x.score, x.vec_id))
    whole = {i: np.floor(256 * np.array(v)) for i, v in rows}
    assert got == {q: sorted((-int(whole[q] @ x), i) for i, x in whole.items() if i != q and len(x) == len(whole[q]))[:5] for q in whole if q % 40 == 0}
