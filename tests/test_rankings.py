"""Measures, simulation, fake accounts and streams."""

import shutil

import pytest
from pyspark.sql import functions as F

from strtrend import sources, streaming, workloads
from strtrend.functions import normalize_label
from strtrend.operators import graph, mentions, ranking, scores, simulate, sybil

D = "/root/testdata/sf0.001"


def ranks(spark, a, b):
    return spark.createDataFrame([(str(i), x, y) for i, (x, y) in enumerate(zip(a, b, strict=True))], "topic string, a int, b int")


@pytest.mark.parametrize("b, rho", [([0, 1, 2, 3], 1), ([3, 2, 1, 0], -1), ([1, 0, 3, 2], 0.6)])
def test_rank_correlation(spark, b, rho):
    for ties in ("ordinal", "average"):
        assert abs(ranking.srcc(ranks(spark, [0, 1, 2, 3], b), "a", "b", ties).first().srcc - rho) < 1e-9


@pytest.mark.parametrize("found, ap", [("axb", 5 / 9), ("abc", 1), ("xyz", 0)])
def test_average_precision(spark, found, ap):
    truth = spark.createDataFrame([(x,) for x in "abc"], "topic string")
    got = spark.createDataFrame([(x, i) for i, x in enumerate(found)], "topic string, rank int")
    assert abs(ranking.average_precision(truth, got).first().ap - ap) < 1e-9


def test_labels_of_one_topic(spark):
    df = spark.createDataFrame([("Topic-A",), ("topica",), ("TOPIC_A!",), ("!!",)], "x string")
    assert [r[0] for r in df.select(normalize_label(F.col("x"))).collect()] == ["topica"] * 3 + [None]


def test_twin_groups(spark):
    r = {x.category: x for x in workloads.group_mean_rank(spark, D).collect()}
    assert (r["b"].mean_g, r["n"].mean_g) == (37.0, 12.0) and r["b"].mean_h < r["n"].mean_h


def test_grown_graph(spark):
    g = simulate.grow_graph(spark, 300, seed=1)
    assert g.where("src = dst").count() == 0 and g.count() == g.distinct().count()
    deg = [r.out_degree for r in graph.degrees(g).collect()]
    assert len(deg) == 300 and max(deg) > 4 * sum(deg) / len(deg)


def test_first_table_shape(spark):
    rows = [workloads.similarity(spark, 0.1, q, 0).first() for q in (0.1, 0.5)]
    assert all(r.srcc_fg <= r.srcc_fh for r in rows) and rows[1].srcc_fg < rows[0].srcc_fg


def test_second_table_shape(spark):
    for q, sign in ((0.15, 1), (0.054, -1)):
        r = {x.category: x for x in workloads.group_ranks(spark, (workloads.balanced_rate(spark, q), q)).collect()}
        assert abs(r["first"].mean_f - r["second"].mean_f) < 6
        assert sign * (r["first"].mean_g - r["second"].mean_g) > 3


def test_cascade_modes(spark):
    e = simulate.grow_graph(spark, 60, seed=2)
    for mode in simulate.MODES:
        m = simulate.cascade(e, simulate.uniform(spark, 0.1, 0.3), 3, 5, 1, mode)
        most = m.groupBy("step", "user", "topic").count().agg(F.max("count")).first()[0]
        ever = m.groupBy("user", "topic").count().agg(F.max("count")).first()[0]
        assert (most == 1) == (mode != "per_trigger") and (ever == 1) == (mode == "first_only")
    silent = simulate.cascade(e, spark.createDataFrame([(None, None, None, 0.0, 1.0), (5, None, "1", 1.0, 0.0)], simulate.PARAMS), 2, 3, 1)
    assert {r.topic for r in silent.collect()} == {"1"} and silent.where("step = 0").count() == 1


def test_fakes_rise_by_links_and_not_by_reach(spark):
    r = sybil.sweep(sources.follow_commerce(spark, D), mentions.count_profile(sources.brand_mentions(spark, D)), "Brand#25", [0, 20]).where("n_fake = 20").first()
    assert r.rank_g <= r.rank_f <= r.rank_h


def files(spark, tmp_path, n):
    e = sources.load(spark, D, "events")
    for i in range(n):
        e.where(F.col("event_id") % n == i).coalesce(1).write.parquet(str(tmp_path / "in" / f"part{i}"))
    flat = tmp_path / "flat"
    flat.mkdir()
    for i in range(n):
        for f in (tmp_path / "in" / f"part{i}").glob("*.parquet"):
            shutil.copy(f, flat / f"{i}.parquet")
    return flat


def test_stream_equals_batch_with_duplicates_and_restart(spark, tmp_path):
    flat = files(spark, tmp_path, 4)
    shutil.copy(flat / "1.parquet", flat / "again.parquet")
    e = sources.follow_events(spark, D)
    store = streaming.Store(spark, str(tmp_path / "store"))
    held = flat / "2.parquet"
    shutil.move(held, tmp_path / "late.parquet")
    for step in range(2):
        log = streaming.read_events(spark, str(flat), files=2)
        streaming.start(log, e, store, str(tmp_path / "checkpoint")).awaitTermination()
        if step == 0:
            shutil.copy(tmp_path / "late.parquet", held)
    want = scores.score_topics(e, mentions.count_profile(sources.event_mentions(spark, D)))
    key = lambda df: sorted((r.topic, int(r.f), int(r.g), int(r.h)) for r in df.collect())
    assert key(store.scores()) == key(want)
    before = store.version()
    store.apply(sources.event_mentions(spark, D), before, e)  # a batch that is there already
    assert store.version() == before and key(store.scores()) == key(want)


def test_sample_bucket_layout(spark, tmp_path):
    m = sources.event_mentions(spark, D)
    sources.write_log(m, str(tmp_path / "log"), buckets=20)
    assert sources.read_log(spark, str(tmp_path / "log"), 1.0, 20).count() == m.count()
    few = sources.read_log(spark, str(tmp_path / "log"), 0.2, 20)
    assert "PartitionFilters" in few._jdf.queryExecution().executedPlan().toString() and 0 < few.count() < m.count()
