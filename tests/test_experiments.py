"""Simulated experiments by shape and against definitions, the stream store, and operators that no query has."""

import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from strtrend import experiments, scratch, sources, streaming, workloads
from strtrend.operators import incremental, mentions, ranking, runs, sampling, scores, simulate, sketches

D = "/root/testdata/sf0.001"
#: 15,000 customers, 30 graphs of them.
MANY = "/root/testdata/sf0.1"


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_runs_are_scored_as_defined(spark):
    rows = [(r, 3 + r, str(t), 0.1, 0.3, 5, 0.2 * (t == 0), 0.5 * (t == 0)) for r in range(2) for t in range(3)]
    s = spark.createDataFrame(rows, simulate.RUNS)
    edges, counts = simulate.many_runs(s, nodes=40, steps=4)
    edges, counts = edges.cache(), counts.cache()
    got = {r.topic: (int(r.f), int(r.g), int(r.h)) for r in scores.score_topics(edges, counts).collect()}
    links, m = {(r.src, r.dst) for r in edges.collect()}, {}
    for r in counts.collect():
        m.setdefault(r.topic, {})[r.user] = r.m
    for t, own in m.items():
        f = sum(own.values())
        g = sum(x * own[v] for u, x in own.items() for v in own if (u, v) in links)
        assert got[t] == (f, g, f * f - sum(x * x for x in own.values()) - g)
    assert len({r.src // simulate.RUN_SPAN for r in edges.collect()}) == 2
    again = simulate.many_runs(s, nodes=40, steps=4)[1]
    assert sorted(map(tuple, again.collect())) == sorted(map(tuple, counts.collect()))
    ranks = runs.run_ranks(s, edges, counts)
    assert sorted((r.run, r.rank_f) for r in ranks.collect()) == [(r, i) for r in range(2) for i in range(3)]


def test_measures_of_runs(spark):
    rows = [(0, str(i), i, j, i) for i, j in enumerate([1, 0, 3, 2])]
    r = runs.similarity(spark.createDataFrame(rows, "run long, topic string, rank_f int, rank_g int, rank_h int"), k=3).first()
    assert abs(r.srcc_fg - 0.6) < 1e-9 and r.srcc_fh == 1 and r.ap_h == 1 and abs(r.ap_g - (1 + 1) / 3) < 1e-9


def test_similarity_falls_with_the_peer_rate(spark):
    r = {x.q: x for x in experiments.similarity_by_peer_rate(spark, MANY).collect()}
    assert all(x.n == 30 and x.srcc_fg < x.srcc_fh and x.ap_g < x.ap_h for x in r.values())
    assert r[0.5].srcc_fg < r[0.1].srcc_fg - 0.02 and r[0.3].srcc_fg < r[0.1].srcc_fg - 0.02
    assert r[0.1].srcc_fg - r[0.5].srcc_fg > r[0.1].srcc_fh - r[0.5].srcc_fh  # the linked pairs' ranking goes away faster


def test_groups_of_equal_popularity_part_by_links(spark):
    r = {(x.q, x.category): x for x in experiments.two_group_ranks(spark, MANY).collect()}
    for q, sign in ((0.15, 1), (0.054, -1)):
        a, b = r[q, "first"], r[q, "second"]
        assert abs(a.mean_f - b.mean_f) < 9 and sign * (a.mean_g - b.mean_g) > 10 and sign * (a.mean_h - b.mean_h) < 0


def test_fakes_are_seen_by_links_first(spark):
    r = {x.value: x for x in experiments.fakes_by_number(spark, MANY).collect()}
    assert all(r[v].rank_g <= r[v].rank_f <= r[v].rank_h for v in (20.0, 30.0, 50.0, 80.0))
    p = {x.value: x for x in experiments.fakes_by_external_rate(spark, MANY).collect()}
    assert p[0.0].rank_g - p[0.02].rank_g > 2 * (p[0.0].rank_f - p[0.02].rank_f)


def test_graphs_grow_among_the_customers_of_the_table(spark):
    users = sources.load(spark, D, "customer").select(F.col("c_custkey").alias("user"))
    edges = simulate.grown_among(users, size=50).collect()
    own = {r.user: r.graph for r in simulate.dealt_users(users, 50).collect()}
    assert len(own) == users.count() and len(set(own.values())) == 3
    assert {u for r in edges for u in (r.src, r.dst)} == set(own) and all(own[r.src] == own[r.dst] for r in edges)
    assert {r.user for r in workloads.grown_graph(spark, D).collect()} == set(own)
    odd = spark.createDataFrame([(None,), (7,), (7,)], "user long")
    assert simulate.grown_among(odd).count() == 0 and simulate.dealt_users(odd).count() == 1


@pytest.mark.parametrize("repeat", simulate.MODES)
def test_cells_of_a_table_are_scored_as_defined(spark, repeat):
    held = []
    users = spark.range(60).select((F.col("id") * 7).alias("user"))
    cells = [{"p": [0.1, 0.3], "q": [0.2, 0.1]}, {"p": [0.1, 0.3], "q": [0.2, 0.1], "n_fake": 4, "p_fake": [1.0, 0.0], "q_fake": [0.5, 0.0]}]
    got = {(r.graph, r.cell, r.topic): (r.f, r.g, r.h) for r in simulate.scored_cells(users, cells, repeat=repeat, steps=4, size=30).collect()}
    assert len(got) == 2 * 2 * 2
    for r in simulate.dealt_users(users, 30).groupBy("graph").count().collect():
        for i, c in enumerate(cells):
            n = r["count"] + c.get("n_fake", 0)
            src, dst = simulate._run_graph(r.graph, r["count"], 0.8, 1, n - r["count"], 0.5, 2)
            sees = np.zeros((n, n), np.float32)
            sees[dst, src] = 1
            p, q = (np.array([[c[x][t]] * r["count"] + [c.get(f"{x}_fake", [0, 0])[t]] * (n - r["count"]) for t in (0, 1)]) for x in "pq")
            m = simulate._together(sees, p, q, 4, repeat, np.random.default_rng([r.graph, i]))
            links = set(zip(src.tolist(), dst.tolist(), strict=True))
            for t in (0, 1):
                pairs = [(int(m[t, a] * m[t, b]), (a, b) in links) for a in range(n) for b in range(n) if a != b]
                assert got[r.graph, i, str(t)] == (m[t].sum(), sum(x for x, on in pairs if on), sum(x for x, on in pairs if not on))
    # against single draws for each neighbour: mean mentions of many runs
    src, dst = simulate._run_graph(1, 30, 0.8, 1, 0, 0.5, 2)
    sees = np.zeros((30, 30), np.float32)
    sees[dst, src] = 1
    start = np.concatenate([[0], np.cumsum(np.bincount(dst, minlength=30))]).astype(np.int64)
    rng = np.random.default_rng(3)
    for _ in range(400):
        held.append(sum(int(m.sum()) for _, _, m in simulate._one_topic(src, start, 30, np.full(30, 0.05), np.full(len(src), 0.1), 5, repeat, rng, 5)))
    new = simulate._together(sees, np.full((400, 30), 0.05), np.full((400, 30), 0.1), 5, repeat, rng).sum(1)
    assert abs(new.mean() - np.mean(held)) < 4 * (new.var() / 400 + np.var(held) / 400) ** 0.5


@pytest.mark.parametrize("name", ["similarity_by_peer_rate", "similarity_by_external_rate", "two_group_ranks", "fakes_by_number", "fakes_by_external_rate", "fakes_by_peer_rate", "fakes_breakpoints", "grown_graph"])
def test_simulated_queries_read_customers(spark, name, monkeypatch):
    read = []
    load = sources.load
    monkeypatch.setattr(sources, "load", lambda s, d, t: read.append(t) or load(s, d, t))
    assert workloads.QUERIES[name](spark, D).count() > 0 and "customer" in read


@pytest.mark.parametrize("crash", ["before the list", "half a list"])
def test_a_batch_that_dies_changes_nothing(spark, tmp_path, crash):
    e, m = sources.follow_events(spark, D), sources.event_mentions(spark, D)
    parts = [m.where(F.crc32("mention_id") % 3 == i) for i in range(3)]
    store = streaming.Store(spark, str(tmp_path / "s"), buckets=5)
    store.apply(parts[0], 0, e)
    held = sorted(map(tuple, store.scores().collect()))
    done = store.commit

    def dies(batch, written):
        if crash == "half a list":
            (tmp_path / "s" / "lists" / f"_{batch}").write_text('{"0"')
        raise OSError("gone")

    store.commit = dies
    with pytest.raises(OSError):
        store.apply(parts[1], 1, e)
    fresh = streaming.Store(spark, str(tmp_path / "s"), buckets=5)
    assert fresh.version() == 0 and sorted(map(tuple, fresh.scores().collect())) == held
    store.commit = done
    for i in (1, 2):
        store.apply(parts[i], i, e)
    want = scores.score_topics(e, mentions.count_profile(m)).select("topic", "f", "s2", "g", "h")
    assert sorted(map(tuple, store.scores().collect())) == sorted(map(tuple, want.collect()))
    store.vacuum()
    assert store.versions() == [2] and sorted(map(tuple, store.scores().collect())) == sorted(map(tuple, want.collect()))


def test_only_touched_buckets_are_written(spark, tmp_path):
    e = spark.createDataFrame([(1, 2)], "src long, dst long")
    store = streaming.Store(spark, str(tmp_path / "s"), buckets=64)
    log = [spark.createDataFrame([(f"{i}{u}", u, t) for u in (1, 2) for t in topics], "mention_id string, user long, topic string") for i, topics in enumerate((["a", "b", "c"], ["b"]))]
    for i, part in enumerate(log):
        store.apply(part, i, e)
    assert len(list((tmp_path / "s" / "counts" / "1").glob("bucket=*"))) == 1
    assert {r.topic: int(r.g) for r in store.scores().collect()} == {"a": 1, "b": 4, "c": 1}


def test_lists_are_limited_in_the_tasks(spark):
    s = scratch.written(workloads.g1k3(spark, D))
    assert "TakeOrdered" in plan(ranking.top_list(s, "g", 5)) and "WindowGroupLimit" in plan(ranking.top_list(s.withColumn("p", F.col("users") % 3), "g", 5, ("p",)))
    want = [r.topic for r in ranking.top_k(s, "g", 5).collect()]
    assert [r.topic for r in sorted(ranking.top_list(s, "g", 5).collect(), key=lambda r: r.place)] == want


def test_passages_need_no_nested_loop(spark):
    p = plan(sources.passage_mentions(spark, D).join(spark.range(0).select(F.col("id").alias("user")), "user"))
    got = {tuple(r) for r in sources.passage_mentions(spark, D).collect()}
    docs, items = (sources.load(spark, D, t).collect() for t in ("documents", "benchmark"))
    assert got == {(x.doc_id, str(b.item_id)) for x in docs for b in items if b.text in (x.text or "")}
    assert "CartesianProduct" not in p


def test_rates_meet_the_bound(spark):
    stats = spark.createDataFrame([("a", 100.0, 500.0, 20.0), ("b", 6.0, 12.0, 3.0), ("c", 1e6, 0.0, 0.0)], "topic string, delta double, alpha1 double, both double")
    for r in sampling.rate_for(stats, 0.1, 0.05).collect():
        own = stats.where(F.col("topic") == r.topic)
        v = own.select(sampling.variance(own, r.p).alias("v"), "delta").first()
        assert 0 < r.p < 1 and abs(v.v / (0.01 * v.delta**2) - 0.05) < 1e-6


def test_nearest_vectors(spark):
    rows = sources.load(spark, D, "embeddings").collect()
    x = np.array([r.embedding for r in rows], float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    ids = np.array([r.vec_id for r in rows])
    cos = np.round(x @ x.T, 9)
    np.fill_diagonal(cos, -9)
    want = {(int(ids[i]), int(ids[j])) for i in range(len(ids)) for j in sorted(range(len(ids)), key=lambda j: (-cos[i, j], ids[j]))[:5]}
    assert {tuple(r) for r in sources.follow_knn(spark, D, block=30).collect()} == want


def test_count_min_never_counts_short_and_adds_up(spark):
    m = sources.event_mentions(spark, D)
    parts = [sketches.count_min(m.where(F.crc32("mention_id") % 2 == i), 32, 3) for i in (0, 1)]
    both = parts[0].unionByName(parts[1]).groupBy("row", "cell").agg(F.sum("n").alias("n"))
    assert sorted(map(tuple, both.collect())) == sorted(map(tuple, sketches.count_min(m, 32, 3).collect()))
    got = sketches.estimate(both, m.groupBy("topic").agg(F.count("*").alias("f")), 32, 3).collect()
    assert all(r.estimate >= r.f for r in got) and len(got) == m.select("topic").distinct().count()


def test_stream_from_a_rate_source(spark, tmp_path):
    rate = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", 50).option("numPartitions", 1).load()
    log = rate.select(F.col("value").cast("string").alias("mention_id"), (F.col("value") % 5).alias("user"), F.lit("t").alias("topic"), F.col("timestamp").alias("ts"))
    store = streaming.Store(spark, str(tmp_path / "s"))
    e = spark.createDataFrame([(0, 1)], "src long, dst long")
    q = log.writeStream.foreachBatch(lambda df, i: store.apply(df, i, e)).option("checkpointLocation", str(tmp_path / "c")).trigger(processingTime="0 seconds").start()
    while store.version() < 1 and q.isActive:
        time.sleep(0.2)
    q.stop()
    r = store.scores().first()
    assert int(r.f) >= 100 and int(r.g) == (int(r.f) // 5) ** 2 and streaming.throughput(q) > 0


def test_windowed_counts_and_replies_of_a_stream(spark, tmp_path):
    rows = [("1", 1, "t", "2024-01-01 00:00:00"), ("2", 2, "t", "2024-01-01 00:30:00"), ("3", 1, "t", "2024-01-20 00:00:00"), ("4", 2, "t", "2024-01-01 01:00:00")]
    kind = "mention_id string, user long, topic string, ts string"
    for i, part in enumerate((rows[:3], rows[3:])):  # the last row comes too late
        spark.createDataFrame(part, kind).coalesce(1).write.mode("append").json(str(tmp_path / "in"))
        log = spark.readStream.schema(kind).json(str(tmp_path / "in")).withColumn("ts", F.to_timestamp("ts"))
        for name, out in (("w", streaming.windowed_counts(log, "1 day")), ("r", streaming.neighbour_replies(log, spark.createDataFrame([(1, 2)], "src long, dst long"), "1 hour"))):
            out.writeStream.format("parquet").option("path", str(tmp_path / name)).option("checkpointLocation", str(tmp_path / f"c{name}")).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    assert sorted((r.user, r.m) for r in spark.read.parquet(str(tmp_path / "w")).where("window.start < '2024-01-10'").collect()) == [(1, 1), (2, 1)]
    assert [tuple(r) for r in spark.read.parquet(str(tmp_path / "r")).select("i1", "i2").collect()] == [("1", "2")]


def test_bucketed_tables_and_mention_files(spark, tmp_path):
    (tmp_path / "m.csv").write_text("a,1,t,2024-01-01 00:00:00\nb,2,t,2024-01-01 00:00:01\n")
    m = sources.read_mentions(spark, str(tmp_path / "m.csv"))
    assert [r.user for r in mentions.ordered(m).orderBy("ts").collect()] == [1, 2]
    sources.write_bucketed(sources.follow_events(spark, D), "edges_by_src", "src", 4)
    t = spark.table("edges_by_src")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert "Exchange hashpartitioning" not in plan(t.groupBy("src").count())
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("drop table edges_by_src")


def test_hot_topics_are_run_through_by_day(spark):
    log = spark.range(3000).select(F.col("id").cast("string").alias("mention_id"), (F.col("id") % 7).alias("user"), F.lit("t").alias("topic"), (F.col("id") * 977 % 500_000).cast("timestamp").alias("ts"))
    e = spark.createDataFrame([(0, 1), (1, 0), (2, 5)], "src long, dst long")
    a, b = (sorted(map(tuple, incremental.replay(log, e, unit=u).collect())) for u in ("hour", "year"))
    assert a == b
    last = scores.score_topics(e, mentions.count_profile(log)).select("f", "g", "h").first()
    assert tuple(map(int, max(a, key=lambda r: r[4])[4:])) == tuple(map(int, last))


def test_graphs_too_large_for_a_worker_are_refused_before_they_are_read(spark, monkeypatch):
    monkeypatch.setattr(simulate, "MOST_EDGES", 3)
    with pytest.raises(ValueError):
        simulate.cascade(spark.range(9).selectExpr("id as src", "id + 1 as dst"), simulate.uniform(spark, 0.1, 0.1), 1)
