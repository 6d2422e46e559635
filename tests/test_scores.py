"""Worked examples, brute force and invariants of the batch scores."""

import random

import pytest
from pyspark.sql import functions as F

from strtrend.operators import graph, incremental, mentions, sampling, scores, triangles

STRATEGIES = ("expand", "profile", "broadcast", "salted", "auto")


def edges_of(spark, pairs):
    return spark.createDataFrame(pairs or [], "src bigint, dst bigint")


def counts_of(spark, rows):
    return spark.createDataFrame(rows, "topic string, user bigint, m bigint")


def both(pairs):
    return sorted({*pairs, *((b, a) for a, b in pairs)})


def fgh(spark, pairs, m):
    s = scores.score_topics(edges_of(spark, pairs), counts_of(spark, [("t", u, k) for u, k in m.items()])).first()
    return int(s.f), int(s.g), int(s.h)


FULL5 = [(a, b) for a in range(5) for b in range(5) if a != b]
STAR5 = both([(0, i) for i in range(1, 5)])


@pytest.mark.parametrize(
    "pairs, m, expected",
    [
        (both([(1, 2), (2, 3), (1, 3)]), {1: 1, 2: 1, 3: 1}, (3, 6, 0)),
        ([], {1: 1, 2: 1, 3: 1}, (3, 0, 6)),
        (FULL5, dict.fromkeys(range(5), 2), (10, 80, 0)),
        (FULL5, {0: 6, 1: 1, 2: 1, 3: 1, 4: 1}, (10, 60, 0)),
        (STAR5, {0: 3, 1: 1, 2: 1, 3: 1, 4: 1}, (7, 24, 12)),
        (STAR5, {0: 1, 1: 3, 2: 1, 3: 1, 4: 1}, (7, 12, 24)),
        (STAR5, dict.fromkeys(range(5), 1), (5, 8, 12)),
        ([(1, 2)], {1: 3, 2: 2}, (5, 6, 6)),
        (both([(1, 2)]), {1: 3, 2: 2}, (5, 12, 0)),
        ([(1, 2), (2, 3), (3, 2), (3, 4)], {1: 2, 2: 1, 3: 1, 4: 1}, (5, 5, 13)),
        ([(1, 2)], {1: 2}, (2, 0, 0)),
        ([], {1: 5 * 10**9, 2: 5 * 10**9}, (10**10, 0, 5 * 10**19)),
    ],
)
def test_worked_examples(spark, pairs, m, expected):
    assert fgh(spark, pairs, m) == expected


def random_case(spark, seed):
    r = random.Random(seed)
    pairs = sorted({(a, b) for a, b in ((r.randrange(12), r.randrange(12)) for _ in range(40)) if a != b})
    rows = [(t, u, r.randint(1, 4)) for t in "abc" for u in range(12) if r.random() < 0.6]
    return pairs, rows


def rows_of(df):
    return sorted(tuple(map(lambda x: x if isinstance(x, str) else int(x), r)) for r in df.collect())


def test_all_ways_agree(spark):
    pairs, rows = random_case(spark, 1)
    e, c = edges_of(spark, pairs), counts_of(spark, rows)
    truth = rows_of(scores.brute_force(e, c))
    assert rows_of(scores.score_topics(e, c).select("topic", "f", "g", "h")) == truth
    g = [(t, x) for t, _, x, _ in truth if x]
    for s in STRATEGIES:
        assert rows_of(scores.clustered(e, c, s, hub_degree=3)) == g, s
    assert rows_of(triangles.count_at_topics(triangles.augment(e, c))) == g
    h = [(t, x) for t, _, _, x in truth if x]
    assert rows_of(triangles.count_at_topics(triangles.augment(e, c, complement_links=True))) == [(t, x) for t, x in h]
    assert rows_of(scores.pruned_top_clustered(e, c, 2).select("topic", "g")) == sorted(sorted(g, key=lambda r: -r[1])[:2])


def test_invariants(spark):
    pairs, rows = random_case(spark, 2)
    e, c = edges_of(spark, pairs), counts_of(spark, rows)
    s = scores.score_topics(e, c)
    assert all(r.f * r.f == r.s2 + r.g + r.h and r.g >= 0 and r.h >= 0 for r in s.collect())
    gh = rows_of(s.select("topic", "g", "h"))
    assert rows_of(scores.score_topics(graph.reverse(e), c).select("topic", "g", "h")) == gh
    doubled = rows_of(scores.score_topics(e, c.withColumn("m", F.col("m") * 2)).select("topic", "g", "h"))
    assert doubled == [(t, 4 * g, 4 * h) for t, g, h in gh]


LOG = [("t", u, i) for i, u in enumerate((1, 1, 2, 2, 1))]


def log_of(spark, rows):
    return spark.createDataFrame([(t, u, i, f"{i:05d}") for t, u, i in rows], "topic string, user bigint, s bigint, mention_id string").select("topic", "user", F.timestamp_seconds("s").alias("ts"), "mention_id")


@pytest.mark.parametrize("pairs, g, h", [([(1, 2)], [0, 0, 2, 4, 6], [0, 0, 2, 4, 6]), ([(1, 2), (2, 1)], [0, 0, 4, 8, 12], [0, 0, 0, 0, 0])])
@pytest.mark.parametrize("mode", ["complement", "direct"])
def test_running_scores(spark, pairs, g, h, mode):
    rows = incremental.replay(log_of(spark, LOG), edges_of(spark, pairs), mode).orderBy("mention_id").collect()
    assert [int(r.g) for r in rows] == g and [int(r.h) for r in rows] == h
    assert scores.influence_pairs(log_of(spark, LOG), edges_of(spark, pairs)).first().pairs == 6


def test_replay_ends_at_batch_in_any_order(spark):
    pairs, rows = random_case(spark, 3)
    e = edges_of(spark, pairs)
    flat = [(t, u) for t, u, m in rows for _ in range(m)]
    truth = rows_of(scores.score_topics(e, counts_of(spark, rows)).select("topic", "f", "g", "h"))
    for seed in (1, 2):
        random.Random(seed).shuffle(flat)
        log = log_of(spark, [(t, u, i) for i, (t, u) in enumerate(flat)])
        last = incremental.replay(log, e).groupBy("topic").agg(*(F.max_by(c, "f").alias(c) for c in "gh"), F.max("f").alias("f")).select("topic", "f", "g", "h")
        assert rows_of(last) == truth


def test_delta_and_back(spark):
    e = edges_of(spark, [(1, 2), (2, 1), (2, 3)])
    old, new = counts_of(spark, [("t", 1, 2), ("t", 2, 1)]), counts_of(spark, [("t", 2, 1), ("t", 3, 2)])
    first = scores.score_topics(e, old)
    assert rows_of(first.select("f", "g", "h")) == [(3, 4, 0)]
    counts, after = incremental.apply_delta(old, first, new, e)
    assert rows_of(after.select("f", "g", "h")) == [(6, 12, 12)]
    _, back = incremental.apply_delta(counts, after, new.withColumn("m", -F.col("m")), e)
    assert rows_of(back.select("f", "g", "h")) == [(3, 4, 0)]


def test_variance_example(spark):
    e = edges_of(spark, both([(1, 2), (2, 3), (1, 3)]))
    stats = sampling.overlap_stats(e, counts_of(spark, [("t", u, 1) for u in (1, 2, 3)]))
    assert rows_of(stats.select("delta", "alpha1", "both")) == [(6, 12, 3)]
    v = stats.select(sampling.variance(stats, 0.5).alias("x"), sampling.variance(stats, 0.5, "paper").alias("p")).first()
    assert (v.x, v.p) == (60.0, 48.0)


def test_estimates_are_unbiased_and_bounded(spark):
    """A graph of 12 nodes: the mean over many samples is the score, and its variance the exact form."""
    import numpy as np

    pairs, rows = random_case(spark, 4)
    e, c = edges_of(spark, pairs), counts_of(spark, rows)
    for kind in "gh":
        s = {r.topic: r for r in sampling.overlap_stats(e, c, kind).collect()}
        stats = sampling.overlap_stats(e, c, kind)
        var = {r.topic: r.v for r in stats.select("topic", sampling.variance(stats, 0.3).alias("v")).collect()}
        rng = np.random.default_rng(0)
        a = np.zeros((12, 12))
        for x, y in pairs:
            a[x, y] = 1
        if kind == "h":
            a = 1 - a - np.eye(12)
        for t in "abc":
            m = np.array([next((k for tt, u, k in rows if (tt, u) == (t, v)), 0) for v in range(12)])
            k = rng.binomial(m, 0.3, (100_000, 12))
            est = ((k @ a) * k).sum(1) / 0.09
            assert abs(est.mean() - float(s[t].delta)) < 5 * (var[t] / 100_000) ** 0.5
            assert abs(est.var() / var[t] - 1) < 0.05


def test_samples_nest_and_full_rate_is_exact(spark):
    log = spark.range(2000).select(F.col("id").cast("string").alias("mention_id"), (F.col("id") % 7).alias("user"), F.lit("t").alias("topic"))
    kept = [{r.mention_id for r in sampling.keep(log, p).collect()} for p in (0.05, 0.2, 1.0)]
    assert kept[0] < kept[1] < kept[2] and len(kept[2]) == 2000
    assert abs(len(kept[1]) - 400) < 5 * (2000 * 0.2 * 0.8) ** 0.5


def test_no_cross_join_and_pruned_scan(spark):
    from strtrend import sources
    from strtrend.plans import has_node

    d = "/root/testdata/sf0.001"
    df = scores.score_topics(sources.follow_commerce(spark, d), mentions.count_profile(sources.part_mentions(spark, d)))
    assert not has_node(df, "CartesianProduct") and not has_node(df, "BroadcastNestedLoopJoin")
    assert "l_comment" not in df._jdf.queryExecution().executedPlan().toString()
