"""SQL surface, multi-pass baseline and layouts."""

from pyspark.sql import functions as F

from strtrend import functions, sources
from strtrend.operators import graph, incremental, mentions, ranking, scores

D = "/root/testdata/sf0.001"


def test_sql_functions(spark):
    e, c = sources.follow_commerce(spark, D), mentions.count_profile(sources.brand_mentions(spark, D))
    s = scores.score_topics(e, c).cache()
    functions.register(spark, s, ranking.rank_all(s), graph.adjacency(e))
    want = [(r.topic, r.place) for r in ranking.top_k(s, "g", 3).select("topic", F.monotonically_increasing_id().alias("place")).collect()]
    got = spark.sql("select * from trends(table(select topic, cast(g as bigint) as score from topic_scores) with single partition, 3)").collect()
    assert [r.topic for r in sorted(got, key=lambda r: r.place)] == [t for t, _ in want]
    c.createOrReplaceTempView("counts")
    spread = spark.sql("select topic, nbr, sum(m) as s from neighbour_mentions(table(select topic, counts.user, m, outs from counts join adjacency using (user))) group by topic, nbr")
    plain = scores.neighbour_sum(e, c, "in")
    assert sorted(map(tuple, spread.collect())) == sorted(map(tuple, plain.collect()))
    assert abs(spark.sql("select ap_udaf(p, n) as ap from values (1, 3), (3, 3), (null, 3) as t(p, n)").first().ap - 5 / 9) < 1e-9


def test_multi_pass_baseline(spark):
    e, m = sources.follow_events(spark, D), sources.event_mentions(spark, D, "event_type")
    parts = [m.where(F.crc32("mention_id") % 2 == i) for i in (0, 1)]
    last = incremental.recompute_each_batch(parts, e)[-1]
    old, new = map(mentions.count_profile, parts)
    delta = incremental.apply_delta(old, scores.score_topics(e, old), new, e)[1]
    assert sorted(map(tuple, last.select("topic", "f", "g", "h").collect())) == sorted(map(tuple, delta.select("topic", "f", "g", "h").collect()))


def test_distributed_ranks(spark):
    s = scores.score_topics(sources.follow_commerce(spark, D), mentions.count_profile(sources.skewed_mentions(spark, D)))
    assert sorted(map(tuple, ranking.rank_all(s).collect())) == sorted(map(tuple, ranking.rank_all(s, mode="distributed").collect()))


def test_edge_import(spark, tmp_path):
    (tmp_path / "e.csv").write_text("1,2\n1,2\n2,2\n2,3\n")
    assert sorted(map(tuple, sources.read_edges(spark, str(tmp_path / "e.csv")).collect())) == [(1, 2), (2, 3)]
