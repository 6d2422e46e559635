"""The paper's methods and experiments over the given tables, as queries, with the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable
from uuid import uuid4

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracle as O
from . import scratch, streaming
from . import sources as S
from .functions import normalize_label
from .operators import explore, graph, incremental, mentions, ranking, sampling, scores, simulate, sybil, triangles

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE: dict[str, str] = {}

GRID, LISTS = (0.5, 0.2, 0.1, 0.01, 0.005), (5, 20, 200)
SIZES, PUSHED = (0, 5, 20, 50), "Brand#13"


def query(sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql:
            ORACLE[f.__name__] = sql
        return f

    return add


def whole(df: DataFrame) -> DataFrame:
    """Pair counts as BIGINT, as the checks compare them; at larger scales they stay DECIMAL."""
    return df.select(*(F.col(c).cast("long").alias(c) if t.startswith("decimal") else F.col(c) for c, t in df.dtypes))


def counts(log: DataFrame) -> DataFrame:
    return mentions.count_profile(log)


def g1k3(spark: SparkSession, d: str) -> DataFrame:
    return scores.score_topics(S.follow_commerce(spark, d), counts(S.skewed_mentions(spark, d)))


def g1k4(spark: SparkSession, d: str) -> DataFrame:
    return scores.score_topics(S.follow_commerce(spark, d), counts(S.two_halves_mentions(spark, d)))


def placed(df: DataFrame, by: str) -> DataFrame:
    place = F.row_number().over(Window.orderBy(*ranking.order(by))) - 1  # of a list that is short already
    return whole(df.select(place.alias("place"), "topic", F.col(by).alias("score")))


# Counts and scores -------------------------------------------------------------------------------------------------------


@query(O.build(["k1"], {}, 'select topic, usr as "user", count(*) as m from k1 group by all'))
def count_profile(spark, d):
    return counts(S.brand_mentions(spark, d))


@query(O.build(["k1"], {}, "select topic, count(*) as f from k1 group by all"))
def popularity_brand(spark, d):
    return whole(scores.popularity(counts(S.brand_mentions(spark, d))))


_BRAND_G = O.scored("g1", "k1", "select topic, g from sc where g > 0")


@query(_BRAND_G)
def clustered_brand(spark, d):
    return whole(scores.clustered(S.follow_commerce(spark, d), counts(S.brand_mentions(spark, d)), "expand"))


@query(O.scored("g1", "k2", "select topic, g from sc where g > 0"))
def clustered_part(spark, d):
    return whole(scores.clustered(S.follow_commerce(spark, d), counts(S.part_mentions(spark, d))))


@query(_BRAND_G)
def clustered_profile_strategy(spark, d):
    return whole(scores.clustered(S.follow_commerce(spark, d), counts(S.brand_mentions(spark, d)), "profile"))


@query(_BRAND_G)
def clustered_broadcast_strategy(spark, d):
    return whole(scores.clustered(S.follow_commerce(spark, d), counts(S.brand_mentions(spark, d)), "broadcast"))


@query(_BRAND_G)
def clustered_salted_strategy(spark, d):
    return whole(scores.clustered(graph.reverse(S.follow_commerce(spark, d)), counts(S.brand_mentions(spark, d)), "salted", hub_degree=20))


@query(O.scored("g1", "k1", "select topic, h from sc"))
def dispersed_brand(spark, d):
    return whole(scores.dispersed(S.follow_commerce(spark, d), counts(S.brand_mentions(spark, d))))


@query(O.scored("g2", "k5", "select topic, h from sc where h > 0"))
def dispersed_antijoin(spark, d):
    return whole(scores.dispersed_by_antijoin(S.follow_events(spark, d), counts(S.event_mentions(spark, d))))


@query(O.scored("g2", "k5", "select topic, f, g, h from sc"))
def brute_force(spark, d):
    return whole(scores.brute_force(S.follow_events(spark, d), counts(S.event_mentions(spark, d))))


@query(O.scored("g1", "k3", "select * from sc"))
def score_topics_skewed(spark, d):
    return whole(g1k3(spark, d))


@query(O.scored("g2", "k5", "select * from sc"))
def event_scores(spark, d):
    return whole(scores.score_topics(S.follow_events(spark, d), counts(S.event_mentions(spark, d))))


@query(O.scored("g3", "k6d", "select topic, users, g, h from sc where g > 0"))
def word_scores(spark, d):
    docs = S.load(spark, d, "documents")
    s = scores.score_topics(S.follow_docs(spark, d), counts(S.word_mentions(docs, F.col("doc_id"))))
    return whole(s.where("g > 0").select("topic", "users", "g", "h"))


@query(O.scored("g4", "k6c", "select topic, f, g, h from sc where g > 0"))
def dialogue_scores(spark, d):
    words = S.word_mentions(S.load(spark, d, "conversations"), S.speaker())
    return whole(scores.score_topics(S.follow_dialogue(spark, d), counts(words)).where("g > 0").select("topic", "f", "g", "h"))


@query(O.scored("g3", "k7", "select topic, f, g, h from sc"))
def passage_scores(spark, d):
    return whole(scores.score_topics(S.follow_docs(spark, d), counts(S.passage_mentions(spark, d))).select("topic", "f", "g", "h"))


@query(O.scored("gx", "k1", "select topic, g, h from sc", {"gx": "select 1"}).replace("gx as (select 1)", "gy as (select 1)").replace("e as (select src, dst from gx)", "e as (select distinct src, dst from (select src, dst from g1 union all select dst, src from g1))").replace("with lines", "with near3 as (" + O.PIECES["near3"][1] + "),\nhub3 as (" + O.PIECES["hub3"][1] + "),\ng1 as (" + O.PIECES["g1"][1] + "),\nlines"))
def symmetrized_scores(spark, d):
    s = scores.score_topics(graph.symmetrize(S.follow_commerce(spark, d)), counts(S.brand_mentions(spark, d)))
    return whole(s.select("topic", "g", "h"))


@query(O.scored("g1", "k1", "select a.topic, count(*) as g from c a join e on a.usr = e.src join c b on b.topic = a.topic and b.usr = e.dst group by a.topic"))
def linked_user_pairs(spark, d):
    return whole(scores.clustered(S.follow_commerce(spark, d), counts(S.brand_mentions(spark, d)), "expand", distinct_users=True))


@query(O.build(["g2", "k5"], {"u": "select distinct src, dst from (select src, dst from g2 union all select dst, src from g2)"}, f"select a.topic, count(*) as pairs from k5 a join u on u.src = a.usr join k5 b on b.topic = a.topic and b.usr = u.dst and {O.BEFORE} group by a.topic"))
def influence_pairs(spark, d):
    return scores.influence_pairs(S.event_mentions(spark, d), S.follow_events(spark, d))


@query(O.build(["g2", "k5e"], {"u": "select distinct src, dst from (select src, dst from g2 union all select dst, src from g2)"}, "select a.topic, count(*) as pairs from k5e a join u on u.src = a.usr join k5e b on b.topic = a.topic and b.usr = u.dst and (b.ts > a.ts or (b.ts = a.ts and b.mention_id > a.mention_id)) and b.ts <= a.ts + interval 2 hour group by a.topic"))
def within_lag_pairs(spark, d):
    return scores.within_lag(S.event_mentions(spark, d, "event_type"), S.follow_events(spark, d), "2 hours")


@query(O.build(["g2", "k5"], {"c": "select topic, usr, count(*) as m from k5 group by all"}, "select a.topic, cast(sum(a.m * b.m * (1 + (src + dst) % 3)) as bigint) as g from c a join g2 on a.usr = src join c b on b.topic = a.topic and b.usr = dst group by a.topic"))
def weighted_ties(spark, d):
    e = S.follow_events(spark, d).withColumn("w", 1 + (F.col("src") + F.col("dst")) % 3)
    return whole(scores.weighted(e, counts(S.event_mentions(spark, d))))


# Graphs ------------------------------------------------------------------------------------------------------------------


@query(O.build(["g1"], {"u": "select src as usr from g1 union select dst from g1", "o": "select src as usr, string_agg(dst, ',' order by dst) as outs from g1 group by src", "i": "select dst as usr, string_agg(src, ',' order by src) as ins from g1 group by dst"}, "select usr as \"user\", coalesce(outs, '') as outs, coalesce(ins, '') as ins from u left join o using (usr) left join i using (usr)"))
def adjacency_lists(spark, d):
    a = graph.adjacency(S.follow_commerce(spark, d))
    return a.select("user", *(F.array_join(F.transform(c, lambda x: x.cast("string")), ",").alias(c) for c in ("outs", "ins")))


@query(O.build(["g1"], {"x": "select src as usr, 1 as o, 0 as i from g1 union all select dst, 0, 1 from g1"}, "select usr as \"user\", cast(sum(o) as bigint) as out_degree, cast(sum(i) as bigint) as in_degree from x group by usr"))
def degree_stats(spark, d):
    return graph.degrees(S.follow_commerce(spark, d))


@query(O.build(["g1", "k1"], {"u": "select distinct usr from k1 where topic = 'Brand#13'"}, "select src, dst from g1 where src in (from u) and dst in (from u)"))
def induced_graph(spark, d):
    return graph.induced(S.follow_commerce(spark, d), S.brand_mentions(spark, d).where("topic = 'Brand#13'"))


@query(O.build(["g1"], {}, "select a.src as a, a.dst as b from g1 a join g1 b on a.src = b.dst and a.dst = b.src where a.src < a.dst"))
def reciprocated_pairs(spark, d):
    return graph.reciprocated(S.follow_commerce(spark, d))


# Rankings ----------------------------------------------------------------------------------------------------------------


@query(O.scored("g1", "k3", O.top("f")))
def topk_popular(spark, d):
    return placed(ranking.top_k(g1k3(spark, d), "f", 10), "f")


@query(O.scored("g1", "k3", O.top("g")))
def topk_clustered(spark, d):
    return placed(ranking.top_k(g1k3(spark, d), "g", 10), "g")


@query(O.scored("g1", "k3", O.top("h")))
def topk_dispersed(spark, d):
    return placed(ranking.top_k(g1k3(spark, d), "h", 10), "h")


@query(O.scored("g1", "k3", O.top("g")))
def topk_clustered_pruned(spark, d):
    return placed(scores.pruned_top_clustered(S.follow_commerce(spark, d), counts(S.skewed_mentions(spark, d)), 10), "g")


@query(O.scored("g1", "k3", "select topic, cast(rank_g < 10 as integer) as in_g, cast(rank_h < 10 as integer) as in_h from r where rank_g < 10 or rank_h < 10"))
def structural_union(spark, d):
    return ranking.structural_top_k(g1k3(spark, d), 10)


@query(O.scored("g1", "k3", "select topic, cast(rank_g < 10 as integer) as in_g, cast(rank_h < 10 as integer) as in_h from r where (rank_g < 10 or rank_h < 10) and rank_f >= 10"))
def structural_only_topics(spark, d):
    return ranking.structural_only(g1k3(spark, d), 10)


@query(O.scored("g1", "k3", "select topic from r where rank_f < 20 and rank_g < 20"))
def shared_topics(spark, d):
    s = g1k3(spark, d)
    return ranking.top_k(s, "f", 20).select("topic").intersect(ranking.top_k(s, "g", 20).select("topic"))


@query(O.scored("g1", "k3", "select * from r"))
def ranks_distributed(spark, d):
    return ranking.rank_all(g1k3(spark, d), mode="distributed")


@query(O.scored("g1", "k3", "select round(1 - 6 * cast(sum((rank_f - rank_g) * (rank_f - rank_g)) as double) / (count(*)::double * (count(*)::double * count(*) - 1)), 6) as srcc from r"))
def srcc_popular_clustered(spark, d):
    return ranking.srcc(ranking.rank_all(g1k3(spark, d)), "rank_f", "rank_g").select(F.round("srcc", 6).alias("srcc"))


@query(O.scored("g1", "k3", "select round(1 - 6 * cast(sum((rank_f - rank_h) * (rank_f - rank_h)) as double) / (count(*)::double * (count(*)::double * count(*) - 1)), 6) as srcc from r"))
def srcc_popular_dispersed(spark, d):
    return ranking.srcc(ranking.rank_all(g1k3(spark, d)), "rank_f", "rank_h").select(F.round("srcc", 6).alias("srcc"))


@query(O.scored("g1", "k2", "select round(corr(x, y), 6) as srcc from (select rank() over (order by f) + (count(*) over (partition by f) - 1) / 2 as x, rank() over (order by g) + (count(*) over (partition by g) - 1) / 2 as y from sc)"))
def srcc_average_ties(spark, d):
    s = whole(scores.score_topics(S.follow_commerce(spark, d), counts(S.part_mentions(spark, d))))
    return ranking.srcc(s, "f", "g", ties="average").select(F.round("srcc", 6).alias("srcc"))


_AP = "select '{b}' as \"by\", fraction, cast(k as integer) as k, round(coalesce(sum(n / (rank_f + 1)), 0) / k, 6) as ap from fr left join (select k as kk, rank_f, row_number() over (partition by k order by rank_f) as n from r join fr on rank_{b} < k and rank_f < k) x on kk = k group by fraction, k"


@query(O.scored("g1", "k3", _AP.format(b="g") + " union all " + _AP.format(b="h"), {"fr": "select fraction, greatest(1, cast(floor((select count(*) from sc) * fraction) as integer)) as k from (select unnest([0.01, 0.1]::double[]) as fraction)"}))
def ap_popular_vs_structural(spark, d):
    s = g1k3(spark, d)
    r = scratch.written(ranking.rank_all(s))
    out = None
    for fraction in (0.01, 0.1):
        k = ranking.k_for_fraction(r, fraction)
        for b in ("g", "h"):
            row = ranking.ap_between(r, f"rank_{b}", "rank_f", k).select(F.lit(b).alias("by"), F.lit(fraction).alias("fraction"), F.lit(k).alias("k"), F.round("ap", 6).alias("ap"))
            out = row if out is None else out.unionByName(row)
    return out


@query(O.scored("g1", "k4", "select topic[1] as category, round(avg(rank_f), 6) as mean_f, round(avg(rank_g), 6) as mean_g, round(avg(rank_h), 6) as mean_h from r group by 1"))
def group_mean_rank(spark, d):
    r = ranking.rank_all(g1k4(spark, d))
    m = ranking.group_mean_rank(r, r.select("topic", F.substring("topic", 1, 1).alias("category")))
    return m.select("category", *(F.round(f"mean_{b}", 6).alias(f"mean_{b}") for b in "fgh"))


_GAP = "(select '{b}' as \"by\", topic, rank_f, rank_{b} as rank, rank_{b} - rank_f as gap from r where rank_f between 60 and 100 order by gap, topic limit 10)"


@query(O.scored("g1", "k3", _GAP.format(b="g") + " union all " + _GAP.format(b="h")))
def rank_gap_band(spark, d):
    r = ranking.rank_all(g1k3(spark, d))
    return explore.rank_gap(r, 60, 100, "g", 10).withColumn("by", F.lit("g")).unionByName(explore.rank_gap(r, 60, 100, "h", 10).withColumn("by", F.lit("h")))


@query(O.scored("g1", "k1", "select u.topic, users, coalesce(links, 0) as links, round(coalesce(links, 0) / users, 6) as links_per_user from (select topic, count(*) as users from c group by topic) u left join (select a.topic, count(*) as links from c a join e on a.usr = e.src join c b on b.topic = a.topic and b.usr = e.dst group by a.topic) l using (topic)"))
def topic_anatomy(spark, d):
    a = explore.anatomy(S.follow_commerce(spark, d), counts(S.brand_mentions(spark, d)))
    return a.withColumn("links_per_user", F.round("links_per_user", 6))


_OWN = {"o": "select usr, m from c where topic = 'b:Brand#13'", "x": "select src, dst from e where src in (select usr from o) and dst in (select usr from o)"}


@query(O.scored("g1", "k4", "select usr as \"user\", m, round(log2(m), 6) as size, cast(not (usr in (select src from x) or usr in (select dst from x)) as integer) as isolated from o", _OWN))
def topic_subgraph_nodes(spark, d):
    n, _ = explore.subgraph(S.follow_commerce(spark, d), counts(S.two_halves_mentions(spark, d)), "b:Brand#13")
    return n.withColumn("size", F.round("size", 6))


@query(O.scored("g1", "k4", "select src, dst from x", _OWN))
def topic_subgraph_edges(spark, d):
    return explore.subgraph(S.follow_commerce(spark, d), counts(S.two_halves_mentions(spark, d)), "b:Brand#13")[1]


@query(O.scored("g1", "k2", "select coalesce(p_type, 'none') as category, topic, rank_g as rank, round(cume_dist() over (partition by p_type order by rank_g), 6) as cdf from r left join part on topic = cast(p_partkey as varchar)"))
def rank_cdf_category(spark, d):
    r = ranking.rank_all(scores.score_topics(S.follow_commerce(spark, d), counts(S.part_mentions(spark, d))))
    labels = S.load(spark, d, "part").select(F.col("p_partkey").cast("string").alias("topic"), F.col("p_type").alias("category"))
    return explore.rank_cdf(r, labels, "g").withColumn("cdf", F.round("cdf", 6))


@query(O.scored("g1", "k4", "select category, max(case when b = 'f' then v end) as f, max(case when b = 'g' then v end) as g, max(case when b = 'h' then v end) as h from (select topic[1] as category, 'f' as b, max(rank_f) as v from r group by 1 union all select topic[1], 'g', max(rank_g) from r group by 1 union all select topic[1], 'h', max(rank_h) from r group by 1) group by category"))
def rank_pivot(spark, d):
    r = ranking.rank_all(g1k4(spark, d))
    long = r.select(F.substring("topic", 1, 1).alias("category"), F.explode(F.create_map(*(x for b in "fgh" for x in (F.lit(b), F.col(f"rank_{b}"))))).alias("b", "v"))
    return long.groupBy("category").pivot("b", list("fgh")).agg(F.max("v"))


@query(O.scored("g1", "k3", "select topic, round(percent_rank() over (order by f, topic), 6) as percent, cast(ntile(10) over (order by f desc, topic) as integer) as tenth, dense_rank() over (order by f desc) as dense from sc"))
def popularity_bands(spark, d):
    s = whole(scores.popularity(counts(S.skewed_mentions(spark, d))))
    by = Window.orderBy(F.desc("f"), "topic")
    return s.select("topic", F.round(F.percent_rank().over(Window.orderBy("f", "topic")), 6).alias("percent"), F.ntile(10).over(by).alias("tenth"), F.dense_rank().over(Window.orderBy(F.desc("f"))).cast("long").alias("dense"))


@query(O.scored("g3", "k6d", " union all ".join(f"select '{b}' as \"by\", count(*) as users, cast(coalesce(sum(toxic), 0) as bigint) as toxic from (select distinct usr from c join r using (topic) where rank_{b} < 20) join labels on usr = doc_id" for b in "gh")))
def flagged_share(spark, d):
    c = counts(S.word_mentions(S.load(spark, d, "documents"), F.col("doc_id")))
    s = scores.score_topics(S.follow_docs(spark, d), c)
    labels = S.load(spark, d, "labels").select(F.col("doc_id").alias("user"), "toxic")
    out = None
    for b in ("g", "h"):
        users = c.join(ranking.top_k(s, b, 20).select("topic"), "topic", "left_semi").select("user").distinct().join(labels, "user")
        row = users.agg(F.count("*").alias("users"), F.coalesce(F.sum("toxic"), F.lit(0)).alias("toxic")).select(F.lit(b).alias("by"), "users", "toxic")
        out = row if out is None else out.unionByName(row)
    return out


# Sampling ----------------------------------------------------------------------------------------------------------------


@query(O.build(["k3"], {}, "select topic, count(*) as kept from k3 where cast('0x' || substr(md5('0|' || mention_id), 1, 8) as bigint) / 4294967296.0 < 0.2 group by topic"))
def sample_keep(spark, d):
    return sampling.keep(S.skewed_mentions(spark, d), 0.2).groupBy("topic").agg(F.count("*").alias("kept"))


@query(O.build(["k3"], {}, "select round(avg(cast(cast('0x' || substr(md5('0|' || mention_id), 1, 8) as bigint) / 4294967296.0 < 0.005 as integer)), 9) as fraction from k3"))
def kept_fraction(spark, d):
    return sampling.kept_fraction(S.skewed_mentions(spark, d), 0.005).select(F.round("fraction", 9).alias("fraction"))


@query(O.scored("g1", "k3", "select topic, round(f / 0.5, 6) as f_est, round(g / 0.25, 6) as g_est, round(h / 0.25, 6) as h_est from sc", where="cast('0x' || substr(md5('1|' || mention_id), 1, 8) as bigint) / 4294967296.0 < 0.5"))
def sample_estimates(spark, d):
    e = sampling.estimate(S.follow_commerce(spark, d), S.skewed_mentions(spark, d), 0.5, seed=1)
    return e.select("topic", *(F.round(c, 6).alias(c) for c in ("f_est", "g_est", "h_est")))


_OVER = {
    "so": "select a.topic, e.src as usr, sum(a.m) as s from c a join e on a.usr = e.dst group by all",
    "si": "select a.topic, e.dst as usr, sum(a.m) as s from c a join e on a.usr = e.src group by all",
    "dd": "select c.topic, c.usr, c.m, coalesce(so.s, 0) + coalesce(si.s, 0) as d from c left join so using (topic, usr) left join si using (topic, usr)",
    "mu": "select a.src, a.dst from e a join e b on a.src = b.dst and a.dst = b.src where a.src < a.dst",
    "rr": "select a.topic, sum(a.m * b.m) as r from c a join mu on a.usr = mu.src join c b on b.topic = a.topic and b.usr = mu.dst group by a.topic",
    "ov": "select sc.topic, g as delta, cast(p - 2 * coalesce(r, 0) as bigint) as alpha1, cast(coalesce(r, 0) as bigint) as \"both\" from sc join (select topic, sum(m * d * (d - 1)) // 2 as p from dd group by topic) using (topic) left join rr using (topic)",
    "oh": "select sc.topic, h as delta, cast(p - 2 * ((f * f - s2) // 2 - (g - coalesce(r, 0))) as bigint) as alpha1, cast((f * f - s2) // 2 - (g - coalesce(r, 0)) as bigint) as \"both\" from sc join (select dd.topic, sum(m * (2 * (f - m) - d) * (2 * (f - m) - d - 1)) // 2 as p from dd join sc using (topic) group by dd.topic) using (topic) left join rr using (topic)",
}


def _brand_overlap(spark, d, kind="g"):
    return sampling.overlap_stats(S.follow_commerce(spark, d), counts(S.brand_mentions(spark, d)), kind)


@query(O.scored("g1", "k1", "select * from ov", _OVER))
def overlap_stats(spark, d):
    return whole(_brand_overlap(spark, d))


@query(O.scored("g1", "k1", "select * from oh", _OVER))
def overlap_stats_dispersed(spark, d):
    return whole(_brand_overlap(spark, d, "h"))


_P, _EPS = 0.2, 0.1
_ALONE, _SINGLE = _P**2 - _P**4, _P**3 - _P**4


@query(O.scored("g1", "k1", f"select topic, delta, round(least(1.0, (delta * {_ALONE!r} + 2 * (alpha1 + \"both\") * {_SINGLE!r}) / {_P**4!r} / ({_EPS * _EPS!r} * delta::double * delta::double)), 6) as bound from ov where delta > 0", _OVER))
def error_bound_paper(spark, d):
    return whole(sampling.error_bound(_brand_overlap(spark, d), _P, _EPS, "paper").withColumn("bound", F.round("bound", 6)))


@query(O.scored("g1", "k1", f"select topic, delta, round(least(1.0, (delta * {_ALONE!r} + 2 * alpha1 * {_SINGLE!r} + 2 * \"both\" * {_ALONE!r}) / {_P**4!r} / ({_EPS * _EPS!r} * delta::double * delta::double)), 6) as bound from ov where delta > 0", _OVER))
def error_bound_exact(spark, d):
    return whole(sampling.error_bound(_brand_overlap(spark, d), _P, _EPS, "exact").withColumn("bound", F.round("bound", 6)))


_ROOT = "(2 * a / (sqrt(b * b + 4 * a * c) - b))"


@query(O.scored("g1", "k1", f"select topic, round({_ROOT}, 6) as p from (select topic, delta + 2.0 * \"both\" as a, 2.0 * alpha1 as b, delta + 2.0 * \"both\" + 2.0 * alpha1 + {0.1 * 0.1 * 0.05!r} * delta::double * delta::double as c from (select topic, delta::double as delta, alpha1::double as alpha1, \"both\"::double as \"both\" from ov)) where a > 0", _OVER))
def rate_for_error(spark, d):
    return sampling.rate_for(_brand_overlap(spark, d), 0.1, 0.05).withColumn("p", F.round("p", 6))


@query(O.scored("g1", "k3", "select count(*) as topics, round(avg(cast(abs(coalesce(ge.g, 0) / 0.25 / sc.g - 1) >= 0.2 as integer)), 6) as share from sc left join ge using (topic) where sc.g > 0", {"kc": "select topic, usr, count(*) as m from k3 where cast('0x' || substr(md5('0|' || mention_id), 1, 8) as bigint) / 4294967296.0 < 0.5 group by all", "ge": "select a.topic, sum(a.m * b.m) as g from kc a join e on a.usr = e.src join kc b on b.topic = a.topic and b.usr = e.dst group by a.topic"}))
def empirical_error(spark, d):
    e = S.follow_commerce(spark, d)
    m = S.skewed_mentions(spark, d)
    found = sampling.empirical_error(scores.score_topics(e, counts(m)), sampling.estimate(e, m, 0.5), "g", 0.2)
    return found.select("topics", F.round("share", 6).alias("share"))


def ap_by_rate(edges: DataFrame, log: DataFrame, by: str, rates: tuple[float, ...], lists: tuple[int, ...], seeds: tuple[int, ...] = (0,)) -> DataFrame:
    """(seed, p, k, ap): average precision of sampled top lists for the exact ones, for all seeds and rates at once: a mention goes to each
    sample that keeps it, and the sample's number is part of the topic that is scored."""
    spark = log.sparkSession
    exact = ranking.top_list(scores.score_topics(edges, counts(log)), by, max(lists)).select("topic", F.col("place").alias("t"))
    cells = [(i, p) for i in seeds for p in rates]
    u = {i: sampling.unit(F.col("mention_id"), i) for i in seeds}
    samples = F.filter(F.array(*(F.when(u[i] < p, F.lit(n)) for n, (i, p) in enumerate(cells))), lambda x: x.isNotNull())
    each = log.select(F.explode(samples).alias("s"), "user", "topic").select(F.concat_ws("|", "s", "topic").alias("topic"), "user")
    s = scores.score_topics(edges, counts(each)).where(F.col(by) > 0).select(F.split("topic", r"\|", 2).alias("x"), by)
    of = F.broadcast(spark.createDataFrame([(n, *c) for n, c in enumerate(cells)], "s int, seed int, p double"))
    s = s.select(F.col("x")[0].cast("int").alias("s"), F.col("x")[1].alias("topic"), by).join(of, "s").drop("s")
    listed = ranking.top_list(s, by, max(lists), ("seed", "p")).join(F.broadcast(exact), "topic")
    ks = F.explode(F.array(*map(F.lit, lists))).alias("k")
    hits = listed.select("seed", "p", "place", "t", ks).where("place < k and t < k")
    hits = hits.withColumn("n", F.row_number().over(Window.partitionBy("seed", "p", "k").orderBy("place")))
    got = hits.groupBy("seed", "p", "k").agg(F.sum(F.col("n") / (F.col("place") + 1)).alias("s"))
    table = spark.createDataFrame([(i, p, k) for i, p in cells for k in lists], "seed int, p double, k int")
    n = exact.agg(F.count("*").alias("n"))
    return table.join(got, ["seed", "p", "k"], "left").crossJoin(F.broadcast(n)).select("seed", "p", "k", F.round(F.coalesce("s", F.lit(0.0)) / F.least("k", "n"), 6).alias("ap"))


def _ap_vs_rate(spark, d, by):
    return ap_by_rate(S.follow_commerce(spark, d), S.skewed_mentions(spark, d), by, GRID, LISTS).drop("seed")


@query(O.sampled("g", GRID, LISTS))
def ap_vs_rate_clustered(spark, d):
    return _ap_vs_rate(spark, d, "g")


@query(O.sampled("h", GRID, LISTS))
def ap_vs_rate_dispersed(spark, d):
    return _ap_vs_rate(spark, d, "h")


# Incremental -------------------------------------------------------------------------------------------------------------


@query(O.replayed("k5e", "select topic, mention_id, f, g from rep"))
def replay_clustered(spark, d):
    return whole(incremental.replay(S.event_mentions(spark, d, "event_type"), S.follow_events(spark, d)).select("topic", "mention_id", "f", "g"))


_REPLAY_H = O.replayed("k5", "select topic, mention_id, h from rep")


@query(_REPLAY_H)
def replay_dispersed_direct(spark, d):
    return whole(incremental.replay(S.event_mentions(spark, d), S.follow_events(spark, d), "direct", with_g=False).select("topic", "mention_id", "h"))


@query(_REPLAY_H)
def replay_dispersed_complement(spark, d):
    return whole(incremental.replay(S.event_mentions(spark, d), S.follow_events(spark, d)).select("topic", "mention_id", "h"))


_OLD, _NEW = "ts < timestamp '1995-01-01'", "ts >= timestamp '1995-01-01'"


@query(O.scored("g1", "k1", "select topic, f, s2, g, h from sc"))
def delta_batch(spark, d):
    e, m = S.follow_commerce(spark, d), S.brand_mentions(spark, d)
    old, new = counts(m.where(_OLD)), counts(m.where(_NEW))
    return whole(incremental.apply_delta(old, scores.score_topics(e, old), new, e)[1])


@query(O.scored("g1", "k1", "select topic, f, s2, g, h from sc", where="ts >= timestamp '1995-01-01'"))
def delta_expiry(spark, d):
    e, m = S.follow_commerce(spark, d), S.brand_mentions(spark, d)
    every, gone = counts(m), counts(m.where(_OLD)).withColumn("m", -F.col("m"))
    return whole(incremental.apply_delta(every, scores.score_topics(e, every), gone, e)[1])


@query(O.scored("g1", "k3", O.top("g")))
def topk_refreshed(spark, d):
    e, m = S.follow_commerce(spark, d), S.skewed_mentions(spark, d)
    old, new = counts(m.where(_OLD)), counts(m.where(_NEW))
    before = scores.score_topics(e, old)
    after = incremental.apply_delta(old, before, new, e)[1].join(new.select("topic").distinct(), "topic", "left_semi")
    return placed(incremental.refresh_top_k(ranking.top_k(before, "g", 10), after, "g", 10), "g")


_DAILY = "select topic, cast(ts as date) as day, arg_max(g, (ts, mention_id)) as g, arg_max(f, (ts, mention_id)) as f, arg_max(h, (ts, mention_id)) as h from rep group by all"


@query(O.replayed("k5e", f"select cast(day as varchar) as period, cast(place as integer) as place, topic, g as score from (select day, topic, g, row_number() over (partition by day order by g desc, md5(topic), topic) - 1 as place from (select days.day, ts.topic, last_value(g ignore nulls) over (partition by ts.topic order by days.day rows between unbounded preceding and current row) as g from (select distinct day from ({_DAILY})) days cross join (select distinct topic from rep) ts left join ({_DAILY}) x on x.day = days.day and x.topic = ts.topic) where g is not null) where place < 3"))
def topk_over_time(spark, d):
    r = incremental.replay(S.event_mentions(spark, d, "event_type"), S.follow_events(spark, d))
    t = incremental.top_over_time(r, "g", 3)
    return whole(t.select(F.date_format("period", "yyyy-MM-dd").alias("period"), "place", "topic", "score"))


@query(O.replayed("k5e", f"select m.mention_id, m.topic, cast(x.f as bigint) as f, x.g, x.h from k5e m asof left join (select topic, day + interval 1 day as ts, f, g, h from ({_DAILY})) x on x.topic = m.topic and x.ts <= m.ts"))
def as_of_scores(spark, d):
    m = S.event_mentions(spark, d, "event_type")
    r = incremental.replay(m, S.follow_events(spark, d)).withColumn("day", F.date_trunc("day", "ts"))
    at = F.struct("ts", "mention_id")
    daily = r.groupBy("topic", "day").agg(*(F.max_by(c, at).alias(c) for c in "fgh"))
    snaps = daily.select("topic", (F.col("day") + F.expr("interval 1 day")).alias("ts"), *"fgh")
    return whole(incremental.score_as_of(snaps, m))


@query(O.build(["g2", "k5e"], {"dg": "select usr, count(*) as d from (select src as usr from g2 union all select dst from g2) group by usr", "n": "select topic, usr, ts, mention_id, cast(row_number() over (partition by topic, usr order by ts, mention_id) = 1 as integer) as new from k5e", "u": "select topic, usr, sum(new) over (partition by topic order by ts, mention_id rows between unbounded preceding and current row) as users from n"}, "select topic, cast(sum(coalesce(d, 0) + 1) as bigint) as shortcut, cast(sum(users) as bigint) as direct from u left join dg using (usr) group by topic"))
def read_cost(spark, d):
    return incremental.read_cost(S.event_mentions(spark, d, "event_type"), S.follow_events(spark, d))


# Triangles ---------------------------------------------------------------------------------------------------------------


@query(O.scored("g1", "k1", "select topic, g as triangles from sc where g > 0"))
def triangle_counts(spark, d):
    return whole(triangles.count_at_topics(triangles.augment(S.follow_commerce(spark, d), counts(S.brand_mentions(spark, d)))))


@query(O.scored("g2", "k5e", "select topic, h as triangles from sc where h > 0"))
def triangle_counts_complement(spark, d):
    return whole(triangles.count_missing_at_topics(S.follow_events(spark, d), counts(S.event_mentions(spark, d, "event_type"))))


# Fake accounts -----------------------------------------------------------------------------------------------------------


def _sweep(spark, d):
    return sybil.sweep(S.follow_commerce(spark, d), counts(S.brand_mentions(spark, d)), PUSHED, list(SIZES))


@query(O.sybil(SIZES, PUSHED, 3, "select * from sw"))
def sybil_ranks(spark, d):
    return _sweep(spark, d)


@query(O.sybil(SIZES, PUSHED, 3, "select score, n_fake, jump from (select *, row_number() over (partition by score order by jump desc, n_fake) as i from (select score, n_fake, lag(rank) over (partition by score order by n_fake) - rank as jump from (" + " union all ".join(f"select '{b}' as score, n_fake, rank_{b} as rank from sw" for b in "fgh") + ")) where jump is not null) where i = 1"))
def sybil_breakpoint(spark, d):
    return sybil.breakpoint(_sweep(spark, d))


@query(O.scored("g1", "k3", "select topic, rank_f, rank_g, rank_h from r where rank_f - rank_g >= 100"))
def sybil_flags(spark, d):
    return sybil.flag(ranking.rank_all(g1k3(spark, d)), 100)


# Text, time and grouping -------------------------------------------------------------------------------------------------


@query("select topic, count(*) as n from (select regexp_replace(lower(w), '[^\\p{L}\\p{N}]', '', 'g') as topic from (select unnest(string_split(text, ' ')) as w from documents)) where topic <> '' group by topic")
def normalized_labels(spark, d):
    w = S.load(spark, d, "documents").select(F.explode(F.split("text", " ")).alias("w")).select(normalize_label(F.col("w")).alias("topic"))
    return w.where("topic is not null").groupBy("topic").agg(F.count("*").alias("n"))


def _windowed(starts: str) -> str:
    return O.scored("g2", "kw", "select cast(split_part(topic, '|', 1) as varchar) as window_start, split_part(topic, '|', 2) as topic, f, g, h from sc", {}).replace("c as (select topic, usr", f"kw as (select cast(w as varchar) || '|' || topic as topic, usr from (select topic, usr, {starts} as w from k5e)),\nc as (select topic, usr", 1).replace("with g2", f"with k5e as ({O.PIECES['k5e'][1]}),\ng2", 1)


@query(_windowed("unnest([cast(ts as date) - cast(i as integer) for i in range(0, 7)])"))
def windowed_scores_sliding(spark, d):
    w = streaming.windowed_scores(S.event_mentions(spark, d, "event_type"), S.follow_events(spark, d), "7 days", "1 day")
    return whole(w.withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd")))


@query(_windowed("date '1970-01-01' + cast(7 * (date_diff('day', date '1970-01-01', cast(ts as date)) // 7) as integer)"))
def windowed_scores_tumbling(spark, d):
    w = streaming.windowed_scores(S.event_mentions(spark, d, "event_type"), S.follow_events(spark, d), "7 days")
    return whole(w.withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd")))


@query(O.build(["k5"], {"n": "select topic, ts, cast(ts > lag(ts) over (partition by topic order by ts) + interval 6 hour as integer) as new from k5", "s": "select topic, ts, sum(coalesce(new, 1)) over (partition by topic order by ts rows between unbounded preceding and current row) as i from n"}, "select topic, epoch_us(min(ts)) as began, epoch_us(max(ts) + interval 6 hour) as ended, count(*) as mentions from s group by topic, i"))
def session_activity(spark, d):
    s = streaming.sessions(S.event_mentions(spark, d), "6 hours")
    return s.select("topic", F.unix_micros("began").alias("began"), F.unix_micros("ended").alias("ended"), "mentions")


@query(O.build(["lines"], {}, "select r_name as region, n_name as nation, count(*) as mentions, cast(grouping(r_name, n_name) as bigint) as level from lines join customer on usr = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by rollup(r_name, n_name)"))
def category_rollup(spark, d):
    c, n, r = (S.load(spark, d, t) for t in ("customer", "nation", "region"))
    m = S.part_mentions(spark, d).join(c, F.col("user") == F.col("c_custkey")).join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return m.rollup(F.col("r_name").alias("region"), F.col("n_name").alias("nation")).agg(F.count("*").alias("mentions"), F.grouping_id().cast("long").alias("level"))


@query("select event_type, strftime(ts, '%Y-%m-%d') as day, count(*) as mentions, cast(grouping(event_type, strftime(ts, '%Y-%m-%d')) as bigint) as level from events group by cube(event_type, strftime(ts, '%Y-%m-%d'))")
def category_cube(spark, d):
    e = S.load(spark, d, "events").select("event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"))
    return e.cube("event_type", "day").agg(F.count("*").alias("mentions"), F.grouping_id().cast("long").alias("level"))


# Streams -----------------------------------------------------------------------------------------------------------------


def _temp(spark: SparkSession, name: str) -> str:
    return scratch.folder(spark, name)


@query(O.scored("g2", "k5", "select topic, f, s2, g, h from sc"))
def stream_scores(spark, d):
    log = streaming.read_events(spark, d, glob="events.parquet")
    store = streaming.Store(spark, _temp(spark, "store"))
    streaming.start(log, S.follow_events(spark, d), store, _temp(spark, "checkpoint")).awaitTermination()
    return whole(store.scores())


@query(O.scored("g2", "k5e", "select topic, f, s2, g, h from sc"))
def stream_scores_keyed(spark, d):
    key = "spark.sql.streaming.stateStore.providerClass"
    held = spark.conf.get(key, None)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    name = f"keyed_{uuid4().hex}"
    try:
        log = streaming.read_events(spark, d, "event_type", glob="events.parquet")
        out = streaming.keyed_scores(log, graph.adjacency(S.follow_events(spark, d)))
        out.writeStream.queryName(name).format("memory").outputMode("update").option("checkpointLocation", _temp(spark, "keyed")).trigger(availableNow=True).start().awaitTermination()
    finally:
        spark.conf.unset(key) if held is None else spark.conf.set(key, held)
    return spark.table(name).groupBy("topic").agg(*(F.max_by(c, "f").alias(c) for c in ("s2", "g", "h")), F.max("f").alias("f")).select("topic", "f", "s2", "g", "h")


# Simulation: rows only ---------------------------------------------------------------------------------------------------


@query()
def grown_graph(spark, d):
    """Degrees of graphs of about 500 customers each, grown by nearest neighbours."""
    users = S.load(spark, d, "customer").select(F.col("c_custkey").alias("user"))
    return graph.degrees(simulate.grown_among(users, 0.8, 1))


def similarity(spark: SparkSession, p: float, q: float, seed: int, steps: int = 30) -> DataFrame:
    """One run of the first table: (srcc_fg, srcc_fh, ap_g, ap_h)."""
    e = simulate.grow_graph(spark, seed=seed)
    s = scores.score_topics(e, counts(simulate.cascade(e, simulate.uniform(spark, p, q), 50, steps, seed).drop("step")))
    r = scratch.written(ranking.rank_all(s, mode="window"))
    ap = [ranking.ap_between(r, f"rank_{b}", "rank_f", 5).select(F.col("ap").alias(f"ap_{b}")) for b in "gh"]
    rho = [ranking.srcc(r, "rank_f", f"rank_{b}").select(F.col("srcc").alias(f"srcc_f{b}")) for b in "gh"]
    return rho[0].join(rho[1]).join(ap[0]).join(ap[1])


def group_ranks(spark: SparkSession, second: tuple[float, float], steps: int = 5, repeat: str = "first_only", seed: int = 0) -> DataFrame:
    """One run of the second table: mean ranks of topics at (0.1, 0.1) and at second."""
    e = simulate.grow_graph(spark, seed=seed)
    log = simulate.cascade(e, simulate.two_groups(spark, 50, (0.1, 0.1), second), 50, steps, seed, repeat)
    r = ranking.rank_all(scores.score_topics(e, counts(log)))
    groups = spark.range(50).select(F.col("id").cast("string").alias("topic"), F.when(F.col("id") < 25, "first").otherwise("second").alias("category"))
    return ranking.group_mean_rank(r, groups)


def balanced_rate(spark: SparkSession, q: float, rounds: int = 7, steps: int = 5, repeat: str = "first_only", seed: int = 0) -> float:
    """The external rate at which topics of peer rate q are as popular as those at (0.1, 0.1)."""
    e = simulate.grow_graph(spark, seed=seed).persist()

    def gap(p: float) -> float:
        log = simulate.cascade(e, simulate.two_groups(spark, 50, (0.1, 0.1), (p, q)), 50, steps, seed, repeat)
        r = ranking.rank_all(scores.popularity(counts(log)), ("f",), "window")
        second = F.when(F.col("topic").cast("int") >= 25, F.col("rank_f"))
        return r.agg(F.avg(second) - F.avg(F.when(second.isNull(), F.col("rank_f")))).first()[0]

    found = simulate.calibrate(gap, 0.01, 0.4, rounds)
    e.unpersist()
    return found


@query(
    O.scored(
        "g5",
        "kl",
        "select topic, users, f, s2, g, h from sc",
        {},
    )
    .replace("with e as", f"with {O.KNN}, e as", 1)
)
def knn_scores(spark, d):
    labels = S.load(spark, d, "embeddings").select(F.col("vec_id").alias("user"), F.col("label").cast("string").alias("topic"))
    return whole(scores.score_topics(S.follow_knn(spark, d), counts(labels)))
