"""Exact batch scores of topics.

f counts mentions. g sums m(u) m(v) over links u -> v ("clustered"). h does so over ordered pairs of different users without a
link ("dispersed"). Since all ordered pairs of mentions split into same-user, linked and unlinked ones,
f * f = s2 + g + h with s2 the sum of m(u)^2, so h costs no join of its own and the complement graph is never made.

Counts enter products as DECIMAL(18,0): pair counts pass 64 bits once f passes 3e9."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from strtrend.scratch import written

from . import graph
from .blocks import pair_sums

BIG = "decimal(38,0)"
#: Edges that the broadcast strategy takes; above, it goes the way of expand.
BROADCAST_EDGES = 2_000_000
#: Topics that a filter names one by one.
LISTED = 500


def narrow(c: str | Column) -> Column:
    return (F.col(c) if isinstance(c, str) else c).cast("decimal(18,0)")


def product(a: str | Column, b: str | Column) -> Column:
    return narrow(a) * narrow(b)


def popularity(counts: DataFrame) -> DataFrame:
    return counts.groupBy("topic").agg(F.sum("m").cast(BIG).alias("f"))


def profile_sums(counts: DataFrame) -> DataFrame:
    """(topic, users, f, s2) in one aggregation."""
    return counts.groupBy("topic").agg(F.count("*").alias("users"), F.sum("m").cast(BIG).alias("f"), F.sum(product("m", "m")).cast(BIG).alias("s2"))


def neighbour_sum(edges: DataFrame, counts: DataFrame, direction: str = "in") -> DataFrame:
    """(topic, user, s): the mentions by in(user) or out(user). Counts spread along the edges and are summed where they
    arrive; zero sums have no row."""
    a, b = ("src", "dst") if direction == "in" else ("dst", "src")
    return counts.join(edges, counts.user == edges[a]).groupBy("topic", edges[b].alias("user")).agg(F.sum("m").alias("s"))


def _combined(sums: DataFrame, counts: DataFrame) -> DataFrame:
    return sums.join(counts, ["topic", "user"]).groupBy("topic").agg(F.sum(product("s", "m")).cast(BIG).alias("g"))


def clustered(edges: DataFrame, counts: DataFrame, strategy: str = "auto", hub_degree: int = 1000, salts: int = 16, distinct_users: bool = False) -> DataFrame:
    """(topic, g) of the topics with g > 0. All strategies give the same; distinct_users ignores repeated mentions.

    expand: two equi-joins with an aggregation between. profile: a map of topics per user at both ends of each edge; right
    for few topics a user. broadcast: the edges, if they are few, come to the counts. salted: hub users' edges are spread over
    salts and their counts copied to each, so that no task gets a hub alone. auto asks strtrend.plans."""
    if distinct_users:
        from .mentions import one_each

        counts = one_each(counts)
    if strategy == "auto":
        from strtrend.plans import choose

        strategy = choose(edges, counts)
    if strategy == "broadcast":
        few = edges.limit(BROADCAST_EDGES + 1).count() <= BROADCAST_EDGES
        return _combined(neighbour_sum(F.broadcast(edges) if few else edges, counts), counts)
    if strategy == "profile":
        own = counts.groupBy("user").agg(F.map_from_entries(F.collect_list(F.struct("topic", "m"))).alias("p"))
        both = edges.join(own.toDF("src", "a"), "src").join(own.toDF("dst", "b"), "dst")
        shared = F.filter(F.map_keys("a"), lambda t: F.map_contains_key("b", t))
        each = both.select(F.explode(F.transform(shared, lambda t: F.struct(t.alias("topic"), product(F.col("a")[t], F.col("b")[t]).alias("x")))).alias("e"))
        return each.groupBy("e.topic").agg(F.sum("e.x").cast(BIG).alias("g"))
    if strategy == "salted":
        hubs = edges.groupBy("src").count().where(F.col("count") > hub_degree).select(F.col("src").alias("user"))
        e = edges.select(F.col("src").alias("user"), F.col("dst").alias("to"))
        light = e.join(hubs, "user", "left_anti")
        heavy = e.join(hubs, "user", "left_semi").withColumn("salt", F.pmod(F.hash("to"), F.lit(salts)))
        copies = counts.join(hubs, "user", "left_semi").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
        spread = copies.join(heavy, ["user", "salt"]).select("topic", F.col("to").alias("user"), "m")
        rest = counts.join(light, "user").select("topic", F.col("to").alias("user"), "m")
        return _combined(rest.unionByName(spread).groupBy("topic", "user").agg(F.sum("m").alias("s")), counts)
    return _combined(neighbour_sum(edges, counts), counts)


def dispersed(edges: DataFrame, counts: DataFrame, strategy: str = "expand") -> DataFrame:
    return score_topics(edges, counts, strategy).select("topic", "h")


def score_topics(edges: DataFrame, counts: DataFrame, strategy: str = "expand") -> DataFrame:
    """(topic, users, f, s2, g, h), one row per mentioned topic."""
    g = clustered(edges, counts, strategy)
    zero = F.lit(0).cast(BIG)
    s = profile_sums(counts).join(g, "topic", "left").withColumn("g", F.coalesce("g", zero))
    return s.withColumn("h", (product("f", "f") - F.col("s2") - F.col("g")).cast(BIG)).select("topic", "users", "f", "s2", "g", "h")


def pruned_top_clustered(edges: DataFrame, counts: DataFrame, k: int) -> DataFrame:
    """The k topics of largest g, exactly, without scoring the tail: g never exceeds f * f - s2, nor what the degrees of a topic's users
    allow, so topics whose bound stays below the k-th score among those of the largest bounds are left out before any mention is
    spread. Counts are made once and kept."""
    counts = written(counts)
    degree = edges.groupBy(F.col("src").alias("user")).agg(F.count("*").alias("d"))
    sums = counts.join(degree, "user", "left").groupBy("topic").agg(
        F.sum("m").cast(BIG).alias("f"), F.sum(product("m", "m")).cast(BIG).alias("s2"), F.max("m").alias("most"), F.sum(product("m", F.coalesce("d", F.lit(0)))).cast(BIG).alias("md")
    )
    # no mention meets more than its user's neighbours can have made
    least = F.least((product("f", "f") - F.col("s2")).cast(BIG), (product("md", "most")).cast(BIG))
    bound = written(sums.select("topic", least.alias("bound")))
    head = [r.topic for r in bound.orderBy(F.desc("bound"), F.md5("topic"), "topic").limit(4 * k).collect()]
    first = written(clustered(edges, counts.where(F.col("topic").isin(head)), "expand"))
    best = first.orderBy(F.desc("g")).limit(k).agg(F.min("g").alias("g"), F.count("*").alias("n")).first()
    open_ = bound.where((F.col("bound") >= F.lit(best.g if best.n == k else 0)) & ~F.col("topic").isin(head)).select("topic")
    few = [r.topic for r in open_.limit(LISTED + 1).collect()]
    every = first
    if len(few) > LISTED:
        every = first.unionByName(clustered(edges, counts.join(open_, "topic", "left_semi"), "expand"))
    elif few:
        every = first.unionByName(clustered(edges, counts.where(F.col("topic").isin(few)), "expand"))
    return every.orderBy(F.desc("g"), F.md5("topic"), "topic").limit(k)


# Definitions, for checks -------------------------------------------------------------------------------------------------


def dispersed_by_antijoin(edges: DataFrame, counts: DataFrame) -> DataFrame:
    """h from its definition: all ordered pairs of a topic's users, less the linked ones. Quadratic; pairs meet in dense blocks."""
    return pair_sums(edges, counts, ("unlinked",)).where("unlinked <> 0").select("topic", F.col("unlinked").alias("h"))


def brute_force(edges: DataFrame, counts: DataFrame) -> DataFrame:
    """(topic, f, g, h) from the definitions. Quadratic; pairs meet in dense blocks."""
    zero, counts = F.lit(0).cast(BIG), written(counts)
    return popularity(counts).join(pair_sums(edges, counts), "topic", "left").select("topic", "f", F.coalesce("linked", zero).alias("g"), F.coalesce("unlinked", zero).alias("h"))


def influence_pairs(mentions: DataFrame, edges: DataFrame) -> DataFrame:
    """(topic, pairs): pairs of mentions by linked users, earlier before later; mentions (topic, user, ts, mention_id)."""
    a = mentions.select("topic", F.col("user").alias("src"), F.struct("ts", "mention_id").alias("before"))
    b = mentions.select("topic", F.col("user").alias("dst"), F.struct("ts", "mention_id").alias("after"))
    linked = a.join(graph.symmetrize(edges), "src").join(b, ["topic", "dst"]).where("before < after")
    return linked.groupBy("topic").agg(F.count("*").alias("pairs"))


def weighted(edges: DataFrame, counts: DataFrame) -> DataFrame:
    """(topic, g) with tie strengths: edges (src, dst, w); each pair counts w."""
    spread = counts.join(edges, counts.user == edges.src).groupBy("topic", edges.dst.alias("user")).agg(F.sum(F.col("m") * F.col("w")).alias("s"))
    return spread.join(counts, ["topic", "user"]).groupBy("topic").agg(F.sum(F.col("s") * F.col("m")).alias("g"))


def within_lag(mentions: DataFrame, edges: DataFrame, lag: str) -> DataFrame:
    """(topic, pairs): influence pairs no further apart than lag, an interval such as '2 days'; a range join within the
    equi-join on topic and user."""
    a = mentions.select("topic", F.col("user").alias("src"), F.col("ts").alias("t1"), F.col("mention_id").alias("i1"))
    b = mentions.select("topic", F.col("user").alias("dst"), F.col("ts").alias("t2"), F.col("mention_id").alias("i2"))
    near = a.join(graph.symmetrize(edges), "src").join(b, ["topic", "dst"]).where(f"(t2 > t1 or (t2 = t1 and i2 > i1)) and t2 <= t1 + interval {lag}")
    return near.groupBy("topic").agg(F.count("*").alias("pairs"))
