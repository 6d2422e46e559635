"""Mention sampling: scores estimated from a fraction of the log, with error bounds.

A mention is kept with probability p, both of its topic edges together, so a pair of mentions survives with p * p and sampled
pair counts divided by p * p are unbiased."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import graph
from .mentions import count_profile
from .scores import BIG, clustered, neighbour_sum, product, profile_sums, score_topics


def unit(mention_id: Column, seed: int = 0) -> Column:
    """A number in [0, 1) of a mention: the same in any engine and on any retry."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), mention_id)), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)


def keep(mentions: DataFrame, p: float, seed: int = 0, mode: str = "portable") -> DataFrame:
    """The sample at rate p. Samples of one seed nest. fast uses a cheaper hash that other engines don't have."""
    if mode == "fast":
        u = F.pmod(F.xxhash64(F.lit(seed), "mention_id"), F.lit(1 << 32)) / F.lit(4294967296.0)
        return mentions.where(u < p)
    return mentions.where(unit(F.col("mention_id"), seed) < p)


def kept_fraction(mentions: DataFrame, p: float, seed: int = 0) -> DataFrame:
    return mentions.agg(F.avg((unit(F.col("mention_id"), seed) < p).cast("int")).alias("fraction"))


def estimate(edges: DataFrame, mentions: DataFrame, p: float, seed: int = 0, strategy: str = "expand") -> DataFrame:
    """(topic, f_est, g_est, h_est) of the topics in the sample."""
    s = score_topics(edges, count_profile(keep(mentions, p, seed)), strategy)
    return s.select("topic", (F.col("f").cast("double") / p).alias("f_est"), (F.col("g").cast("double") / (p * p)).alias("g_est"), (F.col("h").cast("double") / (p * p)).alias("h_est"))


def overlap_stats(edges: DataFrame, counts: DataFrame, kind: str = "g") -> DataFrame:
    """(topic, delta, alpha1, both): the score, the pairs of mention pairs that share one mention, and those that share both
    (a reciprocated link gives two pairs from the same two mentions).

    With d(u) the neighbours' mentions that a mention of u is paired with, pairs sharing one or two number the sum of
    m d (d - 1) / 2, of which those sharing both are counted at either end."""
    out, into = neighbour_sum(edges, counts, "out").withColumnRenamed("s", "so"), neighbour_sum(edges, counts, "in").withColumnRenamed("s", "si")
    zero = F.lit(0).cast("long")
    d = counts.join(out, ["topic", "user"], "left").join(into, ["topic", "user"], "left").select("topic", "user", "m", (F.coalesce("so", zero) + F.coalesce("si", zero)).alias("d"))
    mutual = graph.reciprocated(edges).toDF("src", "dst")
    r = clustered(mutual, counts, "expand").withColumnRenamed("g", "r")
    big_zero = F.lit(0).cast(BIG)
    sums = profile_sums(counts)
    g = d.groupBy("topic").agg((F.sum(product("m", "d")) / 2).cast(BIG).alias("g"))
    if kind == "h":
        d = d.join(sums.select("topic", "f"), "topic").withColumn("d", (2 * (F.col("f") - F.col("m")) - F.col("d")).cast("long"))
    shared = d.groupBy("topic").agg((F.sum((product("m", "d") * (F.col("d") - 1).cast("decimal(18,0)")).cast(BIG)) / 2).cast(BIG).alias("pairs"))
    all_ = sums.join(g, "topic").join(shared, "topic").join(r, "topic", "left").withColumn("r", F.coalesce("r", big_zero))
    if kind == "h":
        total = (product("f", "f") - F.col("s2")).cast(BIG)
        all_ = all_.withColumn("delta", (total - F.col("g")).cast(BIG)).withColumn("both", ((total / 2).cast(BIG) - (F.col("g") - F.col("r"))).cast(BIG))
    else:
        all_ = all_.withColumn("delta", F.col("g")).withColumn("both", F.col("r"))
    return all_.select("topic", "delta", (F.col("pairs") - 2 * F.col("both")).cast(BIG).alias("alpha1"), "both")


def variance(stats: DataFrame, p: float, form: str = "exact") -> Column:
    """Of the estimate at rate p. paper: all overlapping pairs as if they shared one mention, which is too small where links are
    reciprocated. exact: those that share both mentions are wholly dependent."""
    delta, one, both = (F.col(c).cast("double") for c in ("delta", "alpha1", "both"))
    alone, single = p**2 - p**4, p**3 - p**4
    if form == "paper":
        return (delta * alone + 2 * (one + both) * single) / p**4
    return (delta * alone + 2 * one * single + 2 * both * alone) / p**4


def error_bound(stats: DataFrame, p: float, eps: float, form: str = "exact") -> DataFrame:
    """(topic, delta, bound): an upper bound of the chance that the estimate is off by a share of eps or more."""
    b = F.least(F.lit(1.0), variance(stats, p, form) / (F.lit(eps * eps) * F.col("delta").cast("double") * F.col("delta").cast("double")))
    return stats.where("delta > 0").select("topic", "delta", b.alias("bound"))


def rate_for(stats: DataFrame, eps: float, fail: float) -> DataFrame:
    """(topic, p): the smallest rate at which the bound for eps is at most fail. In x = 1 / p the bound is a quadratic with one
    positive root, so no search is needed."""
    delta, one, both = (F.col(c).cast("double") for c in ("delta", "alpha1", "both"))
    a, b = delta + 2 * both, 2 * one
    c = delta + 2 * both + 2 * one + F.lit(eps * eps * fail) * delta * delta
    return stats.where("delta > 0").select("topic", (2 * a / (F.sqrt(b * b + 4 * a * c) - b)).alias("p"))


def empirical_error(exact: DataFrame, estimates: DataFrame, by: str, eps: float) -> DataFrame:
    """(topics, share): how many topics of score by > 0, and the share of them whose estimate is off by eps or more."""
    e = exact.where(F.col(by) > 0).join(estimates.select("topic", f"{by}_est"), "topic", "left").select((F.abs(F.coalesce(F.col(f"{by}_est"), F.lit(0.0)) / F.col(by).cast("double") - 1) >= eps).cast("int").alias("off"))
    return e.agg(F.count("*").alias("topics"), F.avg("off").alias("share"))
