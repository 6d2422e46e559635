"""Rankings of topics and measures that compare them. Ranks start at 0; ties go by md5 of the topic, then the topic."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strtrend.scratch import written

SCORES = ("f", "g", "h")


def order(by: str) -> list[Column]:
    return [F.desc(by), F.md5("topic"), F.col("topic")]


def top_k(scores: DataFrame, by: str, k: int) -> DataFrame:
    """The k first topics: a heap per task and k rows to the driver, no sort of all."""
    return scores.orderBy(*order(by)).limit(k)


def structural_top_k(scores: DataFrame, k: int) -> DataFrame:
    """(topic, in_g, in_h): the union of the top lists by g and by h, and which of them holds the topic."""
    g = top_k(scores, "g", k).select("topic", F.lit(1).alias("in_g"), F.lit(0).alias("in_h"))
    h = top_k(scores, "h", k).select("topic", F.lit(0).alias("in_g"), F.lit(1).alias("in_h"))
    return g.unionByName(h).groupBy("topic").agg(F.max("in_g").alias("in_g"), F.max("in_h").alias("in_h"))


def structural_only(scores: DataFrame, k: int) -> DataFrame:
    """Topics of the structural lists that mention counts miss."""
    return structural_top_k(scores, k).join(top_k(scores, "f", k).select("topic"), "topic", "left_anti")


def top_list(scores: DataFrame, by: str, k: int, within: tuple[str, ...] = ()) -> DataFrame:
    """scores with place, from 0, of the k first topics, of each group of the columns within. The limit is on the plain row number:
    each task hands on its own k first only."""
    w = (Window.partitionBy(*within) if within else Window).orderBy(*order(by))
    return scores.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k).withColumn("place", F.col("place") - 1)


#: Topics that one task sorts; more are ranked by range partitions.
ONE_TASK = 2_000_000


def rank_all(scores: DataFrame, by: tuple[str, ...] = SCORES, mode: str = "auto") -> DataFrame:
    """(topic, rank_f, rank_g, rank_h). window: one sort of the (reduced) topic table in a task. distributed: range
    partitions, ranks within them and the sizes of those before. auto: scores are computed once and kept; the number of
    topics decides."""
    if mode == "auto":
        scores = written(scores.select("topic", *by))
        mode = "window" if scores.count() <= ONE_TASK else "distributed"
    if mode == "window":
        return scores.select("topic", *((F.row_number().over(Window.orderBy(*order(b))) - 1).alias(f"rank_{b}") for b in by))
    out = scores.select("topic")
    for b in by:
        parts = scores.select("topic", b).repartitionByRange(*order(b)).withColumn("part", F.spark_partition_id())
        parts = written(parts.withColumn("place", F.row_number().over(Window.partitionBy("part").orderBy(*order(b)))).select("topic", "part", "place"))
        sizes = parts.groupBy("part").agg(F.count("*").alias("n"))
        before = sizes.select("part", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
        out = out.join(parts.join(F.broadcast(before), "part").select("topic", (F.col("before") + F.col("place") - 1).cast("int").alias(f"rank_{b}")), "topic")
    return out


def rank_of(scores: DataFrame, topic: str) -> DataFrame:
    """(rank_f, rank_g, rank_h) of one topic, by counting those before it: no sort at all."""
    own = scores.where(F.col("topic") == topic).select(*(F.col(c).alias(f"own_{c}") for c in SCORES))
    both = scores.crossJoin(F.broadcast(own.limit(1)))
    tie = F.struct(F.md5("topic"), "topic") < F.struct(F.md5(F.lit(topic)), F.lit(topic))
    ahead = ((F.col(c) > F.col(f"own_{c}")) | ((F.col(c) == F.col(f"own_{c}")) & tie) for c in SCORES)
    return both.groupBy().agg(*(F.sum(x.cast("int")).cast("int").alias(f"rank_{c}") for c, x in zip(SCORES, ahead, strict=True))).where("rank_f is not null")


def srcc(ranks: DataFrame, a: str, b: str, ties: str = "ordinal") -> DataFrame:
    """(srcc): Spearman's rank correlation. ordinal: from squared differences of two rankings without ties. average: the
    correlation of mid-ranks, for columns of scores."""
    if ties == "average":
        def mid(c: str) -> Column:
            w = Window.orderBy(c)
            return F.rank().over(w) + (F.count("*").over(Window.partitionBy(c)) - 1) / 2

        return ranks.select(mid(a).alias("x"), mid(b).alias("y")).agg(F.corr("x", "y").alias("srcc"))
    d = (F.col(a) - F.col(b)).cast("decimal(18,0)")
    n = F.count("*").cast("double")
    return ranks.agg((1 - 6 * F.sum(d * d).cast("double") / (n * (n * n - 1))).alias("srcc"))


def average_precision(truth: DataFrame, retrieved: DataFrame) -> DataFrame:
    """(ap): truth (topic), the relevant ones; retrieved (topic, rank), rank from 0. What is never retrieved adds 0."""
    t = truth.select("topic", F.lit(1).alias("hit"))
    found = retrieved.join(t, "topic").withColumn("hits", F.row_number().over(Window.orderBy("rank")))
    size = truth.agg(F.count("*").alias("n"))
    got = found.agg(F.coalesce(F.sum(F.col("hits") / (F.col("rank") + 1)), F.lit(0.0)).alias("s"))
    return got.crossJoin(size).select((F.col("s") / F.col("n")).alias("ap"))


def ap_between(ranks: DataFrame, truth: str, retrieved: str, k: int) -> DataFrame:
    """AP of the top k by one ranking for the top k by another."""
    return average_precision(ranks.where(F.col(truth) < k).select("topic"), ranks.where(F.col(retrieved) < k).select("topic", F.col(retrieved).alias("rank")))


def k_for_fraction(scores: DataFrame, fraction: float) -> int:
    """Length of a top list that holds this fraction of all topics; at least 1."""
    return max(1, int(scores.count() * fraction))


def group_mean_rank(ranks: DataFrame, groups: DataFrame) -> DataFrame:
    """(category, mean rank by each score); groups (topic, category), missing: none."""
    labelled = ranks.join(groups, "topic", "left").withColumn("category", F.coalesce("category", F.lit("none")))
    return labelled.groupBy("category").agg(*(F.avg(f"rank_{b}").alias(f"mean_{b}") for b in SCORES))
