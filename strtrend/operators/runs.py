"""Rankings of many simulated runs at once, and measures averaged over them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .ranking import SCORES
from .scores import score_topics


def run_ranks(settings: DataFrame, edges: DataFrame, counts: DataFrame) -> DataFrame:
    """(run, topic, rank_f, rank_g, rank_h), ranks within a run. Topics that nobody mentioned have score 0. Ties go by md5 of the topic."""
    s = score_topics(edges, counts).select(F.split("topic", r"\|", 2).alias("x"), *SCORES)
    s = s.select(F.col("x")[0].cast("long").alias("run"), F.col("x")[1].alias("topic"), *SCORES)
    zero = F.lit(0).cast("decimal(38,0)")
    every = settings.select("run", "topic").join(s, ["run", "topic"], "left").select("run", "topic", *(F.coalesce(c, zero).alias(c) for c in SCORES))
    return placed(every)


def placed(every: DataFrame) -> DataFrame:
    """Ranks of (run, topic, f, g, h) within each run."""

    def place(c: str):
        return F.row_number().over(Window.partitionBy("run").orderBy(F.desc(c), F.md5("topic"), "topic")) - 1

    return every.select("run", "topic", *(place(c).alias(f"rank_{c}") for c in SCORES))


def similarity(ranks: DataFrame, k: int = 5) -> DataFrame:
    """(run, srcc_fg, srcc_fh, ap_g, ap_h): rank correlation of the counts' ranking with either structural one, and average precision
    of the k most mentioned topics for the k structural ones."""
    n = F.count("*").cast("double")

    def rho(b: str):
        d = (F.col("rank_f") - F.col(f"rank_{b}")).cast("double")
        return (1 - 6 * F.sum(d * d) / (n * (n * n - 1))).alias(f"srcc_f{b}")

    out = ranks.groupBy("run").agg(rho("g"), rho("h"))
    for b in ("g", "h"):
        hits = ranks.where((F.col("rank_f") < k) & (F.col(f"rank_{b}") < k))
        at = F.row_number().over(Window.partitionBy("run").orderBy("rank_f")) / (F.col("rank_f") + 1)
        ap = hits.select("run", at.alias("at")).groupBy("run").agg((F.sum("at") / k).alias(f"ap_{b}"))
        out = out.join(ap, "run", "left").withColumn(f"ap_{b}", F.coalesce(f"ap_{b}", F.lit(0.0)))
    return out


def averaged(measured: DataFrame, cells: DataFrame, by: list[str], columns: list[str]) -> DataFrame:
    """Mean and standard deviation of columns of (run, cell, ...) over the runs whose cells (cell, ...) share by; n counts them."""
    both = measured.join(F.broadcast(cells), "cell").groupBy(*by)
    return both.agg(F.count("*").alias("n"), *(F.avg(c).alias(c) for c in columns), *(F.stddev(c).alias(f"sd_{c}") for c in columns))
