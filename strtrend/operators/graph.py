"""Follow graphs: (src, dst), distinct, without self-loops."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def clean(edges: DataFrame) -> DataFrame:
    return edges.where("src is not null and dst is not null and src <> dst").select("src", "dst").distinct()


def reverse(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def symmetrize(edges: DataFrame) -> DataFrame:
    """Each link both ways: the undirected reading of a graph."""
    return edges.unionByName(reverse(edges)).distinct()


def reciprocated(edges: DataFrame) -> DataFrame:
    """Unordered pairs (a < b) linked both ways. One aggregation, no self-join."""
    pair = edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"))
    return pair.groupBy("a", "b").count().where("count = 2").select("a", "b")


def adjacency(edges: DataFrame) -> DataFrame:
    """(user, outs, ins): both sorted lists of each user, empty where there are none."""
    outs = edges.groupBy(F.col("src").alias("user")).agg(F.array_sort(F.collect_list("dst")).alias("outs"))
    ins = edges.groupBy(F.col("dst").alias("user")).agg(F.array_sort(F.collect_list("src")).alias("ins"))
    none = F.array().cast("array<bigint>")
    return outs.join(ins, "user", "full_outer").select("user", F.coalesce("outs", none).alias("outs"), F.coalesce("ins", none).alias("ins"))


def degrees(edges: DataFrame) -> DataFrame:
    """(user, out_degree, in_degree), from one pass over the edges."""
    ends = edges.select(F.explode(F.array(F.struct(F.col("src").alias("user"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("user"), F.lit(0).alias("o"), F.lit(1).alias("i")))).alias("e"))
    return ends.groupBy("e.user").agg(F.sum("e.o").alias("out_degree"), F.sum("e.i").alias("in_degree"))


def induced(edges: DataFrame, users: DataFrame) -> DataFrame:
    """Edges with both ends in users (user)."""
    u = users.select("user").distinct()
    return edges.join(u, edges.src == u.user, "left_semi").join(u, edges.dst == u.user, "left_semi")


def weights(edges: DataFrame) -> DataFrame:
    """(user, nbr, w): w is 1 for a link either way and 2 for both: what a mention by nbr adds to each later one by user."""
    return edges.unionByName(reverse(edges)).groupBy(F.col("src").alias("user"), F.col("dst").alias("nbr")).agg(F.count("*").alias("w"))
