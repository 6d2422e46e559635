"""Scalar functions, aggregates and table functions, also for SQL users (register)."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, LongType, StringType, StructType


def normalize_label(label: Column) -> Column:
    """Lower case, letters and digits only: variants of a label by case or punctuation become one; nothing left: null."""
    return F.nullif(F.regexp_replace(F.lower(label), r"[^\p{L}\p{N}]", ""), F.lit(""))


def ap_at_k(hit: Column, place: Column, relevant: Column) -> Column:
    """Average precision from precisions at the hits: a sum over rows with hit 0/1, place from 1, precision hits/place."""
    return F.sum(hit / place) / relevant


@F.pandas_udf(DoubleType())
def ap_udaf(found: pd.Series, size: pd.Series) -> float:
    """Average precision of a group: found holds the place (from 1) of each retrieved relevant topic, size the number of
    relevant ones."""
    places = sorted(found.dropna())
    return float(sum((i + 1) / p for i, p in enumerate(places)) / size.iloc[0]) if len(size) else 0.0


def register(spark: SparkSession, scores: DataFrame, ranks: DataFrame, adjacency: DataFrame | None = None) -> None:
    """Views topic_scores and topic_ranks, SQL functions ap_udaf and trends(table, k, by)."""
    scores.createOrReplaceTempView("topic_scores")
    ranks.createOrReplaceTempView("topic_ranks")
    spark.udf.register("ap_udaf", ap_udaf)
    spark.udtf.register("trends", Trends)
    if adjacency is not None:
        adjacency.createOrReplaceTempView("adjacency")
        spark.udtf.register("neighbour_mentions", NeighbourMentions)


@F.udtf(returnType=StructType().add("topic", StringType()).add("place", IntegerType()).add("score", StringType()))
class Trends:
    """The k first topics of a table (topic, score) given whole and in order of score."""

    def __init__(self):
        self.rows: list[tuple] = []
        self.k = 0

    def eval(self, row, k: int):
        self.k = k
        self.rows.append((row["score"], row["topic"]))
        if len(self.rows) > 4 * k:
            self._trim()

    def _trim(self):
        self.rows = sorted(self.rows, key=lambda r: (-r[0], r[1]))[: self.k]

    def terminate(self):
        self._trim()
        for i, (score, topic) in enumerate(self.rows):
            yield topic, i, str(score)


@F.udtf(returnType=StructType().add("topic", StringType()).add("user", LongType()).add("nbr", LongType()).add("m", LongType()))
class NeighbourMentions:
    """Spreads a row (topic, user, m, outs) to the user's neighbours."""

    def eval(self, row):
        for nbr in row["outs"] or []:
            yield row["topic"], row["user"], nbr, row["m"]
