"""Sketches of mention counts."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def cell(row: int, width: int) -> Column:
    """The counter of column topic in a row of a sketch; any engine finds the same."""
    return F.pmod(F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(row)), "topic")), 1, 8), 16, 10).cast("long"), F.lit(width))


def count_min(mentions: DataFrame, width: int, depth: int) -> DataFrame:
    """(row, cell, n): a count-min sketch of the mentions of each topic, width * depth numbers whatever the log. Sketches of parts of a
    log add up cell by cell."""
    places = F.explode(F.array(*(F.struct(F.lit(r).alias("row"), cell(r, width).alias("cell")) for r in range(depth)))).alias("at")
    return mentions.select(places).groupBy("at.row", "at.cell").agg(F.count("*").alias("n"))


def estimate(sketch: DataFrame, topics: DataFrame, width: int, depth: int) -> DataFrame:
    """topics (topic, ...) with estimate: never below the true number of mentions."""
    table = sketch.agg(F.map_from_entries(F.collect_list(F.struct(F.struct("row", "cell"), "n"))).alias("cells"))
    found = (F.coalesce(F.col("cells")[F.struct(F.lit(r).alias("row"), cell(r, width).alias("cell"))], F.lit(0)) for r in range(depth))
    return topics.crossJoin(F.broadcast(table)).withColumn("estimate", F.least(*found).cast("long")).drop("cells")
