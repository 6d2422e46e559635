"""Mention logs and their counts per topic and user."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def clean(mentions: DataFrame) -> DataFrame:
    return mentions.where("user is not null and topic is not null")


def count_profile(mentions: DataFrame) -> DataFrame:
    """(topic, user, m): the log collapsed before any join; partial sums go into the one shuffle."""
    return clean(mentions).groupBy("topic", "user").agg(F.count("*").alias("m"))


def one_each(counts: DataFrame) -> DataFrame:
    """Counts that forget repeats: a user mentions a topic or doesn't."""
    return counts.select("topic", "user", F.lit(1).cast("long").alias("m"))


def ordered(mentions: DataFrame) -> DataFrame:
    """(topic, user, ts, mention_id): rows with the total order (ts, mention_id) that replays follow."""
    return clean(mentions).select("topic", "user", "ts", "mention_id")
