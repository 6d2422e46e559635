"""Choice of the join strategy from the size of a graph and its counts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Edges that may be sent to every executor (16 bytes each), degree from which a user is a hub, topics a user for profiles.
SMALL_GRAPH, HUB, SHORT_PROFILE = 200_000, 10_000, 4


def statistics(edges: DataFrame, counts: DataFrame) -> dict[str, int]:
    """Edges, largest out-degree, (topic, user) rows, users: two aggregations, a row each to the driver."""
    e = edges.groupBy("src").count().agg(F.sum("count").alias("edges"), F.max("count").alias("degree")).first()
    c = counts.groupBy("user").count().agg(F.sum("count").alias("pairs"), F.count("*").alias("users")).first()
    return {"edges": e.edges or 0, "degree": e.degree or 0, "pairs": c.pairs or 0, "users": c.users or 0}


def choose(edges: DataFrame, counts: DataFrame) -> str:
    s = statistics(edges, counts)
    if s["edges"] <= SMALL_GRAPH:
        return "broadcast"
    if s["degree"] > HUB:
        return "salted"
    if s["pairs"] <= SHORT_PROFILE * s["users"]:
        return "profile"
    return "expand"


def has_node(df: DataFrame, name: str) -> bool:
    """Whether the physical plan has a node of that name, for plan tests."""
    return name in df._jdf.queryExecution().executedPlan().toString()
