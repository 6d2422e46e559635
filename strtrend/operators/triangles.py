"""Scores as triangles at a topic vertex of a multigraph: an independent check of the batch scores.

Users and topics are vertices. Each mention is an edge from its topic to its user and one back, so a link u -> v closes
m(u) m(v) directed triangles topic -> u -> v -> topic."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .blocks import pair_sums


def vertex(kind: str, column: str):
    return F.struct(F.lit(kind).alias("kind"), F.col(column).cast("string").alias("id"))


def complement(edges: DataFrame, users: DataFrame) -> DataFrame:
    """Ordered pairs of different users without a link. Quadratic in users; for checks on small graphs."""
    a, b = users.toDF("src"), users.toDF("dst")
    return a.join(b, F.col("src") != F.col("dst")).join(edges, ["src", "dst"], "left_anti")


def augment(edges: DataFrame, counts: DataFrame, complement_links: bool = False) -> DataFrame:
    """(src, dst, kind, mult): links once each (or, for h, the missing ones), topic edges both ways with their multiplicity."""
    links = complement(edges, counts.select("user").distinct()) if complement_links else edges
    friend = links.select(vertex("user", "src").alias("src"), vertex("user", "dst").alias("dst"), F.lit("friend").alias("kind"), F.lit(1).cast("long").alias("mult"))
    to = counts.select(vertex("topic", "topic").alias("src"), vertex("user", "user").alias("dst"), F.lit("topic").alias("kind"), F.col("m").alias("mult"))
    back = to.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "kind", "mult")
    return friend.unionByName(to).unionByName(back)


def count_at_topics(multigraph: DataFrame) -> DataFrame:
    """(topic, triangles) with at least one: a three-way equi-join, multiplicities multiplied."""
    e = multigraph.select("src", "dst", "kind", "mult")
    first = e.where("src.kind = 'topic'").select(F.col("src").alias("t"), F.col("dst").alias("u"), F.col("mult").alias("a"))
    middle = e.where("kind = 'friend'").select(F.col("src").alias("u"), F.col("dst").alias("v"), F.col("mult").alias("b"))
    last = e.where("dst.kind = 'topic'").select(F.col("src").alias("v"), F.col("dst").alias("t"), F.col("mult").alias("c"))
    closed = first.join(middle, "u").join(last, ["v", "t"])
    return closed.groupBy(F.col("t.id").alias("topic")).agg(F.sum((F.col("a") * F.col("b") * F.col("c")).cast("decimal(38,0)")).cast("decimal(38,0)").alias("triangles"))


def count_missing_at_topics(edges: DataFrame, counts: DataFrame) -> DataFrame:
    """count_at_topics of augment with complement_links, without a row for each missing link: the complement graph is made as matrices
    of two blocks of users, and each closes the triangles of all topics whose users it joins."""
    return pair_sums(edges, counts, ("unlinked",)).where("unlinked <> 0").select("topic", F.col("unlinked").alias("triangles"))
