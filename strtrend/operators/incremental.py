"""Scores kept up to date as mentions arrive."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strtrend.scratch import written

from . import graph
from .blocks import unlinked_before
from .ranking import top_k, top_list
from .scores import BIG, product


def replay(mentions: DataFrame, edges: DataFrame, h_mode: str = "complement", unit: str = "day", with_g: bool = True) -> DataFrame:
    """(topic, user, ts, mention_id, f, g, h): the running scores after each mention, in the order (ts, mention_id).

    A mention by u adds to g what out(u) and in(u) mentioned before. Rather than looking back, each mention is sent forward to
    the users it will count for, and a running sum per (topic, user) gives every mention what had arrived: the work is the
    sum of degrees, not of pairs. To h it adds twice the mentions before, less twice the user's own, less the neighbours'
    (complement), or what all pairs of mentions without a link say (direct; quadratic, for checks; pairs meet in dense blocks). unit: the time of a topic's history
    that a task runs through. with_g=False leaves g out, and with direct h nothing is then sent along links."""
    at = F.struct("ts", "mention_id")
    m = mentions.select("topic", "user", at.alias("at"))
    zero = F.lit(0).cast("long")
    alone = h_mode == "direct" and not with_g
    sent = m.join(graph.weights(edges).withColumnRenamed("nbr", "to"), "user").select("topic", F.col("to").alias("user"), "at", "w", F.lit(0).alias("own"))
    own = m.select("topic", "user", "at", F.lit(0).cast("long").alias("w"), F.lit(1).alias("own"))
    mine = Window.partitionBy("topic", "user").orderBy("at", "own").rowsBetween(Window.unboundedPreceding, -1)
    seen = m.select("*", zero.alias("nbrs")) if alone else sent.unionByName(own).select("topic", "user", "at", "own", F.coalesce(F.sum("w").over(mine), zero).alias("nbrs"), F.coalesce(F.sum("own").over(mine), zero).alias("mine")).where("own = 1")
    if h_mode == "direct":
        met = unlinked_before(mentions, edges)
        steps = seen.select("*", F.coalesce(F.unix_micros(F.col("at.ts").cast("timestamp")), F.lit(-(2**63))).alias("ts_"), F.coalesce("at.mention_id", F.lit("")).alias("id_"))
        dh = met.select("topic", "user", F.col("ts").alias("ts_"), F.col("mention_id").alias("id_"), "dh")
        steps = steps.join(dh, ["topic", "user", "ts_", "id_"], "left").drop("ts_", "id_").withColumn("dh", F.coalesce("dh", zero))
    else:
        steps = seen.withColumn("dh", (-2 * F.col("mine") - F.col("nbrs")).cast("long"))
    run = running(steps.withColumn("one", F.lit(1).cast("long")), {"f": "one", "g": "nbrs", "dh": "dh"}, F.date_trunc(unit, "at.ts"))
    # twice the mentions before, summed over all of them so far
    h = F.col("dh") if h_mode == "direct" else product("f", F.col("f") - 1) + F.col("dh")
    done = run.select("topic", "user", F.col("at.ts").alias("ts"), F.col("at.mention_id").alias("mention_id"), F.col("f").cast("long").alias("f"), F.col("g").cast(BIG).alias("g"), h.cast(BIG).alias("h"))
    return done if with_g else done.drop("g")


def running(rows: DataFrame, sums: dict[str, str], bucket: Column) -> DataFrame:
    """rows (topic, at, ...) with running sums, named as in sums, of columns over each topic in the order of at.

    Sums of buckets (of time, in order) are added up first and each bucket is run through on its own: no task holds the
    whole history of a topic."""
    b = rows.withColumn("bucket_", bucket)
    by_bucket = b.groupBy("topic", "bucket_").agg(*(F.sum(c).alias(f"sum_{k}") for k, c in sums.items()))
    earlier = Window.partitionBy("topic").orderBy("bucket_").rowsBetween(Window.unboundedPreceding, -1)
    before = by_bucket.select("topic", F.col("bucket_"), *(F.coalesce(F.sum(f"sum_{k}").over(earlier), F.lit(0)).alias(f"before_{k}") for k in sums))
    here = Window.partitionBy("topic", "bucket_").orderBy("at").rowsBetween(Window.unboundedPreceding, 0)
    own = b.select("*", *(F.sum(c).over(here).alias(f"here_{k}") for k, c in sums.items()))
    joined = own.join(before, ["topic", "bucket_"])
    kept = [c for c in rows.columns if c not in sums]
    return joined.select(*kept, *((F.col(f"before_{k}") + F.col(f"here_{k}")).alias(k) for k in sums))


def read_cost(mentions: DataFrame, edges: DataFrame, unit: str = "day") -> DataFrame:
    """(topic, shortcut, direct): counters read over a replay: both adjacency lists and one's own, or all users seen so far."""
    d = graph.degrees(edges).select("user", (F.col("out_degree") + F.col("in_degree") + 1).alias("reads"))
    first = Window.partitionBy("topic", "user").orderBy("ts", "mention_id")
    new = mentions.select("topic", "user", F.struct("ts", "mention_id").alias("at"), (F.row_number().over(first) == 1).cast("int").alias("new"))
    users = running(new, {"users": "new"}, F.date_trunc(unit, "at.ts")).select("topic", "user", "users")
    return users.join(d, "user", "left").groupBy("topic").agg(F.sum(F.coalesce("reads", F.lit(1))).alias("shortcut"), F.sum("users").alias("direct"))


def apply_delta(state: DataFrame, scores: DataFrame, delta: DataFrame, edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(new counts, new scores) after a batch of mentions. state, delta: (topic, user, m); a negative m takes mentions away.
    scores: (topic, f, s2, g, h) of state.

    Only the delta spreads along the edges: what a link gains is dm_u m_v + m_u dm_v + dm_u dm_v. A batch of one mention is
    the incremental rule; h follows from f * f = s2 + g + h."""
    zero = F.lit(0).cast("long")
    to = delta.join(edges, delta.user == edges.src).select("topic", edges.dst.alias("user"), delta.m.alias("x"), F.lit(0).cast("long").alias("y"))
    back = delta.join(edges, delta.user == edges.dst).select("topic", edges.src.alias("user"), F.lit(0).cast("long").alias("x"), delta.m.alias("y"))
    near = to.unionByName(back).groupBy("topic", "user").agg(F.sum("x").alias("x"), F.sum("y").alias("y"))
    touched = delta.select("topic").distinct()
    # old counts of the touched topics, then everything that matters for a (topic, user) in one row
    old = state.join(touched, "topic", "left_semi").select("topic", "user", "m", zero.alias("d"), zero.alias("x"), zero.alias("y"))
    new = delta.select("topic", "user", zero.alias("m"), F.col("m").alias("d"), zero.alias("x"), zero.alias("y"))
    from_nbrs = near.select("topic", "user", zero.alias("m"), zero.alias("d"), "x", "y")
    rows = old.unionByName(new).unionByName(from_nbrs).groupBy("topic", "user").agg(*(F.sum(c).alias(c) for c in ("m", "d", "x", "y")))
    gain = rows.groupBy("topic").agg(
        F.sum("d").cast(BIG).alias("df"),
        F.sum((2 * product("m", "d") + product("d", "d")).cast(BIG)).cast(BIG).alias("ds2"),
        F.sum((product("m", "x") + product("m", "y") + product("d", "x")).cast(BIG)).cast(BIG).alias("dg"),
    )
    big_zero = F.lit(0).cast(BIG)
    merged = scores.select("topic", "f", "s2", "g").join(gain, "topic", "full_outer").select("topic", *((F.coalesce(c, big_zero) + F.coalesce(f"d{c}", big_zero)).cast(BIG).alias(c) for c in ("f", "s2", "g")))
    merged = merged.where("f > 0").withColumn("h", (product("f", "f") - F.col("s2") - F.col("g")).cast(BIG))
    counts = state.select("topic", "user", "m").unionByName(delta.select("topic", "user", "m")).groupBy("topic", "user").agg(F.sum("m").alias("m")).where("m <> 0")
    return counts, merged


def refresh_top_k(old_top: DataFrame, touched: DataFrame, by: str, k: int) -> DataFrame:
    """The new top k from the old one and the touched topics' new scores. Right as long as scores don't fall; after expiry
    all topics are to be ranked again."""
    kept = old_top.join(touched.select("topic"), "topic", "left_anti")
    return top_k(kept.select("topic", by).unionByName(touched.select("topic", by)), by, k)


def score_as_of(snapshots: DataFrame, mentions: DataFrame) -> DataFrame:
    """Each mention with the latest snapshot (topic, ts, f, g, h) of its topic before it: an as-of join by a last-value window
    over the union, one sort and no inequality join."""
    s = snapshots.select("topic", "ts", F.struct("f", "g", "h").alias("snap"), F.lit(None).cast("string").alias("mention_id"), F.lit(1).alias("last"))
    m = mentions.select("topic", "ts", F.lit(None).cast(s.schema["snap"].dataType).alias("snap"), "mention_id", F.lit(0).alias("last"))
    w = Window.partitionBy("topic").orderBy("ts", "last", "mention_id").rowsBetween(Window.unboundedPreceding, 0)
    both = s.unionByName(m).withColumn("snap", F.last("snap", ignorenulls=True).over(w)).where("mention_id is not null")
    return both.select("mention_id", "topic", F.col("snap.f").alias("f"), F.col("snap.g").alias("g"), F.col("snap.h").alias("h"))


def top_over_time(running: DataFrame, by: str, k: int, unit: str = "day") -> DataFrame:
    """(period, place, topic, score): the top k at the end of each period, from a replay; topics keep their last value.

    Scores only grow, so the k-th best of the values reached up to a period is a floor for all later lists: values below it are
    dropped before they are carried on, and topics are not crossed with periods."""
    last = running.withColumn("period", F.date_trunc(unit, "ts")).groupBy("topic", "period").agg(F.max_by(by, F.struct("ts", "mention_id")).alias(by))
    last = written(last.withColumn("until", F.lead("period").over(Window.partitionBy("topic").orderBy("period"))))
    best = top_list(last, by, k, ("period",)).groupBy("period").agg(F.min(by).alias("least"), F.count("*").alias("n"))
    floor = F.max(F.when(F.col("n") == k, F.col("least"))).over(Window.orderBy("period").rowsBetween(Window.unboundedPreceding, 0))
    floors = F.broadcast(best.select("period", floor.alias("floor")))  # a row a period
    kept = last.join(floors, "period").where(F.col("floor").isNull() | (F.col(by) >= F.col("floor"))).select("topic", by, "until", F.col("period").alias("since"))
    carried = kept.join(floors.select("period"), F.expr("since <= period and (until is null or period < until)"))
    return top_list(carried, by, k, ("period",)).select("period", "place", "topic", F.col(by).alias("score"))


def recompute_each_batch(batches: list[DataFrame], edges: DataFrame) -> list[DataFrame]:
    """The multi-pass baseline: scores after each batch of mentions, computed anew from all of them."""
    from .mentions import count_profile
    from .scores import score_topics

    out, log = [], None
    for b in batches:
        log = b if log is None else log.unionByName(b)
        out.append(score_topics(edges, count_profile(log)))
    return out
