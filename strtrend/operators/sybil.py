"""Fake accounts that push a topic: many, densely linked to each other, hardly linked to real users."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from strtrend.scratch import written

FIRST_FAKE = 10**9


def inject(edges: DataFrame, n_fake: int, inner_density: float = 0.5, attack_edges: int = 2, seed: int = 0, users: DataFrame | None = None) -> DataFrame:
    """edges with n_fake users of ids from FIRST_FAKE: each ordered pair of them linked with chance inner_density, and each
    with links to attack_edges real users (of users, or of the graph). Seeded hashes decide, so a retry gives the same graph."""
    spark = edges.sparkSession
    fakes = spark.range(FIRST_FAKE, FIRST_FAKE + n_fake)
    a, b = fakes.toDF("src"), fakes.toDF("dst")
    coin = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), "src", "dst")), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
    inner = a.join(b, F.col("src") != F.col("dst")).where(coin < inner_density)
    real = (users or edges.select(F.explode(F.array("src", "dst")).alias("user")).distinct()).select("user")
    by = F.md5(F.col("user").cast("string")), F.col("user")
    few = real.orderBy(*by).limit(n_fake * attack_edges)  # a heap per task; only these few are numbered
    numbered = few.select("user", (F.row_number().over(Window.orderBy(*by)) - 1).alias("n"))
    attack = numbered.select((F.lit(FIRST_FAKE) + F.floor(F.col("n") / attack_edges)).cast("long").alias("src"), F.col("user").alias("dst"))
    return edges.select("src", "dst").unionByName(inner).unionByName(attack)


def boost(counts: DataFrame, n_fake: int, topic: str, m: int) -> DataFrame:
    """counts with m mentions of topic by each fake user."""
    own = counts.sparkSession.range(FIRST_FAKE, FIRST_FAKE + n_fake).select(F.lit(topic).alias("topic"), F.col("id").alias("user"), F.lit(m).cast("long").alias("m"))
    return counts.select("topic", "user", "m").unionByName(own)


def sweep(edges: DataFrame, counts: DataFrame, topic: str, sizes: list[int], m: int = 3, **how) -> DataFrame:
    """(n_fake, rank_f, rank_g, rank_h) of the pushed topic for each number of fake users.

    The log is scored once. Fakes change one topic, and those of a smaller number are the first of a larger one's: a link that they
    bring adds the product of its ends' mentions from the size on at which both ends are there. Ranks are counts of the topics ahead."""
    from .scores import BIG, product, score_topics

    most = max(sizes)
    base = written(score_topics(edges, counts))
    own = counts.where(F.col("topic") == topic).groupBy("user").agg(F.sum("m").alias("m"))
    fakes = counts.sparkSession.range(FIRST_FAKE, FIRST_FAKE + most).select(F.col("id").alias("user"), F.lit(m).cast("long").alias("m"))
    by_user = own.unionByName(fakes)
    added = inject(edges, most, **how).where(f"src >= {FIRST_FAKE} or dst >= {FIRST_FAKE}")
    worth = added.join(by_user.toDF("src", "x"), "src").join(by_user.toDF("dst", "y"), "dst")
    worth = worth.select((F.greatest("src", F.when(F.col("dst") >= FIRST_FAKE, F.col("dst"))) - FIRST_FAKE + 1).alias("size"), product("x", "y").alias("x"))
    n = F.explode(F.array(*(F.lit(int(i)) for i in sizes))).alias("n_fake")
    gain = worth.select(n, "size", "x").where("size <= n_fake").groupBy("n_fake").agg(F.sum("x").cast(BIG).alias("dg"))
    then = base.where(F.col("topic") == topic).select(n, "f", "s2", "g").join(gain, "n_fake", "left")
    then = then.select("n_fake", (F.col("f") + m * F.col("n_fake")).cast(BIG).alias("f"), (F.col("s2") + m * m * F.col("n_fake")).cast(BIG).alias("s2"), (F.col("g") + F.coalesce("dg", F.lit(0).cast(BIG))).cast(BIG).alias("g"))
    then = then.withColumn("h", (product("f", "f") - F.col("s2") - F.col("g")).cast(BIG)).select("n_fake", *(F.col(c).alias(f"own_{c}") for c in "fgh"))
    tie = F.struct(F.md5("topic"), "topic") < F.struct(F.md5(F.lit(topic)), F.lit(topic))
    others = base.where(F.col("topic") != topic).crossJoin(F.broadcast(then))  # a row for each size, few
    ahead = {c: (F.col(c) > F.col(f"own_{c}")) | ((F.col(c) == F.col(f"own_{c}")) & tie) for c in "fgh"}
    ranks = others.groupBy("n_fake").agg(*(F.sum(x.cast("int")).cast("int").alias(f"rank_{c}") for c, x in ahead.items()))
    return then.select("n_fake").join(ranks, "n_fake", "left").select("n_fake", *(F.coalesce(f"rank_{c}", F.lit(0)).alias(f"rank_{c}") for c in "fgh"))


def breakpoint(swept: DataFrame) -> DataFrame:
    """(score, n_fake, jump): for each score where its rank of the topic improves most from one size to the next."""
    long = swept.select("n_fake", F.explode(F.create_map(*(x for b in "fgh" for x in (F.lit(b), F.col(f"rank_{b}"))))).alias("score", "rank"))
    w = Window.partitionBy("score").orderBy("n_fake")
    jumps = long.withColumn("jump", F.lag("rank").over(w) - F.col("rank")).where("jump is not null")
    first = Window.partitionBy("score").orderBy(F.desc("jump"), "n_fake")
    return jumps.withColumn("r", F.row_number().over(first)).where("r = 1").select("score", "n_fake", "jump")


def flag(ranks: DataFrame, gap: int) -> DataFrame:
    """Topics whose links lift them: rank by g at least gap places ahead of rank by f."""
    return ranks.where(F.col("rank_f") - F.col("rank_g") >= gap)
