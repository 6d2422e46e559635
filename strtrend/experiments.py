"""Experiments over many simulated runs, and further measures over the given tables, with the SQL that checks what SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracle as O
from . import scratch, streaming, workloads
from . import sources as S
from .operators import explore, incremental, ranking, runs, sampling, scores, simulate, sketches
from .workloads import PUSHED, counts, g1k3, g1k4, query, whole

TOPICS = 50
PEER, EXTERNAL = (0.1, 0.3, 0.5), (0.02, 0.05, 0.1, 0.2, 0.4)
#: Simulator where the paper is silent: every caught mention counts, 50 steps; 5 for the groups of topics, 10 for fakes.
SIMILAR = {"steps": 50, "repeat": "per_trigger"}
GROUPS = {"steps": 5, "repeat": "per_trigger"}
FAKES = {"steps": 10, "repeat": "once_per_step", "density": 0.9}


def customers(spark: SparkSession, d: str) -> DataFrame:
    return S.load(spark, d, "customer").select(F.col("c_custkey").alias("user"))


def ranked_cells(spark: SparkSession, d: str, cells: list[dict], **simulator) -> DataFrame:
    """(run, cell, topic, rank_f, rank_g, rank_h) of all cells on every graph of customers; kept, so that runs are simulated once."""
    s = simulate.scored_cells(customers(spark, d), cells, **simulator)
    run = (F.col("graph") * len(cells) + F.col("cell")).alias("run")
    r = runs.placed(s.select(run, "topic", "f", "g", "h"))
    return scratch.written(r.withColumn("cell", (F.col("run") % len(cells)).cast("int")))


def rounded(df: DataFrame, digits: int = 4) -> DataFrame:
    return df.select(*(F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes))


def similarities(spark: SparkSession, d: str, rates: list[tuple[float, float]], by: str) -> DataFrame:
    """Rank correlations and average precisions of each (p, q), averaged over the graphs of customers."""
    r = ranked_cells(spark, d, [{"p": [p] * TOPICS, "q": [q] * TOPICS} for p, q in rates], **SIMILAR)
    measured = runs.similarity(r).withColumn("cell", (F.col("run") % len(rates)).cast("int"))
    cells = spark.createDataFrame([(i, p, q) for i, (p, q) in enumerate(rates)], "cell int, p double, q double")
    return rounded(runs.averaged(measured, cells, [by], ["srcc_fg", "srcc_fh", "ap_g", "ap_h"]))


@query()
def similarity_by_peer_rate(spark, d):
    return similarities(spark, d, [(0.1, q) for q in PEER], "q")


@query()
def similarity_by_external_rate(spark, d):
    return similarities(spark, d, [(p, 0.1) for p in EXTERNAL], "p")


@query()
def two_group_ranks(spark, d):
    """Mean ranks of topics at (0.1, 0.1) and of others at peer rate q and, of a grid, the external rate p that makes both groups equally
    popular: all rates of the grid are simulated at once, and those with the least difference stay."""
    grid = {0.15: (0.025, 0.03, 0.035, 0.04, 0.05, 0.06), 0.054: (0.12, 0.15, 0.18, 0.2, 0.23, 0.26)}
    rates = [(p, q) for q, ps in grid.items() for p in ps]
    half = TOPICS // 2
    r = ranked_cells(spark, d, [{"p": [0.1] * half + [p] * (TOPICS - half), "q": [0.1] * half + [q] * (TOPICS - half)} for p, q in rates], **GROUPS)
    group = F.when(F.col("topic").cast("int") < half, "first").otherwise("second").alias("category")
    of_cell = spark.createDataFrame([(i, p, q) for i, (p, q) in enumerate(rates)], "cell int, p double, q double")
    means = r.join(F.broadcast(of_cell), "cell").groupBy("q", "p", group).agg(*(F.avg(f"rank_{b}").alias(f"mean_{b}") for b in "fgh"), *(F.stddev(f"rank_{b}").alias(f"sd_{b}") for b in "fgh"))
    means = scratch.written(means)
    gap = means.groupBy("q", "p").agg((F.max("mean_f") - F.min("mean_f")).alias("gap"))
    best = gap.groupBy("q").agg(F.min_by("p", F.struct("gap", "p")).alias("p"))
    return rounded(means.join(best, ["q", "p"]), 3)


def _fake_runs(spark: SparkSession, d: str, sweep: str) -> DataFrame:
    """Mean ranks of a topic that fake accounts push, by the value of what is varied. Topics differ in what drives them: external rates go
    from 0.02, the pushed topic's, to 0.2."""
    values = {"n_fake": (0, 5, 10, 20, 30, 50, 80), "p_fake": (0.0, 0.02, 0.05, 0.1, 0.2, 0.4, 0.8), "q_fake": (0.0, 0.02, 0.05, 0.1, 0.2, 0.4)}[sweep]
    usual = {"n_fake": 30, "p_fake": 0.2, "q_fake": 0.2}
    first = [1.0] + [0.0] * (TOPICS - 1)
    cells = [usual | {sweep: v} for v in values]
    rates = {"p": [0.02 * 10 ** (t / (TOPICS - 1)) for t in range(TOPICS)], "q": [0.1] * TOPICS}
    r = ranked_cells(spark, d, [rates | {"n_fake": c["n_fake"], "p_fake": [c["p_fake"] * x for x in first], "q_fake": [c["q_fake"] * x for x in first]} for c in cells], **FAKES).where("topic = '0'")
    of_cell = spark.createDataFrame([(i, float(v)) for i, v in enumerate(values)], "cell int, value double")
    means = r.join(F.broadcast(of_cell), "cell").groupBy("value").agg(F.count("*").alias("n"), *(F.avg(f"rank_{b}").alias(f"rank_{b}") for b in "fgh"))
    return rounded(means.select(F.lit(sweep).alias("sweep"), "value", "n", "rank_f", "rank_g", "rank_h"), 2)


@query()
def fakes_by_number(spark, d):
    return _fake_runs(spark, d, "n_fake")


@query()
def fakes_by_external_rate(spark, d):
    return _fake_runs(spark, d, "p_fake")


@query()
def fakes_by_peer_rate(spark, d):
    return _fake_runs(spark, d, "q_fake")


@query()
def fakes_breakpoints(spark, d):
    """For each sweep and score the least value at which the pushed topic is in the upper half of all; null if it never is."""
    every = None
    for sweep in ("n_fake", "p_fake", "q_fake"):
        r = _fake_runs(spark, d, sweep)
        every = r if every is None else every.unionByName(r)
    long = every.select("sweep", "value", F.explode(F.create_map(*(x for b in "fgh" for x in (F.lit(b), F.col(f"rank_{b}"))))).alias("score", "rank"))
    start = F.max_by("rank", -F.col("value")).alias("start")
    return long.groupBy("sweep", "score").agg(start, F.min("rank").alias("best"), F.min(F.when(F.col("rank") < TOPICS / 2, F.col("value"))).alias("value"))


_STEPS = {
    "us": "select distinct usr from (select src as usr from g1 union all select dst from g1)",
    "ts": "select cast(i as varchar) as topic from range(0, 5) t(i)",
}


def _coin(key: str, seed: int = 0) -> str:
    return f"cast('0x' || substr(md5('{seed}|' || {key}), 1, 8) as bigint) / 4294967296.0"


def _stepped(steps: int, p: float, q: float, external: int) -> dict[str, str]:
    own = dict(_STEPS)
    for i in range(steps):
        parts = []
        if i < external:
            parts.append(f"select usr, topic from us, ts where {_coin(f'{i} || chr(124) || usr || chr(124) || topic')} < {p}")
        if i:
            parts.append(f"select src as usr, topic from s{i - 1} join g1 on usr = dst where {_coin(f'{i} || chr(124) || src || chr(124) || dst || chr(124) || topic')} < {q}")
        own[f"s{i}"] = "select distinct usr, topic from (" + " union all ".join(parts) + ")"
    return own


def _all_steps(steps: int) -> str:
    return " union all ".join(f"select {i} as step, usr as \"user\", topic from s{i}" for i in range(steps))


@query(O.build(["g1"], _stepped(3, 0.01, 0.05, 3), _all_steps(3)))
def cascade_by_steps(spark, d):
    scratch.shared_dir(spark)
    return simulate.cascade_by_steps(S.follow_commerce(spark, d), 0.01, 0.05, 5, 3)


@query(O.build(["g1"], _stepped(4, 0.02, 0.3, 1), _all_steps(4)))
def single_campaign(spark, d):
    """The classic cascade: the external rate only starts it."""
    scratch.shared_dir(spark)
    return simulate.cascade_by_steps(S.follow_commerce(spark, d), 0.02, 0.3, 5, 4, external_steps=1)


# Baselines and measures --------------------------------------------------------------------------------------------------

_CUTS = ("1995-01-01", "1996-01-01", "2100-01-01")


@query(" union all ".join(f"select {i} as batch, topic, f, g, h from ({O.scored('g1', 'k1', 'select topic, f, g, h from sc', where=f'ts < timestamp {chr(39)}{c}{chr(39)}')})" for i, c in enumerate(_CUTS)))
def recomputed_batches(spark, d):
    m = S.brand_mentions(spark, d)
    low = ("1900-01-01", *_CUTS[:-1])
    batches = [m.where(F.col("ts").between(F.lit(a).cast("timestamp"), F.lit(b).cast("timestamp") - F.expr("interval 1 microsecond"))) for a, b in zip(low, _CUTS, strict=True)]
    out = None
    for i, s in enumerate(incremental.recompute_each_batch(batches, S.follow_commerce(spark, d))):
        row = s.select(F.lit(i).alias("batch"), "topic", "f", "g", "h")
        out = row if out is None else out.unionByName(row)
    return whole(out)


@query(O.scored("g1", "k1", f"select rank_f, rank_g, rank_h from r where topic = '{PUSHED}'"))
def rank_of_topic(spark, d):
    return ranking.rank_of(scores.score_topics(S.follow_commerce(spark, d), counts(S.brand_mentions(spark, d))), PUSHED)


_PAIR = """select topic, f, rank_f, rank_g, rank_h from r join sc using (topic) where topic in (
    select unnest([topic, next]) from (select topic, rank_g, f, lead(topic) over w as next, lead(rank_g) over w as other, lead(f) over w as near from r join sc using (topic) window w as (order by rank_f))
    where near >= 0.95 * f qualify row_number() over (order by abs(rank_g - other) desc, topic) = 1)"""


@query(O.scored("g1", "k3", _PAIR))
def pair_alike_in_mentions(spark, d):
    return whole(explore.alike_pair(scratch.written(g1k3(spark, d))))


_TIED = {
    "pr": f"select topic from ({_PAIR})",
    "ln": "select a.topic, e.src, e.dst from c a join pr on pr.topic = a.topic join e on a.usr = e.src join c b on b.usr = e.dst and b.topic = a.topic",
    "td": "select topic, count(distinct usr) as tied from (select topic, src as usr from ln union all select topic, dst from ln) group by topic",
}


@query(O.scored("g1", "k3", "select topic, count(*) as users, coalesce(any_value(l.n), 0) as links, round(coalesce(any_value(td.tied), 0) / count(*), 6) as tied_share from c join pr using (topic) left join (select topic, count(*) as n from ln group by topic) l using (topic) left join td using (topic) group by topic", _TIED))
def pair_alike_anatomy(spark, d):
    """Users, links among them, and the share of the users that have one, of the pair."""
    e, c = S.follow_commerce(spark, d), scratch.written(counts(S.skewed_mentions(spark, d)))
    pair = explore.alike_pair(scratch.written(scores.score_topics(e, c)))
    return explore.tied_share(e, c.join(F.broadcast(pair.select("topic")), "topic", "left_semi")).withColumn("tied_share", F.round("tied_share", 6))


_CDF = "round(cume_dist() over (partition by category order by rank_{b}), 6) as cdf"


@query(O.scored("g1", "k4", f"select category, topic, rank_g as rank, {_CDF.format(b='g')} from (select r.*, coalesce(r_name, 'none') as category from r left join nation on topic = 'n:' || n_nationkey left join region on n_regionkey = r_regionkey)"))
def rank_cdf_region(spark, d):
    n, r = S.load(spark, d, "nation"), S.load(spark, d, "region")
    labels = n.join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey")).select(F.concat(F.lit("n:"), F.col("n_nationkey").cast("string")).alias("topic"), F.col("r_name").alias("category"))
    return explore.rank_cdf(ranking.rank_all(g1k4(spark, d)), labels, "g").withColumn("cdf", F.round("cdf", 6))


_LANG = "select topic, arg_max(lang, (n, lang)) as category from (select topic, lang, count(*) as n from k6d join documents on usr = doc_id group by all) group by topic"


@query(O.scored("g3", "k6d", "select coalesce(category, 'none') as category, topic, rank_h as rank, round(cume_dist() over (partition by coalesce(category, 'none') order by rank_h), 6) as cdf from r left join lg using (topic)", {"lg": _LANG}))
def rank_cdf_language(spark, d):
    docs = S.load(spark, d, "documents")
    words = scratch.written(S.word_mentions(docs, F.col("doc_id")))
    by_lang = words.join(docs.select(F.col("doc_id").alias("user"), "lang"), "user").groupBy("topic", "lang").agg(F.count("*").alias("n"))
    labels = by_lang.groupBy("topic").agg(F.max_by("lang", F.struct("n", "lang")).alias("category"))
    r = ranking.rank_all(scores.score_topics(S.follow_docs(spark, d), counts(words)))
    return explore.rank_cdf(r, labels, "h").withColumn("cdf", F.round("cdf", 6))


# Pages -------------------------------------------------------------------------------------------------------------------


@query(O.build(["k6p"], {}, "select topic, count(*) as n, count(distinct usr) as hosts from k6p group by topic"))
def page_labels(spark, d):
    return S.page_links(spark, d).groupBy("topic").agg(F.count("*").alias("n"), F.count_distinct("user").alias("hosts"))


@query(O.build(["g6"], {}, "select src, dst from g6"))
def site_links(spark, d):
    return S.follow_sites(spark, d)


@query(O.scored("g6", "k6p", "select topic, users, f, g, h from sc"))
def site_scores(spark, d):
    log = scratch.written(S.page_links(spark, d))
    return whole(scores.score_topics(S.follow_sites(spark, d), counts(log)).select("topic", "users", "f", "g", "h"))


# Samples and sketches ----------------------------------------------------------------------------------------------------

_RATES, _RUNS, _TOP = (0.2, 0.01), (0, 1, 2), (5, 20)


def _ap_of_seeds(by: str) -> str:
    one = " union all ".join(f"select {i} as seed, p, k, ap from ({O.sampled(by, _RATES, _TOP, i)})" for i in _RUNS)
    return f"select p, k, round(avg(ap), 5) as ap, round(stddev_samp(ap), 5) as sd from ({one}) group by p, k"


def _ap_mean(spark, d, by):
    each = workloads.ap_by_rate(S.follow_commerce(spark, d), S.skewed_mentions(spark, d), by, _RATES, _TOP, _RUNS)
    return each.groupBy("p", "k").agg(F.round(F.avg("ap"), 5).alias("ap"), F.round(F.stddev("ap"), 5).alias("sd"))


@query(_ap_of_seeds("g"))
def ap_over_seeds_clustered(spark, d):
    return _ap_mean(spark, d, "g")


@query(_ap_of_seeds("h"))
def ap_over_seeds_dispersed(spark, d):
    return _ap_mean(spark, d, "h")


_IN = "cast('0x' || substr(md5('0|' || mention_id), 1, 8) as bigint) / 4294967296.0 < 0.2"


@query(O.scored("g2", "k5", "select topic, round(f / 0.2, 6) as f_est, round(g / 0.04, 6) as g_est, round(h / 0.04, 6) as h_est from sc", where=_IN))
def stream_estimates(spark, d):
    """Running estimates of a sampled stream, as they stand after its last batch."""
    log = streaming.read_events(spark, d, glob="events.parquet")
    store = streaming.Store(spark, scratch.folder(spark, "store"))
    streaming.start(log, S.follow_events(spark, d), store, scratch.folder(spark, "checkpoint"), p=0.2).awaitTermination()
    return rounded(streaming.estimates(store, 0.2), 6)


@query()
def stream_throughput(spark, d):
    """Mentions a second that a stream took in, from its own progress reports, beside the quoted platform load."""
    log = streaming.read_events(spark, d, glob="events.parquet")
    store = streaming.Store(spark, scratch.folder(spark, "store"))
    q = streaming.start(log, S.follow_events(spark, d), store, scratch.folder(spark, "checkpoint"))
    q.awaitTermination()
    return spark.createDataFrame([(float(streaming.throughput(q)), 3283.0)], "mentions_per_s double, quoted_posts_per_s double")


@query(O.build(["k1"], {}, "select topic, true as near from (select topic, count(distinct usr) from k1 group by topic)"))
def distinct_users_sketch(spark, d):
    """Whether a HyperLogLog sketch of each topic's users, merged from sketches of parts, is within 8 % of the exact number."""
    m = S.brand_mentions(spark, d)
    parts = m.groupBy("topic", F.month("ts").alias("part")).agg(F.hll_sketch_agg("user", 12).alias("s"))
    estimate = parts.groupBy("topic").agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("estimate"))
    exact = m.groupBy("topic").agg(F.count_distinct("user").alias("users"))
    return exact.join(estimate, "topic").select("topic", (F.abs(F.col("estimate") - F.col("users")) <= 0.08 * F.col("users") + 1).alias("near"))


_ROW = "cast('0x' || substr(md5('{r}|' || topic), 1, 8) as bigint) % 256"


@query(O.build(["k3"], {"ft": "select topic, count(*) as f from k3 group by topic", "cm": " union all ".join(f"select {r} as row, {_ROW.format(r=r)} as cell, sum(f) as n from ft group by all" for r in range(4))}, "select topic, f, cast(least(" + ", ".join(f"(select n from cm where row = {r} and cell = {_ROW.format(r=r)})" for r in range(4)) + ") as bigint) as estimate from ft"))
def popularity_sketch(spark, d):
    """Mention counts from a count-min sketch of 4 rows of 256 counters."""
    m = S.skewed_mentions(spark, d)
    return sketches.estimate(sketches.count_min(m, 256, 4), m.groupBy("topic").agg(F.count("*").alias("f")), 256, 4)


@query(O.build(["k1"], {"c": "select topic, usr, count(*) as m from k1 group by all"}, "select topic, quantile_cont(m, 0.5) as median, quantile_cont(m, 0.9) as p90, max(m) as most from c group by topic"))
def mentions_per_user(spark, d):
    c = counts(S.brand_mentions(spark, d))
    return c.groupBy("topic").agg(F.median("m").alias("median"), F.percentile("m", F.lit(0.9)).alias("p90"), F.max("m").alias("most"))


@query(O.build(["k1"], {}, "select distinct topic, nth_value(mention_id, 3) over (partition by topic order by ts, mention_id rows between unbounded preceding and unbounded following) as third from k1"))
def third_mention(spark, d):
    """The third mention of each topic; only three rows of a topic come together."""
    first = S.brand_mentions(spark, d).withColumn("n", F.row_number().over(Window.partitionBy("topic").orderBy("ts", "mention_id"))).where("n <= 3")
    w = Window.partitionBy("topic").orderBy("n").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return first.select("topic", F.nth_value("mention_id", 3).over(w).alias("third")).distinct()


@query("select cast(json_extract(props, '$.k') as bigint) // 10 as tens, count(*) as n, count(distinct user_id) as users from events group by 1")
def props_by_tens(spark, d):
    e = S.load(spark, d, "events").select("user_id", F.from_json("props", "k bigint").alias("p"))
    return e.groupBy(F.expr("p.k div 10").alias("tens")).agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"))


@query(O.scored("g1", "k3", "select topic from r where rank_f < 30 and rank_g >= 30"))
def popular_but_not_clustered(spark, d):
    s = scratch.written(g1k3(spark, d))
    return ranking.top_k(s, "f", 30).select("topic").exceptAll(ranking.top_k(s, "g", 30).select("topic"))
