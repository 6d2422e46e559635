"""Cascade simulator of many independent topics, and growth of synthetic follow graphs.

Topics don't interact, so each is simulated whole in one task over the graph's arrays, which every worker gets once; the graph
must fit a worker. Larger graphs go through cascade_by_steps, one join per step."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache, partial

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from strtrend import ship

from .sampling import unit

MODES = ("once_per_step", "per_trigger", "first_only")
#: Edges of a graph and rows of parameters that go to every worker.
MOST_EDGES, MOST_RULES = 20_000_000, 100_000
PARAMS = "user bigint, nbr bigint, topic string, p double, q double"


def uniform(spark: SparkSession, p: float, q: float) -> DataFrame:
    """Parameters that hold for all users, neighbours and topics."""
    return spark.createDataFrame([(None, None, None, p, q)], PARAMS)


def two_groups(spark: SparkSession, topics: int, first: tuple[float, float], second: tuple[float, float]) -> DataFrame:
    """The first half of the topics at one (p, q), the others at another."""
    return spark.createDataFrame([(None, None, str(t), *(first if t < topics // 2 else second)) for t in range(topics)], PARAMS)


def grown_links(n: int = 500, u: float = 0.8, k: int = 1, seed: int = 0, both_ways: bool = True) -> list[tuple[int, int]]:
    """Links of a graph grown up to n nodes by nearest neighbours: with chance u a step links two nodes at distance two, else it adds a
    node that links to a random one and k random pairs besides. Sequential by nature and small."""
    rng = np.random.default_rng(seed)
    near: list[set[int]] = [{1}, {0}]
    waiting: list[tuple[int, int]] = []

    def link(a: int, b: int) -> None:
        if a != b and b not in near[a]:
            waiting.extend((b, c) for c in near[a] if c != b)
            waiting.extend((a, c) for c in near[b] if c != a)
            near[a].add(b)
            near[b].add(a)

    while len(near) < n:
        if waiting and rng.random() < u:
            i = int(rng.integers(len(waiting)))
            waiting[i], waiting[-1] = waiting[-1], waiting[i]
            link(*waiting.pop())
        else:
            near.append(set())
            link(len(near) - 1, int(rng.integers(len(near) - 1)))
            for _ in range(k):
                link(*(int(x) for x in rng.integers(len(near), size=2)))
    return [(a, b) for a, s in enumerate(near) for b in sorted(s) if both_ways or (a + b) % 2 == (a < b)]


def grow_graph(spark: SparkSession, n: int = 500, u: float = 0.8, k: int = 1, seed: int = 0, both_ways: bool = True) -> DataFrame:
    """grown_links as edges; the driver makes them."""
    return spark.createDataFrame(grown_links(n, u, k, seed, both_ways), "src bigint, dst bigint")


def _one_topic(out: np.ndarray, start: np.ndarray, n: int, p: np.ndarray, q: np.ndarray, steps: int, mode: str, rng: np.random.Generator, external_steps: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(step, users, mentions of each). out, start: who sees a user's mentions; q: the chance for each of those."""
    ever = np.zeros(n, bool)
    before = np.zeros(n, bool)
    for step in range(steps):
        count = np.zeros(n, np.int64)
        if step < external_steps:
            count += rng.random(n) < p
        active = np.flatnonzero(before)
        if len(active):
            sizes = start[active + 1] - start[active]
            at = np.repeat(start[active], sizes) + np.arange(sizes.sum()) - np.repeat(np.cumsum(sizes) - sizes, sizes)
            caught = out[at][rng.random(len(at)) < q[at]]
            count += np.bincount(caught, minlength=n)
        if mode != "per_trigger":
            count = np.minimum(count, 1)
        if mode == "first_only":
            count[ever] = 0
        ever |= count > 0
        before = count > 0
        users = np.flatnonzero(count)
        yield step, users, count[users]


def cascade(edges: DataFrame, params: DataFrame, n_topics: int, steps: int = 10, seed: int = 0, repeat: str = "once_per_step", external_steps: int | None = None) -> DataFrame:
    """(step, user, topic): mentions. In each step a user mentions a topic by its external rate p, or by peer rate q for each
    neighbour (dst of its edges) that mentioned it in the step before. params (user, nbr, topic, p, q): null keys mean all;
    the most specific row wins. repeat: at most one mention a step, one for each trigger, or one ever. external_steps: the
    steps in which p works (1: a classic cascade)."""
    spark = edges.sparkSession
    ship(spark)
    if edges.limit(MOST_EDGES + 1).count() > MOST_EDGES:
        raise ValueError("use cascade_by_steps for graphs that don't fit a worker")
    if params.limit(MOST_RULES + 1).count() > MOST_RULES:
        raise ValueError(f"more than {MOST_RULES} rules")
    e = edges.select("src", "dst").orderBy("dst", "src").toPandas()
    users = np.unique(np.concatenate([e.src.to_numpy(np.int64), e.dst.to_numpy(np.int64)])) if len(e) else np.zeros(0, np.int64)
    viewer, seen = np.searchsorted(users, e.src.to_numpy(np.int64)), np.searchsorted(users, e.dst.to_numpy(np.int64))
    start = np.concatenate([[0], np.cumsum(np.bincount(seen, minlength=len(users)))]).astype(np.int64)
    rules = params.toPandas()
    shared = spark.sparkContext.broadcast((users, viewer, seen, start, rules))

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        users, viewer, seen, start, rules = shared.value
        rows = []
        for t in frame.topic:
            p, q = np.zeros(len(users)), np.zeros(len(viewer))
            own = rules[rules.topic.isna() | (rules.topic == t)]
            specific = own.topic.notna().astype(int) + own.user.notna() * 2 + own.nbr.notna() * 4
            for r in own.iloc[np.argsort(specific.to_numpy(), kind="stable")].itertuples():
                who = np.ones(len(users), bool) if pd.isna(r.user) else users == r.user
                if pd.isna(r.nbr):
                    p[who] = r.p
                pair = who[viewer] & (np.ones(len(viewer), bool) if pd.isna(r.nbr) else users[seen] == r.nbr)
                q[pair] = r.q
            rng = np.random.default_rng([seed, int.from_bytes(t.encode()[:7], "little")])
            for step, u, m in _one_topic(viewer, start, len(users), p, q, steps, repeat, rng, steps if external_steps is None else external_steps):
                who = np.repeat(users[u], m)
                rows.append(pd.DataFrame({"step": np.full(len(who), step, np.int32), "user": who, "topic": t}))
        return pd.concat(rows) if rows else pd.DataFrame({"step": pd.Series([], dtype="int32"), "user": pd.Series([], dtype="int64"), "topic": pd.Series([], dtype="str")})

    topics = spark.range(n_topics).select(F.col("id").cast("string").alias("topic"))
    return topics.groupBy("topic").applyInPandas(run, "step int, user bigint, topic string")


def cascade_by_steps(edges: DataFrame, p: float, q: float, n_topics: int, steps: int, seed: int = 0, external_steps: int | None = None) -> DataFrame:
    """The same with uniform rates for graphs of any size: a join per step, lineage cut after each. once_per_step only. Chances come
    from md5 of who mentions what when and after whom, so any engine and any retry draws the same."""
    spark = edges.sparkSession
    users = edges.select(F.explode(F.array("src", "dst")).alias("user")).distinct()
    topics = spark.range(n_topics).select(F.col("id").cast("string").alias("topic"))

    def coin(*key: Column) -> Column:
        return unit(F.concat_ws("|", *(k.cast("string") for k in key)), seed)

    out = before = None
    for step in range(steps):
        now = None
        if step < (steps if external_steps is None else external_steps):
            now = users.join(F.broadcast(topics)).where(coin(F.lit(step), F.col("user"), F.col("topic")) < p)
        if before is not None:
            caught = before.join(edges, before.user == edges.dst).where(coin(F.lit(step), F.col("src"), F.col("dst"), F.col("topic")) < q).select(F.col("src").alias("user"), "topic")
            now = caught.distinct() if now is None else now.unionByName(caught).distinct()
        before = now.checkpoint()
        this = before.select(F.lit(step).alias("step"), "user", "topic")
        out = this if out is None else out.unionByName(this)
    return out


#: Ids of the users of run r lie from r * RUN_SPAN on.
RUN_SPAN = 1 << 32
RUNS = "run bigint, seed bigint, topic string, p double, q double, n_fake int, p_fake double, q_fake double"


@lru_cache(4)
def _grown(n: int, u: float, k: int, seed: int) -> np.ndarray:
    return np.array(grown_links(n, u, k, seed) if n > 1 else [], np.int64).reshape(-1, 2)


@lru_cache(64)
def _run_graph(seed: int, n: int, u: float, k: int, n_fake: int, density: float, attack: int) -> tuple[np.ndarray, np.ndarray]:
    """(src, dst) in order of dst: a grown graph, and fakes numbered from n, linked to each other at density and each to attack real ones."""
    links = _grown(n, u, k, seed)
    if n_fake:
        rng = np.random.default_rng([seed, n_fake])
        inner = np.argwhere((rng.random((n_fake, n_fake)) < density) & ~np.eye(n_fake, dtype=bool)) + n
        out = np.stack([np.repeat(np.arange(n_fake) + n, attack), rng.integers(n, size=n_fake * attack)], axis=1)
        links = np.unique(np.concatenate([links, inner, out]), axis=0)
    links = links[np.lexsort((links[:, 0], links[:, 1]))]
    return links[:, 0], links[:, 1]


def many_runs(settings: DataFrame, nodes: int = 500, u: float = 0.8, k: int = 1, steps: int = 10, repeat: str = "once_per_step", external_steps: int | None = None, density: float = 0.5, attack: int = 2) -> tuple[DataFrame, DataFrame]:
    """(edges, counts) of many independent runs at once; settings (RUNS): a row for each topic of each run, its rates for real users and,
    where a run has fakes, for those. The graph depends on seed and number of fakes only; topics are named run|topic and users of
    different runs are different, so that one plan scores them all."""
    ship(settings.sparkSession)
    parts = max(1, settings.sparkSession.sparkContext.defaultParallelism * 2)
    graph_of = partial(_run_graph, n=nodes, u=u, k=k, density=density, attack=attack)

    def links(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for r in f.itertuples():
                src, dst = graph_of(r.seed, n_fake=r.n_fake)
                yield pd.DataFrame({"src": src + r.run * RUN_SPAN, "dst": dst + r.run * RUN_SPAN})

    def mentions(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for r in f.itertuples():
                viewer, seen = graph_of(r.seed, n_fake=r.n_fake)
                n = nodes + r.n_fake
                start = np.concatenate([[0], np.cumsum(np.bincount(seen, minlength=n))]).astype(np.int64)
                p = np.where(np.arange(n) < nodes, r.p, r.p_fake)
                q = np.where(viewer < nodes, r.q, r.q_fake)
                rng = np.random.default_rng([r.seed, int.from_bytes(r.topic.encode()[:7], "little")])
                total = np.zeros(n, np.int64)
                for _, who, m in _one_topic(viewer, start, n, p, q, steps, repeat, rng, steps if external_steps is None else external_steps):
                    total[who] += m
                own = np.flatnonzero(total)
                yield pd.DataFrame({"topic": f"{r.run}|{r.topic}", "user": own + r.run * RUN_SPAN, "m": total[own]})

    graphs = settings.select("run", "seed", "n_fake").distinct()
    edges = graphs.repartition(parts, "run").mapInPandas(links, "src bigint, dst bigint")
    return edges, settings.repartition(parts, "run").mapInPandas(mentions, "topic string, user bigint, m bigint")


#: Users of a table that one graph is grown among, about.
GRAPH_USERS = 500
#: Tasks that graphs are dealt over.
MOST_TASKS = 2048
SCORED = "graph bigint, cell int, topic string, f bigint, g bigint, h bigint"


def dealt_users(users: DataFrame, size: int = GRAPH_USERS) -> DataFrame:
    """(graph, user): all different users of a table, dealt by a hash over graphs of about size."""
    ship(users.sparkSession)
    known = users.where("user is not null").select(F.col("user").cast("bigint").alias("user")).distinct()
    graphs = max(1, round(known.count() / size))
    return known.select(F.pmod(F.xxhash64("user"), F.lit(graphs)).alias("graph"), "user").repartition(min(graphs, MOST_TASKS), "graph")


def grown_among(users: DataFrame, u: float = 0.8, k: int = 1, size: int = GRAPH_USERS) -> DataFrame:
    """(src, dst): the users of each graph of dealt_users join it in order of their numbers and are linked as in grown_links."""

    def grow(frame: pd.DataFrame) -> pd.DataFrame:
        own = np.sort(frame.user.to_numpy(np.int64))
        return pd.DataFrame(own[_grown(len(own), u, k, int(frame.graph.iloc[0]))], columns=["src", "dst"])

    return dealt_users(users, size).groupBy("graph").applyInPandas(grow, "src bigint, dst bigint")


def _together(sees: np.ndarray, p: np.ndarray, q: np.ndarray, steps: int, mode: str, rng: np.random.Generator) -> np.ndarray:
    """(topics, users): mentions in all steps of all topics at once. sees[v, u]: u sees the mentions of v. Of the k neighbours that a user has
    seen mention a topic, a binomial number makes it mention it too: what single draws for each would give."""
    total, ever, before = np.zeros(p.shape, np.int64), np.zeros(p.shape, bool), None
    miss = 1 - q
    for _ in range(steps):
        count = (rng.random(p.shape) < p).astype(np.int64)
        if before is not None:
            met = before.astype(np.float32) @ sees
            count += rng.binomial(met.astype(np.int64), q) if mode == "per_trigger" else rng.random(p.shape) < 1 - miss**met
        if mode != "per_trigger":
            count = np.minimum(count, 1)
        if mode == "first_only":
            count[ever] = 0
        before = count > 0
        ever |= before
        total += count
    return total


def scored_cells(users: DataFrame, cells: list[dict], u: float = 0.8, k: int = 1, steps: int = 10, repeat: str = "once_per_step", density: float = 0.5, attack: int = 2, size: int = GRAPH_USERS) -> DataFrame:
    """(graph, cell, topic, f, g, h): the scores of each cell's topics, simulated over a graph grown among each group of users of a table.

    Every graph runs through every cell: p and q, a rate for each topic, and, where it has n_fake, p_fake and q_fake of the fakes. A graph, its
    runs and their scores stay in one task, so links and mentions are never shuffled and work grows with the number of users."""

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        graph, n = int(frame.graph.iloc[0]), len(frame)
        out = []
        for i, c in enumerate(cells):
            fakes = c.get("n_fake", 0)
            src, dst = _run_graph(graph, n, u, k, fakes, density, attack)
            sees = np.zeros((n + fakes, n + fakes), np.float32)
            sees[dst, src] = 1
            real = np.arange(n + fakes) < n
            zero = np.zeros(len(c["p"]))
            p, q = (np.where(real, np.array(c[x])[:, None], np.array(c.get(f"{x}_fake", zero))[:, None]) for x in "pq")
            m = _together(sees, p, q, steps, repeat, np.random.default_rng([graph, i]))
            f, g = m.sum(1), (m[:, src] * m[:, dst]).sum(1)
            out.append(pd.DataFrame({"graph": graph, "cell": i, "topic": [str(t) for t in range(len(p))], "f": f, "g": g, "h": f * f - (m * m).sum(1) - g}))
        return pd.concat(out)

    return dealt_users(users, size).groupBy("graph").applyInPandas(run, SCORED)


def calibrate(mean_gap: Callable[[float], float], low: float = 0.001, high: float = 0.9, rounds: int = 9) -> float:
    """The external rate of the second group of topics at which both groups are equally popular; mean_gap(rate) is the mean
    popularity rank of the second group less that of the first, falling with the rate."""
    for _ in range(rounds):
        mid = (low * high) ** 0.5
        if mean_gap(mid) > 0:
            low = mid
        else:
            high = mid
    return (low * high) ** 0.5
