"""Quadratic baselines in dense blocks: against the definitions, over several blocks, without a list of pairs."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from strtrend.operators import blocks, incremental, scores, triangles

from .test_scores import counts_of, edges_of, log_of, random_case, rows_of


@pytest.fixture(params=[5, 4096])
def small(request, monkeypatch):
    monkeypatch.setattr(blocks, "BLOCK_USERS", request.param)


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def defined(pairs, rows):
    """(topic, f, g, h) by looping over all pairs."""
    out = []
    for t in sorted({t for t, _, _ in rows}):
        own = [(u, m) for x, u, m in rows if x == t]
        g = sum(m * n for u, m in own for v, n in own if u != v and (u, v) in pairs)
        h = sum(m * n for u, m in own for v, n in own if u != v and (u, v) not in pairs)
        out.append((t, sum(m for _, m in own), g, h))
    return out


def test_brute_force_lists_no_pairs(spark, small):
    pairs, rows = random_case(spark, 4)
    got = scores.brute_force(edges_of(spark, pairs), counts_of(spark, rows))
    assert rows_of(got) == defined(pairs, rows)
    assert "LeftAnti" not in plan(got) and "LeftSemi" not in plan(got)


def test_antijoin_lists_no_pairs(spark, small):
    pairs, rows = random_case(spark, 5)
    rows += [("one", 3, 2), ("big", 1, 2**40), ("big", 2, 2**40)]
    got = scores.dispersed_by_antijoin(edges_of(spark, [p for p in pairs if p != (1, 2)]), counts_of(spark, rows))
    assert rows_of(got) == [(t, h) for t, _, _, h in defined({p for p in pairs if p != (1, 2)}, rows) if h]
    assert "LeftAnti" not in plan(got)


def test_direct_replay_lists_no_pairs(spark, small):
    r = random.Random(6)
    pairs, _ = random_case(spark, 6)
    # several mentions at one time: the id decides
    log = log_of(spark, [(r.choice("ab"), r.randrange(9), i) for i in range(40)]).withColumn("ts", F.date_trunc("minute", "ts")).cache()
    got = incremental.replay(log, edges_of(spark, pairs), "direct")
    assert "LeftAnti" not in plan(got)
    made = log.collect()
    want = []
    for x in made:
        upto = [y for y in made if y.topic == x.topic and (y.ts, y.mention_id) <= (x.ts, x.mention_id)]
        want.append((x.mention_id, sum(1 for a in upto for b in upto if a.user != b.user and (a.user, b.user) not in pairs)))
    assert rows_of(got.select("mention_id", "h")) == sorted(want)


def test_missing_links_are_no_rows(spark, small):
    pairs, rows = random_case(spark, 7)
    e, c = edges_of(spark, pairs), counts_of(spark, rows)
    got = triangles.count_missing_at_topics(e, c)
    assert rows_of(got) == rows_of(triangles.count_at_topics(triangles.augment(e, c, complement_links=True)))
    assert "Cartesian" not in plan(got) and "LeftAnti" not in plan(got)


def test_nothing_meets_nothing(spark):
    assert rows_of(scores.dispersed_by_antijoin(edges_of(spark, []), counts_of(spark, []))) == []
    assert incremental.replay(log_of(spark, []), edges_of(spark, []), "direct").count() == 0


def test_a_mark_serves_both_orders(spark):
    """Two blocks meet in one matrix of 0, 1 and 2; before, each order had its own two products."""
    pairs, rows = random_case(spark, 8)
    e, c = edges_of(spark, pairs), counts_of(spark, rows)
    one = blocks.pair_sums(e, c, ("unlinked",))
    assert one.columns == ["topic", "unlinked"]
    assert rows_of(one.where("unlinked <> 0")) == [(t, h) for t, _, _, h in defined(pairs, rows) if h]


@pytest.mark.parametrize("run", [1, 3, 256])
def test_sums_before_in_runs_and_one_by_one(monkeypatch, run):
    monkeypatch.setattr(blocks, "RUN", run)
    r = np.random.default_rng(9)
    marks = r.integers(0, 3, (40, 30)).astype(np.int8)
    for most in (3, 2**30):
        row, col, m = r.integers(0, 40, 50), r.integers(0, 30, 70), r.integers(1, most, 70)
        before = r.integers(0, 71, 50)
        want = [sum(int(marks[u, v]) * int(x) for v, x in zip(col[:b], m[:b], strict=True)) for u, b in zip(row, before, strict=True)]
        assert blocks.sums_before(marks, marks.astype(np.float32), row, before, col, m).tolist() == want


def test_blocks_travel_thin():
    for v in ([], [0, 255], [0, 65535], [-1, 5], [2**40]):
        x = np.array(v, np.int64)
        assert blocks.thick(blocks.thin(x)).tolist() == v
    assert len(blocks.thin(np.zeros(100, np.int64))) == 103


def test_direct_replay_of_h_sends_nothing_along_links(spark):
    r = random.Random(10)
    pairs, _ = random_case(spark, 10)
    log, e = log_of(spark, [(r.choice("ab"), r.randrange(9), i) for i in range(40)]).cache(), edges_of(spark, pairs)
    got = incremental.replay(log, e, "direct", with_g=False)
    assert "g" not in got.columns and plan(got).count("Window") < plan(incremental.replay(log, e, "direct")).count("Window")
    assert rows_of(got.select("mention_id", "h")) == rows_of(incremental.replay(log, e, "complement").select("mention_id", "h"))
