"""Mixing draws whole documents; token shards are read from any slot; operators send the package to the workers themselves."""

import os
import subprocess
import sys

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from strtrend.llm import mixing, tokenids

ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
D = "/root/testdata/sf0.001"


@pytest.mark.parametrize("bits", [0, 3, 12])
def test_one_document_of_a_source_is_cut(spark, monkeypatch, bits):
    monkeypatch.setattr(mixing, "BUCKET_BITS", bits)
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = mixing.mix(docs).collect()
    for s in {x.source for x in rows}:
        own = [x for x in rows if x.source == s]
        assert abs(sum(x.taken for x in own) - own[0].target) < 1.001
        assert sum(0 < x.part < x.size for x in own) <= 1 and all(x.taken <= 3 * x.size for x in own)
    assert sorted((x.doc_id, x.taken) for x in mixing.mix(docs.repartition(5)).collect()) == sorted((x.doc_id, x.taken) for x in rows)


def test_ties_of_a_mix_take_alike(spark):
    rows = [(1, "a", "w " * 9)] * 5 + [(None, "a", "v " * 9)] * 4 + [(None, "a", "u " * 9), (2, "b", "t " * 30), (3, None, None), (4, None, "")]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, source string, text string")).collect()
    by = {}
    for x in got:
        by.setdefault((x.doc_id, x.source, x.text), set()).add(x.taken)
    assert all(len(v) == 1 for v in by.values()) and len(got) == len(rows)
    assert all(x.taken == 0 for x in got if x.source is None)


def test_mixing_stage_keeps_texts_whole(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    whole = {x.doc_id: (x.text, x.n_chars) for x in docs.collect()}
    cut = [x for x in corpus_pipeline.mix_sources(spark, docs, D).collect() if (x.text, x.n_chars) != whole[x.doc_id]]
    assert len(cut) <= docs.select("source").distinct().count()
    assert all(x.text in whole[x.doc_id][0] and x.n_chars == len(x.text) for x in cut)


@pytest.mark.parametrize("domain", [(1 << 70) + 12345, (1 << 95) - 3, (1 << 64) + 1])
def test_wide_permutations_are_one_to_one(domain):
    half = tokenids.half_bits(domain)
    numbers = [*range(2000), *range(domain - 2000, domain)]
    left, right = tokenids.permute_halves(np.array([x >> half for x in numbers], np.uint64), np.array([x & ((1 << half) - 1) for x in numbers], np.uint64), domain, 3)
    out = [(int(a) << half) + int(b) for a, b in zip(left, right, strict=True)]
    assert len(set(out)) == len(numbers) and max(out) < domain and max(out) > domain // 2


def test_shards_are_read_from_any_slot(spark, tmp_path):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    meta = tokenids.write_shards(docs, str(tmp_path / "s"), seq_len=32, shard_bytes=60_000)
    every = sorted(map(tuple, tokenids.read_shards(spark, meta).collect()))
    n, shards = len(every), len({x[1] for x in every})
    assert shards > 5 and [x[0] for x in every] == list(range(n))
    for a, b in ((1, None), (n // 3, None), (n - 1, None), (n, None), (0, 7), (n // 2, n // 2 + 1), (n // 4, 3 * n // 4)):
        assert sorted(map(tuple, tokenids.read_shards(spark, meta, a, b).collect())) == every[a:b]
    some = tokenids.read_shards(spark, meta, n // 2, n // 2 + 1)
    files = {r[0] for r in some.select(F.col("shard")).distinct().collect()}
    assert len(files) == 1


def test_ids_far_apart_keep_their_places(spark, tmp_path):
    rows = [(-(1 << 63), "a b"), ((1 << 63) - 1, "c"), (0, "d e f"), (None, "g")]
    meta = tokenids.write_shards(spark.createDataFrame(rows, "doc_id long, text string"), str(tmp_path / "f"))
    assert meta["domain"] > 1 << 64
    assert sorted(x.doc_id for x in tokenids.read_shards(spark, meta).collect()) == sorted([-(1 << 63), (1 << 63) - 1, 0, -1])


def test_operators_run_from_another_folder(tmp_path):
    """On a user's own frames, with no copy of the package where the workers look."""
    code = f"""
import sys; sys.path.insert(0, {ROOT!r})
from pyspark.sql import SparkSession
s = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").getOrCreate()
d = s.createDataFrame([(i, "some words of text number %d and more of them" % (i // 2)) for i in range(8)], "doc_id long, text string")
y = s.createDataFrame([(i, i % 2, i % 2) for i in range(8)], "doc_id long, quality int, toxic int")
b = s.createDataFrame([(1, "some words of text number 1")], "item_id long, text string")
v = s.createDataFrame([(i, [float(i), 1.0]) for i in range(8)], "vec_id long, embedding array<float>")
c = s.createDataFrame([(1, 0, "user", "hi"), (1, 1, "assistant", "ho")], "conv_id long, turn long, role string, text string")
from strtrend.llm import {{}}
assert {{}}.count() > 0
"""
    calls = [
        ("simhash", "simhash.similar_groups(d)"), ("simhash", "simhash.near_duplicates(d)"), ("quality", "quality.score_quality(d, y)"), ("toxicity", "toxicity.score_toxicity(d, y)"), ("chat", "chat.format_chats(c)"),
        ("repeats", "repeats.remove_repeats(d, length=20, segment=4)"), ("tokencount", "tokencount.token_counts(d)"), ("topk", "topk.top_k(v, 'vec_id = 0')"), ("decontaminate", "decontaminate.coverage(d, b)"),
        ("tokenids", f"tokenids.read_shards(s, tokenids.write_shards(d, {str(tmp_path / 'x')!r}))"),
    ]
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"} | ({"PYTHONPATH": p} if (p := os.pathsep.join(x for x in os.environ.get("PYTHONPATH", "").split(os.pathsep) if x and os.path.abspath(x) != ROOT)) else {})
    ran = subprocess.run([sys.executable, "-c", "\n".join(code.format(m, call) if i == 0 else f"from strtrend.llm import {m}\nassert {call}.count() > 0" for i, (m, call) in enumerate(calls))], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=600)
    assert ran.returncode == 0, ran.stderr[-3000:]
