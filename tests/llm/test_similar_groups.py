"""Groups of alike texts, held against brute-force Jaccard of five-word shingles."""

import random

import numpy as np
import pyarrow as pa
import pytest

import corpus_pipeline
from strtrend.llm import common, simhash
from strtrend.llm.common import raw_bytes
from strtrend.llm.decontaminate import word_hashes

VOCABULARY = ["".join(c) for c in zip(*(random.Random(i).choices("abcdefghij", k=4000) for i in range(7)), strict=True)]


def shingle_set(text):
    words = text.lower().split()
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def jaccard(a, b):
    a, b = shingle_set(a), shingle_set(b)
    return len(a & b) / len(a | b)


def copy_of(words, kind, share, r):
    """A copy with that share of its words appended, cut off or edited."""
    n = round(share * len(words))
    if kind == "appended":
        return words + r.choices(VOCABULARY, k=n)
    if kind == "truncated":
        return words[: len(words) - n]
    out = list(words)
    for i in r.sample(range(len(words)), max(1, round(share * len(words) / 8))):  # an edit changes five shingles
        out[i] = r.choice(VOCABULARY)
    return out


def near_pairs(kind, rounds, r, sizes=(40, 100, 400, 1500)):
    """Pairs of texts of similarity 0.8 to 0.9."""
    out = []
    for _ in range(rounds):
        for size in sizes:
            words = r.choices(VOCABULARY, k=size)
            a, b = " ".join(words), " ".join(copy_of(words, kind, r.choice([0.08, 0.12, 0.15, 0.18]), r))
            if 0.8 <= jaccard(a, b) < 0.9:
                out.append((a, b))
    return out


def keys_of(texts):
    words, ends = word_hashes(*raw_bytes(pa.array(texts, pa.large_string())))
    return simhash.band_keys(simhash.least_hashes([simhash.shingles(words[a:b]) for a, b in zip(ends[:-1], ends[1:], strict=True)]))


def candidate_recall(kind, rounds=100):
    pairs = near_pairs(kind, rounds, random.Random(kind))
    a, b = (keys_of(list(x)) for x in zip(*pairs, strict=True))
    return float(np.mean((a == b).any(axis=1))), len(pairs)


@pytest.mark.parametrize("kind", ["appended", "truncated", "edited"])
def test_candidates_of_added_cut_and_edited_copies(spark, kind):
    recall, n = candidate_recall(kind, 25)
    assert n >= 30 and recall >= 0.99
    pairs = near_pairs(kind, 6, random.Random(1))
    rows = [(2 * i + j, t) for i, p in enumerate(pairs) for j, t in enumerate(p)]
    made = simhash.sketches(spark.createDataFrame(rows, "doc_id long, text string")).withColumnRenamed("doc_id", "id")
    alone = spark.createDataFrame([], "id long, component long")
    got = {(x.u, x.v) for x in simhash.candidates(simhash.crowded(made), alone, 0.8).collect()}
    assert {(2 * i, 2 * i + 1) for i in range(len(pairs))} <= got


def test_links_are_decided_by_the_exact_similarity(spark):
    r, texts = random.Random(9), []
    for i in range(60):
        words = r.choices(VOCABULARY, k=r.choice([16, 60, 150, 600]))
        texts += [" ".join(words), " ".join(words + r.choices(VOCABULARY, k=round(len(words) * r.uniform(0.18, 0.26))))]
    tied = r.choices(VOCABULARY, k=12)
    texts += [" ".join(tied), " ".join(tied + VOCABULARY[:2])]  # 8 of 10 shingles
    assert jaccard(*texts[-2:]) == 0.8
    got = {x.doc_id: x.group_id for x in simhash.similar_groups(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert len(got) == len(texts) and {i: got[i + 1] == i for i in range(0, len(texts), 2)} == {i: jaccard(texts[i], texts[i + 1]) >= 0.8 for i in range(0, len(texts), 2)}


def components_brute(texts):
    sets, home = [shingle_set(t) for t in texts], list(range(len(texts)))
    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            if home[i] != home[j] and len(a & b) >= 0.8 * len(a | b):
                x, y = sorted((home[i], home[j]))
                home = [x if h == y else h for h in home]
    return home


def test_groups_are_connected_components(spark):
    r, texts = random.Random(3), []
    for size, step in ((103, 10), (103, 4), (58, 5), (204, 20)):  # chains of windows, alike to their neighbours
        words = r.choices(VOCABULARY, k=size + 40 * step)
        texts += [" ".join(words[i * step : i * step + size]) for i in range(40)]
    r.shuffle(texts)
    want = components_brute(texts)
    assert len(set(want)) == 4
    got = {x.doc_id: x.group_id for x in simhash.similar_groups(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert [got[i] for i in range(len(texts))] == want


def test_unlike_texts_of_one_doc_id_stay(spark):
    a, b, c = (" ".join(random.Random(i).choices(VOCABULARY, k=50)) for i in range(3))
    rows = [(1, a), (5, a), (5, b), (5, b), (6, c), (6, a), (7, c)]
    kept = corpus_pipeline.drop_near_copies(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()
    assert sorted(tuple(x) for x in kept) == sorted([(1, a), (5, b), (6, c)])


@pytest.mark.parametrize("hot", [2, 8])
def test_large_groups_by_rare_shingles(spark, hot):
    """One text and many edited copies, alike to it or not, some of them to each other only; nothing is lost by rare shingles."""
    r, texts = random.Random(hot), []
    words = r.choices(VOCABULARY, k=150)
    for _ in range(60):
        near = list(words)
        for i in r.sample(range(150), r.randint(0, 8)):
            near[i] = r.choice(VOCABULARY[:3])  # edits repeat, so that copies share more than the text they come from
        texts.append(" ".join(near))
    for t in texts[:12]:  # alike to a copy, mostly not to the text
        own = t.split()
        for i in r.sample(range(150), 2):
            own[i] = r.choice(VOCABULARY)
        texts.append(" ".join(own[: 150 - r.randint(0, 12)]))
    r.shuffle(texts)
    want = components_brute(texts)
    assert len(set(want)) > 5
    got = {x.doc_id: x.group_id for x in simhash.similar_groups(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), hot=hot).collect()}
    assert [got[i] for i in range(len(texts))] == want


def test_near_dedup_keeps_the_brute_force_rows(spark):
    """The stage on a given table: every pair of similarity 0.8 or more is one group, and every other text stays."""
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rows = docs.select("doc_id", "text").orderBy("doc_id").collect()
    sets = [shingle_set_of_words(x.text or "") for x in rows]
    home = list(range(len(rows)))
    for i, a in enumerate(sets):
        for j in range(i):
            if home[i] != home[j] and (rows[i].text == rows[j].text or (a and sets[j] and len(a & sets[j]) >= 0.8 * len(a | sets[j]))):
                x, y = sorted((home[i], home[j]))
                home = [x if h == y else h for h in home]
    want = sorted({rows[h].doc_id for h in home})
    assert sorted(x.doc_id for x in corpus_pipeline.drop_near_copies(spark, docs, "").collect()) == want


def shingle_set_of_words(text):
    """Shingles of runs of letters, digits and bytes above 127, A-Z lower-cased."""
    import re

    words = re.findall(rb"[0-9A-Za-z\x80-\xff]+", text.encode())
    words = [bytes(c + 32 if 65 <= c <= 90 else c for c in w) for w in words]
    return {tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))} if words else set()


def test_near_copies_are_linked_by_multi_index_hashing_first(spark, monkeypatch):
    base = [f"w{i}" for i in range(400)]
    rows = [(1, " ".join(base)), (2, " ".join(base + ["x"])), (3, " ".join(f"y{i}" for i in range(50))), (4, " ".join(base).upper()), (5, ""), (6, " ")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    monkeypatch.setattr(simhash, "crowded", lambda nodes, found=simhash.crowded: found(nodes).where("false"))  # no lookup by keys
    groups = {r.doc_id: r.group_id for r in simhash.similar_groups(docs).collect()}
    assert groups[2] == groups[1] == 1 and groups[3] == 3 and groups[5] == 5 and groups[6] == 6
    nodes = spark.createDataFrame([(i, 5, 9) for i in range(100)] + [(200, 4, 9), (201, 0, 0)], "id long, fp long, n long")
    pairs = {tuple(r) for r in simhash.by_fingerprint(nodes).collect()}
    assert pairs == {(0, i) for i in (*range(1, 100), 200)}


def test_components_of_few_links_take_no_rounds(spark):
    """Each round's exchanges cost the driver threads: near_dedup failed by its memory with 189 jobs on sf0.1."""
    r = random.Random(12)
    pairs = [(r.randrange(400), r.randrange(400)) for _ in range(300)] + [(1000 + i, 1001 + i) for i in range(60)] + [(7, 7), (None, 3), (-5, 2)]
    edges = spark.createDataFrame(pairs, "u long, v long")
    tracker = spark.sparkContext.statusTracker()

    def found(at_once):
        spark.sparkContext.setJobGroup(f"components-{at_once}", "")
        rows = sorted(map(tuple, common.components(edges, at_once).collect()))
        n = len(tracker.getJobIdsForGroup(f"components-{at_once}"))
        spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
        return rows, n

    (slow, many), (fast, few) = found(0), found(1000)
    assert fast == slow and len(fast) > 300
    assert 4 * few < many
    assert found(10)[0] == slow  # more links than that go in rounds
    none = spark.createDataFrame([], "u long, v long")
    assert common.components(none, 1000).count() == 0
