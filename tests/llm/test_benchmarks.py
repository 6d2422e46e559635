"""Decontamination of whole tables against brute force, by broadcast and by join."""

import random
import re

import numpy as np
import pytest

from strtrend.llm import decontaminate
from tests.llm.test_texts import tiles_brute


def words_of(text):
    return [bytes(c + 32 if 65 <= c <= 90 else c for c in w) for w in re.findall(rb"[0-9A-Za-z\x80-\xff]+", (text or "").encode())]


def covered_brute(docs, items, threshold=0.5, seed=5):
    out = []
    for d, text in docs:
        doc = words_of(text)
        for i, t in items:
            item = words_of(t)
            n = min(seed, len(item))
            runs = {tuple(doc[j : j + n]) for j in range(len(doc) - n + 1)}
            if n and any(tuple(item[j : j + n]) in runs for j in range(len(item) - n + 1)):
                covered = tiles_brute(item, doc, n)
                if covered >= threshold * len(item):
                    out.append((d, i, len(item), covered))
    return sorted(out, key=str)


@pytest.fixture(scope="module")
def made():
    r = random.Random(4)
    vocabulary = [f"w{i}" for i in range(60)] + ["Straße", "naïve", "ÉTÉ"]
    items = [(i, " ".join(r.choices(vocabulary, k=r.randint(1, 30)))) for i in range(25)] + [(None, "null id item of seven words here"), (7, None), (8, ""), (9, "..."), (1, "w1 w2")]
    docs = []
    for i in range(120):
        text = r.choices(vocabulary, k=r.randint(0, 40))
        for _ in range(r.randint(0, 3)):
            t = (r.choice(items)[1] or "").split()
            a = r.randint(0, len(t))
            at = r.randint(0, len(text))
            text[at:at] = r.choice([t, t[a:] + ["gap"] + t[:a], t[:a]])
        docs.append((i, " ".join(text).upper() if i % 7 == 0 else ", ".join(text)))
    long = r.choices(vocabulary, k=30_000)
    long[15_000:15_000] = items[3][1].split()
    docs += [(None, items[0][1]), (500, None), (501, ""), (502, " ".join(long)), (3, docs[3][1]), (3, items[5][1])]
    return docs, items


@pytest.mark.parametrize("most", [decontaminate.SLICE, 100])
def test_tables_are_covered_as_brute_force_says(spark, made, most):
    docs, items = made
    want = covered_brute([d for d in docs if d[0] != 502], items)
    assert len(want) > 30
    d = spark.createDataFrame([(*x, "clash") for x in docs], "doc_id long, text string, raw string").repartition(3)
    b = spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.coverage(d, b, most=most).collect()
    assert sorted(((x.doc_id, x.item_id, x.item_words, x.covered) for x in got if x.doc_id != 502), key=str) == want
    assert any(x.doc_id == 502 and x.item_id == items[3][0] for x in got)
    bad = {x[0] for x in want}
    kept = decontaminate.without_contaminated(d, b, most=most)
    assert kept.columns == d.columns
    texts = sorted((x.doc_id, x.text or "") for x in kept.collect() if x.doc_id not in (None, 3, 502))
    assert texts == sorted((i, t or "") for i, t in docs if i not in (None, 3, 502) and i not in bad)


def test_filter_has_a_bit_for_each_seed(spark):
    h = np.random.default_rng(0).integers(-(1 << 62), 1 << 62, 5000)
    marks = decontaminate.seed_bits(spark.createDataFrame([(int(x),) for x in h], "h long"), 5000)
    b = (h.view(np.uint64) & np.uint64(8 * len(marks) - 1)).astype(np.int64)
    assert ((marks[b >> 3] >> (b & 7)) & 1).all() and np.unpackbits(marks).sum() <= 5000
