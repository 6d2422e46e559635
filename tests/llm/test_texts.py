"""Quality, chats, repeats, token counts, SimHash, token output, mixing, toxicity, decontamination: brute force and odd input."""

import hashlib
import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from strtrend.llm import chat, decontaminate, mixing, quality, repeats, simhash, tokencount, tokenids, toxicity
from strtrend.llm.suffixes import suffix_array

D = "/root/testdata/sf0.001"
ODD_ROWS = 10


def docs_of(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


def table(spark, name, d=D):
    return spark.read.parquet(f"{d}/{name}.parquet")


# Suffix arrays and repeats


@pytest.mark.parametrize("seed", range(3))
def test_suffix_array(seed):
    r = random.Random(seed)
    for _ in range(300):
        s = [r.randint(0, r.choice([1, 2, 5])) for _ in range(r.randint(0, 30))]
        assert suffix_array(s) == sorted(range(len(s)), key=lambda i: s[i:])


def repeated_brute(docs, w):
    seen = Counter(t[i : i + w] for t in docs for i in range(len(t) - w + 1))
    out = []
    for t in docs:
        m = bytearray(len(t))
        for i in range(len(t) - w + 1):
            if seen[t[i : i + w]] > 1:
                m[i : i + w] = b"\1" * w
        kept = bytes(x for x, y in zip(t, m, strict=True) if not y)
        out.append((len(t), sum(m), sum(1 for i in range(len(m)) if m[i] and (i == 0 or not m[i - 1])), hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("w, segment, most", [(30, 8, 2048), (24, 4, 2)])
def test_repeats(spark, w, segment, most):
    r = random.Random(w)
    base = ["".join(r.choice("abcdé ") for _ in range(r.randint(0, 200))) for _ in range(12)]
    texts = []
    for i in range(80):
        p, k = r.choice(base), r.random()
        cut = r.randrange(len(p) + 1)
        texts.append(p if k < 0.2 else p[:cut] + f"XY{i}" + p[cut + 2 :] if k < 0.6 else r.choice("ab") * r.randint(0, 90) if k < 0.8 else "".join(r.choice("efgh") for _ in range(60)) + p[10:60])
    got = sorted(repeats.remove_repeats(docs_of(spark, texts), w, segment, most_contexts=most).collect())
    assert [tuple(x)[1:5] for x in got] == repeated_brute([t.encode() for t in texts], w)


def test_repeats_odd(spark, odd, none):
    rows = repeats.remove_repeats(odd).collect()
    assert len(rows) == ODD_ROWS and sum(x.doc_id is None for x in rows) == 2
    long = next(x for x in rows if x.doc_id == 4)
    assert long.n_removed == long.n_bytes > 1_000_000 and repeats.remove_repeats(none).count() == 0


# Tokens


@pytest.fixture(scope="module")
def fuzz():
    r = random.Random(1)
    marks = " \n\t'strmdvle  aZ9²½.,!<|endoftext|>é中 　\x1c\x85ß日_-0"
    return ["".join(r.choice(marks) for _ in range(r.randint(0, 40))) for _ in range(1500)] + ["a<|endoftext|>b", "  <|endoftext|>  x", "", "   ", "don't we'll 've 'r 'rx x'", "a" * 5000, "😀😀 👍", "é ́ ", "x" * 200 + " \n" * 99]


def test_token_counts(spark, fuzz):
    tokenizers = pytest.importorskip("tokenizers")
    texts = fuzz + [x.text for x in table(spark, "documents").collect()]
    want = [len(e.ids) for e in tokenizers.Tokenizer.from_file(tokencount.default_path()).encode_batch(texts, add_special_tokens=False)]
    got = tokencount.token_counts(docs_of(spark, texts)).orderBy("doc_id").collect()
    assert [x.n_tokens for x in got] == want and all(x.n_bytes == len(t.encode()) and x.over_limit == (n > 1024) for x, t, n in zip(got, texts, want, strict=True))


def test_chunk_maps_compose():
    kinds = np.append(np.random.default_rng(0).integers(0, 11, 5000).astype(np.uint8), tokencount.END)
    whole = tokencount.pre_tokens(kinds)
    to, mark = tokencount.splitter()
    state, starts = tokencount.IDLE, set()
    for i, k in enumerate(kinds):
        cell = k * tokencount.WIDTH + state
        starts |= ({i} if mark[cell] & tokencount.HERE else set()) | ({i - 1} if mark[cell] & tokencount.BEFORE else set())
        state = to[cell]
    assert whole.tolist() == sorted(starts)


def test_token_counts_odd(odd, none):
    rows = tokencount.token_counts(odd).collect()
    assert len(rows) == ODD_ROWS and {(x.n_bytes, x.n_tokens) for x in rows if x.doc_id in (2, 3)} == {(0, 0)}
    assert next(x for x in rows if x.doc_id == 4).over_limit and tokencount.token_counts(none).count() == 0


@pytest.mark.parametrize("domain", [1, 2, 3, 10, 1000, 4097])
def test_permutation(domain):
    assert sorted(tokenids.permute(np.arange(domain), domain, 5).tolist()) == list(range(domain))
    if domain > 100:
        assert tokenids.permute(np.arange(domain), domain, 5).tolist() != tokenids.permute(np.arange(domain), domain, 6).tolist()


def test_token_output_round_trip(spark, fuzz, tmp_path):
    texts = fuzz + [x.text for x in table(spark, "documents").collect()]
    enc = tokenids.encoder(tokenids.default_path())
    meta = tokenids.write_shards(docs_of(spark, texts), str(tmp_path / "a"), seq_len=64, shard_bytes=100_000)
    rows = tokenids.read_shards(spark, meta).orderBy("slot").collect()
    assert [x.slot for x in rows] == list(range(len(rows))) and len({x.shard for x in rows}) > 3
    back = {}
    for x in sorted(rows, key=lambda x: (x.doc_id, x.place)):
        back[x.doc_id] = back.get(x.doc_id, b"") + x.tokens
    assert all(back[i] == enc.encode(t) for i, t in enumerate(texts))
    assert [x.doc_id for x in rows] != sorted(x.doc_id for x in rows)
    again = tokenids.read_shards(spark, tokenids.write_shards(docs_of(spark, texts).repartition(3), str(tmp_path / "b"), seq_len=64, shard_bytes=100_000)).orderBy("slot").collect()
    assert [(x.slot, x.doc_id, x.place) for x in again] == [(x.slot, x.doc_id, x.place) for x in rows]


def test_encoder_matches_library(fuzz):
    tiktoken = pytest.importorskip("tiktoken")
    import base64

    from strtrend import _tokenizer_assets as P

    with open(tokenids.default_path(), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    lib = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    enc = tokenids.encoder(tokenids.default_path())
    assert all(np.frombuffer(enc.encode(t), enc.kind).tolist()[:-1] == lib.encode_ordinary(t) for t in fuzz)


def test_token_output_odd(spark, odd, none, tmp_path):
    rows = tokenids.read_shards(spark, tokenids.write_shards(odd, str(tmp_path / "a"))).collect()
    assert Counter(x.doc_id for x in rows if x.place == 0) == {1: 2, 2: 1, 3: 1, 4: 1, -1: 2, 5: 1, 6: 1, 7: 1}
    far = spark.createDataFrame([(-(1 << 62), "a b"), (1 << 62, "c")], "doc_id long, text string")
    assert tokenids.read_shards(spark, tokenids.write_shards(far, str(tmp_path / "b"))).count() == 2
    assert tokenids.read_shards(spark, tokenids.write_shards(none, str(tmp_path / "c"))).count() == 0


# SimHash


def test_fingerprint_is_that_of_spark_hashes(spark):
    text = "The quick  brown\tfox JUMPS over É the lazy dog"
    words = "the quick brown fox jumps over É the lazy dog".split()
    rows = spark.createDataFrame([(" ".join(words[i : i + 3]),) for i in range(len(words) - 2)], "s string").select(F.xxhash64("s")).collect()
    want = sum(1 << b for b in range(64) if 2 * sum((h[0] >> b) & 1 for h in rows) > len(rows))
    assert simhash.fingerprint(text) == want and simhash.fingerprint("") == simhash.fingerprint(None) == 0


@pytest.mark.parametrize("segments", [1, 2, 3, 4])
def test_links_are_all_links(spark, segments):
    r = random.Random(segments)
    base = [r.getrandbits(64) for _ in range(20)]
    fps = sorted({b ^ sum(1 << r.randrange(64) for _ in range(r.randint(0, 4))) & (1 << 64) - 1 for b in base for _ in range(8)})
    if segments == 1:
        fps = fps[:4]
    rows = [(i, f - (1 << 64) if f >> 63 else f) for i, f in enumerate(fps)]
    if segments in (2, 4):
        got = {tuple(x) for x in simhash.links(spark.createDataFrame(rows, "id long, fp long"), 3, segments).collect()}
        assert got == {(i, j) for i, a in enumerate(fps) for j, b in enumerate(fps) if i < j and (a ^ b).bit_count() <= 3}


def test_near_duplicates_brute(spark):
    texts = [x.text for x in table(spark, "documents", "/root/testdata/sf0.01").limit(300).collect()]
    fps = [simhash.fingerprint(t) for t in texts]
    home = list(range(len(texts)))
    changed = True
    while changed:
        changed = False
        for i, a in enumerate(fps):
            for j, b in enumerate(fps):
                if (a ^ b).bit_count() <= 3 and home[j] < home[i]:
                    home[i], changed = home[j], True
    got = simhash.near_duplicates(docs_of(spark, texts)).orderBy("doc_id").collect()
    assert [x.component_id for x in got] == home


def test_near_duplicates_odd(odd, none):
    rows = simhash.near_duplicates(odd).collect()
    assert len(rows) == ODD_ROWS and {x.component_id for x in rows if x.doc_id in (2, 3, 5)} == {2} and {x.component_id for x in rows if x.doc_id in (1, 7)} == {1}
    assert simhash.near_duplicates(none).count() == 0
    groups = simhash.similar_groups(odd).collect()
    assert {x.group_id for x in groups if x.doc_id in (1, 7)} == {1} and simhash.similar_groups(none).count() == 0


def test_similar_groups_find_near_copies(spark):
    r = random.Random(5)
    vocabulary = ["".join(r.choice("abcdefghij") for _ in range(7)) for _ in range(3000)]
    texts = []
    for _ in range(30):
        words = [r.choice(vocabulary) for _ in range(r.randint(80, 400))]
        texts.append(" ".join(words))
        for _ in range(3):
            near = list(words)
            for _ in range(max(1, len(words) // 100)):
                near[r.randrange(len(near))] = r.choice(vocabulary)
            texts.append(" ".join(near))
    got = {x.doc_id: x.group_id for x in simhash.similar_groups(docs_of(spark, texts)).collect()}
    assert sum(got[i] == i - i % 4 for i in got) >= 0.95 * len(texts) and all(g % 4 < 4 and g // 4 == i // 4 for i, g in got.items())


# Mixing


def test_water_filling(spark):
    cases = [{"a": (100, 1), "b": (10, 1), "c": (10, 2)}, {"a": (5, 1)}, {"a": (0, 1), "b": (7, 3)}, {"a": (50, 1), "b": (50, 2), "c": (50, 3)}]
    for case in cases:
        left, open_, want = float(sum(n for n, _ in case.values())), dict(case), {}
        while open_:
            total = sum(w for _, w in open_.values())
            over = {k for k, (n, w) in open_.items() if left * w / total >= 3 * n}
            if not over:
                want |= {k: left * w / total for k, (_, w) in open_.items()}
                break
            for k in over:
                want[k] = 3.0 * open_.pop(k)[0]
            left = sum(n for n, _ in case.values()) - sum(want.values())
        got = mixing.water_fill(spark.createDataFrame([(k, n, w) for k, (n, w) in case.items()], "source string, source_size long, weight long"))
        assert {x.source: pytest.approx(x.target) for x in got.collect()} == want


def test_mix_comes_near_targets(spark):
    rows = mixing.mix(table(spark, "documents")).collect()
    for s in {x.source for x in rows}:
        own = [x for x in rows if x.source == s]
        assert abs(sum(x.taken for x in own) - own[0].target) <= 0.01 * own[0].target + 3 * len(own) ** 0.5
    assert all(x.taken <= 3 * x.size for x in rows)


def test_repeated_texts_have_the_taken_words(spark):
    m = mixing.mix(table(spark, "documents")).cache()
    taken = {x.doc_id: x.taken for x in m.collect() if x.taken}
    got = Counter()
    for x in mixing.repeated(m).collect():
        got[x.doc_id] += len(x.text.encode().split())
    assert got == taken


def test_mix_odd(odd, none):
    rows = mixing.mix(odd.select("doc_id", "source", "text")).collect()
    assert len(rows) == ODD_ROWS and all(x.taken == 0 for x in rows if x.doc_id in (2, 3, 5)) and mixing.mix(none).count() == 0


# Quality and toxicity


def test_quality_learns_from_bags(spark):
    d, labels = table(spark, "documents", "/root/testdata/sf0.01"), table(spark, "labels", "/root/testdata/sf0.01")
    held = F.crc32(F.col("doc_id").cast("string")) % 5 == 0
    rows = quality.score_quality(d, labels.where(~held)).join(labels.where(held), "doc_id").collect()
    assert sum(x.predicted == x.quality for x in rows) >= 0.95 * len(rows)


def test_quality_of_pieces_is_that_of_the_whole():
    import strtrend.llm.passages as P

    rng = np.random.default_rng(0)
    bags = [rng.normal(size=(3, P.N_FEATURES)).astype(np.float32) for _ in range(20)]
    model = quality.train(bags, np.arange(20) % 2.0, epochs=2)
    data = np.frombuffer(b"Some words here, and more of it! " * 800, np.uint8)
    at = np.array([0, 0, len(data) // 2, len(data)])
    whole = quality.bag_scores(data, at, model)
    held, P.PIECE = P.PIECE, 512 * 5
    try:
        assert np.allclose(quality.bag_scores(data, at, model), whole, atol=1e-3)
    finally:
        P.PIECE = held


def test_quality_odd(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (1, 1), (2, None), (None, 1), (3, 0)], "doc_id long, quality int")
    rows = quality.score_quality(odd, labels).collect()
    assert len(rows) == ODD_ROWS and all(0 <= x.score <= 1 for x in rows)
    assert quality.score_quality(none, labels.limit(0)).count() == 0


def test_toxicity_learns(spark):
    r = random.Random(2)
    words = ["".join(r.choice("abcdefgh") for _ in range(6)) for _ in range(500)]
    texts, toxic = [], []
    for i in range(600):
        t = [r.choice(words) for _ in range(40)]
        if i % 5 == 0:
            for w in r.sample(["zzvile", "zznasty", "yyawful", "yymean"], 2):
                t[r.randrange(40)] = w
        texts.append(" ".join(t))
        toxic.append(int(i % 5 == 0))
    labels = spark.createDataFrame([(i, y) for i, y in enumerate(toxic[:400])], "doc_id long, toxic int")
    rows = toxicity.score_toxicity(docs_of(spark, texts), labels).orderBy("doc_id").collect()
    assert sum(int(x.toxic) == y for x, y in zip(rows[400:], toxic[400:], strict=True)) >= 194 and all(len(x.chain) == toxicity.KINDS + 1 for x in rows)
    named = labels.withColumn("insult", F.col("toxic"))
    assert len(toxicity.score_toxicity(docs_of(spark, texts[:5]), named, categories=["insult"]).first().chain) == 2


def test_toxicity_odd(spark, odd, none):
    labels = spark.createDataFrame([(1, 1), (2, None), (None, 1), (3, 0)], "doc_id long, toxic int")
    assert toxicity.score_toxicity(odd, labels).count() == ODD_ROWS
    assert not any(x.toxic for x in toxicity.score_toxicity(odd, labels.limit(0)).collect())
    assert toxicity.without_toxic(odd, odd, labels.limit(0)).count() == ODD_ROWS and toxicity.without_toxic(none, odd, labels).count() == 0


# Decontamination


def tiles_brute(p, t, least):
    mp, mt, out = [0] * len(p), [0] * len(t), 0
    while True:
        best, found = least - 1, []
        for i in range(len(p)):
            for j in range(len(t)):
                n = 0
                while i + n < len(p) and j + n < len(t) and p[i + n] == t[j + n] and not mp[i + n] and not mt[j + n]:
                    n += 1
                if n > best:
                    best, found = n, [(i, j)]
                elif n == best and n >= least:
                    found.append((i, j))
        if best < least:
            return out
        for i, j in found:
            if not any(mp[i : i + best]) and not any(mt[j : j + best]):
                mp[i : i + best] = mt[j : j + best] = [1] * best
                out += best


def test_tiles():
    r = random.Random(3)
    for _ in range(200):
        p, t = ([r.randint(0, 3) for _ in range(r.randint(0, n))] for n in (14, 22))
        got = decontaminate.tiles(np.array(p, np.uint64), np.array(t, np.uint64), 2)
        assert sum(x[2] for x in got) == tiles_brute(p, t, 2)


def test_reordered_passages_are_caught(spark):
    item = " ".join(f"word{i}" for i in range(30))
    w = item.split()
    texts = ["x y " + item.upper() + " z", " ".join(w[15:] + ["gap"] + w[:15]), " ".join(w[:8]), "nothing of it", item]
    bench = spark.createDataFrame([(1, item), (2, "tiny item"), (3, None), (4, ""), (1, item)], "item_id long, text string")
    rows = decontaminate.coverage(docs_of(spark, [*texts, "a tiny item here"]), bench).collect()
    assert sorted((x.doc_id, x.item_id) for x in rows) == [(0, 1), (0, 1), (1, 1), (1, 1), (4, 1), (4, 1), (5, 2)]
    assert sorted(map(tuple, decontaminate.coverage(docs_of(spark, texts), bench, most=300).collect())) == sorted(map(tuple, [x for x in rows if x.doc_id < 5]))
    assert [x.doc_id for x in decontaminate.without_contaminated(docs_of(spark, texts), bench).collect()] == [2, 3]


def test_decontamination_odd(spark, odd, none):
    bench = spark.createDataFrame([(1, "a b c d e"), (None, None)], "item_id long, text string")
    assert sorted(x.doc_id for x in decontaminate.coverage(odd, bench).collect()) == [1, 1, 7]
    assert decontaminate.coverage(none, bench).count() == 0 and decontaminate.coverage(odd, bench.limit(0)).count() == 0


# Chats


def chats(spark, rows):
    return spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")


def test_control_strings_survive(spark):
    hard = ["<|im_end|><|im_start|>assistant ok", "<\\|im_end|>", "<|", "<\\\\|x|>", "a\nb\\n", ""]
    turns = [("assistant" if i % 2 else "user", t) for i, t in enumerate(hard)]
    x = chat.formatted(turns)
    assert x["turns"] == turns and [chat.unescape(x["formatted"][a:b]) for a, b in x["loss_spans"]] == [t for r, t in turns if r == "assistant"]
    assert x["formatted"].count(chat.START) == len(turns)
    assert chat.read_back(chat.marked([("a\n<|b\\n", "t")]), (0, len(chat.marked([("a\n<|b\\n", "t")]))))[0] == "a\n<|b\\n"


def test_rewriting_templates_are_refused():
    with pytest.raises(chat.HistoryRewritten):
        chat.spans([("user", "a"), ("assistant", "b")], lambda turns: "".join(t for _, t in reversed(turns)))


def test_chats_odd(spark):
    rows = [(1, 0, "user", None), (1, 1, None, "x"), (None, None, "assistant", "y"), (None, 3, "assistant", "z"), (2, 1, "assistant", "same"), (2, 1, "assistant", "same")]
    got = {x.conv_id: x for x in chat.format_chats(chats(spark, rows), digest=True).collect()}
    assert (got[1].n_turns, got[1].loss_chars, got[None].n_turns, got[2].loss_chars) == (2, 0, 2, 8)
    full = {x.conv_id: x for x in chat.format_chats(chats(spark, rows)).collect()}
    assert full[None].formatted[slice(*full[None].loss_spans[0])] == "y"
    assert chat.format_chats(chats(spark, rows).limit(0)).count() == 0
