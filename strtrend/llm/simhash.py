"""SimHash near-duplicates, found by multi-index hashing.

A 64-bit fingerprint is cut into segments. If two fingerprints differ in r bits, some segment differs in floor(r / m) bits or
fewer, so each fingerprint looks up the small Hamming ball around each of its segments in the table of that segment, and the
whole distance of each match is verified in the join itself. Only distinct fingerprints take part: copies cost nothing."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from decimal import Decimal
from functools import partial
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import components, cut, prepare, raw_bytes, runs_of_rows, text_column, written
from .decontaminate import run_hashes, word_hashes

SEED = 42
#: Hashes whose bits are counted at once.
BLOCK = 1 << 15


def fingerprint(text: str | bytes | None, width: int = 3) -> int:
    """Majority of the bits of the XXH64 hashes of the word shingles, repeats included; no words: 0."""
    words = (text.encode() if isinstance(text, str) else text or b"").lower().split()
    if not words:
        return 0
    if len(words) < width:
        return xxhash.xxh64_intdigest(b" ".join(words), SEED)
    hashes = np.fromiter(map(partial(xxhash.xxh64_intdigest, seed=SEED), map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False))), np.uint64, len(words) - width + 1)
    ones = np.zeros(64, np.int64)
    for i in range(0, len(hashes), BLOCK):
        bits = np.unpackbits(hashes[i : i + BLOCK].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        ones += bits.sum(axis=0, dtype=np.uint32)
    return int.from_bytes(np.packbits(2 * ones > len(hashes), bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, width: int = 3) -> DataFrame:
    """(doc_id, fp BIGINT: the 64 bits as a signed number) of each row; null text counts as empty."""

    prepare(docs.sparkSession)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.fromiter((fingerprint(x.as_buffer().to_pybytes() if x.is_valid else None, width) for x in text_column(batch)), np.uint64, batch.num_rows)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, "doc_id long, fp long")


def links(nodes: DataFrame, radius: int = 3, segments: int = 2) -> DataFrame:
    """(u, v) ids of distinct fingerprints (id, fp) that differ in 1 to radius bits, each pair once or more."""
    bits, near = 64 // segments, radius // segments
    ball = [0] + [sum(1 << i for i in flips) for k in range(1, near + 1) for flips in combinations(range(bits), k)]
    mask = F.lit((1 << bits) - 1) if bits < 64 else F.lit(-1)

    def at(s: int):
        return F.shiftrightunsigned("fp", s * bits).bitwiseAND(mask)

    cells = F.explode(F.array(*(F.struct(F.lit(s).alias("s"), at(s).alias("cell")) for s in range(segments))))
    kept = nodes.select("id", "fp", cells.alias("c")).select(F.col("c.s").alias("s"), F.col("c.cell").alias("cell"), F.col("id").alias("v"), F.col("fp").alias("fp_v"))
    probes = (
        nodes.select(F.col("id").alias("u"), F.col("fp").alias("fp_u"), cells.alias("c"))
        .select("u", "fp_u", F.col("c.s").alias("s"), F.col("c.cell").alias("cell"), F.explode(F.array(*map(F.lit, ball))).alias("flip"))
        .select("u", "fp_u", "s", F.col("cell").bitwiseXOR(F.col("flip")).alias("cell"))
    )
    p, k = probes.alias("p"), kept.alias("k")
    same = (F.col("p.s") == F.col("k.s")) & (F.col("p.cell") == F.col("k.cell")) & (F.col("u") < F.col("v"))
    return p.join(k, same & (F.bit_count(F.col("fp_u").bitwiseXOR(F.col("fp_v"))) <= radius)).select("u", "v")


def near_duplicates(docs: DataFrame, width: int = 3, radius: int = 3, segments: int = 2) -> DataFrame:
    """(doc_id, fp, component_id): one row per input row; component_id is the smallest doc_id that links of at most radius
    bits reach. Null and empty texts have fingerprint 0 and are linked like any other. Repeated rows stay repeated. Rows of
    null doc_id link others like any row and get the smallest doc_id they reach, or null if that is none. Of an empty table nothing
    comes. Other columns are not read."""
    fps = cut(fingerprints(docs, width))
    nodes = cut(fps.groupBy("fp").agg(F.min("doc_id").alias("id")))
    if nodes.where("id is null").limit(1).count():
        # fingerprints without any doc_id get a number behind all of them
        number = F.col("fp").cast("decimal(21,0)") + F.lit(Decimal(1 << 64))
        nodes = cut(nodes.select("fp", F.coalesce(F.col("id").cast("decimal(21,0)"), number.cast("decimal(21,0)")).alias("id")))
    # A doc_id that repeats with other texts may stand for several fingerprints: those are one node, hence linked.
    found = components(links(nodes, radius, segments))
    home = nodes.join(found, "id", "left").select("fp", F.coalesce("component", "id").alias("c"))
    home = home.select("fp", F.when(F.col("c").cast("decimal(21,0)") < F.lit(Decimal(1 << 63)), F.col("c").cast("long")).alias("component_id"))
    return fps.join(home, "fp").select("doc_id", "fp", "component_id")


# Groups of texts whose five-word shingles are alike, for a pipeline stage. ------------------------------------------------

#: Links whose components one task finds.
AT_ONCE = 1_000_000
#: Words of a shingle. Least hashes of a text's set of shingles: BANDS lookup keys of ROWS least hashes each. A pair of similarity
#: 0.8 shares no key in (1 - 0.8 ** 5) ** 24 = 0.00007 of cases, whether words were added, cut or edited.
SHINGLE, BANDS, ROWS = 5, 24, 5
MINS = BANDS * ROWS
_PERMUTE = np.random.default_rng(SEED).integers(0, 1 << 32, (2, MINS), np.uint32) | np.array([[1], [0]], np.uint32)


def shingles(words: np.ndarray) -> np.ndarray:
    """The set of hashed word shingles of a text, sorted; a text of fewer words is one shingle."""
    return np.unique(_spread(run_hashes(words, min(SHINGLE, len(words))))) if len(words) else words


def least_hashes(sets: list[np.ndarray]) -> np.ndarray:
    """(sets, MINS): the least value of each set, none of them empty, under each permutation."""
    x = (np.concatenate(sets) >> np.uint64(32)).astype(np.uint32)
    at = np.cumsum([0, *map(len, sets[:-1])])
    return np.stack([np.minimum.reduceat((x ^ c) * a, at) for a, c in _PERMUTE.T], axis=1)


def band_keys(mins: np.ndarray) -> np.ndarray:
    """(sets, BANDS) lookup keys."""
    out = np.broadcast_to(np.arange(BANDS, dtype=np.uint64), (len(mins), BANDS))
    for i in range(ROWS):
        out = _spread(out * np.uint64(0x9E3779B97F4A7C15) + mins[:, i::ROWS])
    return out.view(np.int64)


def sketches(docs: DataFrame) -> DataFrame:
    """(doc_id, raw: digest of the text, same BINARY: digest of the words, n: size of the set of word shingles, keys: lookup keys, none without words,
    sketch BINARY: a byte of each least hash, fp: fingerprint of the text) of each row."""

    prepare(docs.sparkSession)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = text_column(batch)
            data, at = raw_bytes(text)
            for lo, hi in runs_of_rows(at):
                words, ends = word_hashes(data[at[lo] : at[hi]], at[lo : hi + 1] - at[lo])
                raw, same, sets, fps = [], [], [], []
                for i in range(hi - lo):
                    own = words[ends[i] : ends[i + 1]]
                    text_bytes = data[at[lo + i] : at[lo + i + 1]].tobytes()
                    whole = hashlib.md5(text_bytes)
                    fps.append(fingerprint(text_bytes))
                    raw.append(whole.hexdigest())
                    # without any word, the text itself tells copies apart
                    same.append(hashlib.md5(own.tobytes()).digest() if len(own) else whole.digest())
                    sets.append(shingles(own))
                n = np.array([len(x) for x in sets])
                mins = least_hashes([x for x in sets if len(x)]) if n.any() else np.zeros((0, MINS), np.uint32)
                keys = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum((n > 0) * BANDS)]).astype(np.int32)), pa.array(band_keys(mins).ravel()))
                marks = np.zeros((hi - lo, MINS), np.uint8)
                marks[n > 0] = (mins * np.uint32(0x9E3779B1)) >> np.uint32(24)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(lo, hi - lo), pa.array(raw), pa.array(same, pa.binary()), pa.array(n), keys, pa.array([x.tobytes() for x in marks], pa.binary()), pa.array(np.array(fps, np.uint64).view(np.int64))], names=["doc_id", "raw", "same", "n", "keys", "sketch", "fp"])

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(work, "doc_id long, raw string, same binary, n long, keys array<long>, sketch binary, fp long")


def _spread(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(33))


#: Standard errors below the wanted similarity at which a sketch still lets a pair through to the comparison of its texts.
SLACK = 5


def maybe_alike(pairs: DataFrame, nodes: DataFrame, similarity: float) -> DataFrame:
    """The (u, v) of pairs that their sketches don't show to be far below that similarity."""
    s = nodes.select("id", "sketch")
    both = pairs.join(s.toDF("u", "su"), "u").join(s.toDF("v", "sv"), "v").select("u", "v", "su", "sv")
    least = similarity - SLACK * (similarity * (1 - similarity) / MINS) ** 0.5

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = (np.frombuffer(b"".join(batch.column(i).to_pylist()), np.uint8).reshape(-1, MINS) for i in (2, 3))
            yield batch.select([0, 1]).filter(pa.array((x == y).mean(1) >= least))

    return both.mapInArrow(work, "u long, v long")


def alike(pairs: DataFrame, texts: DataFrame, similarity: float) -> DataFrame:
    """The (u, v) of pairs whose texts (id, text) have that Jaccard similarity of their sets of shingles, counted exactly."""
    both = pairs.join(texts.toDF("u", "a"), "u").join(texts.toDF("v", "b"), "v").select("u", "v", "a", "b")

    def sets(batch: pa.RecordBatch, name: str) -> Iterator[np.ndarray]:
        data, at = raw_bytes(text_column(batch, name))
        for lo, hi in runs_of_rows(at):
            words, ends = word_hashes(data[at[lo] : at[hi]], at[lo : hi + 1] - at[lo])
            yield from (shingles(words[x:y]) for x, y in zip(ends[:-1], ends[1:], strict=True))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            kept = []
            for x, y in zip(sets(batch, "a"), sets(batch, "b"), strict=True):
                both = len(np.intersect1d(x, y, assume_unique=True))
                kept.append(both / max(1, len(x) + len(y) - both) >= similarity)
            yield batch.select([0, 1]).filter(pa.array(kept, pa.bool_()))

    return both.mapInArrow(work, "u long, v long")


def by_fingerprint(nodes: DataFrame, radius: int = 3) -> DataFrame:
    """(u, v) with u < v of nodes (id, fp, n) that hold words: each with the first of its fingerprint, and with the first of the component that
    the fingerprint reaches by multi-index hashing. So many pairs as nodes at most twice, however large a group is."""
    own = nodes.where("n > 0").select("id", "fp")
    first = cut(own.groupBy("fp").agg(F.min("id").alias("id")))
    reached = first.join(components(links(first, radius), AT_ONCE), "id", "left").select("fp", F.array_distinct(F.array("id", F.coalesce("component", "id"))).alias("firsts"))
    met = own.join(reached, "fp").select("id", F.explode("firsts").alias("v")).where("id <> v")
    return met.select(F.least("id", "v").alias("u"), F.greatest("id", "v").alias("v")).distinct()


def crowded(nodes: DataFrame) -> DataFrame:
    """(k, id, n, many): the lookup keys that several nodes share, those nodes, and how many they are."""
    cells = nodes.select(F.explode("keys").alias("k"), "id", "n")
    return cells.join(cells.groupBy("k").agg(F.count("*").alias("many")).where("many > 1"), "k").select("k", "id", "n", "many")


def rare_shingles(hot: DataFrame, texts: DataFrame, similarity: float) -> DataFrame:
    """(id, n, room, h, pos) of hot (id, n, least): the rarest shingles of each text, pos being their place in the order of rarity.

    room is how many shingles of a text any other of these texts has too. least is the smallest size of a partner. Two texts of the
    similarity have so many shingles in common that the rarest of those lies among the first few of either; only these are kept,
    and none that a text has alone. So no link is lost, and texts that share nothing but what all copies have don't meet."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, at = raw_bytes(text_column(batch))
            ids = batch.column(0).to_numpy()
            for lo, hi in runs_of_rows(at, 1 << 20):
                words, ends = word_hashes(data[at[lo] : at[hi]], at[lo : hi + 1] - at[lo])
                sets = [shingles(words[x:y]) for x, y in zip(ends[:-1], ends[1:], strict=True)]
                owner = np.repeat(ids[lo:hi], [len(x) for x in sets])
                yield pa.RecordBatch.from_arrays([pa.array(owner), pa.array(np.concatenate(sets).view(np.int64))], names=["id", "h"])

    each = written(texts.join(hot.select("id"), "id", "left_semi").select("id", "text").mapInArrow(work, "id long, h long"))
    often = each.groupBy("h").agg(F.count("*").alias("c")).where("c > 1")
    own = Window.partitionBy("id")
    placed = each.join(often, "h").select("id", "h", F.count("*").over(own).alias("room"), F.row_number().over(own.orderBy("c", "h")).alias("pos"))
    rows = placed.join(hot, "id").withColumn("pos", F.col("n") - F.col("room") + F.col("pos") - 1)
    partner = F.greatest("least", F.ceil(F.col("n") * F.lit(similarity)))
    return rows.where((F.col("n") - F.col("pos")) * F.lit(1 + similarity) >= (F.col("n") + partner) * F.lit(similarity) - F.lit(1e-6)).select("id", "n", "room", "h", "pos")


def with_home(nodes: DataFrame, homes: DataFrame | None) -> DataFrame:
    """nodes with home: their component (id, component) so far, or their own id."""
    if homes is None:
        return nodes.withColumn("home", F.col("id"))
    return nodes.join(homes, "id", "left").withColumn("home", F.coalesce("component", "id")).drop("component")


def candidates(cells: DataFrame, homes: DataFrame | None, similarity: float, central: bool = False) -> DataFrame:
    """(u, v) with u < v that share a lookup key, are of different components (id, component) so far and have sizes that allow the
    similarity: all of them, or with central those with one node of each key, the one that has the least for itself (room)."""
    here = with_home(cells, homes)
    order = F.struct(-F.coalesce(F.col("room") / F.col("n"), F.lit(0.0)), F.xxhash64("id", "k"), "id", "n", "home") if central else F.lit(0)
    mixed = here.groupBy("k").agg(F.min("home").alias("lo"), F.max("home").alias("hi"), F.min(order).alias("f")).where("lo < hi")
    p = here.select("k", F.col("id").alias("u"), F.col("n").alias("x"), F.col("home").alias("hu"))
    if central:
        met = p.join(mixed.select("k", F.col("f.id").alias("v"), F.col("f.n").alias("y"), F.col("f.home").alias("hv")), "k")
    else:
        met = p.join(mixed.select("k"), "k", "left_semi").join(here.select("k", F.col("id").alias("v"), F.col("n").alias("y"), F.col("home").alias("hv")), "k").where("u < v")
    near = F.least("x", "y") >= F.greatest("x", "y") * F.lit(similarity)
    return met.where((F.col("hu") != F.col("hv")) & near).select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()


def candidates_by_rare(rare: DataFrame, homes: DataFrame | None, similarity: float) -> DataFrame:
    """(u, v) with u < v of different components that share a rare shingle, early enough in both to have the similarity."""
    here = with_home(rare, homes).select("h", "id", "n", "pos", "home")
    mixed = here.groupBy("h").agg(F.min("home").alias("lo"), F.max("home").alias("hi")).where("lo < hi").select("h")
    # a table of its own, so that its join with itself can be split where a shingle is frequent
    both = written(here.join(mixed, "h", "left_semi"))
    met = both.toDF("h", "u", "x", "i", "hu").join(both.toDF("h", "v", "y", "j", "hv"), "h").where("u < v and hu <> hv")
    most = F.least(F.col("x") - F.col("i"), F.col("y") - F.col("j"))
    return met.where(most * F.lit(1 + similarity) >= (F.col("x") + F.col("y")) * F.lit(similarity) - F.lit(1e-6)).select("u", "v").distinct()


def joined(homes: DataFrame | None, links: DataFrame) -> DataFrame:
    """(id, component) after further links (u, v): components of the graph whose nodes are the components so far."""
    if homes is None:
        return cut(components(links, AT_ONCE))
    u, v = homes.toDF("u", "hu"), homes.toDF("v", "hv")
    met = links.join(u, "u", "left").join(v, "v", "left").select(F.coalesce("hu", "u").alias("u"), F.coalesce("hv", "v").alias("v"))
    new = cut(components(met, AT_ONCE))
    moved = homes.join(new.toDF("component", "to"), "component", "left").select("id", F.coalesce("to", "component").alias("component"))
    return cut(moved.unionByName(new.join(homes.select("id"), "id", "left_anti")))


#: Nodes of a key from which its texts are looked up by their rare shingles.
HOT = 32


def similar_groups(docs: DataFrame, similarity: float = 0.8, hot: int = HOT) -> DataFrame:
    """(doc_id, raw, component, group_id), a row per row: groups of texts alike in their five-word shingles, named by their smallest doc_id.

    raw is raw_digest of the text: a doc_id that repeats with unlike texts is in several
    groups; component tells those apart. Links are pairs that share a lookup key and have the similarity, counted exactly; sketches only spare texts far below it the
    comparison. Groups are the connected components of all links. Copies count once. First the texts whose fingerprints multi-index hashing
    links are compared, each with the first of its component. What that misses is looked up by keys: the texts of a key are tried against the one of them that has the least for itself, so that the pairs of large groups are never listed. Then all texts, whether in
    a group or not, are tried against all that share a key and are in another group by then; those of keys of more than hot texts
    against all with which they share a rare shingle, a condition that no pair of the similarity fails. Null ids are left out."""
    prepare(docs.sparkSession)
    known = docs.where("doc_id is not null").select(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    made = written(sketches(known))
    first = F.min(F.struct("doc_id", "raw", "n", "keys", "sketch", "fp")).alias("f")
    nodes = cut(made.groupBy("same").agg(first).select(_node("same").alias("id"), F.col("f.doc_id").alias("doc_id"), "f.raw", "f.n", "f.keys", "f.sketch", "f.fp"))
    met = written(crowded(nodes))
    near = written(by_fingerprint(nodes))
    # texts of the nodes that share a key or a component of fingerprints with another, once each
    asked = met.select("id").union(near.select("u")).union(near.select("v")).distinct()
    some = nodes.select("id", "doc_id", "raw").join(asked, "id")
    texts = written(known.withColumn("raw", raw_digest()).join(some, ["doc_id", "raw"]).select("id", "text").dropDuplicates(["id"]))
    many, few = met.where(F.col("many") > hot), met.where(F.col("many") <= hot).withColumn("room", F.lit(None).cast("long"))
    sizes = many.groupBy("k").agg(F.min("n").alias("least"))
    rare = written(rare_shingles(cut(many.join(sizes, "k").groupBy("id").agg(F.first("n").alias("n"), F.min("least").alias("least"))), texts, similarity))
    open_ = many.join(rare.groupBy("id").agg(F.first("room").alias("room")), "id")

    def linked(pairs: DataFrame) -> DataFrame:
        return cut(alike(maybe_alike(pairs, nodes, similarity), texts, similarity))

    homes = joined(None, linked(near))
    homes = joined(homes, linked(candidates(written(few.unionByName(open_)), homes, similarity, central=True)))
    homes = joined(homes, linked(candidates(few, homes, similarity).unionByName(candidates_by_rare(rare, homes, similarity)).distinct()))
    home = nodes.select("id", F.col("doc_id").alias("first")).join(homes, "id", "left").withColumn("component", F.coalesce("component", "id"))
    named = home.join(home.groupBy("component").agg(F.min("first").alias("group_id")), "component").select("id", "component", "group_id")
    return made.select("doc_id", "raw", _node("same").alias("id")).join(named, "id").select("doc_id", "raw", "component", "group_id")


def raw_digest() -> Column:
    """Of the bytes of column text; null counts as empty."""
    return F.md5(F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary"))


def _node(digest: str) -> Column:
    """A number for a text, from the digest of its words."""
    return F.conv(F.substring(F.hex(digest), 1, 15), 16, 10).cast("long")
