"""Mixing sources to target weights by capped water-filling.

Every source wants its weight's share of the total; none may be read more than max_epochs times. Sources above their cap are
clamped and the excess goes to the others by weight. The clamping order is the order of cap / weight, so one pass over the
sorted sources finds the water level that repeated clamping would end at."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, written

SPACE = r"\x20\x09-\x0D"
WORD = f"[^{SPACE}]+"
#: So many sources at most are broadcast; more are joined with a shuffle.
BROADCAST_SOURCES = 10_000
#: The documents of a source are dealt into 2 ** BUCKET_BITS parts by their turn.
BUCKET_BITS = 12


def word_count(text: Column) -> Column:
    """Words of a text, 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def water_fill(sources: DataFrame, max_epochs: int = 3) -> DataFrame:
    """sources (source, source_size, weight) with target DOUBLE: capped shares of the sum of sizes. Sources are few rows; the
    windows here run over them, not over documents. Sources of size 0 get target 0."""
    cap = F.col("source_size") * F.lit(max_epochs)
    # cap / weight ascending, compared exactly: cap_a * weight_b < cap_b * weight_a has the order of the decimal quotient
    ratio = F.col("cap").cast("decimal(20,0)") / F.col("weight").cast("decimal(10,0)")
    order = Window.orderBy("ratio", F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    onward = order.rowsBetween(Window.currentRow, Window.unboundedFollowing)
    every = Window.partitionBy()
    s = (
        sources.withColumn("cap", cap)
        .withColumn("ratio", ratio)
        .withColumn("total", F.sum("source_size").over(every))
        .withColumn("left_", F.col("total") - F.coalesce(F.sum("cap").over(before), F.lit(0)))
        .withColumn("open_", F.sum("weight").over(onward))
        .withColumn("clamped", F.col("left_") * F.col("weight") >= F.col("cap") * F.col("open_"))
    )
    free = ~F.col("clamped")
    level_left = F.first(F.when(free, F.col("left_")), ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    level_open = F.first(F.when(free, F.col("open_")), ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    return (
        s.withColumn("level_left", level_left)
        .withColumn("level_open", level_open)
        .withColumn("target", F.when(F.col("clamped"), F.col("cap").cast("double")).otherwise((F.col("level_left") * F.col("weight")).cast("double") / F.col("level_open")))
        .select("source", "source_size", "weight", "target")
    )


def cyclic_weights(totals: DataFrame, cycle: int = 3) -> DataFrame:
    """weight 1, 2, ..., cycle, repeating over the sources by code point, null last."""
    turn = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last()))
    return totals.withColumn("weight", (F.pmod(turn - 1, F.lit(cycle)) + 1).cast("long"))


def turn(seed: int) -> Column:
    """A seeded number below 2 ** 60 that puts the documents of a source in order; rows without doc_id go by their text."""
    who = F.coalesce(F.col("doc_id").cast("string"), F.md5(F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary")))
    return F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(str(seed)), who, F.col("source").cast("string"))), 1, 15), 16, 10).cast("long")


def mix(docs: DataFrame, weights=cyclic_weights, max_epochs: int = 3, seed: int = 17) -> DataFrame:
    """docs (doc_id, source, text, ...) with size, source_size, target, whole, part and taken, one row per input row.

    A source with target t and size z is read t / z times: every document gives floor(t / z) whole repetitions. What is left of
    the target is filled with one more repetition of whole documents in a seeded order; of the one that does not fit any more,
    part words are taken, so that only one document of a source is cut and its words differ from the target by less than one.
    Rows alike in doc_id, source and size take alike (the last one's words are then divided among them, rounded down). A rerun
    takes the same. Null and empty texts have size 0 and take nothing; a null source is a source of its own, the last; a source
    of size 0 has target 0. Of an empty table nothing comes. Columns of docs named like those added are replaced."""
    docs = docs.drop("source_size", "target", "whole", "part", "taken", "of", "need", "turn_", "last_turn", "last_size", "last_part")
    sized = docs.withColumn("size", word_count(F.col("text").cast("string"))).withColumn("turn_", turn(seed))
    small = written(sized.select(F.col("source").cast("string").alias("source"), "turn_", "size"))
    totals = small.groupBy("source").agg(F.sum("size").alias("source_size"))
    times = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    filled = water_fill(weights(totals), max_epochs).withColumn("whole", F.floor(times).cast("long"))
    levels = cut(filled.select(F.col("source").alias("of"), "source_size", "target", "whole", (F.col("target") - F.col("whole") * F.col("source_size")).alias("need")))
    few = len(levels.select("of").take(BROADCAST_SOURCES + 1)) <= BROADCAST_SOURCES
    last = last_taken(small, levels, few)
    per_source = levels.join(last, levels.of.eqNullSafe(last.last_of), "left").drop("last_of", "need")
    j = sized.join(_sized(cut(per_source), few), F.col("source").cast("string").eqNullSafe(F.col("of"))).drop("of")
    earlier = (F.col("turn_") < F.col("last_turn")) | ((F.col("turn_") == F.col("last_turn")) & (F.col("size") < F.col("last_size")))
    part = F.when(earlier, F.col("size")).when((F.col("turn_") == F.col("last_turn")) & (F.col("size") == F.col("last_size")), F.col("last_part")).otherwise(F.lit(0))
    j = j.withColumn("part", part.cast("long")).withColumn("taken", F.col("whole") * F.col("size") + F.col("part"))
    return j.drop("turn_", "last_turn", "last_size", "last_part")


def _sized(levels: DataFrame, few: bool) -> DataFrame:
    return F.broadcast(levels) if few else levels


def last_taken(small: DataFrame, levels: DataFrame, few: bool) -> DataFrame:
    """(last_of, last_turn, last_size, last_part): for each source the rows, in order of turn and size, at which what is left of its
    target runs out, and the words that each of them still gives.

    Sums per bucket of turns find the bucket; only its rows, one of 4,096 parts of the source, are then looked at one by one."""
    bucket = F.shiftrightunsigned("turn_", 60 - BUCKET_BITS)
    by_bucket = small.groupBy("source", bucket.alias("bucket")).agg(F.sum("size").alias("words"))
    up_to = F.sum("words").over(Window.partitionBy("source").orderBy("bucket"))
    sums = by_bucket.withColumn("before", up_to - F.col("words"))
    need = _sized(levels.select("of", "need"), few)
    edge = sums.join(need, F.col("source").eqNullSafe(F.col("of"))).where("before <= need and need < before + words").select("of", F.col("bucket").alias("at"), "before", "need")
    rows = small.join(_sized(edge, few), F.col("source").eqNullSafe(F.col("of")) & (bucket == F.col("at")))
    alike = F.count("*").over(Window.partitionBy("source", "turn_", "size"))
    ordered = Window.partitionBy("source").orderBy("turn_", "size").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    placed = rows.withColumn("alike", alike).withColumn("after", F.col("before") + F.sum("size").over(ordered))
    first = F.col("after") - F.col("alike") * F.col("size")
    found = placed.where((first <= F.col("need")) & (F.col("need") < F.col("after")))
    each = F.floor((F.col("need") - first) / F.col("alike")).cast("long")
    return found.groupBy(F.col("of").alias("last_of")).agg(F.min("turn_").alias("last_turn"), F.min("size").alias("last_size"), F.min(each).alias("last_part"))


def repeated(mixed: DataFrame, seed: int = 17) -> DataFrame:
    """The rows of a mix as texts: a row for each whole repetition, and for the one document of a source that is cut, a passage of part
    words that begins at a seeded word and keeps the white space between its words.

    Rows of size 0 (null and empty texts) give none; repeated rows give theirs each; of an empty table nothing comes. Columns of
    mix that the texts don't need any more are dropped."""
    is_cut = (F.col("part") > 0) & (F.col("part") < F.col("size"))
    times = F.col("whole") + F.when(F.col("part") >= F.col("size"), 1).otherwise(0)
    whole = F.array_repeat(F.lit(False), F.when(F.col("size") > 0, times).otherwise(0).cast("int"))
    rows = mixed.select("*", F.explode(F.concat(whole, F.array_repeat(F.lit(True), is_cut.cast("int")))).alias("cut_"))
    key = F.concat_ws("|", F.lit(f"{seed}/start"), F.col("doc_id").cast("string"), F.col("size").cast("string"), F.col("source").cast("string"))
    begin = F.pmod(F.conv(F.substring(F.md5(key), 1, 8), 16, 10).cast("long"), F.col("size") - F.col("part") + 1)
    words = F.regexp_extract_all(F.col("text"), F.lit(f"({WORD}[{SPACE}]*)"), F.lit(1))
    passage = F.rtrim(F.array_join(F.slice(words, (begin + 1).cast("int"), F.col("part").cast("int")), ""), F.lit(" \t\n\x0b\f\r"))
    return rows.withColumn("text", F.when(F.col("cut_"), passage).otherwise(F.col("text"))).drop("cut_", "size", "source_size", "target", "whole", "part", "taken")
