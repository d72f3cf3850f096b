"""Operator 7: mixing sources to target weights by a low-discrepancy schedule, in column expressions only.

Each source is cut into blocks of equal numbers of words, small enough that its target
is a thousand of them or, for small sources, of one word each.  The slots of the mix, as many as all targets hold blocks,
are the points of a golden-ratio lattice, slot * step mod slots; cumulative counts of blocks
give each point a source, so every source has exactly its slots, spread evenly.  The r-th slot of a source takes its block r modulo its number of
blocks.  Documents lie in a source in hashed order.  Null texts and texts of blanks have size 0 and are taken 0 times; null
is the last source; rows with equal ids and sizes are told apart by their row
number in the settled table; reruns over the same table agree.
"""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import documents, settle, words_of

# The weights, repeating over the sources, and the most passes over a source.
WEIGHTS = (5, 2, 1)
MOST = 3
GOLDEN = (math.sqrt(5) - 1) / 2
BLOCKS = 1024  # a target holds at least so many blocks, unless they would be smaller than a word
MOST_SLOTS = 3_000_000_000  # so that products of two slot numbers are long integers
ORDER_ROWS = 512


def sized(docs: DataFrame, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Rows (doc_id, kept, source, size, row) with the columns to keep, number of words and row number, settled."""
    rows = docs.select("doc_id", F.struct(*keep).alias("kept"), "source", F.size(words_of(F.col("text"))).cast("long").alias("size"))
    return settle(rows.withColumn("row", F.monotonically_increasing_id()), "sized")


def source_targets(rows: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST) -> DataFrame:
    """(source, number, source_size, weight, target): shares by weight, stopped at `most` times the size, the excess reshared.

    The end of all resharing is one level: each target is the smaller of
    weight times level and the limit, and the targets sum to all sizes.
    """
    totals = rows.groupBy("source").agg(F.sum("size").alias("source_size"))
    number = F.row_number().over(Window.orderBy(F.asc_nulls_last("source"))) - 1
    listed = F.array(*(F.lit(float(w)) for w in weights))
    t = totals.withColumn("number", number).withColumn("weight", F.element_at(listed, F.pmod("number", F.lit(len(weights))) + 1))
    t = t.withColumn("most", F.col("source_size") * F.lit(float(most)))
    by_limit = Window.orderBy(F.col("most") / F.col("weight"), "number")
    stopped = F.coalesce(F.sum("most").over(by_limit.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    left = F.sum("weight").over(by_limit.rowsBetween(0, Window.unboundedFollowing))
    every = Window.partitionBy()
    t = t.withColumn("try", (F.sum("source_size").over(every) - stopped) / left)
    level = F.min(F.when(F.col("try") * F.col("weight") <= F.col("most"), F.col("most") / F.col("weight"))).over(every)
    t = t.withColumn("first", level).withColumn("level", F.max(F.when(F.col("most") / F.col("weight") == F.col("first"), F.col("try"))).over(every))
    return t.select("source", "number", "source_size", "weight", F.least(F.col("weight") * F.col("level"), F.col("most")).alias("target"))


def lattice(slots: int) -> tuple[int, int]:
    """(step, its inverse) modulo the number of slots: of the steps with an inverse next to the golden section, the one that spreads best."""
    if slots > MOST_SLOTS:
        raise ValueError(f"{slots} slots; lower BLOCKS")

    def quotients(a: int, b: int) -> int:  # the largest in the continued fraction of a / b: the smaller, the more even the points
        most = 0
        while a:
            most = max(most, b // a)
            a, b = b % a, a
        return most

    near = round(slots * GOLDEN)
    able = [s for s in range(max(1, near - 200), min(slots, near + 200) + 1) if math.gcd(s, slots) == 1]
    step = min(able, key=lambda s: (quotients(s, slots), abs(s - near)))
    return step, pow(step, -1, slots) if slots > 1 else 0


def blocked(targets: DataFrame) -> DataFrame:
    """targets with the words of a block, the blocks of the source and the slots it is to have."""
    block = F.greatest(F.floor(F.least("source_size", "target") / BLOCKS), F.lit(1)).cast("long")
    out = targets.withColumn("block", block).withColumn("blocks", F.ceil(F.col("source_size") / F.col("block")).cast("long"))
    return out.withColumn("wanted", F.least(F.floor(F.col("target") / F.col("block") + 0.5), MOST * F.col("blocks")).cast("long"))


def schedule(sources: DataFrame) -> DataFrame:
    """(slot, number, rank, block) of the mix in order: the source of each slot, how many of its slots came before, and the block it takes."""
    run = Window.orderBy("number").rowsBetween(Window.unboundedPreceding, 0)  # one row a source
    s = settle(sources.where("wanted > 0").select("number", "wanted", "blocks", F.sum("wanted").over(run).alias("stop")), "shares")
    slots = s.agg(F.coalesce(F.max("stop"), F.lit(0))).first()[0]
    _, back = lattice(max(slots, 1))
    points = s.select("number", "blocks", F.explode(F.sequence(F.col("stop") - F.col("wanted"), F.col("stop") - 1)).alias("point"))
    placed = points.select("number", "blocks", F.pmod(F.col("point") * F.lit(back).cast("long"), F.lit(max(slots, 1))).alias("slot"))
    rank = F.row_number().over(Window.partitionBy("number").orderBy("slot")) - 1  # a few thousand slots a source
    return placed.withColumn("rank", rank).select("slot", "number", "rank", F.pmod("rank", "blocks").alias("block"))


def places(rows: DataFrame, count: int) -> DataFrame:
    """Rows with `start`, the words of the source that come before them in its hashed order."""
    bits = min(31, max(0, math.ceil(math.log2(max(1, count / ORDER_ROWS)))))
    h = F.md5(F.concat_ws(":", F.col("doc_id").cast("string"), F.col("size").cast("string")))
    part = F.shiftrightunsigned(F.conv(F.substring(h, 1, 8), 16, 10).cast("long"), 32 - bits)
    rows = rows.where("size > 0").withColumn("h", h).withColumn("part", part)
    sums = rows.groupBy("number", "part").agg(F.sum("size").alias("words"))
    order = F.expr("part")
    before = sums.select("number", "part", (F.sum("words").over(Window.partitionBy("number").orderBy(order)) - F.col("words")).alias("before"))
    inside = F.sum("size").over(Window.partitionBy("number", "part").orderBy("h", "row").rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")
    return rows.withColumn("inside", inside).join(before, ["number", "part"]).withColumn("start", F.col("before") + F.col("inside")).drop("h", "part", "inside", "before")


def mixed(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """(keep..., size, source_size, target, taken) of each row of docs (doc_id, text, source)."""
    rows = sized(docs, keep)
    count = rows.count()
    sources = settle(blocked(source_targets(rows, weights, most)), "sources")
    taken = settle(schedule(sources).groupBy("number", "block").agg(F.count("*").alias("times")), "taken")
    known = sources.select(F.col("source").alias("s"), "number", "source_size", "target", F.col("block").alias("width"))
    rows = settle(rows.join(known, rows["source"].eqNullSafe(known["s"])).drop("s", "source"), "numbered")
    pieces = places(rows, count).withColumn("stop", F.col("start") + F.col("size"))
    pieces = pieces.withColumn("block", F.explode(F.sequence(F.floor(F.col("start") / F.col("width")), F.floor((F.col("stop") - 1) / F.col("width")))))
    overlap = F.least(F.col("stop"), (F.col("block") + 1) * F.col("width")) - F.greatest(F.col("start"), F.col("block") * F.col("width"))
    hit = pieces.join(taken, ["number", "block"], "left").select("row", (overlap * F.coalesce("times", F.lit(0))).alias("words"))
    sums = hit.groupBy("row").agg(F.sum("words").alias("words"))
    out = rows.join(sums, "row", "left")
    return out.select("kept.*", "size", "source_size", "target", F.coalesce(sums["words"], F.lit(0)).cast("long").alias("taken"))


def op7_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixed(documents(spark, sf_dir, "doc_id", "text", "source"))
