"""Near-duplicate engine: MinHash bands, odd sketches, exact checks, components.

Units (documents or paragraphs) with equal shingle sets form a class, and only
classes are compared.  Every band bucket elects one pivot, its most connected
member, and all members are compared with it: the pairs grow with the members,
not with their square.  A second round compares what is still in different
components of one bucket, so that no link between bucket mates is lost.  Items
that a set shares with no other set of the round bound its similarity from
above, which leaves out, without loss, most pairs below the threshold.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import settle
from .textscan import combine, finish


BLOCK = 256  # members of a home compared in one task


@dataclass(frozen=True)
class Plan:
    """Bands, rows of a band, bits of an odd sketch, and the similarity num/den at which units are linked."""

    bands: int
    rows: int
    bits: int
    num: int
    den: int

    @property
    def samples(self) -> int:
        return self.bands * self.rows

    def miss(self) -> float:
        """Chance that a pair exactly at the threshold shares no bucket."""
        return (1 - (self.num / self.den) ** self.rows) ** self.bands

    def most_bits(self) -> int:
        """Differing sketch bits beyond which a pair is over six standard errors below the threshold."""
        t = self.num / self.den
        low = max(0.0, t - 6 * math.sqrt(t * (1 - t) / self.samples))
        return math.ceil(self.bits / 2 * (1 - math.exp(-4 * self.samples * (1 - low) / self.bits)))


def set_identity(values: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """64-bit identity of each set of hashes, whatever their order."""
    total = np.concatenate([[np.uint64(0)], np.cumsum(finish(values ^ np.uint64(0xA24BAED4963EE407)), dtype=np.uint64)])
    return combine(total[bounds[1:]] - total[bounds[:-1]], np.diff(bounds).astype(np.uint64))


def sketch(values: np.ndarray, bounds: np.ndarray, plan: Plan) -> tuple[np.ndarray, np.ndarray]:
    """(band keys, odd sketches) of non-empty sets: one row of `bands` and of `bits/64` integers each."""
    units = len(bounds) - 1
    mins = np.empty((plan.samples, units), np.uint64)
    seeds = finish(np.arange(1, 2 * plan.samples + 1, dtype=np.uint64) * np.uint64(0xD1342543DE82EF95))
    for k in range(plan.samples):
        mins[k] = np.minimum.reduceat((values ^ seeds[2 * k]) * (seeds[2 * k + 1] | np.uint64(1)), bounds[:-1])
    keys = np.empty((units, plan.bands), np.uint64)
    for b in range(plan.bands):
        part = mins[b * plan.rows : (b + 1) * plan.rows]
        keys[:, b] = combine(np.full(units, b, np.uint64), *part)
    spot = finish(mins + np.arange(plan.samples, dtype=np.uint64)[:, None] * np.uint64(0x9FB21C651E98DF25)) % np.uint64(plan.bits)
    place = np.arange(units)[None, :] * plan.bits + spot.astype(np.int64)
    parity = (np.bincount(place.ravel(), minlength=units * plan.bits) & 1).astype(np.uint8)
    odd = np.packbits(parity.reshape(units, plan.bits), axis=1, bitorder="little").view(np.uint64)
    return keys, odd


def differing_bits(a: Column, b: Column, plan: Plan) -> Column:
    total = F.lit(0)
    for i in range(plan.bits // 64):
        total = total + F.bit_count(F.element_at(a, i + 1).bitwiseXOR(F.element_at(b, i + 1)))
    return total


def components(edges: DataFrame, label: str = "component") -> DataFrame:
    """(node, component): the smallest node reachable from each node of the edges (a, b)."""
    both = settle(edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).where("a <> b").distinct(), f"{label}-edges")
    now = settle(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("node"), F.min("b")).alias("component")), f"{label}-start")
    while True:
        spread = both.join(now.select(F.col("node").alias("b"), "component"), "b").groupBy(F.col("a").alias("node")).agg(F.min("component").alias("near"))
        lower = settle(now.join(spread, "node").select("node", F.least("component", "near").alias("component"), F.col("component").alias("was")), f"{label}-round")
        if lower.where("component <> was").isEmpty():
            return now
        up = lower.select(F.col("node").alias("component"), F.col("component").alias("root"))
        now = settle(lower.select("node", "component").join(up, "component").select("node", F.col("root").alias("component")), f"{label}-jump")


def confirmed(pairs: DataFrame, items: DataFrame, plan: Plan) -> DataFrame:
    """The pairs (a, b) whose whole sets (cls, items) are as similar as asked."""
    left = items.select(F.col("cls").alias("a"), F.col("items").alias("x"))
    right = items.select(F.col("cls").alias("c"), F.col("items").alias("y"))
    shared = F.size(F.array_intersect("x", "y"))
    alike = shared * F.lit(plan.den) >= (F.size("x") + F.size("y") - shared) * F.lit(plan.num)
    both = pairs.select("a", "b").join(left, "a").join(right, (F.col("b") == F.col("c")) & alike)
    return settle(both.select("a", "b"), "links")


def own_items(items: DataFrame) -> DataFrame:
    """(cls, own): how many items of a set are in no other of the sets."""
    once = items.select("cls", F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n"), F.min("cls").alias("cls")).where("n = 1")
    return once.groupBy("cls").agg(F.count("*").alias("own"))


def link(classes: DataFrame, sets: Callable[[DataFrame], DataFrame], plan: Plan) -> tuple[DataFrame, DataFrame]:
    """(links between classes, component of every linked class).

    classes: settled rows (cls, n, buckets, odd), one per class; sets: gives (cls, items) for the classes asked for.
    """
    spread = classes.select("cls", "n", "odd", F.explode("buckets").alias("bucket"))
    sizes = settle(spread.groupBy("bucket").agg(F.count("*").alias("members")).where("members > 1"), "sizes")
    shared = settle(spread.join(sizes, "bucket"), "shared")
    weight = settle(shared.groupBy("cls").agg(F.sum("members").alias("weight")), "weight")
    shared = shared.drop("members").join(weight, "cls")
    pivots = shared.groupBy("bucket").agg(F.max(F.struct("weight", "cls", "n", "odd")).alias("p"))
    pivots = settle(pivots.select("bucket", F.col("p.weight").alias("pivot_weight"), F.col("p.cls").alias("pivot"), F.col("p.n").alias("pivot_n"), F.col("p.odd").alias("pivot_odd")), "pivots")
    close = differing_bits(F.col("odd"), F.col("pivot_odd"), plan) <= plan.most_bits()
    fits = F.least("n", "pivot_n") * F.lit(plan.den) >= F.greatest("n", "pivot_n") * F.lit(plan.num)
    first = shared.join(pivots, "bucket").where((F.col("cls") != F.col("pivot")) & fits & close)
    # each class meets its strongest pivot first, and another only if it is then still apart from it
    pairs = settle(first.groupBy(F.col("cls").alias("a"), F.col("pivot").alias("b")).agg(F.max("pivot_weight").alias("weight")), "pairs")
    needed = pairs.select(F.col("a").alias("cls")).union(pairs.select(F.col("b").alias("cls"))).distinct()
    items = settle(sets(needed), "sets")
    strongest = settle(pairs.groupBy("a").agg(F.max(F.struct("weight", "b")).alias("p")).select("a", F.col("p.b").alias("b")), "strongest")
    links = confirmed(strongest, items, plan)
    found = components(links)
    root = lambda c: found.select(F.col("node").alias(c), F.col("component").alias(f"root_{c}"))
    apart = pairs.join(root("a"), "a", "left").join(root("b"), "b", "left").where(F.coalesce("root_a", "a") != F.coalesce("root_b", "b"))
    apart = settle(apart.select("a", "b").join(strongest, ["a", "b"], "left_anti"), "apart")
    if not apart.isEmpty():
        links = settle(links.union(confirmed(apart, items, plan)), "links")
        found = components(links)

    named = found.select(F.col("node").alias("cls"), "component")
    members = shared.drop("weight").join(named, "cls", "left").withColumn("component", F.coalesce("component", "cls"))
    members = settle(members, "members")
    mixed = settle(members.groupBy("bucket").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("bucket"), "mixed")
    if mixed.isEmpty():
        return links, found
    home = pivots.select("bucket", F.col("pivot").alias("cls")).join(named, "cls", "left").select("bucket", F.coalesce("component", "cls").alias("home"))
    home = settle(home.join(mixed, "bucket"), "home")
    members = settle(members.join(home, "bucket"), "mixed-members")
    items = settle(sets(members.select("cls").distinct()), "mixed-sets")
    # a class once for each home component it shares a bucket with
    members = members.dropDuplicates(["home", "cls"]).drop("bucket")
    members = members.join(settle(own_items(items), "own"), "cls", "left").withColumn("common", F.col("n") - F.coalesce("own", F.lit(0))).drop("own")
    members = members.where(F.col("common") * plan.den >= F.col("n") * plan.num).join(items, "cls")
    members = settle(members, "able")
    # a home with many members is cut into blocks: one side of each pair lies in one block, the other goes to all
    blocks = members.groupBy("home").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks"))
    members = members.join(settle(blocks, "blocks"), "home")
    x = members.where("component <> home").withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).alias("x")
    y = members.withColumn("block", F.pmod(F.xxhash64("cls"), F.col("blocks")).cast("int")).alias("y")
    close = differing_bits(F.col("x.odd"), F.col("y.odd"), plan) <= plan.most_bits()
    most = F.least("x.common", "y.common")
    fits = most * F.lit(plan.den) >= (F.col("x.n") + F.col("y.n") - most) * F.lit(plan.num)
    apart = F.expr("x.component <> y.component AND (y.component = y.home OR x.cls < y.cls)")
    shared = F.size(F.array_intersect("x.items", "y.items"))
    alike = shared * F.lit(plan.den) >= (F.col("x.n") + F.col("y.n") - shared) * F.lit(plan.num)
    second = x.join(y, (F.col("x.home") == F.col("y.home")) & (F.col("x.block") == F.col("y.block")) & apart & fits & close & alike)
    extra = settle(second.select(F.col("x.cls").alias("a"), F.col("y.cls").alias("b")).distinct(), "links")
    if extra.isEmpty():
        return links, found
    links = settle(links.union(extra), "links")
    return links, components(links)


def as_batches(function: Callable) -> Callable[[Iterator], Iterator]:
    def run(batches: Iterator) -> Iterator:
        for batch in batches:
            yield from function(batch)

    return run
