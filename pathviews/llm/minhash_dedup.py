"""Operator 10: near-duplicate documents by MinHash bands and odd sketches.

Shingles are runs of words, A-Z lowered; a text with fewer words gives one
shingle of them all.  Null and empty texts and texts of blanks have an empty
set and link with nothing.  Rows with equal ids or equal rows are kept, each
with its component.  A row without id never names a component: if no linked row
has an id, its component is null and it is kept.  Other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import near, textscan
from .common import documents, settle

PLAN = near.Plan(bands=24, rows=4, bits=256, num=85, den=100)
SHINGLE = 3


def shingle_sets(batch: pa.RecordBatch, size: int) -> tuple[np.ndarray, np.ndarray]:
    words = textscan.scan(batch.column(1))
    return textscan.distinct_within(*textscan.windows(words, size))


def sketches(docs: DataFrame, plan: near.Plan = PLAN, size: int = SHINGLE) -> DataFrame:
    """(doc_id, n_shingles, cls, buckets, odd) of every row; cls is null for an empty set."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def part(batch):
        for cut in textscan.slices(batch, "text", textscan.SLICE):
            values, bounds = shingle_sets(cut, size)
            counts = np.diff(bounds)
            full = np.flatnonzero(counts)
            cls = near.set_identity(values, bounds).view(np.int64)
            keys, odd = near.sketch(values, np.concatenate([bounds[:-1][full], bounds[-1:]]), plan) if len(full) else (np.zeros((0, plan.bands), np.uint64), np.zeros((0, plan.bits // 64), np.uint64))
            at = np.concatenate([[0], np.cumsum(counts > 0)])
            lists = [textscan.long_lists(m.ravel(), at * m.shape[1]) for m in (keys, odd)]
            yield pa.RecordBatch.from_arrays([cut.column(0), pa.array(counts.astype(np.int64)), pa.array(cls, mask=counts == 0), *lists], names=["doc_id", "n_shingles", "cls", "buckets", "odd"])

    return docs.select("doc_id", "text").mapInArrow(near.as_batches(part), f"doc_id {kind}, n_shingles long, cls long, buckets array<long>, odd array<long>")


def near_duplicates(docs: DataFrame, plan: near.Plan = PLAN, size: int = SHINGLE) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for every row of docs (doc_id of any type with an order, text string)."""
    docs = docs.select("doc_id", "text")
    rows = settle(sketches(docs, plan, size), "sketches")
    classes = rows.where("cls IS NOT NULL").groupBy("cls").agg(F.min("doc_id").alias("first_id"), F.max("n_shingles").alias("n"), F.first("buckets").alias("buckets"), F.first("odd").alias("odd"))
    classes = settle(classes, "classes")
    ids = classes.select("cls", "first_id")

    def sets(needed: DataFrame) -> DataFrame:
        def part(batch):
            for cut in textscan.slices(batch, "text", textscan.SLICE):
                values, bounds = shingle_sets(cut, size)
                yield pa.RecordBatch.from_arrays([pa.array(near.set_identity(values, bounds).view(np.int64)), textscan.long_lists(values, bounds)], names=["cls", "items"])

        wanted = needed.join(ids, "cls").select(F.col("first_id").alias("doc_id")).distinct()
        chosen = docs.join(wanted, docs["doc_id"].eqNullSafe(wanted["doc_id"]), "left_semi")
        made = chosen.mapInArrow(near.as_batches(part), "cls long, items array<long>")
        return made.join(needed, "cls", "left_semi").dropDuplicates(["cls"])

    _, found = near.link(classes, sets, plan)
    roots = ids.join(found.select(F.col("node").alias("cls"), "component"), "cls", "left").select("cls", "first_id", F.coalesce("component", "cls").alias("component"))
    lowest = roots.groupBy("component").agg(F.min("first_id").alias("component_id"))
    named = settle(roots.join(settle(lowest, "lowest"), "component").select("cls", "component_id"), "named")
    out = rows.select("doc_id", "n_shingles", "cls").join(named, "cls", "left")
    component = F.when(F.col("cls").isNull(), F.col("doc_id")).otherwise(F.col("component_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.col("component_id").isNull()))


def op10_minhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(documents(spark, sf_dir))
