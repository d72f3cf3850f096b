"""Cached views that outlive a session: a folder of pairs by snapshot and view, and the definitions beside it."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..rewrite.catalog import ViewCatalog
from .planner import StaleViews, ViewCache

PAIRS = "src long, dst long, snapshot long, view string"


def save_views(cache: ViewCache, path: str) -> None:
    """Add the snapshot of a cache to the store at path; one of the same number is replaced, others stay."""
    spark = cache.pairs.sparkSession
    pairs = cache.pairs.select("src", "dst", F.lit(cache.snapshot).cast("long").alias("snapshot"), "view")
    write = lambda f, name, *by: f.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy(*by).parquet(f"{path}/{name}")
    write(pairs, "pairs", "snapshot", "view")
    if cache.provenance is not None:
        write(cache.provenance.withColumn("snapshot", F.lit(cache.snapshot).cast("long")), "derivations", "snapshot", "view")
    made = json.dumps({"labels": sorted(cache.catalog.labels), "views": cache.catalog.texts, "assumption": cache.assumption, "derived": cache.provenance is not None})
    write(spark.createDataFrame([(cache.snapshot, made)], "snapshot long, definitions string"), "definitions", "snapshot")  # last: a store without it holds no such snapshot


def load_views(spark: SparkSession, path: str, snapshot: int) -> ViewCache:
    """The cache of a snapshot; only folders of its views are read when a query asks for them."""
    row = spark.read.schema("definitions string, snapshot long").parquet(f"{path}/definitions").where(F.col("snapshot") == snapshot).first()
    if row is None:
        raise StaleViews(f"no views of snapshot {snapshot} at {path}")
    kept = json.loads(row["definitions"])
    catalog = ViewCatalog.of(kept["labels"], kept["views"])

    def read(name: str, schema: str) -> DataFrame:
        return spark.read.schema(schema).parquet(f"{path}/{name}").where(F.col("snapshot") == snapshot)

    pairs = read("pairs", PAIRS).select("src", "view", "dst", "snapshot")
    derived = "x long, s int, label string, y long, t int, snapshot long, view string"
    prov = read("derivations", derived).select("view", "x", "s", "label", "y", "t") if kept["derived"] else None
    return ViewCache(catalog, pairs, prov, snapshot, kept["assumption"])
