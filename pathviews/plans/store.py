"""Tables in the shared folder that cut the lineage of iterated frames."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The session's checkpoint folder; a temporary one is set only on a local master that names none, as in tests."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    context = spark.sparkContext._jsc.sc()
    if not folder and context.getCheckpointDir().isEmpty():
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="pathviews-"))
    return (folder or context.getCheckpointDir().get()).rstrip("/")


def fresh_path(spark: SparkSession, label: str) -> str:
    return f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"


def settle(frame: DataFrame, label: str = "step", partition_by: tuple[str, ...] = ()) -> DataFrame:
    """Write a frame to the shared folder and read it back; lost executors lose nothing of it."""
    path = fresh_path(frame.sparkSession, label)
    frame.write.partitionBy(*partition_by).parquet(path) if partition_by else frame.write.parquet(path)
    return frame.sparkSession.read.schema(frame.schema).parquet(path).select(*frame.columns)


def settle_edges(edges: DataFrame) -> DataFrame:
    """Edges with a folder per label, so that a query reads those of its own labels only."""
    return settle(edges.select("src", "label", "dst"), "edges", ("label",))
