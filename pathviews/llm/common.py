"""Column helpers and the shared-folder tables used by all operators of this folder."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

SPACE = r"[\x20\x09-\x0D]+"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()


def documents(spark: SparkSession, sf_dir: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet").select(*(columns or ("doc_id", "text")))


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name), F.lit(""))


def ascii_lower(text: Column) -> Column:
    """Lower-case A to Z only; texts of plain ASCII take the fast built-in."""
    return F.when(F.length(text) == F.octet_length(text), F.lower(text)).otherwise(F.translate(text, UPPER, LOWER))


def words_of(text: Column, separator: str = SPACE) -> Column:
    """Words of a text as an array; null gives an empty array."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), separator), "")


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors see; a temporary one is set only on a local master that names none (tests)."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        folder = found.get() if found.isDefined() else None
    if not folder:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="pathviews-")
        spark.sparkContext.setCheckpointDir(folder)
        found = spark.sparkContext._jsc.sc().getCheckpointDir()
        folder = found.get() if found.isDefined() else folder
    return folder.rstrip("/")


def settle(frame: DataFrame, label: str = "step", partition_by: Sequence[str] = ()) -> DataFrame:
    """Write a frame to the shared folder and read it back: cuts the lineage and survives lost executors."""
    path = f"{shared_folder(frame.sparkSession)}/{label}-{uuid.uuid4().hex}"
    writer = frame.write
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    if _passing:
        _passing[-1].append(path)
    return frame.sparkSession.read.schema(frame.schema).parquet(path)


#: Tables settled by each settle_alone() under way.
_passing: list[list[str]] = []


def settle_alone(spark: SparkSession, make: Callable[[], DataFrame], label: str = "step") -> DataFrame:
    """Settle the frame that make() gives and remove the tables that make() settled on its way; nothing else may read them."""
    _passing.append([])
    try:
        frame = make()
    finally:
        passed = _passing.pop()
    kept = settle(frame, label)
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    for folder in passed:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(conf).delete(path, True)
    return kept
