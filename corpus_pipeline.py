"""From raw documents to token ids: quality rules, near-duplicates, secrets, mixing, byte-pair encoding.

Each stage works on all rows that the one before it kept and returns the
columns of `documents`; the last returns token ids and the text decoded from
them.  run() writes each stage's rows to the shared folder and reads them back.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathviews.llm import bpe, minhash_dedup, mixing, near, quality_rules, secret_scan
from pathviews.llm.common import settle, settle_alone


#: Near-duplicates of the stage: five words a shingle, similarity 0.8.
NEAR_PLAN, NEAR_WORDS = near.Plan(bands=24, rows=4, bits=256, num=80, den=100), 5


def keyed(docs: DataFrame) -> DataFrame:
    """Rows packed beside a key of 128 bits of their own; only equal rows share one."""
    key = F.struct(F.xxhash64(*docs.columns).alias("x"), F.xxhash64(F.lit(1), *docs.columns).alias("y"))
    return docs.select(F.struct(*docs.columns).alias("row"), key.alias("at"))


def picked(docs: DataFrame, plan: DataFrame) -> DataFrame:
    """Each different row of docs as often as plan (at, copies) says."""
    rows = keyed(docs).dropDuplicates(["at"]).join(plan, "at")
    return rows.select("row", F.explode(F.sequence(F.lit(1), "copies")).alias("copy")).select("row.*")


def drop_bad(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the quality rules keep."""
    return quality_rules.kept_rows(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near-duplicates, that of the smallest id, and every row without words."""

    def plan() -> DataFrame:
        rows = keyed(docs).select(F.struct("row.doc_id", "at").alias("doc_id"), F.col("row.text").alias("text"))
        kept = minhash_dedup.near_duplicates(rows, NEAR_PLAN, NEAR_WORDS).where("kept")
        equal = kept.groupBy(F.col("doc_id.at").alias("at")).agg(F.count("*").cast("int").alias("equal"), F.max("n_shingles").alias("n"))
        return equal.select("at", F.when(F.col("n") > 0, 1).otherwise(F.col("equal")).alias("copies"))

    return picked(docs, settle_alone(spark, plan, "kept"))


def put_out_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All rows, with the secrets found put out of their texts."""
    clean = secret_scan.redacted(docs)
    return clean.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.length("text")).cast(docs.schema["n_chars"].dataType))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each row as often as the mix takes it, to the nearest whole number; rows without words are taken never."""

    def plan() -> DataFrame:
        rows = keyed(docs)
        taken = mixing.mixed(rows.select(F.col("row.doc_id").alias("doc_id"), F.col("row.text").alias("text"), F.col("row.source").alias("source"), "at"), keep=("doc_id", "at"))
        copies = F.sum(F.round(F.col("taken") / F.col("size"))).cast("int").alias("copies")
        return taken.where("size > 0").groupBy("at").agg(copies).where("copies > 0")

    return picked(docs, settle_alone(spark, plan, "copies"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each row, their number, and the text decoded from them."""
    v = bpe.Vocabulary.load(bpe.default_vocabulary())
    done = bpe.decode_ids(bpe.encode_texts(docs.select("doc_id", "text", "lang", "source"), v), v)
    return done.withColumn("n_tokens", F.size("token_ids").cast("long"))


STAGES = [
    ("quality rules", drop_bad),
    ("MinHash near-dedup", drop_near_duplicates),
    ("secret scans", put_out_secrets),
    ("mixing sources to target weights", mix),
    ("BPE encoding and decoding", encode),
]
#: Near-duplicate components and merge rounds can't be put in SQL at this size; tests compare with a plain version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = settle(stage(spark, docs, sf_dir), f"stage{i}")
    return docs
