"""Operator 6: quality rules with risk-controlled cutoffs, in column expressions only.

Every text gets a badness score from counts.  For each stratum (language) the
cutoff is the lowest of a grid at which the labelled good texts show, by the
exact binomial tail, that fewer than RISK of such texts are rejected.  The
error rate ERROR is divided by the strata (Bonferroni); within a stratum cutoffs are tried from the highest down and
the first that fails ends it (a fixed sequence), which needs no further division.  RISK is
for texts that pass the base rules.  A
stratum whose labels cannot show that for any cutoff keeps all that the base
rules keep.  Null and empty texts have no words and fail the base rules; a null
stratum is one of its own; an id labelled twice counts by its best label.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE, documents, settle, words_of

RISK = 0.03
ERROR = 0.05
CUTOFFS = (0.05, 0.1, 0.2, 0.3, 0.5, 0.8)


def repeated_words(words: Column) -> Column:
    """Words covered by three-word windows that occur twice or more; windows are compared by 64-bit hashes."""
    seen = F.sort_array(F.transform(F.sequence(F.lit(0), F.size(words) - 3), lambda i: F.struct(F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2)).alias("w"), i.alias("at"))))
    return F.when(F.size(words) >= 3, seen)


def features(docs: DataFrame, carry: bool = False) -> DataFrame:
    """(doc_id, stratum, counts, base_failed, badness) of each row of docs (doc_id, text, lang); `row` has all its columns if carried."""
    row = [F.struct(*docs.columns).alias("row")] if carry else []
    more = ["row"] if carry else []
    text = F.coalesce(F.col("text"), F.lit(""))
    one = docs.select(*row, "doc_id", F.col("lang").alias("stratum"), text.alias("text"), words_of(text).alias("words"), F.split(text, "\n").alias("lines"))
    # a line with a word is one that has a character other than a blank
    full = F.filter("lines", lambda x: F.regexp_like(x, F.lit(r"[^\x20\x09-\x0D]")))
    two = one.select(*more, "doc_id", "stratum", "text", F.size("words").cast("long").alias("n_words"), full.alias("full"), repeated_words(F.col("words")).alias("seen"), F.coalesce(F.length(F.regexp_replace("text", SPACE, "")), F.lit(0)).cast("long").alias("word_chars"))
    size = F.size("seen")
    same = lambda i, j: F.get("seen", i)["w"] == F.get("seen", j)["w"]
    twice = F.filter(F.transform(F.sequence(F.lit(0), size - 1), lambda i: F.when(F.coalesce(same(i, i - 1), F.lit(False)) | F.coalesce(same(i, i + 1), F.lit(False)), F.get("seen", i)["at"])), lambda x: x.isNotNull())
    three = two.select(*more, "doc_id", "stratum", "text", "n_words", "word_chars", F.size("full").alias("n_lines"), (F.size("full") - F.size(F.array_distinct("full"))).cast("long").alias("n_dup_lines"), F.when(size > 1, F.sort_array(twice)).alias("starts"))
    gaps = F.zip_with(F.slice("starts", 2, F.greatest(F.size("starts") - 1, F.lit(0))), F.slice("starts", 1, F.greatest(F.size("starts") - 1, F.lit(0))), lambda b, a: F.least(b - a, F.lit(3)))
    covered = F.when(F.size("starts") > 0, F.aggregate(gaps, F.lit(3), lambda s, x: s + x)).otherwise(F.lit(0))
    symbols = F.length("text") - F.length(F.regexp_replace("text", r"[#*$%&|<>]", ""))
    shouts = F.length("text") - F.length(F.replace("text", F.lit("!"), F.lit("")))
    four = three.select(*more, "doc_id", "stratum", "n_words", "word_chars", symbols.cast("long").alias("n_symbols"), "n_dup_lines", F.coalesce(covered, F.lit(0)).cast("long").alias("n_repeat_words"), shouts.alias("shouts"), "n_lines")
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    per = lambda a, b: F.col(a) / F.greatest(F.col(b), F.lit(1))
    badness = per("n_symbols", "n_words") + per("shouts", "n_words") + per("n_dup_lines", "n_lines") + per("n_repeat_words", "n_words")
    return four.withColumn("base_failed", failed).withColumn("badness", badness).drop("shouts", "n_lines")


def binomial_tail(k: Column, n: Column, p: float) -> Column:
    """P(X <= k) for X ~ Binomial(n, p), summed in logarithms; 1 without a sum where k is at the mean or above."""
    import math

    odds = math.log(p / (1 - p))

    def step(s: Column, i: Column) -> Column:
        term = s["term"] + F.log((n - i + 1) / i) + F.lit(odds)
        high = F.greatest(s["total"], term)
        return F.struct(term.alias("term"), (high + F.log(F.exp(s["total"] - high) + F.exp(term - high))).alias("total"))

    first = n * F.lit(math.log(1 - p))
    folded = F.aggregate(F.when(k >= 1, F.sequence(F.lit(1).cast("long"), k)).otherwise(F.array().cast("array<bigint>")), F.struct(first.alias("term"), first.alias("total")), step)
    return F.when(k >= n * p, F.lit(1.0)).otherwise(F.exp(folded["total"]))


def cutoffs(scored: DataFrame, labels: DataFrame, risk: float = RISK, error: float = ERROR, grid: tuple[float, ...] = CUTOFFS) -> DataFrame:
    """(stratum, cutoff, n_good, rejected, tail) of the strata with a certified cutoff."""
    best = labels.groupBy("doc_id").agg(F.max("quality").alias("quality")).where("quality = 1")
    good = scored.where("NOT base_failed").join(best, "doc_id")
    counts = good.groupBy("stratum").agg(F.count("*").alias("n_good"), *(F.count_if(F.col("badness") > c).alias(f"over_{i}") for i, c in enumerate(grid)))
    tried = counts.select("stratum", "n_good", F.explode(F.array(*(F.struct(F.lit(c).alias("cutoff"), F.col(f"over_{i}").alias("rejected")) for i, c in enumerate(grid)))).alias("t"))
    tried = tried.select("stratum", "n_good", "t.cutoff", "t.rejected").withColumn("tail", binomial_tail(F.col("rejected"), F.col("n_good"), risk))
    strata = counts.agg(F.greatest(F.count("*"), F.lit(1)).alias("strata"))
    passed = tried.join(F.broadcast(strata)).withColumn("passes", F.col("tail") <= error / F.col("strata"))  # one row on the right
    failed = passed.where("NOT passes").groupBy("stratum").agg(F.max("cutoff").alias("ends"))
    passed = passed.where("passes").join(failed.withColumnRenamed("stratum", "s"), F.expr("stratum <=> s"), "left").where("ends IS NULL OR cutoff > ends")
    return passed.groupBy("stratum").agg(F.min_by(F.struct("cutoff", "n_good", "rejected", "tail"), "cutoff").alias("c")).select("stratum", "c.*")


def verdicts(scored: DataFrame, labels: DataFrame) -> DataFrame:
    """Settled features with the cutoff of their stratum and the verdict."""
    limit = settle(cutoffs(scored, labels), "cutoffs").select(F.col("stratum").alias("s"), "cutoff")
    out = scored.join(limit, scored["stratum"].eqNullSafe(limit["s"]), "left").drop("s")
    return out.withColumn("kept", ~F.col("base_failed") & (F.col("cutoff").isNull() | (F.col("badness") <= F.col("cutoff"))))


def kept_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of docs, with all their columns, that the rules keep."""
    return verdicts(settle(features(docs, carry=True), "features"), labels).where("kept").select("row.*")


def judged(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Counts and verdict of each row of docs (doc_id, text, lang)."""
    out = verdicts(settle(features(docs), "features"), labels)
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "badness", "cutoff")


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(documents(spark, sf_dir, "doc_id", "text", "lang"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
