"""Operator 9: secrets found once per blob, in column expressions only.

Texts are content-addressed by SHA-256.  Only blobs that the ledger does not
yet hold for this version of the rules are scanned; these findings and those
kept of blobs seen before are then joined to every row whose text is the blob.  Null texts count as empty; repeated texts
are one blob; places are code points, the end exclusive.
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import documents, settle, text_or_empty


@dataclass(frozen=True)
class Rule:
    """A pattern (Java), the least length of a group (0: the match), and a cheap test that texts with a match pass."""

    kind: str
    pattern: str
    hint: str
    group: int = 0
    least: int = 1


# The three base kinds, in their order.
BASE = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", r"(?i:password|passwd|secret|token|api_?key)", 2, 8),
    Rule("access", r"AKIA[A-Z0-9]+", "AKIA", 0, 16),
    Rule("hex", r"[0-9a-f]{32,}", r"[0-9a-f]{32}", 0, 32),
)
#: Further public token formats.
MORE = (
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", "-----BEGIN "),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{10,}\.[A-Za-z0-9_-]{8,}", "eyJ"),
    Rule("github", r"gh[pousr]_[A-Za-z0-9]{36,}", r"gh[pousr]_"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}", "xox[abprs]-"),
)
RULES = BASE + MORE


def version(rules: tuple[Rule, ...]) -> str:
    return hashlib.sha256(repr(rules).encode()).hexdigest()[:16]


def blob_id(text: Column) -> Column:
    return F.sha2(text, 256)


def scan_blobs(blobs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(blob, rank, kind, start, stop) of the matches in blobs (blob, text)."""
    parts = []
    for rank, r in enumerate(rules):
        found = F.when(F.col("text").rlike(r.hint), F.regexp_extract_all("text", F.lit(r.pattern), F.lit(0)))
        groups = F.when(F.col("text").rlike(r.hint), F.regexp_extract_all("text", F.lit(r.pattern), F.lit(r.group)))
        between = F.transform(F.split("text", r.pattern), lambda x: F.length(x))
        zipped = F.arrays_zip(F.slice(between, 1, F.size(found)).alias("gap"), F.transform(found, lambda x: F.length(x)).alias("size"), F.transform(groups, lambda x: F.length(x)).alias("group"))
        parts.append(F.when(F.size(found) > 0, F.struct(F.lit(rank).alias("rank"), zipped.alias("m"))))
    each = blobs.select("blob", F.explode(F.filter(F.array(*parts), lambda x: x.isNotNull())).alias("k"))
    flat = each.select("blob", "k.rank", F.posexplode("k.m").alias("i", "m"))
    order = Window.partitionBy("blob", "rank").orderBy("i").rowsBetween(Window.unboundedPreceding, 0)
    stop = F.sum(F.col("m.gap") + F.col("m.size")).over(order)
    placed = flat.select("blob", "rank", F.col("m.size").alias("size"), F.col("m.group").alias("group"), stop.alias("stop"))
    kind = F.element_at(F.array(*(F.lit(r.kind) for r in rules)), F.col("rank") + 1)
    least = F.element_at(F.array(*(F.lit(r.least) for r in rules)), F.col("rank") + 1)
    return placed.where(F.col("group") >= least).select("blob", "rank", kind.alias("kind"), (F.col("stop") - F.col("size")).alias("start"), "stop")


def addressed(docs: DataFrame) -> DataFrame:
    """(blob, text) of each row."""
    return docs.select(blob_id(text_or_empty()).alias("blob"), text_or_empty().alias("text"))


def unseen(blobs: DataFrame, ledger: DataFrame | None, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The blobs, each once already, that the ledger (blob, rules) has no entry of for this version."""
    if ledger is None:
        return blobs
    return blobs.join(ledger.where(F.col("rules") == version(rules)).select("blob"), "blob", "left_anti")


def hinted(blobs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The blobs that hold any rule's hint, once each; only their texts are shuffled."""
    return blobs.where(F.col("text").rlike("|".join(r.hint for r in rules))).dropDuplicates(["blob"])


def extend_ledger(docs: DataFrame, ledger: DataFrame | None, rules: tuple[Rule, ...] = RULES) -> tuple[DataFrame, DataFrame]:
    """(new findings, new ledger entries (blob, rules)) of a further batch of versions."""
    blobs = addressed(docs)
    entries = unseen(blobs.select("blob").distinct(), ledger, rules).withColumn("rules", F.lit(version(rules)))
    return scan_blobs(unseen(hinted(blobs, rules), ledger, rules), rules).withColumn("rules", F.lit(version(rules))), entries


def all_findings(docs: DataFrame, ledger: DataFrame | None, known: DataFrame | None, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Findings of all blobs of docs: those of unseen blobs, scanned now, and the known ones (as extend_ledger gave them) of seen blobs."""
    fresh, _ = extend_ledger(docs, ledger, rules)
    if ledger is None:
        return fresh
    if known is None:
        raise ValueError("a ledger needs the findings of its blobs")
    entered = ledger.where(F.col("rules") == version(rules)).select("blob")
    here = docs.select(blob_id(text_or_empty()).alias("blob")).join(entered, "blob", "left_semi")
    seen = known.where(F.col("rules") == version(rules)).join(here, "blob", "left_semi")
    return fresh.unionByName(seen.select(*fresh.columns).distinct())


def findings_by_row(docs: DataFrame, findings: DataFrame, rules: tuple[Rule, ...] = RULES, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Rows of docs with the spans of their blob: counts of base kinds, spans, and the spans of base kinds."""
    base = F.array(*(F.lit(r.kind) for r in BASE))
    spans = findings.groupBy("blob").agg(F.sort_array(F.collect_list(F.struct("start", "rank", "kind", "stop"))).alias("spans"))
    spans = settle(spans, "findings")
    rows = docs.select(*keep, blob_id(text_or_empty()).alias("blob")).join(spans, "blob", "left")
    listed = lambda a: F.array_join(F.transform(a, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["stop"].cast("string"))), ",")
    every = F.coalesce("spans", F.array().cast(spans.schema["spans"].dataType))
    rows = rows.withColumn("spans", every)
    count = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long")
    basic = F.filter("spans", lambda s: F.array_contains(base, s["kind"]))
    return rows.select(*keep, "blob", *(count(r.kind).alias(f"n_{r.kind}") for r in BASE), listed(basic).alias("base_spans"), listed(F.col("spans")).alias("spans"))


def redacted(docs: DataFrame, ledger: DataFrame | None = None, rules: tuple[Rule, ...] = RULES, mark: str = "[secret]", known: DataFrame | None = None) -> DataFrame:
    """docs with every span found in a text put out of it; spans that overlap are put out as one. A ledger comes with its known findings."""
    found = all_findings(docs, ledger, known, rules)
    spans = settle(found.groupBy("blob").agg(F.sort_array(F.collect_list(F.struct("start", "stop"))).alias("spans")), "findings")
    row = F.struct(*docs.columns).alias("row")
    rows = docs.select(row, blob_id(text_or_empty()).alias("blob")).join(spans, "blob", "left")
    text = F.col("row.text")

    def step(s: Column, x: Column) -> Column:
        piece = F.array(F.substring(text, s["at"] + 1, (x["start"] - s["at"]).cast("int")), F.lit(mark))
        return F.struct(F.greatest(s["at"], x["stop"].cast("int")).alias("at"), F.when(x["start"] >= s["at"], F.concat(s["out"], piece)).otherwise(s["out"]).alias("out"))

    folded = F.aggregate("spans", F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out")), step, lambda s: F.concat(F.array_join(s["out"], ""), F.substring(text, s["at"] + 1, F.length(text))))
    clean = F.when(F.col("spans").isNull(), text).otherwise(folded)
    return rows.select(*((clean if c == "text" else F.col(f"row.{c}")).alias(c) for c in docs.columns))


def secrets(docs: DataFrame, ledger: DataFrame | None = None, rules: tuple[Rule, ...] = RULES, known: DataFrame | None = None) -> DataFrame:
    """Findings of every row of docs; a ledger comes with its known findings."""
    return digests(docs, all_findings(docs, ledger, known, rules), rules)


def digests(docs: DataFrame, findings: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Counts, digest and spans of every row of docs whose blobs have the findings."""
    out = findings_by_row(docs, findings, rules)
    return out.select("doc_id", "n_assign", "n_access", "n_hex", F.sha2("base_spans", 256).alias("base_sha256"), "spans")


def entered(docs: DataFrame, ledger: DataFrame | None, known: DataFrame | None, rules: tuple[Rule, ...] = RULES) -> tuple[DataFrame, DataFrame]:
    """(ledger, known findings) after a further batch of versions, settled; only blobs unseen under these rules are scanned."""
    found, entries = extend_ledger(docs, ledger, rules)
    found, entries = settle(found, "fresh"), settle(entries, "entries")
    return (entries, found) if ledger is None else (ledger.unionByName(entries), known.unionByName(found))


def secrets_in_batches(batches: list[DataFrame], rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Findings of the rows of all batches: each is entered in the ledger of those before it, and the findings kept are joined to all rows."""
    ledger = known = None
    rows = batches[0]
    for i, batch in enumerate(batches):
        ledger, known = entered(batch, ledger, known, rules)
        rows = rows.unionByName(batch) if i else batch
    return digests(rows, known, rules)


def op9_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    late = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % 2 == 1
    return secrets_in_batches([docs.where(~late), docs.where(late)])
