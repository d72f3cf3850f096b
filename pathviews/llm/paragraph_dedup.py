"""Operator 8: repeated passages across documents, paragraph by paragraph.

A paragraph is a line of at least MIN_WORDS words, A-Z lowered; shorter lines
(titles, licence notes) are never compared.  Paragraphs link from a Jaccard
similarity of 0.8 of their five-word shingles, confirmed on whole sets.  With
12 bands of 3 rows a pair right at 0.8 is missed with chance 2e-4, equal
paragraphs never.  Passages that start or end inside a line are found to the word: a run is made of
windows of MIN_WORDS words that other documents hold too.  A window's least
gram of half its words marks it; only windows around a mark that several documents
share are compared, and none is lost, as equal windows have equal marks.
Null and empty texts have no paragraph; ties of the kept
place go to the smallest (doc_id, paragraph); a null id sorts first.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import near, textscan
from .common import documents, settle, settle_alone

PLAN = near.Plan(bands=12, rows=3, bits=128, num=80, den=100)
SHINGLE = 5
MIN_WORDS = 20


def paragraph_words(batch: pa.RecordBatch, least: int) -> tuple[textscan.Words, np.ndarray, np.ndarray]:
    """Words of the batch bounded by paragraphs of enough words, with each one's text and line number."""
    words = textscan.scan(batch.column(1))
    first, last = int(words.offsets[0]), int(words.offsets[-1])
    breaks = np.flatnonzero(words.data[first:last] == 10) + first + 1
    begins = np.unique(np.concatenate([words.offsets[:-1], breaks]))
    text = np.searchsorted(words.offsets, begins, "right") - 1
    text = np.minimum(text, batch.num_rows - 1)
    line = np.arange(len(begins)) - np.searchsorted(begins, words.offsets)[text]
    lo = np.searchsorted(words.starts, begins)
    counts = np.diff(np.append(lo, len(words.starts)))
    keep = counts >= max(least, 1)
    take = np.repeat(lo[keep], counts[keep]) + (np.arange(counts[keep].sum()) - np.repeat(np.cumsum(counts[keep]) - counts[keep], counts[keep]))
    words.hashes, words.starts = words.hashes[take], words.starts[take]
    words.bounds = np.concatenate([[0], np.cumsum(counts[keep])])
    return words, text[keep], line[keep]


def sequence_identity(words: textscan.Words) -> np.ndarray:
    """64-bit identity of the words of each paragraph in their order; paragraphs with equal sets but other words in between link by their similarity of 1."""
    n = np.diff(words.bounds)
    place = np.arange(len(words.hashes)) - np.repeat(words.bounds[:-1], n)
    each = textscan.combine(words.hashes, place.astype(np.uint64))
    total = np.concatenate([[np.uint64(0)], np.cumsum(each, dtype=np.uint64)])
    return textscan.combine(total[words.bounds[1:]] - total[words.bounds[:-1]], n.astype(np.uint64)).view(np.int64)


def picked_paragraphs(words: textscan.Words, pick: np.ndarray) -> textscan.Words:
    """The words of some of the paragraphs."""
    n = np.diff(words.bounds)[pick]
    bounds = np.concatenate([[0], np.cumsum(n)])
    take = np.repeat(words.bounds[pick] - bounds[:-1], n) + np.arange(bounds[-1])
    return textscan.Words(words.hashes[take], words.starts[take], words.lengths, bounds, words.offsets, words.data)


def paragraphs(docs: DataFrame, plan: near.Plan = PLAN, size: int = SHINGLE, least: int = MIN_WORDS) -> DataFrame:
    """(doc_id, paragraph, n_words, cls, n, buckets, odd) of each long enough line; the first of equal ones of a slice of texts has the last three, others null."""

    def part(batch):
        for cut in textscan.slices(batch, "text"):
            words, text, line = paragraph_words(cut, least)
            if not len(text):
                continue
            cls = sequence_identity(words)
            first = np.unique(cls, return_index=True)[1]
            values, bounds = textscan.distinct_within(*textscan.windows(picked_paragraphs(words, first), size))
            lists = [textscan.long_lists(m.ravel(), np.arange(len(first) + 1) * m.shape[1]) for m in near.sketch(values, bounds, plan)]
            at = np.full(len(cls), -1)
            at[first] = np.arange(len(first))
            at = pa.array(at, mask=at < 0)
            columns = [cut.column(0).take(pa.array(text)), pa.array(line), pa.array(np.diff(words.bounds)), pa.array(cls), *(x.take(at) for x in (pa.array(np.diff(bounds)), *lists))]
            yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "paragraph", "n_words", "cls", "n", "buckets", "odd"])

    return docs.select("doc_id", "text").mapInArrow(near.as_batches(part), "doc_id long, paragraph long, n_words long, cls long, n long, buckets array<long>, odd array<long>")


def repeated_paragraphs(docs: DataFrame, plan: near.Plan = PLAN, size: int = SHINGLE, least: int = MIN_WORDS) -> DataFrame:
    """(doc_id, kind, place, n_words, keeper_doc_id, keeper_place, kept) of each passage that other documents repeat.

    kind 'line': place is a line number, and the keeper the first near-equal line; kind 'run': place is a word number.
    """
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    lines = settle_alone(docs.sparkSession, lambda: repeated_lines(docs, plan, size, least), "lines")
    return lines.unionByName(repeated_runs(docs, least))


def repeated_lines(docs: DataFrame, plan: near.Plan = PLAN, size: int = SHINGLE, least: int = MIN_WORDS) -> DataFrame:
    """The rows of kind 'line' of docs (doc_id long, text)."""
    units = settle(paragraphs(docs, plan, size, least), "paragraphs")
    made = units.where("n IS NOT NULL").groupBy("cls")
    classes = settle(made.agg(F.first("n").alias("n"), F.first("buckets").alias("buckets"), F.first("odd").alias("odd"), F.min("doc_id").alias("first_id")), "classes")
    ids = classes.select("cls", "first_id")

    def sets(needed: DataFrame) -> DataFrame:
        def part(batch):
            for cut in textscan.slices(batch, "text"):
                words, text, _ = paragraph_words(cut, least)
                if not len(text):
                    continue
                cls, first = np.unique(sequence_identity(words), return_index=True)
                values, bounds = textscan.distinct_within(*textscan.windows(picked_paragraphs(words, first), size))
                yield pa.RecordBatch.from_arrays([pa.array(cls), textscan.long_lists(values, bounds)], names=["cls", "items"])

        wanted = needed.join(ids, "cls").select(F.col("first_id").alias("doc_id")).distinct()
        chosen = docs.join(wanted, docs["doc_id"].eqNullSafe(wanted["doc_id"]), "left_semi")
        got = chosen.mapInArrow(near.as_batches(part), "cls long, items array<long>")
        return got.join(needed, "cls", "left_semi").dropDuplicates(["cls"])

    _, found = near.link(classes, sets, plan)
    named = settle(ids.select("cls").join(found.select(F.col("node").alias("cls"), "component"), "cls", "left").select("cls", F.coalesce("component", "cls").alias("component")), "named")
    placed = settle(units.join(named, "cls").select("doc_id", "paragraph", "n_words", "component"), "placed")
    heads = placed.groupBy("component").agg(F.min(F.struct("doc_id", "paragraph")).alias("keeper"), F.max("doc_id").alias("last_id"))
    heads = settle(heads.where("NOT keeper.doc_id <=> last_id"), "heads")
    out = placed.join(heads, "component").select("doc_id", F.lit("line").alias("kind"), F.col("paragraph").alias("place"), "n_words", F.col("keeper.doc_id").alias("keeper_doc_id"), F.col("keeper.paragraph").alias("keeper_place"))
    return out.withColumn("kept", F.expr("doc_id <=> keeper_doc_id AND place = keeper_place"))


def grams(column: pa.Array, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    """(hash of the gram at each word, text and place of each word, words of a gram): two grams cover `least` words; 0 where none fits."""
    words, size = textscan.scan(column), (least + 1) // 2
    h, n = words.hashes, max(len(words.hashes) - size + 1, 0)
    text = np.repeat(np.arange(len(words.bounds) - 1), np.diff(words.bounds))
    made = np.zeros(len(h), np.uint64)
    if n:
        made[:n] = textscan.combine(*(h[i : n + i] for i in range(size)))
    return made, text, np.arange(len(h)) - words.bounds[text], size


def sliding(values: np.ndarray, span: int, fold: np.ufunc) -> np.ndarray:
    """The least or greatest of each `span` values in a row, by doubling."""
    out, done = values.copy(), 1
    while done < span:
        step = min(done, span - done)
        out = fold(out[: len(out) - step], out[step:])
        done += step
    return out


def marks(docs: DataFrame, least: int = MIN_WORDS) -> DataFrame:
    """(doc_id, place, cls) of the least grams among those of each window of `least` words: equal windows are marked alike."""

    def part(batch):
        for cut in textscan.slices(batch, "text"):
            made, text, place, size = grams(cut.column(1), least)
            n = len(made) - least + 1
            if n < 1:
                continue
            # a gram marks a window if it is the least of it, that is, if the greatest of the least grams of the windows around it is itself
            span = least - size + 1
            low = sliding(made[: n + span - 1], span, np.minimum)
            low[text[:n] != text[least - 1 :]] = 0
            edge = np.zeros(span - 1, np.uint64)
            high = sliding(np.concatenate([edge, low, edge]), span, np.maximum)
            at = np.flatnonzero((high == made[: len(high)]) & (high > 0))
            yield pa.RecordBatch.from_arrays([cut.column(0).take(pa.array(text[at])), pa.array(place[at]), pa.array(made[at].view(np.int64))], names=["doc_id", "place", "cls"])

    return docs.select("doc_id", "text").mapInArrow(near.as_batches(part), "doc_id long, place long, cls long")


def marked_windows(docs: DataFrame, least: int = MIN_WORDS) -> DataFrame:
    """(doc_id, place, cls) of the windows of `least` words of docs (doc_id, text, places) that hold the gram of a place."""

    def part(batch):
        for cut in textscan.slices(batch, "text"):
            made, text, place, size = grams(cut.column(1), least)
            n = len(made) - least + 1
            if n < 1:
                continue
            start = np.searchsorted(text, np.arange(cut.num_rows))
            lists = cut.column(2)
            at = lists.flatten().to_numpy() + np.repeat(start, lists.value_lengths().to_numpy())
            near_mark = np.zeros(len(made) + 1, np.int64)
            np.add.at(near_mark, np.maximum(at[at < len(made)] - (least - size), 0), 1)
            np.add.at(near_mark, at[at < len(made)] + 1, -1)
            fit = np.flatnonzero((np.cumsum(near_mark)[:n] > 0) & (text[:n] == text[least - 1 :]))
            cls = textscan.combine(made[fit], made[fit + least - size])
            yield pa.RecordBatch.from_arrays([cut.column(0).take(pa.array(text[fit])), pa.array(place[fit]), pa.array(cls.view(np.int64))], names=["doc_id", "place", "cls"])

    return docs.mapInArrow(near.as_batches(part), "doc_id long, place long, cls long")


def first_holders(units: DataFrame) -> DataFrame:
    """(cls, keeper) of the classes that several documents hold; a null id comes first."""
    named = units.select("cls", F.coalesce("doc_id", F.lit(UNNAMED)).alias("doc_id"))
    held = named.groupBy("cls").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low <> high")
    return held.select("cls", F.when(F.col("low") != UNNAMED, F.col("low")).alias("keeper"))


NOBODY = np.iinfo(np.int64).max
UNNAMED = np.iinfo(np.int64).min  # stands for a null id


def covered(docs: np.ndarray, places: np.ndarray, keepers: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row of the document, place, words, keeper) of the runs of words under windows of `least` words, each word with the least keeper of its windows.

    docs: ascending, the rows of a document together.
    """
    new = np.append(True, docs[1:] != docs[:-1])
    first = np.flatnonzero(new)
    room = np.maximum.reduceat(places, first) + least + 1  # a word that no window covers parts the documents
    base = np.concatenate([[0], np.cumsum(room)])
    owner = np.full(int(base[-1]) + least - 1, NOBODY)
    np.minimum.at(owner, base[np.cumsum(new) - 1] + places + least - 1, keepers)
    owner = sliding(owner, least, np.minimum)
    at = np.flatnonzero(np.append(True, owner[1:] != owner[:-1]))
    stop = np.append(at[1:], len(owner))
    at, stop = at[owner[at] != NOBODY], stop[owner[at] != NOBODY]
    group = np.searchsorted(base, at, "right") - 1
    return first[group], at - base[group], stop - at, owner[at]


def word_keepers(found: DataFrame, least: int) -> DataFrame:
    """(doc_id, place, n_words, keeper_doc_id) of the words under windows (doc_id, place, keeper), sorted by document."""

    def part(batches):
        kept: list[pa.Table] = []  # rows of the last document so far
        for batch in batches:
            if not batch.num_rows:
                continue
            rows = pa.Table.from_batches([batch])
            ids = rows["doc_id"].combine_chunks().fill_null(UNNAMED).to_numpy()
            last = int(np.searchsorted(ids, ids[-1])) if not kept or ids[0] != ids[-1] else 0
            if kept and (last or kept[0]["doc_id"][0] != rows["doc_id"][0]):
                yield from runs(pa.concat_tables([*kept, rows.slice(0, last)]))
                kept = []
            elif last:
                yield from runs(rows.slice(0, last))
            kept.append(rows.slice(last))
        if kept:
            yield from runs(pa.concat_tables(kept))

    def runs(rows):
        if rows.num_rows:
            ids, places, keepers = (rows[n].combine_chunks().fill_null(UNNAMED).to_numpy() for n in ("doc_id", "place", "keeper"))
            at, place, size, keeper = covered(ids, places, keepers, least)
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64(), mask=x == UNNAMED) for x in (ids[at], place, size, keeper)], names=["doc_id", "place", "n_words", "keeper_doc_id"])

    return found.mapInArrow(part, "doc_id long, place long, n_words long, keeper_doc_id long")


def repeated_runs(docs: DataFrame, least: int = MIN_WORDS) -> DataFrame:
    """Passages made of windows of `least` words that other documents hold too, parted where the first document with the words changes."""

    def compared() -> DataFrame:
        made = settle(marks(docs, least), "marks")
        shared = made.join(settle(first_holders(made).select("cls"), "shared-marks"), "cls", "left_semi")
        places = shared.groupBy("doc_id").agg(F.collect_set("place").alias("places")).withColumnRenamed("doc_id", "marked")
        chosen = docs.join(places, docs["doc_id"].eqNullSafe(places["marked"])).select("doc_id", "text", "places")
        return marked_windows(chosen, least)

    windows = settle_alone(docs.sparkSession, compared, "windows")
    found = windows.join(settle(first_holders(windows), "holders"), "cls").select("doc_id", "place", "keeper")
    out = word_keepers(found.repartition("doc_id").sortWithinPartitions("doc_id"), least)
    return out.select("doc_id", F.lit("run").alias("kind"), "place", "n_words", "keeper_doc_id", F.lit(None).cast("long").alias("keeper_place"), F.expr("doc_id <=> keeper_doc_id").alias("kept"))


def op8_paragraph_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_paragraphs(documents(spark, sf_dir))
