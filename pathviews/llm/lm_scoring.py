"""Operator 4: language-model scores from a log-frequency Bloom filter.

A count c of an n-gram is held as its level, 1 + floor(log(c) / log(BASE)):
the filter holds the n-gram once for each level up to it, and a count is read
back by probing level after level until one is missing.  Unigrams and bigrams
are smoothed with a Dirichlet prior; nothing is left out for being rare.  The filter lies in segments,
as many as the keys need.  Slices of the texts send each distinct key they hold
to its segment once, with how often they learn from it; one visit of a segment sums the
counts, fills its part of the filter, probes it and sends levels back, so no process holds the filter whole.
The segments are kept as a model: further texts are scored with it (score_with), by a broadcast
of the filter up to BROADCAST_BYTES, and by sending keys to segments beyond.
The sums of words give the exact base score.  Null texts count as empty (one end token); texts are
learnt and scored whole; a null id counts as the empty id; repeated rows are
scored each.  Words are compared by 64-bit hashes.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textscan
from .common import documents, settle
from .near import as_batches

BASE = 1.5
BITS_PER_ENTRY = 14
PROBES = 4
PRIOR = 50.0
SEGMENT_KEYS = 1 << 20  # keys sent to a segment by all slices
BROADCAST_BYTES = 64 << 20
END = np.uint64(0x1D8AF066E31D2C4F)
SHORT = np.uint64((1 << 40) - 1)  # bits of a key that the filter tells apart within a segment; bigrams are sent with these only


def tokens(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes with an end token behind each text, and the bounds of the texts."""
    words = textscan.scan(batch.column(1))
    bounds = words.bounds + np.arange(len(words.bounds))
    out = np.full(int(bounds[-1]), END, np.uint64)
    out[np.arange(len(words.hashes)) + np.repeat(np.arange(batch.num_rows), np.diff(words.bounds))] = words.hashes
    return out, bounds


def levels(counts: np.ndarray) -> np.ndarray:
    return 1 + np.floor(np.log(np.maximum(counts, 1)) / math.log(BASE) + 1e-9).astype(np.int64)


def spots(keys: np.ndarray, level: np.ndarray | int, size: int) -> list[np.ndarray]:
    """Bit numbers of (key, level) in a segment of `size` bits, a power of two."""
    h = textscan.finish((keys & SHORT) + np.asarray(level).astype(np.uint64) * np.uint64(0x8CB92BA72F3D8DD7))
    a, b = h, (h >> np.uint64(32)) | np.uint64(1)
    return [((a + np.uint64(i) * b) & np.uint64(size - 1)).astype(np.int64) for i in range(PROBES)]


def segment_of(keys: np.ndarray, segments: int) -> np.ndarray:
    return (textscan.finish(keys) % np.uint64(segments)).astype(np.int64)


def filled(keys: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Bits of a segment that holds the counted keys."""
    level = levels(counts)
    size = 1 << max(10, math.ceil(math.log2(max(1, int(level.sum()) * BITS_PER_ENTRY))))
    flags = np.zeros(size, np.uint8)
    for step in range(1, int(level.max(initial=0)) + 1):
        keys, level = keys[level >= step], level[level >= step]
        for s in spots(keys, step, size):
            flags[s] = 1
    return np.packbits(flags, bitorder="little")


def levels_found(bits: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """The highest level in a row of each key of one segment's bits, 0 if none."""
    found = np.zeros(len(keys), np.uint8)
    live, level = np.arange(len(keys) if len(bits) else 0), 1
    while len(live):
        hit = np.ones(len(live), bool)
        for s in spots(keys[live], level, len(bits) * 8):
            hit &= (bits[s >> 3] >> (s & 7)) & 1 == 1
        live = live[hit]
        found[live] = level
        level += 1
    return found


def level_counts(found: np.ndarray) -> np.ndarray:
    """The count each level stands for: its middle."""
    low = BASE ** (found.astype(np.int64) - 1)
    return np.where(found == 0, 0.0, np.where(found == 1, 1.0, (np.ceil(low - 1e-9) + np.maximum(np.ceil(low * BASE - 1e-9) - 1, np.ceil(low - 1e-9))) / 2))


def narrow(values: np.ndarray, most: int) -> bytes:
    """Numbers up to `most` as bytes of the least width."""
    return values.astype(np.uint8 if most < 1 << 8 else np.uint16 if most < 1 << 16 else np.uint32 if most < 1 << 32 else np.uint64).tobytes()


def short(keys: np.ndarray) -> np.ndarray:
    """The five bytes of each key that SHORT keeps."""
    return np.ascontiguousarray(keys.astype("<u8")).view(np.uint8).reshape(-1, 8)[:, :5]


def lengthened(data: bytes) -> np.ndarray:
    """The keys that short() packed."""
    out = np.zeros((len(data) // 5, 8), np.uint8)
    out[:, :5] = np.frombuffer(data, np.uint8).reshape(-1, 5)
    return out.reshape(-1).view("<u8").astype(np.uint64)


def widened(data: bytes, count: int) -> np.ndarray:
    """The `count` numbers that narrow() packed."""
    return np.frombuffer(data, f"u{len(data) // max(count, 1) or 1}").astype(np.int64)


@dataclass
class Slice:
    """Texts of one slice as numbers of its distinct words, and its distinct bigrams as numbers of their two words."""

    words: np.ndarray  # ascending
    at: np.ndarray  # of each token
    bounds: np.ndarray
    learn: np.ndarray  # whether each text is learnt from

    def __post_init__(self):
        end = np.searchsorted(self.words, END)  # each text has an end token, so it is there
        before = np.empty_like(self.at)
        before[1:] = self.at[:-1]
        before[self.bounds[:-1]] = end
        pairs, self.pair_at = np.unique(before * len(self.words) + self.at, return_inverse=True)
        self.before, self.word = np.divmod(pairs, len(self.words))

    def learnt(self, at: np.ndarray, size: int) -> np.ndarray:
        """How often each number occurs in the texts learnt from."""
        return np.bincount(at[np.repeat(self.learn, np.diff(self.bounds))], minlength=size)

    def keys(self) -> np.ndarray:
        """Keys whose counts the scores need: words, then bigrams."""
        return np.concatenate([self.words, textscan.combine(self.words[self.before], self.words[self.word])])

    def counts(self) -> np.ndarray:
        return np.concatenate([self.learnt(self.at, len(self.words)), self.learnt(self.pair_at, len(self.word))])

    def by_segment(self, segments: int) -> tuple[np.ndarray, np.ndarray]:
        """(segment of each key, the keys' numbers in the order of their segments)."""
        segment = segment_of(self.keys(), segments)
        return segment, np.argsort(segment, kind="stable")


def sliced(docs: DataFrame) -> DataFrame:
    """Rows (slice, keys, doc_id, held_out, bounds, words, at), one per slice of docs (doc_id, text, held_out); keys is their number."""

    def part(batches):
        number = TaskContext.get().partitionId() << 32
        for batch in batches:
            for cut in textscan.slices(batch, "text", textscan.SLICE):
                h, bounds = tokens(cut)
                words, at = np.unique(h, return_inverse=True)
                one = pa.array([0, cut.num_rows], pa.int32())
                lists = [pa.ListArray.from_arrays(one, cut.column(i)) for i in (0, 2)]
                many = len(words) + len(Slice(words, at, bounds, np.zeros(cut.num_rows, bool)).word)
                packed = [pa.array([x], pa.binary()) for x in (bounds.astype(np.int64).tobytes(), words.tobytes(), narrow(at, len(words)))]
                yield pa.RecordBatch.from_arrays([pa.array([number]), pa.array([many]), *lists, *packed], names=["slice", "keys", "doc_id", "held_out", "bounds", "words", "at"])
                number += 1

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text", "held_out").mapInArrow(part, f"slice long, keys long, doc_id array<{kind}>, held_out array<boolean>, bounds binary, words binary, at binary")


def unpacked(row: dict) -> Slice:
    bounds, words = np.frombuffer(row["bounds"], np.int64), np.frombuffer(row["words"], np.uint64)
    return Slice(words, widened(row["at"], int(bounds[-1])), bounds, ~np.array(row["held_out"], bool))


def asked(slices: DataFrame, segments: int) -> DataFrame:
    """(slice, segment, words, pairs, counts): the keys of each slice that lie in a segment, and how often they are learnt from."""

    def part(batch):
        for i in range(batch.num_rows):
            row = batch.slice(i, 1).to_pylist()[0]
            cut = unpacked(row)
            segment, order = cut.by_segment(segments)
            keys, counts, is_word = cut.keys()[order], cut.counts()[order], order < len(cut.words)  # words come first in each segment, as the sort is stable
            some, first = np.unique(segment[order], return_index=True)
            words = np.split(keys[is_word], np.cumsum(np.add.reduceat(is_word.astype(np.int64), first))[:-1])
            pairs = np.split(short(keys[~is_word]), np.cumsum(np.add.reduceat((~is_word).astype(np.int64), first))[:-1])
            packed = [x.tobytes() for x in words], [x.tobytes() for x in pairs], [narrow(n, int(n.max())) for n in np.split(counts, first[1:])]
            columns = [pa.array([row["slice"]] * len(some), pa.int64()), pa.array(some.astype(np.int32)), *(pa.array(x, pa.binary()) for x in packed)]
            yield pa.RecordBatch.from_arrays(columns, names=["slice", "segment", "words", "pairs", "counts"])

    needed = slices.select("slice", "held_out", "bounds", "words", "at")
    return needed.mapInArrow(as_batches(part), "slice long, segment int, words binary, pairs binary, counts binary")


ANSWER = "slice long, segment int, levels binary, exact binary, bits binary, total long, kinds long"
ANSWER_NAMES = [f.split()[0] for f in ANSWER.split(", ")]
ANSWER_TYPES = [pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.binary(), pa.int64(), pa.int64()]


def _lists(table: pa.Table) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """The words and the shortened bigrams of each row."""
    return [np.frombuffer(k.as_py(), np.uint64) for k in table["words"]], [lengthened(k.as_py()) for k in table["pairs"]]


def _answers(table: pa.Table, bits: np.ndarray, words: list[np.ndarray], pairs: list[np.ndarray], exact: list[bytes | None]) -> pa.Table:
    keys = [np.concatenate(x) for x in zip(words, pairs, strict=True)]
    found = np.split(levels_found(bits, np.concatenate(keys)), np.cumsum([len(k) for k in keys])[:-1]) if keys else []
    none = [None] * len(keys)
    columns = [table["slice"], table["segment"], [f.tobytes() for f in found], exact, none, none, none]
    return pa.table([x.combine_chunks() if isinstance(x, pa.ChunkedArray) else pa.array(x, t) for x, t in zip(columns, ANSWER_TYPES, strict=True)], names=ANSWER_NAMES)


def visit(table: pa.Table) -> pa.Table:
    """Learn the keys sent to a segment and answer them; the row without a slice holds the segment's filter and its words' total and number."""
    words, pairs = _lists(table)
    counts = [widened(n.as_py(), len(w) + len(p)) for n, w, p in zip(table["counts"], words, pairs, strict=True)]

    def summed(lists, own):
        keys, at = np.unique(np.concatenate(lists), return_inverse=True)
        return keys, at, np.bincount(at, np.concatenate(own), len(keys)).astype(np.int64)

    keys, at, sums = summed(words, [n[: len(w)] for n, w in zip(counts, words, strict=True)])
    double, _, pair_sums = summed(pairs, [n[len(w) :] for n, w in zip(counts, words, strict=True)])
    bits = filled(np.concatenate([keys[sums > 0], double[pair_sums > 0]]), np.concatenate([sums[sums > 0], pair_sums[pair_sums > 0]]))
    most = int(sums.max(initial=0))
    exact = [narrow(n, most) for n in np.split(sums[at], np.cumsum([len(w) for w in words])[:-1])]
    model = [None], [table["segment"][0].as_py()], [None], [None], [bits.tobytes()], [int(sums.sum())], [int((sums > 0).sum())]
    row = pa.table([pa.array(x, t) for x, t in zip(model, ANSWER_TYPES, strict=True)], names=ANSWER_NAMES)
    return pa.concat_tables([_answers(table, bits, words, pairs, exact), row])


def scored(slices: DataFrame, answers: DataFrame, segments: int, total: int, kinds: int) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, base_score, score) of the texts of all slices; base figures are null where answers have no exact counts."""
    space = float(total + kinds + 1)

    def score(left: pa.Table, right: pa.Table) -> pa.Table:
        row = left.to_pylist()[0]
        cut = unpacked(row)
        segment, order = cut.by_segment(segments)
        right = right.sort_by("segment")
        count = np.empty(len(order))
        count[order] = level_counts(np.frombuffer(b"".join(right["levels"].to_pylist()), np.uint8))
        single, double = count[: len(cut.words)], count[len(cut.words) :]
        p1 = (single[cut.word] + 1) / space
        context = np.maximum(single[cut.before], double)  # each word learnt is the context of one token
        of_pair = np.log10(np.minimum(1.0, (double + PRIOR * p1) / (context + PRIOR)))
        add = lambda x: np.add.reduceat(x, cut.bounds[:-1])  # noqa: E731  each text has a token
        ids, held = (left[c].combine_chunks().flatten() for c in ("doc_id", "held_out"))
        none = pa.nulls(len(row["doc_id"]))
        known, base = none.cast(pa.int64()), none.cast(pa.float64())
        if right["exact"].null_count == 0:
            exact = np.empty(len(cut.words), np.int64)
            words = np.add.reduceat((order < len(cut.words)).astype(np.int64), np.unique(segment[order], return_index=True)[1])
            exact[order[order < len(cut.words)]] = np.concatenate([widened(x, n) for x, n in zip(right["exact"].to_pylist(), words, strict=True)])
            known, base = pa.array(add((exact > 0)[cut.at].astype(np.int64))), pa.array(add(np.log10((exact + 1) / space)[cut.at]))
        return pa.table([ids, held, pa.array(np.diff(cut.bounds)), known, base, pa.array(add(of_pair[cut.pair_at]))], names=["doc_id", "held_out", "n_tokens", "n_known", "base_score", "score"])

    kind = slices.schema["doc_id"].dataType.elementType.simpleString()
    both = slices.drop("keys").groupBy("slice").cogroup(answers.where("slice IS NOT NULL").groupBy("slice"))
    return both.applyInArrow(score, f"doc_id {kind}, held_out boolean, n_tokens long, n_known long, base_score double, score double")


@dataclass
class Model:
    """Segments of the filter (segment, bits), their number, and the training tokens and their distinct number."""

    bits: DataFrame
    segments: int
    total: int
    kinds: int


def learnt(docs: DataFrame, held_out) -> tuple[Model, DataFrame, DataFrame]:
    """The model of the rows of docs (doc_id, text) that are not held out; the slices of all rows and the answers to their keys."""
    slices = settle(sliced(docs.select("doc_id", "text", held_out.alias("held_out"))), "slices")
    keys = slices.agg(F.sum("keys")).first()[0] or 0
    segments = math.ceil(max(keys, 1) / SEGMENT_KEYS)
    answers = settle(asked(slices, segments).groupBy("segment").applyInArrow(visit, ANSWER), "answers")
    bits = answers.where("slice IS NULL").select("segment", "bits", "total", "kinds")
    total, kinds = bits.agg(F.coalesce(F.sum("total"), F.lit(0)), F.coalesce(F.sum("kinds"), F.lit(0))).first()
    return Model(bits.select("segment", "bits"), segments, total, kinds), slices, answers


def scores(docs: DataFrame, held_out=None) -> DataFrame:
    """Base and model scores of every row of docs (doc_id, text), learnt from the rows that are not held out."""
    if held_out is None:
        held_out = F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit(""))) % 7 == 2
    model, slices, answers = learnt(docs, held_out)
    out = scored(slices, answers, model.segments, model.total, model.kinds)
    return out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(model.total).cast("long").alias("train_tokens"), "base_score", "score")


def score_with(model: Model, docs: DataFrame, broadcast_bytes: int = BROADCAST_BYTES) -> DataFrame:
    """(doc_id, n_tokens, score) of further texts (doc_id, text) under a model."""
    slices = settle(sliced(docs.select("doc_id", "text", F.lit(True).alias("held_out"))), "slices")
    wanted = asked(slices, model.segments)
    held = model.bits.agg(F.coalesce(F.sum(F.octet_length("bits")), F.lit(0))).first()[0]
    if held <= broadcast_bytes:
        bits = docs.sparkSession.sparkContext.broadcast({r["segment"]: bytes(r["bits"]) for r in model.bits.collect()})  # its size is checked above

        def probe(batch):
            for i in range(batch.num_rows):
                table = pa.Table.from_batches([batch.slice(i, 1)])
                part = np.frombuffer(bits.value.get(table["segment"][0].as_py(), b""), np.uint8)
                yield from _answers(table, part, *_lists(table), [None]).to_batches()

        answers = wanted.mapInArrow(as_batches(probe), ANSWER)
    else:

        def answer(table: pa.Table, held: pa.Table) -> pa.Table:
            part = np.frombuffer(held["bits"][0].as_py(), np.uint8) if held.num_rows else np.zeros(0, np.uint8)
            return _answers(table, part, *_lists(table), [None] * table.num_rows)

        answers = wanted.groupBy("segment").cogroup(model.bits.groupBy("segment")).applyInArrow(answer, ANSWER)
    return scored(slices, answers, model.segments, model.total, model.kinds).select("doc_id", "n_tokens", "score")


def op4_lm_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scores(documents(spark, sf_dir))
