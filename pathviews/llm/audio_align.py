"""Operator 3: chroma fingerprints of media columns, and their alignment.

A recording is a column of unsigned 8-bit PCM.  The given tables hold no sound,
so the query reads the UTF-8 bytes of each whole text as one.  Frames go
through a Fourier transform into twelve pitch classes, held as whole numbers so that sums do not
depend on what else is in a batch; rectangle filters on the
integral image of pitch over time give two bits each, packed into one 32-bit
code a hop.  The differing bits over the whole overlap decide, at every offset of every query and every
other recording: no key or bucket leaves a pair out.  With bits as +1 and -1 their number at all offsets is one correlation, so
spectra of recordings of like length are multiplied as matrices, one product a frequency, and
transformed back; sums are whole numbers again after rounding.  Queries and recordings are cut into
blocks by their codes, and each task compares one block with one other; work grows with queries times recordings.
A null or empty recording has no
codes and matches nothing; one too short for LAG + 1 codes is padded with silence;
equal code sequences form one class, and links are between classes.
Repeated rows are members of one class; ids may be null and of any type with an order.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Callable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import textscan
from .common import documents, settle
from .near import as_batches, components, set_identity

RATE = 11_025
FRAME = 256
HOP = 32
FILTERS = 16
WIDEST = 8
LAG = 4  # hops that the shortest recording has after its first code
MOST_ERROR = 0.15
LEAST_OVERLAP = 16  # codes that an alignment covers, unless a recording is shorter
UNIT = 1 << 16  # a pitch-class frame has this length
PART = 2048  # frames transformed at once
AGREE = 4  # most differing bits of two codes that vote for an offset; an aligned pair has a vote, as MOST_ERROR of 32 bits is below 5
PIECE = 128  # codes of a longer recording that are correlated at once with a short one
TIMES = 6  # the same for others, as a multiple of the shorter one
SINGLE = 1024  # codes of the shorter recording up to which single precision leaves sums exact
LONG = 8192  # codes of the shorter recording from which pairs are correlated one by one
SPREAD, NARROW = 1.3, 8  # the longest recording of a tile, as a multiple of its shortest and so many codes more
BY_PRODUCT = 400  # places up to which a product with the waves is faster than a transform
ROOM = 1 << 19  # numbers of a product held at once, so that they stay in a cache
BLOCK = 1 << 17  # codes of a block of recordings, while there are few blocks
FEW = 24
WIDE_BLOCK = 1 << 19  # the same for more, as tiles of many recordings need fewer transforms
MOST_BLOCK = 1 << 21  # the same for large tables
QUERY_BLOCK = 1 << 20  # codes of a block of queries


def pitch_classes() -> np.ndarray:
    """Weight of each Fourier bin for the twelve classes, from 100 Hz on."""
    hertz = np.fft.rfftfreq(FRAME, 1 / RATE)
    out = np.zeros((len(hertz), 12), np.float32)
    for i, f in enumerate(hertz):
        if f >= 100:
            out[i, int(round(12 * np.log2(f / 440))) % 12] = 1
    return out


def filters() -> list[tuple[int, int, int, int]]:
    """(shape, lowest class, classes, frames) of each filter, by rule: shapes in turn, places spread over the octave."""
    return [(i % 4, (5 * i) % 9, 2 + i % 3, 2 + 2 * (i % 4)) for i in range(FILTERS)]


def chroma(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pitch-class frames of 8-bit recordings data[offsets[i]:offsets[i+1]], as whole numbers, and the bounds of each recording's frames."""
    least = FRAME + HOP * (WIDEST - 1 + LAG)
    size = np.diff(offsets)
    room = np.where(size > 0, np.maximum(size, least), 0)
    at = np.concatenate([[0], np.cumsum(room)])
    x = np.full(int(at[-1]), 128, np.uint8)
    for start, stop, place in zip(offsets[:-1], offsets[1:], at, strict=False):
        x[place : place + stop - start] = data[start:stop]
    frames = np.where(room > 0, (room - FRAME) // HOP + 1, 0)
    bounds = np.concatenate([[0], np.cumsum(frames)])
    begin = np.repeat(at[:-1], frames) + HOP * (np.arange(bounds[-1]) - np.repeat(bounds[:-1], frames))
    out = np.empty((int(bounds[-1]), 12), np.int64)
    window, classes = np.hanning(FRAME), pitch_classes().astype(np.float64)
    for i in range(0, len(begin), PART):
        view = np.lib.stride_tricks.sliding_window_view(x, FRAME)[begin[i : i + PART]]
        f = np.fft.rfft((view - 128.0) * window, axis=1)
        c = np.rint(16 * np.sqrt(f.real**2 + f.imag**2)) @ classes
        out[i : i + PART] = np.rint(c * (UNIT / np.maximum(np.sqrt((c * c).sum(1, keepdims=True)), 1)))
    return out, bounds


def codes(frames: np.ndarray) -> np.ndarray:
    """One packed 32-bit code for each frame that has a widest filter ahead of it."""
    image = np.zeros((len(frames) + 1, 13), np.int64)
    image[1:, 1:] = frames.cumsum(0).cumsum(1)
    n = max(len(frames) - WIDEST + 1, 0)

    def box(a, b, lo, hi):
        return (image[b : b + n, hi] - image[a : a + n, hi] - image[b : b + n, lo] + image[a : a + n, lo]) / UNIT

    out = np.zeros(n, np.uint32)
    for shape, lo, high, wide in filters():
        hi = min(12, lo + high)
        mid, half = (lo + hi) // 2, wide // 2
        if shape == 0:
            a, b = box(0, wide, lo, hi), box(0, wide, 0, 12) / 6
        elif shape == 1:
            a, b = box(0, wide, lo, mid), box(0, wide, mid, hi)
        elif shape == 2:
            a, b = box(0, half, lo, hi), box(half, wide, lo, hi)
        else:
            a, b = box(0, half, lo, mid) + box(half, wide, mid, hi), box(half, wide, lo, mid) + box(0, half, mid, hi)
        ratio = np.log((1 + np.maximum(a, 0)) / (1 + np.maximum(b, 0)))
        level = (ratio > -0.15).astype(np.uint32) + (ratio > 0) + (ratio > 0.15)
        out = (out << np.uint32(2)) | (level ^ (level >> np.uint32(1))).astype(np.uint32)
    return out


def fingerprints(media: DataFrame) -> DataFrame:
    """(doc_id, cls, codes array<int>) of rows (doc_id, text as UTF-8 or binary); cls is null without codes."""
    kind = media.schema["doc_id"].dataType.simpleString()

    def part(batch):
        for cut in textscan.slices(batch, "text", textscan.SLICE):
            frames, ends = chroma(*textscan.text_bytes(cut.column(1)))
            made, n = codes(frames), np.maximum(np.diff(ends) - WIDEST + 1, 0)
            bounds = np.concatenate([[0], np.cumsum(n)])
            place = np.arange(bounds[-1]) - np.repeat(bounds[:-1], n)
            flat = made[np.repeat(ends[:-1], n) + place]
            cls = set_identity(textscan.combine(place.astype(np.uint64), flat.astype(np.uint64)), bounds).view(np.int64)
            lists = pa.ListArray.from_arrays(pa.array(bounds, pa.int32()), pa.array(flat.view(np.int32)))
            yield pa.RecordBatch.from_arrays([cut.column(0), pa.array(cls, mask=n == 0), lists], names=["doc_id", "cls", "codes"])

    return media.select("doc_id", "text").mapInArrow(as_batches(part), f"doc_id {kind}, cls long, codes array<int>")


def fast(n: int) -> int:
    """The least even number from n on without prime factors above 5, for transforms."""
    n += n % 2
    while True:
        rest = n
        for p in (2, 3, 5):
            while rest % p == 0:
                rest //= p
        if rest == 1:
            return n
        n += 2


def tiles(sizes: np.ndarray) -> list[np.ndarray]:
    """Places in the order of their sizes, cut so that those of a tile are alike."""
    order = np.argsort(sizes, kind="stable")
    ordered, out, i = sizes[order], [], 0
    while i < len(order):
        j = int(np.searchsorted(ordered, ordered[i] * SPREAD + NARROW, side="right"))
        out.append(order[i:j])
        i = j
    return out


_kept: dict[tuple[str, np.dtype], np.ndarray] = {}


def scratch(name: str, shape: tuple[int, ...], kind: type) -> np.ndarray:
    """An array of any content that the next call with that name overwrites; new pages for each product would take a fifth of the time."""
    key, size = (name, np.dtype(kind)), math.prod(shape)
    if key not in _kept or len(_kept[key]) < size:
        _kept[key] = np.empty(size, kind)
    return _kept[key][:size].reshape(shape)


def spectra(name: str, codes: list[np.ndarray], room: int, n: int, side: int, real: type, lead: np.ndarray | int = 0) -> np.ndarray:
    """[frequency, recording, channel]: transforms of length n of the bits as +1 and -1 from place lead on, then of a channel whose products are `side` times the least sum an overlapping code needs. Kept until the next call with that name."""
    sizes = np.array([len(c) for c in codes])
    flat = np.concatenate(codes)
    place = np.arange(len(flat)) - np.repeat(np.cumsum(sizes) - sizes - lead, sizes)
    out, value = scratch("places", (room, len(codes), 33), real), scratch("values", (len(flat), 33), real)
    out.fill(0)
    value[:, :32] = 1 - 2 * np.unpackbits(flat.view(np.uint8)).reshape(-1, 32).view(np.int8)
    value[:, 32] = side * np.sqrt(32 * (1 - 2 * MOST_ERROR))
    out[place, np.repeat(np.arange(len(codes)), sizes)] = value
    both = scratch(name, (n // 2 + 1, len(codes), 33), np.result_type(real, np.complex64))
    if room > BY_PRODUCT:
        return np.fft.rfft(out, n, axis=0, out=both)
    made = scratch("parts", (2, *both.shape), real)
    np.matmul(waves(n, room, real), out.reshape(room, -1), out=made.reshape(2 * len(both), -1))
    both.real, both.imag = made
    return both


@functools.lru_cache(maxsize=8)
def waves(n: int, room: int, real: type) -> np.ndarray:
    """[frequency, place]: the real, then the imaginary parts of a transform of length n."""
    turn, at = 2 * np.pi / n * np.arange(n), np.arange(n // 2 + 1)[:, None] * np.arange(room) % n
    return np.concatenate([np.cos(turn).astype(real)[at], -np.sin(turn).astype(real)[at]])


def least_overlap(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.minimum(np.minimum(a, b), LEAST_OVERLAP)


def met(sums: np.ndarray, na: np.ndarray, nb: np.ndarray, shift: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(differing bits, overlap, whether that meets the threshold) of sums, which are the agreeing less the differing bits less what is needed."""
    overlap = np.minimum(na, nb - shift) - np.maximum(0, -shift)
    bits = np.rint((32 * overlap - (sums + 32 * (1 - 2 * MOST_ERROR) * overlap)) / 2).astype(np.int64)
    return bits, overlap, bits / (32 * overlap) <= MOST_ERROR


def one_by_one(a: list[np.ndarray], b: list[np.ndarray]):
    """As correlated, for recordings so long that a pair is transformed alone, a bit at a time."""
    for i, x in enumerate(a):
        for j, y in enumerate(b):
            n, total = fast(len(x) + len(y)), 0
            for c in range(32):
                sign = lambda z, c=c: 1.0 - 2.0 * ((z >> np.uint32(c)) & np.uint32(1))
                total = total + np.fft.rfft(sign(x[::-1]), n) * np.fft.rfft(sign(y), n)
            m = min(len(x), len(y), LEAST_OVERLAP)
            shift = np.arange(m - len(x), len(y) - m + 1)
            overlap = np.minimum(len(x), len(y) - shift) - np.maximum(0, -shift)
            sums = np.rint(np.fft.irfft(total, n)[shift + len(x) - 1]) - 32 * (1 - 2 * MOST_ERROR) * overlap
            bits, overlap, good = met(sums, np.int64(len(x)), np.int64(len(y)), shift)
            yield np.full(good.sum(), i), np.full(good.sum(), j), bits[good], overlap[good], shift[good]


def correlated(a: list[np.ndarray], b: list[np.ndarray]):
    """Batches (place in a, place in b, differing bits, overlap, shift) of all offsets that meet the threshold; a[i] lies at b[i + shift].

    a are shorter recordings, b longer ones; either are of like lengths. Much longer ones are cut into pieces that own some shifts each.
    """
    na, nb = np.array([len(c) for c in a]), np.array([len(c) for c in b])
    most_a, most_b, m = int(na.max()), int(nb.max()), int(min(na.min(), nb.min(), LEAST_OVERLAP))
    if most_a > LONG:
        yield from one_by_one(a, b)
        return
    real = np.float32 if most_a <= SINGLE else np.float64
    whole, size = max(most_a + most_b - m, most_b), max(PIECE, TIMES * most_a)
    if cut := whole > size:
        shifts = most_a + most_b - 2 * m + 1
        step = -(-shifts // -(-shifts // (size - most_a + 1)))
        n = width = fast(step + most_a - 1)
        starts = m - most_a + step * np.arange(-(-shifts // step))
        start, whose = (v.reshape(-1) for v in np.meshgrid(starts, np.arange(len(b)), indexing="ij"))
        some = start <= nb[whose] - m
        start, whose = start[some], whose[some]
        held = [b[j][max(p, 0) : p + n] for p, j in zip(start.tolist(), whose.tolist(), strict=True)]
    else:
        # sums of too short overlaps wrap around, as they fall on one another
        n, width, step = fast(whole), most_b, 0
        start, whose, held = np.zeros(len(b), np.int64), np.arange(len(b)), b
    tall = min(len(a), max(1, min(256, (1 << 16) // n)))
    wide = max(1, min(ROOM // (n * tall), (1 << 17) // n))
    for i in range(0, len(a), tall):
        mine = na[i : i + tall, None]
        x = spectra("x", [c[::-1] for c in a[i : i + tall]], most_a, n, -1, real)
        for j in range(0, len(held), wide):
            begin, of = start[j : j + wide], whose[j : j + wide]
            y = spectra("y", held[j : j + wide], width, n, 1, real, np.maximum(-begin, 0))
            shape = (x.shape[1], y.shape[1])
            both = np.matmul(x, y.transpose(0, 2, 1), out=scratch("products", (len(x), *shape), x.dtype))
            sums = np.fft.irfft(both, n, axis=0, out=scratch("sums", (n, *shape), real))  # at t lies shift t - (na - 1) from the start of the piece
            yours = nb[of][None, :]
            least = least_overlap(mine, yours)
            if cut:
                low, high = mine - 1 + np.maximum(least - mine - begin, 0), mine - 1 + np.minimum(yours - least - begin, step - 1)
            else:
                low, high = least - 1, mine - 1 + yours - least
            t0, t1 = int(low.min()), int(high.max()) + 1
            if t0 >= t1:
                continue
            for u0, u1 in ((t0, min(int(low.max()), t1)), (max(int(high.min()) + 1, t0), t1)):
                if u0 < u1:
                    t = np.arange(u0, u1)[:, None, None]
                    sums[u0:u1][(t < low) | (t > high)] = -np.inf
            near = sums[t0:t1]
            at = np.flatnonzero(near >= -0.5)
            t, k = np.divmod(at, near.shape[1] * near.shape[2])
            k, p = np.divmod(k, near.shape[2])
            shift, k, p = t + t0 - (na[k + i] - 1) + begin[p], k + i, of[p]
            bits, overlap, good = met(near.reshape(-1)[at].astype(np.float64), na[k], nb[p], shift)
            yield k[good], p[good], bits[good], overlap[good], shift[good]


def best_offsets(k: np.ndarray, p: np.ndarray, bits: np.ndarray, overlap: np.ndarray, shift: np.ndarray) -> tuple[np.ndarray, ...]:
    """The same columns for the best offset of each pair (k, p): the least error, then the longest overlap and the least shift."""
    order = np.lexsort((shift, np.abs(shift), -overlap, bits / (32 * overlap), p, k))
    k, p = k[order], p[order]
    first = np.ones(len(k), bool)
    first[1:] = (k[1:] != k[:-1]) | (p[1:] != p[:-1])
    order = order[first]
    return k[first], p[first], bits[order], overlap[order], shift[order]


def pairs_of(xs: list[np.ndarray], ys: list[np.ndarray]):
    """Batches (place in xs, place in ys, error, overlap, shift) of the best offset of all pairs that meet the threshold; each pair comes once."""
    nx, ny = (np.array([len(c) for c in side]) for side in (xs, ys))
    for ix in tiles(nx):
        for iy in tiles(ny):
            turned = nx[ix].max() > ny[iy].max()
            for i in range(0, len(ix), 256):
                part = ix[i : i + 256]
                x, y = [xs[k] for k in part], [ys[k] for k in iy]
                if turned:
                    found = [best_offsets(k, p, bits, overlap, -shift) for p, k, bits, overlap, shift in correlated(y, x)]
                else:
                    found = [best_offsets(*batch) for batch in correlated(x, y)]
                if found:
                    k, p, bits, overlap, shift = best_offsets(*(np.concatenate(c) for c in zip(*found, strict=True)))
                    yield part[k], iy[p], bits / (32 * overlap), overlap, shift


def joined(root: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The root of each place after a[i] and b[i] are joined."""
    apart = root[a] != root[b]
    if not apart.any():
        return root
    root = root.copy()
    for i, j in np.unique(np.stack([root[a[apart]], root[b[apart]]], 1), axis=0).tolist():
        while root[i] != i:
            i = root[i]
        while root[j] != j:
            j = root[j]
        root[max(i, j)] = min(i, j)
    while (root[root] != root).any():
        root = root[root]
    return root


def lists(column: pa.ChunkedArray) -> list[np.ndarray]:
    """The codes of each row."""
    out = []
    for c in column.chunks:
        flat = c.values.to_numpy(zero_copy_only=False).view(np.uint32)
        ends = c.offsets.to_numpy()
        out += [flat[i:j] for i, j in zip(ends[:-1], ends[1:], strict=True)]
    return out


def votes_at(x: np.ndarray, y: np.ndarray, shift: int, overlap: int) -> int:
    lo = max(0, -shift)
    return int(np.count_nonzero(np.bitwise_count(x[lo : lo + overlap] ^ y[lo + shift : lo + shift + overlap]) <= AGREE))


PAIR = pa.schema([("query", pa.int64()), ("cls", pa.int64()), ("shift", pa.int32()), ("votes", pa.int64()), ("overlap", pa.int32()), ("bit_error", pa.float64())])
MET = pa.schema([*PAIR, ("links", pa.int64()), ("near", pa.int64())])


def every_pair(queries: pa.Table, others: pa.Table) -> pa.Table:
    """All links of a block of queries with a block of recordings."""
    parts = [PAIR.empty_table()]
    if not queries.num_rows or not others.num_rows:  # a missing side has no columns
        return parts[0]
    xs, ys, of, to = lists(queries["x"]), lists(others["codes"]), queries["query"].to_numpy(), others["cls"].to_numpy()
    for q, c, error, overlap, shift in pairs_of(xs, ys):
        q, c, error, overlap, shift = (v[of[q] != to[c]] for v in (q, c, error, overlap, shift))
        votes = [votes_at(xs[i], ys[j], s, n) for i, j, s, n in zip(q, c, shift, overlap, strict=True)]
        parts.append(pa.table([pa.array(v, f.type) for v, f in zip((of[q], to[c], shift, votes, overlap, error), PAIR, strict=True)], schema=PAIR))
    return pa.concat_tables(parts)


def best_pairs(queries: pa.Table, others: pa.Table) -> pa.Table:
    """Of a block of queries and a block of recordings: the best link, the number of links and one node of the group of each that has any.

    A query counts its links with recordings that are not asked for, as it meets the others as a recording.
    """
    if not queries.num_rows or not others.num_rows:  # a missing side has no columns
        return MET.empty_table()
    queries = queries.take(pc.sort_indices(queries["query_id"], null_placement="at_start"))  # places are in the order of ids
    xs, ys, of, to = lists(queries["x"]), lists(others["codes"]), queries["query"].to_numpy(), others["cls"].to_numpy()
    asked = others["asked"].to_numpy()
    own, root = np.zeros(len(xs), np.int64), np.arange(len(xs))
    links, near = np.zeros(len(ys), np.int64), np.full(len(ys), -1)
    best = [np.full(len(ys), np.inf), np.zeros(len(ys), np.int64), np.full(len(ys), -1), np.zeros(len(ys), np.int64)]
    for q, c, error, overlap, shift in pairs_of(xs, ys):
        q, c, error, overlap, shift = (v[of[q] != to[c]] for v in (q, c, error, overlap, shift))
        links += np.bincount(c, minlength=len(ys))
        own += np.bincount(q[~asked[c]], minlength=len(xs))
        order = np.lexsort((q, -overlap, error, c))
        order = order[np.concatenate([[True], np.diff(c[order]) != 0])] if len(order) else order
        h, e, n, k = c[order], error[order], overlap[order], q[order]
        less = (e < best[0][h]) | (e == best[0][h]) & ((n > best[1][h]) | (n == best[1][h]) & (k < best[2][h]))
        for kept, new in zip(best, (e, n, k, shift[order]), strict=True):
            kept[h[less]] = new[less]
        near[h] = np.where(near[h] < 0, k, near[h])
        root = joined(root, near[c], q)
    c, q = np.flatnonzero(links), np.flatnonzero((own > 0) | (root != np.arange(len(xs))))
    error, overlap, k, shift = (v[c] for v in best)
    votes = [votes_at(xs[i], ys[j], s, n) for i, j, s, n in zip(k, c, shift, overlap, strict=True)]
    pad = lambda v, t: pa.concat_arrays([pa.array(v, t), pa.nulls(len(q), t)])
    values = [pad(of[k], pa.int64()), np.concatenate([to[c], of[q]]), pad(shift, pa.int32()), pad(votes, pa.int64()), pad(overlap, pa.int32()), pad(error, pa.float64())]
    return pa.table([*values, np.concatenate([links[c], own[q]]), np.concatenate([of[root[near[c]]], of[root[q]]])], schema=MET)


def one_a_partition(spark: SparkSession, count: int) -> DataFrame:
    """(place, name) with place from 0 on: names that a shuffle to `count` partitions sends to different ones; few places may be missing."""
    tried = spark.range(24 * count).select(F.col("id").cast("int").alias("name"))
    return tried.groupBy(F.pmod(F.hash("name"), F.lit(count)).alias("place")).agg(F.min("name").alias("name"))


def compared(heads: DataFrame, work: Callable, columns: str) -> DataFrame:
    """work(queries, recordings) over every block of queries and every block of recordings of heads (cls, asked, query_id, codes)."""
    size = F.sum(F.size("codes"))
    all_codes, asked_codes = heads.agg(size, F.sum(F.when(F.col("asked"), F.size("codes")))).first()
    held = all_codes or 0
    blocks = max(1, min(FEW, held // BLOCK), min(256, held // WIDE_BLOCK), held // MOST_BLOCK)
    parts = max(1, (asked_codes or 0) // QUERY_BLOCK)
    block = lambda n: F.pmod(F.xxhash64("cls"), F.lit(n)).cast("int")
    each = lambda n: F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    others = heads.select("cls", "asked", "codes", block(blocks).alias("block"), each(parts).alias("part"))
    # names of its own, as Spark drops columns of a side that has the other's
    queries = heads.where("asked").select(F.col("cls").alias("query"), "query_id", F.col("codes").alias("x"), each(blocks).alias("block"), block(parts).alias("part"))
    # a given number of partitions is not merged by size: few bytes are much work here; names are chosen so that each unit gets a partition of its own
    names = one_a_partition(heads.sparkSession, blocks * parts)
    named = lambda side: side.withColumn("place", F.col("block") * parts + F.col("part")).drop("block", "part").join(F.broadcast(names), "place", "left")
    x, y = (named(side).withColumn("unit", F.coalesce("name", -1 - F.col("place"))).drop("place", "name").repartition(blocks * parts, "unit") for side in (queries, others))
    return x.groupBy("unit").cogroup(y.groupBy("unit")).applyInArrow(work, columns)


def prepared(media: DataFrame, is_query: Column) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows, classes, heads): prints of all rows, their classes, and the codes of each class."""
    prints = settle(fingerprints(media).withColumn("row", F.monotonically_increasing_id()), "prints")
    asked_id = F.min(F.when(is_query, F.col("doc_id"))).alias("query_id")
    full = prints.where("cls IS NOT NULL")
    classes = settle(full.groupBy("cls").agg(F.min("doc_id").alias("class_id"), F.count("*").alias("members"), F.count_if(is_query).alias("asking"), asked_id, F.min("row").alias("head")), "classes")
    first = classes.select("head", (F.col("asking") > 0).alias("asked"), "query_id")
    heads = full.select("row", "cls", "codes").join(first.hint("merge"), F.col("row") == F.col("head")).select("cls", "asked", "query_id", "codes")
    return prints, classes, settle(heads, "heads")


def pairs(media: DataFrame, is_query: Column) -> tuple[DataFrame, DataFrame]:
    """(classes, links): all pairs (query, cls, shift, votes, overlap, bit_error) of different classes that meet the threshold, with their best offset."""
    _, classes, heads = prepared(media, is_query)
    return classes, compared(heads, every_pair, "query long, cls long, shift int, votes long, overlap int, bit_error double").withColumn("bit_error", F.round("bit_error", 6))


def align(media: DataFrame, is_query: Column) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(rows, classes, alignments) of media (doc_id, text); rows for which is_query holds are asked for.

    rows: (doc_id, cls, codes) of each row; classes: (cls, class_id, members, query_id, links, root) of the smallest ids of each class
    and of its rows asked for, links being the classes it aligns with, one of the two asked for, and root a class of the same group;
    alignments: the best one (query, cls, shift, votes, overlap, bit_error) of each class that has any, shift being in hops and votes the
    codes that differ in at most AGREE bits. The least error wins, then the longest overlap, the smallest query_id and the least shift.
    """
    prints, classes, heads = prepared(media, is_query)
    found = settle(compared(heads, best_pairs, "query long, cls long, shift int, votes long, overlap int, bit_error double, links long, near long"), "met")
    group = components(found.select(F.col("cls").alias("a"), F.col("near").alias("b")))
    links = found.groupBy("cls").agg(F.sum("links").alias("links"))
    classes = classes.join(links, "cls", "left").join(group.select(F.col("node").alias("cls"), F.col("component").alias("root")), "cls", "left")
    classes = settle(classes.withColumn("links", F.coalesce("links", F.lit(0))).withColumn("root", F.coalesce("root", "cls")), "rooted")
    named = found.where("query IS NOT NULL").join(classes.select(F.col("cls").alias("query"), "query_id"), "query")
    first = F.min_by(F.struct("query", "shift", "votes", "overlap", F.round("bit_error", 6).alias("bit_error")), F.struct("bit_error", -F.col("overlap"), "query_id")).alias("b")
    return prints, classes, settle(named.groupBy("cls").agg(first).select("b.query", "cls", "b.shift", "b.votes", "b.overlap", "b.bit_error"), "aligned")


def aligned_rows(media: DataFrame, is_query: Column) -> DataFrame:
    """(doc_id, n_codes, class_id, members, group_id, n_links, query_id, shift, votes, overlap, bit_error) of each row of media.

    class_id: the smallest id with the same codes, and members their number; group_id: the smallest id reachable by alignments
    with rows asked for; n_links: the other classes that its class aligns with, where one of the two is asked for; the rest is the best
    alignment that its class has with another one asked for, null if it has none. Rows without codes have none of these.
    """
    rows, classes, best = align(media, is_query)
    best = best.join(classes.select(F.col("cls").alias("query"), "query_id"), "query").drop("query")
    groups = classes.groupBy("root").agg(F.min("class_id").alias("group_id"))
    each = classes.drop("query_id").join(groups, "root").join(best, "cls", "left")
    each = each.select("cls", "class_id", "members", "group_id", F.col("links").alias("n_links"), "query_id", "shift", "votes", "overlap", "bit_error")
    return rows.select("doc_id", F.size("codes").alias("n_codes"), "cls").join(settle(each, "classed").hint("merge"), "cls", "left").drop("cls")


def op3_audio_align(spark: SparkSession, sf_dir: str) -> DataFrame:
    return aligned_rows(documents(spark, sf_dir), F.col("doc_id") % 100 == 0)
