"""Words of whole Arrow batches as 64-bit hashes, in numpy on the UTF-8 bytes.

A batch is walked in strides that fit a core's cache, cut at separators or at the
ends of texts, so memory is bounded however long a text is.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa

SLICE = 1 << 21  # bytes of text handled at once
STRIDE = 1 << 17  # bytes hashed at once
MULTIPLIER = 0x9E3779B97F4A7C15


def finish(x: np.ndarray) -> np.ndarray:
    """Spread the bits of 64-bit numbers (the public splitmix64 finaliser)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def combine(*parts: np.ndarray) -> np.ndarray:
    """Order-sensitive 64-bit hash of several columns of hashes."""
    out = np.zeros(len(parts[0]), np.uint64)
    for p in parts:
        out = finish(out * np.uint64(MULTIPLIER) + p + np.uint64(0x632BE59BD9B4E019))
    return out


def byte_table(separators: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(is a separator, value of a byte with A-Z lowered)."""
    sep = np.zeros(256, bool)
    sep[list(separators)] = True
    code = np.arange(256)
    code[65:91] += 32
    return sep, finish((code + 1).astype(np.uint64) * np.uint64(MULTIPLIER))


SPACES = bytes([32, 9, 10, 11, 12, 13])
_POWERS: list[tuple[np.ndarray, np.ndarray]] = []


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """At least n powers of the multiplier modulo 2**64 and their inverses; the longest made so far are kept."""
    if not _POWERS or len(_POWERS[0][0]) < n:
        size = max(STRIDE * 2, 1 << int(n).bit_length())
        inverse = pow(MULTIPLIER, -1, 1 << 64)
        up, down = np.empty(size, np.uint64), np.empty(size, np.uint64)
        up[0] = down[0] = 1
        done = 1
        while done < size:  # doubling: the next block is this block times a power
            m = min(done, size - done)
            up[done : done + m] = up[:m] * np.uint64(pow(MULTIPLIER, done, 1 << 64))
            down[done : done + m] = down[:m] * np.uint64(pow(inverse, done, 1 << 64))
            done += m
        _POWERS[:] = [(up, down)]
    return _POWERS[0]


@dataclass
class Words:
    """Words of a batch in order: hash, place of the first byte, byte length, and the bounds of each text's words."""

    hashes: np.ndarray
    starts: np.ndarray
    lengths: np.ndarray
    bounds: np.ndarray  # words of text i are bounds[i]:bounds[i+1]
    offsets: np.ndarray  # bytes of text i are offsets[i]:offsets[i+1]
    data: np.ndarray


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary column; nulls count as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    raw = pa.types.is_binary(column.type) or pa.types.is_large_binary(column.type)
    column = column.cast(pa.large_binary() if raw else pa.large_string()).fill_null(b"" if raw else "")
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    data = column.buffers()[2]
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data, offsets


def scan(column: pa.Array, separators: bytes = SPACES) -> Words:
    """Words (runs of bytes that are no separators) of each text, A-Z lowered."""
    sep, value = byte_table(separators)
    data, offsets = text_bytes(column)
    if len(column) == 0:
        none = np.zeros(0, np.int64)
        return Words(none.astype(np.uint64), none, none, np.zeros(1, np.int64), np.zeros(1, np.int64), data)
    first, last = int(offsets[0]), int(offsets[-1])
    found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    at = first
    while at < last:
        end = min(at + STRIDE, last)
        if end < last:  # move the cut to the end of a text or behind a separator
            i = int(np.searchsorted(offsets, end, "right")) - 1
            back = int(offsets[i])
            if back <= at:
                back = end
                while back < last and not sep[data[back - 1]] and back < int(offsets[i + 1]):
                    ahead = data[back : min(back + 65536, int(offsets[i + 1]))]
                    hit = np.flatnonzero(sep[ahead])
                    back = back + int(hit[0]) + 1 if len(hit) else back + len(ahead)
            end = back
        b = data[at:end]
        gap = sep[b]
        begins = ~gap
        begins[1:] &= gap[:-1]
        inner = offsets[np.searchsorted(offsets, at, "left") : np.searchsorted(offsets, end, "left")] - at
        begins[inner] = ~gap[inner]
        s = np.flatnonzero(begins)
        stops = np.empty(len(b), bool)
        stops[:-1] = gap[1:]
        stops[-1] = True
        stops[inner[inner > 0] - 1] = True
        e = np.flatnonzero(stops & ~gap) + 1
        up, down = powers(len(b) + 1)
        total = np.zeros(len(b) + 1, np.uint64)
        np.cumsum(value[b] * up[: len(b)], out=total[1:])
        h = finish((total[e] - total[s]) * down[s] + (e - s).astype(np.uint64))
        found.append((h, s + at, e - s))
        at = end
    h, s, n = (np.concatenate([f[i] for f in found]) if found else np.zeros(0, np.int64) for i in range(3))
    bounds = np.searchsorted(s, offsets, "left")
    return Words(h.astype(np.uint64), s, n, bounds, offsets, data)


def slices(batch: pa.RecordBatch, text: str, limit: int = SLICE):
    """Cut a batch so that each part holds about `limit` bytes of text, or one longer text."""
    _, offsets = text_bytes(batch.column(batch.schema.get_field_index(text)))
    at, n = 0, batch.num_rows
    while at < n:
        to = int(np.searchsorted(offsets, offsets[at] + limit, "right")) - 1
        to = min(max(to, at + 1), n)
        yield batch.slice(at, to - at)
        at = to


def windows(words: Words, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of `size` words inside each text, with bounds per text; a text with fewer words gives one run of them all."""
    h, bounds = words.hashes, words.bounds
    counts = np.diff(bounds)
    made = np.where(counts >= size, counts - size + 1, np.minimum(counts, 1))
    out_bounds = np.concatenate([[0], np.cumsum(made)])
    out = np.empty(int(out_bounds[-1]), np.uint64)
    if len(h) >= size:
        n = len(h) - size + 1
        run = combine(*(h[i : n + i] for i in range(size)))
        text_of = np.repeat(np.arange(len(counts)), np.where(counts >= size, made, 0))
        if len(text_of):
            long_bounds = np.concatenate([[0], np.cumsum(np.where(counts >= size, made, 0))])
            place = np.arange(len(text_of)) - long_bounds[text_of]
            out[out_bounds[text_of] + place] = run[bounds[text_of] + place]
    for i in np.flatnonzero((counts > 0) & (counts < size)):
        part = h[bounds[i] : bounds[i + 1]]
        out[out_bounds[i]] = combine(*(part[j : j + 1] for j in range(len(part))), np.array([len(part)], np.uint64))[0]
    return out, out_bounds


def distinct_within(values: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of each text in ascending order, with their bounds."""
    owner = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    order = np.lexsort((values, owner))
    v, o = values[order], owner[order]
    keep = np.ones(len(v), bool)
    keep[1:] = (v[1:] != v[:-1]) | (o[1:] != o[:-1])
    v, o = v[keep], o[keep]
    return v, np.searchsorted(o, np.arange(len(bounds)), "left")


def long_lists(values: np.ndarray, bounds: np.ndarray) -> pa.Array:
    """One list of 64-bit integers per text."""
    return pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(values.view(np.int64) if values.dtype == np.uint64 else values))
