"""Fingerprints against plain sums, and alignments against a plain comparison of all pairs with a query."""

import math
from collections import Counter, defaultdict

import numpy as np
from pyspark.sql import functions as F

from pathviews.llm import audio_align as a

def plain_codes(frames):
    out = []
    for t in range(len(frames) - a.WIDEST + 1):
        code = 0
        for shape, lo, high, wide in a.filters():
            hi = min(12, lo + high)
            mid, half = (lo + hi) // 2, wide // 2
            box = lambda b, e, x, y, t=t: int(frames[t + b : t + e, x:y].sum()) / a.UNIT
            p, q = {
                0: lambda: (box(0, wide, lo, hi), box(0, wide, 0, 12) / 6),
                1: lambda: (box(0, wide, lo, mid), box(0, wide, mid, hi)),
                2: lambda: (box(0, half, lo, hi), box(half, wide, lo, hi)),
                3: lambda: (box(0, half, lo, mid) + box(half, wide, mid, hi), box(half, wide, lo, mid) + box(0, half, mid, hi)),
            }[shape]()
            level = sum(math.log((1 + p) / (1 + q)) > x for x in (-0.15, 0, 0.15))
            code = code << 2 | (0, 1, 3, 2)[level]
        out.append(code)
    return out


def own_codes(media):
    data = np.frombuffer(media if isinstance(media, bytes) else media.encode(), np.uint8)
    return tuple(a.codes(a.chroma(data, np.array([0, len(data)]))[0]).tolist()) if len(data) else ()


def overlap_of(x, y, shift):
    return max(0, -shift), min(len(x), len(y) - shift)


def error(x, y, shift):
    lo, hi = overlap_of(x, y, shift)
    return sum((x[i] ^ y[i + shift]).bit_count() for i in range(lo, hi)) / (32 * (hi - lo))


def plain(rows):
    """Rows (doc_id, n_codes, class_id, members, group_id) of a comparison of all queries with all classes, and the error of each aligned pair at each offset."""
    classes = defaultdict(list)
    for i, text in rows:
        if codes := own_codes(text or ""):
            classes[codes].append(i)
    least = lambda ids: min((i for i in ids if i is not None), default=None)
    asked = [c for c, ids in classes.items() if any(i is not None and i % 100 == 0 for i in ids)]
    group, errors = {c: {c} for c in classes}, defaultdict(set)
    for x in asked:
        for y in classes:
            shifts = range(1 - len(x), len(y)) if x != y else ()
            bounds = {s: overlap_of(x, y, s) for s in shifts}
            tried = [s for s, (lo, hi) in bounds.items() if hi - lo >= min(a.LEAST_OVERLAP, len(x), len(y))]
            for s in tried:
                if error(x, y, s) <= a.MOST_ERROR:
                    errors[least(i for i in classes[x] if i is not None and i % 100 == 0), least(classes[y]), s].add((round(error(x, y, s), 6), bounds[s][1] - bounds[s][0]))
                    if group[x] is not group[y]:
                        group[x] |= group[y]
                        for c in group[y]:
                            group[c] = group[x]
    low = lambda c: least(i for g in group[c] for i in classes[g])
    out = Counter()
    for i, text in rows:
        c = own_codes(text or "")
        out[(i, len(c), least(classes[c]), len(classes[c]), low(c)) if c else (i, 0, None, None, None)] += 1
    return out, errors


def test_codes_equal_plain_sums():
    rng = np.random.default_rng(5)
    tone = 128 + 90 * np.sin(np.arange(9000) * np.repeat(rng.uniform(0.1, 1.5, 30), 300))
    frames, bounds = a.chroma(tone.astype(np.uint8), np.array([0, 9000]))
    got = a.codes(frames).tolist()
    assert got == plain_codes(frames) and len(got) == bounds[-1] - a.WIDEST + 1 > 200 and len(set(got)) > 100


def test_codes_do_not_depend_on_the_batch():
    rng = np.random.default_rng(6)
    data = rng.integers(0, 256, 60_000, dtype=np.uint8)
    cuts = np.array([0, 9_000, 9_000, 9_050, 41_007, 60_000])
    frames, bounds = a.chroma(data, cuts)
    for i in range(5):
        alone, _ = a.chroma(data[cuts[i] : cuts[i + 1]], np.array([0, cuts[i + 1] - cuts[i]]))
        assert (alone == frames[bounds[i] : bounds[i + 1]]).all()


def test_rows_equal_plain(spark, rows):
    words = [f"{i * 7919 % 10007:x}" for i in range(500)]
    song = " ".join(words)
    extra = [(500, song), (501, song[a.HOP * 6 :]), (502, song), (600, song[a.HOP * 3 : a.HOP * 40]), (601, "x" * 50 + song[: a.HOP * 35]), (None, song), (602, song[a.HOP * 36 :])]
    extra += [(700 + k, song[: 900 + 60 * k] + "other " * (40 + k)) for k in range(0, 100, 4)]
    small = [(i, t) for i, t, *_ in rows if i is None or len(t or "") < 2000] + extra
    frame = spark.createDataFrame([(i, t, 1, "m") for i, t in small], "doc_id long, text string, shift int, query_id string").repartition(3)
    got = a.aligned_rows(frame, F.col("doc_id") % 100 == 0).collect()
    want, errors = plain(small)
    assert Counter((r["doc_id"], r["n_codes"], r["class_id"], r["members"], r["group_id"]) for r in got) == want
    aligned = {(q, m) for q, m, _ in errors}
    for r in got:
        if r["query_id"] is not None:
            assert (r["bit_error"], r["overlap"]) in errors[r["query_id"], r["class_id"], r["shift"]] and r["votes"] > 0, (r, {k: v for k, v in errors.items() if k[1] == r["class_id"]})
    assert {r["class_id"] for r in got if r["query_id"] is not None} >= {m for q, m in aligned if sum(1 for x in aligned if x[1] == m) == 1} - {q for q, _ in aligned}
    of = {r["doc_id"]: r for r in got}
    assert of[501]["group_id"] == of[602]["group_id"] == of[500]["group_id"] and of[502]["class_id"] == 500 and of[501]["shift"] in (-6, -3)
    assert a.aligned_rows(frame.select(F.col("doc_id").cast("string"), F.encode("text", "utf-8").alias("text")), F.col("doc_id") == "500").count() == len(small)


def test_many_copies_make_few_pairs(spark):
    """Near copies of one recording, many asked for, are compared with pivots only and end in one group."""
    song = " ".join(f"{i * 7919 % 10007:x}" for i in range(400))
    media = [(100 * k, song[: 600 + k] + f"{k:x}" * 3 + song[600 + k :]) for k in range(60)]
    rows, classes, best = a.align(spark.createDataFrame(media, "doc_id long, text string"), F.lit(True))
    assert classes.select("root").distinct().count() == 1 and best.count() < 300 and classes.count() > 40


def test_recall_of_altered_recordings(spark):
    """Copies off the grid of hops, cut, or with noise, against the least bit error over all offsets: nine in ten that align are found, and no other."""
    rng = np.random.default_rng(7)
    song = lambda n: (128 + 60 * np.sin(np.arange(n) * np.repeat(rng.uniform(0.06, 1.5, n // 400 + 1), 400)[:n]) + 30 * np.sin(np.arange(n) * np.repeat(rng.uniform(0.06, 1.5, n // 250 + 1), 250)[:n]))
    pcm = lambda x: np.clip(np.rint(x), 0, 255).astype(np.uint8).tobytes()
    media, n = [], 40
    for k in range(n):
        x = song(6000 + 50 * k)
        other = {0: x[37 + k :], 1: x[2000 + 11 * k : 5000], 2: x + rng.normal(0, 4, len(x)), 3: 128 + (x - 128) * 0.7}[k % 4]
        media += [(100 * k, bytearray(pcm(x))), (100 * k + 1, bytearray(pcm(other)))]
    assert any(255 in m for _, m in media) or any(m.count(0xC3) for _, m in media)  # not UTF-8
    _, classes, best = a.align(spark.createDataFrame(media, "doc_id long, text binary"), F.col("doc_id") % 100 == 0)
    ids = {r["cls"]: r["class_id"] for r in classes.collect()}
    got = {(ids[r["query"]], ids[r["cls"]]) for r in best.collect()}
    codes = {i: own_codes(bytes(m)) for i, m in media}
    alike = set()
    for q in range(0, 100 * n, 100):
        for i in codes:
            x, y = codes[q], codes[i]
            if i // 100 == q // 100 and i != q:
                least = min(error(x, y, s) for s in range(-len(x) + 16, len(y) - 15))
                if least <= a.MOST_ERROR:
                    alike.add((q, i))
    assert len(alike) >= 0.9 * n and len(got & alike) >= 0.9 * len(alike)
    assert all(i // 100 == q // 100 for q, i in got)


def least_error(x, y):
    """(error, -overlap, distance, shift) of the best of all offsets that meet the threshold, or None."""
    m = min(len(x), len(y), a.LEAST_OVERLAP)
    tried = [(error(x, y, s), s) for s in range(m - len(x), len(y) - m + 1)]
    return min(((e, overlap_of(x, y, s)[0] - overlap_of(x, y, s)[1], abs(s), s) for e, s in tried if e <= a.MOST_ERROR), default=None)


def test_recordings_without_a_key_are_linked(spark):
    """Every pair within the threshold is a link, also where no two codes LAG hops apart are equal in both (F12)."""
    text = lambda k, n: " ".join(f"{(i * 7919 + k * 104_729) % 10007:x}" for i in range(n))
    media = [(i, text(i, 20 + i % 50)) for i in range(0, 300, 4)] + [(1, None), (2, ""), (3, "x"), (5, "x" * 400), (7, "x" * 900), (9, text(100, 40)), (400, "x" * 700)]
    codes = {i: own_codes(t) for i, t in media if t}
    want, keyless = {}, 0
    for q in (i for i in codes if i % 100 == 0):
        keys = set(zip(codes[q], codes[q][a.LAG :], strict=False))
        for i, y in codes.items():
            if y != codes[q] and (best := least_error(codes[q], y)):
                want[q, i] = best
                keyless += not keys & set(zip(y, y[a.LAG :], strict=False))
    assert keyless > 10
    frame = spark.createDataFrame(media, "doc_id long, text string").repartition(3)
    asked = F.col("doc_id") % 100 == 0
    got = {r["doc_id"]: r for r in a.aligned_rows(frame, asked).collect()}
    for i, _ in media:
        best = min(((*v[:2], q, *v[2:]) for (q, j), v in want.items() if j == i), default=None)
        r = got[i]
        assert (r["query_id"] is None) == (best is None), i
        assert best is None or (r["bit_error"], -r["overlap"], r["query_id"], r["shift"]) == (round(best[0], 6), best[1], best[2], best[4])
    of = {i: min(j for j in codes if codes[j] == codes[i]) for i in codes}
    linked = {frozenset((q, of[i])) for q, i in want}
    assert {i: r["n_links"] for i, r in got.items()} == {i: sum(of[i] in pair for pair in linked) if i in codes else None for i, _ in media}
    classes, links = a.pairs(frame, asked)
    ids = {r["cls"]: r["class_id"] for r in classes.collect()}
    assert {(ids[r["query"]], ids[r["cls"]]): (r["bit_error"], -r["overlap"], r["shift"]) for r in links.collect()} == {(q, i): (round(v[0], 6), v[1], v[3]) for (q, i), v in want.items() if of[i] == i}


def test_blocks_do_not_change_rows(spark, monkeypatch):
    text = lambda k, n: " ".join(f"{(i * 7919 + k * 104_729) % 10007:x}" for i in range(n))
    frame = spark.createDataFrame([(i, text(i, 20 + i % 50)) for i in range(0, 600, 4)], "doc_id long, text string")
    whole = Counter(a.aligned_rows(frame, F.col("doc_id") % 20 == 0).collect())
    monkeypatch.setattr(a, "BLOCK", 900)
    monkeypatch.setattr(a, "QUERY_BLOCK", 500)
    assert Counter(a.aligned_rows(frame, F.col("doc_id") % 20 == 0).collect()) == whole


def test_pairs_of_pieces_and_of_long_recordings(monkeypatch):
    """Recordings cut into pieces, and pairs of long ones, against a plain comparison at all offsets."""
    rng = np.random.default_rng(3)
    some = np.array([0x55555555, 0x55545555, 0x0F0F3355, 0x55005500, 0xFFFF1234], np.uint32)
    made = lambda n: rng.choice(some, n, p=[0.3, 0.3, 0.2, 0.1, 0.1]) ^ (rng.random(n) < 0.5).astype(np.uint32)
    xs = [made(n) for n in (5, 6, 7, 9, 15, 16, 17, 33, 60, 100, 200)]
    ys = [made(n) for n in (5, 7, 12, 16, 20, 40, 90, 130, 300)]
    ys += [np.concatenate([made(11 * k), x[k % 4 :], made(40)]) for k, x in enumerate(xs)]
    want = {(i, j): best for i, x in enumerate(xs) for j, y in enumerate(ys) if (best := least_error(x.tolist(), y.tolist()))}
    assert len(xs) < len(want) < len(xs) * len(ys)
    for piece, long in ((a.PIECE, a.LONG), (64, a.LONG), (64, 40)):
        monkeypatch.setattr(a, "PIECE", piece)
        monkeypatch.setattr(a, "LONG", long)
        got = [((q, c), (e, -n, abs(s), s)) for batch in a.pairs_of(xs, ys) for q, c, e, n, s in zip(*(v.tolist() for v in batch), strict=True)]
        assert len(got) == len(want) and dict(got) == want


def test_few_sums_are_made_beside_those_asked_for(monkeypatch):
    """Transforms are as long as the recordings of a tile need: fewer than one and a half sums are made for each offset asked for (1.54 before)."""
    rng = np.random.default_rng(4)
    made = lambda n: [rng.integers(0, 1 << 32, k, dtype=np.uint32) for k in np.exp(rng.normal(3.8, 1, n)).astype(int) + 5]
    xs, ys = made(300), made(600)
    nx, ny = np.array([len(x) for x in xs])[:, None], np.array([len(y) for y in ys])
    asked = (nx + ny - 2 * np.minimum(np.minimum(nx, ny), a.LEAST_OVERLAP) + 1).sum()
    count, inverse = [0], np.fft.irfft

    def counted(z, n, **how):
        count[0] += n * z[0].size
        return inverse(z, n, **how)

    monkeypatch.setattr(np.fft, "irfft", counted)
    list(a.pairs_of(xs, ys))
    assert asked < count[0] < 1.5 * asked, count[0] / asked


def test_pieces_at_every_place(monkeypatch):
    """Offsets at the ends of pieces are found, and each belongs to one piece only."""
    rng = np.random.default_rng(8)
    y = rng.integers(0, 1 << 32, 500, dtype=np.uint32)
    for size, piece in ((20, 64), (33, 128), (90, 64)):
        monkeypatch.setattr(a, "PIECE", piece)
        xs = [np.concatenate([rng.integers(0, 1 << 32, max(0, -s), dtype=np.uint32), y[max(0, s) : s + size]]) for s in range(16 - size, 500 - 15)]
        got = Counter((i, s) for _ in (0,) for i, _, bits, _, shift in a.correlated(xs, [y]) for i, s, b in zip(i.tolist(), shift.tolist(), bits.tolist(), strict=True) if b == 0)
        assert got == Counter({(i, s): 1 for i, s in enumerate(range(16 - size, 500 - 15))})


def test_each_unit_has_a_task_of_its_own(spark):
    for count in (1, 41, 100):
        names = a.one_a_partition(spark, count)
        tasks = names.select("place", "name").repartition(count, "name").select(F.spark_partition_id().alias("task"), "place").collect()
        assert len(tasks) == len({r["task"] for r in tasks}) == len({r["place"] for r in tasks}) == count


def test_empty_table(spark):
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert a.aligned_rows(empty, F.col("doc_id") % 100 == 0).collect() == []
