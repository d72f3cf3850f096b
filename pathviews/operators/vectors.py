"""All pairs of vectors within labels, exactly: equal vectors once, blocks of them multiplied by matrix, and pairs near a bound by the plain sum."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.store import settle
from .local import whole_parts

BLOCK = 65_536  # different vectors of a label that a task holds twice
LEAST_BLOCKS = 4
TILE = 2_048
NEAR = 3e-5  # bound of the error of a product of unit vectors in single precision, with rounding to six digits


def regular(vectors: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Rows (vec_id, embedding, label) of labels whose vectors have one length, numbers and a norm, and the rows of all other labels."""
    x = F.col("embedding")
    norm = F.aggregate(x, F.lit(0.0), lambda s, v: s + v.cast("double") * v.cast("double"))
    odd = ~F.coalesce((norm > 1e-12) & (norm < 1e12) & F.col("vec_id").isNotNull(), F.lit(False))  # NaN is above all numbers
    fit = vectors.where("label IS NOT NULL").groupBy("label").agg(F.count_if(odd).alias("odd"), F.min(F.size(x)).alias("lo"), F.max(F.size(x)).alias("hi"))
    labels = [r["label"] for r in fit.where("odd > 0 OR lo <> hi").collect()]
    bad = F.col("label").isin(*labels)
    return (vectors.where(~bad), vectors.where(bad)) if labels else (vectors.where("label IS NOT NULL"), vectors.limit(0))


def block_pairs(classes: DataFrame, work: Callable, columns: str) -> DataFrame:
    """work(x, y, same) on every two blocks of a label, of which x is y for same; rows (head, n, label, embedding).

    x and y are (heads, copies, vectors); work gives record batches.
    """
    most = classes.groupBy("label").count().agg(F.max("count")).first()[0] or 0
    blocks = max(LEAST_BLOCKS, -(-most // BLOCK))
    own = classes.withColumn("b", F.pmod(F.xxhash64("head"), F.lit(blocks)).cast("int"))
    rows = own.select("*", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("o"))
    rows = rows.select(F.concat_ws("/", "label", F.least("b", "o"), F.greatest("b", "o")).alias("part"), (F.col("b") > F.col("o")).alias("second"), (F.col("b") == F.col("o")).alias("same"), "head", "n", "embedding")

    def part(batches) -> Iterator[pa.RecordBatch]:
        for table in whole_parts(batches, least=1):
            table = table.combine_chunks()
            codes = table["part"].combine_chunks().dictionary_encode().indices.to_numpy()
            for code in range(codes[-1] + 1):
                lo, hi = np.searchsorted(codes, [code, code + 1])
                held = table.slice(lo, hi - lo)
                second = held["second"].to_numpy(zero_copy_only=False)
                flat = held["embedding"].combine_chunks().flatten().to_numpy(zero_copy_only=False)
                heads, copies, found = held["head"].to_numpy(), held["n"].to_numpy(), flat.reshape(hi - lo, -1)
                x, y = ((heads[m], copies[m], found[m]) for m in (~second, second))
                same = bool(held["same"][0].as_py())
                yield from work(x, x if same else y, same)

    return rows.repartition("part").sortWithinPartitions("part").mapInArrow(part, columns)


def unit(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.float64)
    return (x / np.sqrt((x * x).sum(1, keepdims=True))).astype(np.float32)


def plain_cosine(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Cosine of rows, summed in order as the column expression does."""
    x, y = x.astype(np.float64), y.astype(np.float64)
    xy, xx, yy = np.zeros(len(x)), np.zeros(len(x)), np.zeros(len(x))
    for i in range(x.shape[1]):
        xy, xx, yy = xy + x[:, i] * y[:, i], xx + x[:, i] * x[:, i], yy + y[:, i] * y[:, i]
    return xy / np.sqrt(xx * yy)


def tiles(x: np.ndarray, y: np.ndarray, same: bool) -> Iterator[tuple[int, int, np.ndarray]]:
    """(first row, first column, cosines) of tiles; for same those on and above the diagonal."""
    x, y = unit(x), unit(y)
    for i in range(0, len(x), TILE):
        for j in range(i if same else 0, len(y), TILE):
            yield i, j, x[i : i + TILE] @ y[j : j + TILE].T


def count_above(vectors: DataFrame, bound: float) -> DataFrame:
    """(label, pairs): pairs of rows of a label with a cosine above a bound below 1, of regular vectors."""
    classes = settle(vectors.groupBy("label", "embedding").agg(F.min("vec_id").alias("head"), F.count("*").alias("n")), "vectors")

    def work(x, y, same):
        total = 0
        weighted = x[1].max(initial=1) > 1 or y[1].max(initial=1) > 1
        for i, j, c in tiles(x[2], y[2], same):
            sure, close = c > bound + NEAR, np.abs(c - bound) <= NEAR
            if same and i == j:
                sure, close = np.triu(sure, 1), np.triu(close, 1)
            a, b = np.nonzero(close)
            a, b = a + i, b + j
            good = plain_cosine(x[2][a], y[2][b]) > bound
            total += int((x[1][a] * y[1][b])[good].sum())
            if weighted:
                total += int(x[1][i : i + TILE].astype(np.float64) @ (sure.astype(np.float64) @ y[1][j : j + TILE].astype(np.float64)))
            else:
                total += int(np.count_nonzero(sure))
        if len(x[0]):
            yield pa.RecordBatch.from_arrays([pa.array([x[0][0]], pa.int64()), pa.array([total], pa.int64())], names=["head", "pairs"])

    between = block_pairs(classes, work, "head long, pairs long").join(classes.select("head", "label"), "head").select("label", "pairs")
    within = classes.where("n > 1").select("label", F.expr("n * (n - 1) div 2").alias("pairs"))
    return between.union(within).groupBy("label").agg(F.sum("pairs").alias("pairs")).where("pairs > 0")


def nearest(vectors: DataFrame, k: int, cosine: Callable) -> DataFrame:
    """(a, b): for each regular row its k nearest of its label by a cosine rounded to six digits, ties by id."""
    ids = F.slice(F.array_sort(F.collect_set("vec_id")), 1, k + 1)  # one may be the row itself
    classes = settle(vectors.groupBy("label", "embedding").agg(F.min("vec_id").alias("head"), F.count("*").alias("n"), ids.alias("ids")), "vectors")

    def work(x, y, same):
        sides = [(x, y, same, False)] + ([] if same else [(y, x, False, True)])
        best = [np.full((len(s[0][0]), k), -2, np.float32) for s in sides]
        found: list[list] = [[] for _ in sides]
        ux, uy = unit(x[2]), unit(y[2])
        for i in range(0, len(ux), TILE):
            for j in range(0, len(uy), TILE):
                c = ux[i : i + TILE] @ uy[j : j + TILE].T
                if same and i == j:
                    np.fill_diagonal(c, -2)
                for side, (at, off, d) in enumerate(((i, j, c), (j, i, c.T))[: len(sides)]):
                    mine = best[side][at : at + len(d)]
                    a, b = np.nonzero(d >= np.maximum(mine[:, -1:] - NEAR, -1.5))
                    if len(a) > 8 * k * len(d):  # the first tiles of a row
                        top = -np.partition(-d, min(k, d.shape[1]) - 1, axis=1)[:, : min(k, d.shape[1])]
                        least = top.min(1, keepdims=True) if top.shape[1] == k else np.full((len(d), 1), -1.5)
                        a, b = np.nonzero(d >= np.maximum(np.maximum(mine[:, -1:], least) - NEAR, -1.5))
                    if len(a):
                        v = d[a, b]
                        order = np.lexsort((-v, a))
                        rank = np.arange(len(a)) - np.searchsorted(a[order], a[order])
                        head = rank < k
                        tops = np.full((len(d), k), -2, np.float32)
                        tops[a[order][head], rank[head]] = v[order][head]
                        best[side][at : at + len(d)] = -np.sort(-np.concatenate([mine, tops], 1), 1)[:, :k]
                        found[side].append((a + at, b + off, v))
        for (left, right, _, _), top, got in zip(sides, best, found, strict=True):
            if got:
                a, b, v = (np.concatenate(c) for c in zip(*got, strict=True))
                good = v >= top[a, -1] - NEAR
                yield pa.RecordBatch.from_arrays([pa.array(left[0][a[good]]), pa.array(right[0][b[good]]), pa.array(v[good])], names=["a", "b", "near"])

    met = settle(block_pairs(classes, work, "a long, b long, near float"), "near")
    bar = met.groupBy("a").agg(F.get(F.sort_array(F.collect_list("near"), asc=False), F.lit(k - 1)).alias("bar"))
    met = met.join(bar, "a").where(F.col("bar").isNull() | (F.col("near") >= F.col("bar") - F.lit(2 * NEAR))).select("a", "b")
    met = met.union(classes.where("n > 1").select("head", "head"))
    of = lambda n: classes.select(F.col("head").alias(n), F.col("embedding").alias(f"{n}_vector"), F.col("ids").alias(f"{n}_ids"))
    scored = met.join(of("a").drop("a_ids"), "a").join(of("b"), "b").select("a", F.round(cosine("a_vector", "b_vector"), 6).alias("c"), F.explode("b_ids").alias("id"))
    tops = scored.groupBy("a").agg(F.slice(F.array_sort(F.collect_list(F.struct((-F.col("c")).alias("far"), "id"))), 1, k + 1).alias("tops"))
    rows = vectors.join(classes.select("label", "embedding", F.col("head").alias("a")), ["label", "embedding"]).select("vec_id", "a")
    others = F.slice(F.filter(F.transform("tops", lambda t: t["id"]), lambda i: i != F.col("vec_id")), 1, k)
    return rows.join(tops, "a").select(F.col("vec_id").alias("a"), F.explode(others).alias("b"))
