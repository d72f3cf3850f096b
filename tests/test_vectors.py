"""Block products of vectors equal the comparison of each two."""

import numpy as np

from pathviews.operators import vectors
from pathviews.sources import graphs as g
from pathviews.workloads.relational import op_vector_cosine


def made(spark, tmp_path, odd=False):
    rng = np.random.default_rng(3)
    rows = [(i, [float(np.float32(x)) for x in rng.normal(size=8)], i % 3) for i in range(400)]
    rows += [(1000 + i, rows[i % 5][1], rows[i % 5][2]) for i in range(40)]
    if odd:
        rows += [(2000, [1.0, float("nan"), *[0.5] * 6], 1), (2001, [0.5] * 7 + [None], 2)]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").repartition(3)
    frame.write.parquet(f"{tmp_path}/{odd}/embeddings.parquet")
    return spark.read.parquet(f"{tmp_path}/{odd}/embeddings.parquet"), f"{tmp_path}/{odd}"


def test_blocks_equal_plain(spark, tmp_path):
    for odd in (False, True):
        frame, folder = made(spark, tmp_path, odd)
        want = {(g.KIND["vector"] * g.SCALE + r.a, g.KIND["vector"] * g.SCALE + r.b) for r in g.knn_plain(frame, 3).collect()}
        got = [(r.src, r.dst) for r in g.knn_graph(spark, folder).collect()]
        assert len(got) == len(set(got)) and set(got) == want
        x = frame.alias("x").join(frame.alias("y"), "label").where("x.vec_id < y.vec_id").where(g.cosine("x.embedding", "y.embedding") > 0.2)
        assert {tuple(r) for r in op_vector_cosine(spark, folder).collect()} == {tuple(r) for r in x.groupBy("label").count().collect()}


def test_equal_vectors_are_compared_once(spark, tmp_path):
    frame, _ = made(spark, tmp_path)
    seen = []
    vectors.block_pairs, kept = (lambda classes, *a: (seen.append(classes.count()), kept(classes, *a))[1]), vectors.block_pairs
    try:
        vectors.count_above(frame, 0.2)
    finally:
        vectors.block_pairs = kept
    assert seen == [400]
