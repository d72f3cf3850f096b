"""Streams that arrive in several batches: late rows, joins, states per key, and views kept up to date."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..lang.automata import Nfa
from ..plans.store import fresh_path, shared_folder


def arrivals(parts: list[DataFrame]) -> DataFrame:
    """A stream of the parts, one after the other, a batch each."""
    spark = parts[0].sparkSession
    path = fresh_path(spark, "arrivals")
    for i, part in enumerate(parts):  # a part's rows are one file, as the source takes a file a batch
        part.coalesce(1).write.mode("append").parquet(path)
        if i + 1 < len(parts):
            _tick(spark, path)
    return spark.readStream.schema(parts[0].schema).option("maxFilesPerTrigger", 1).parquet(path)


def _tick(spark: SparkSession, path: str) -> None:
    """Wait until a new file gets a later time than those there, by which the source orders files."""
    import time

    jvm, conf = spark.sparkContext._jvm, spark.sparkContext._jsc.hadoopConfiguration()
    folder = jvm.org.apache.hadoop.fs.Path(path)
    last = max(s.getModificationTime() for s in folder.getFileSystem(conf).listStatus(folder))
    while int(time.time() * 1000) <= last + 20:
        time.sleep(0.02)


def join_static(stream: DataFrame, static: DataFrame, left: str, right: str) -> DataFrame:
    """Rows of the stream with the row of a static table of the same key."""
    return stream.join(static, stream[left] == static[right])


def followed_within(first: DataFrame, second: DataFrame, key: str, gap: str) -> DataFrame:
    """(key, first_id, second_id) of events of two streams (event_id, key, at), the second at most a gap after the first; the watermarks bound the state."""
    a = first.select(F.col(key).alias("k"), F.col("event_id").alias("first_id"), F.col("at").alias("a"))
    b = second.select(F.col(key).alias("l"), F.col("event_id").alias("second_id"), F.col("at").alias("b"))
    return a.join(b, F.expr(f"k = l AND b > a AND b <= a + INTERVAL {gap}")).select(F.col("k").alias(key), "first_id", "second_id")


def automaton_hits(stream: DataFrame, nfa: Nfa, key: str, order: str, label: str) -> DataFrame:
    """(key, hits): how many events of a key end a path of the query that starts at any event of it; states are kept across batches.

    Events of a key must arrive in order over batches; those of one batch are sorted.
    """
    nfa = nfa.trim()
    starts, finals = frozenset(nfa.starts), frozenset(nfa.finals)
    moves: dict[tuple[int, str], set[int]] = {}
    for s, a, t in nfa.triples():
        moves.setdefault((s, a), set()).add(t)

    def fold(keys: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        live, hits = (set(state.get[0]), state.get[1]) if state.exists else (set(), 0)
        for name in pd.concat(list(frames)).sort_values(order)[label]:
            live = {t for s in live | starts for t in moves.get((s, name), ())}
            hits += bool(live & finals)
        state.update((sorted(live), hits))
        yield pd.DataFrame({key: [keys[0]], "hits": [hits]})

    kind = stream.schema[key].dataType.simpleString()
    return stream.groupBy(key).applyInPandasWithState(fold, f"{key} {kind}, hits long", "live array<int>, hits long", "update", GroupStateTimeout.NoTimeout)


def keep_two_step_view(edges: DataFrame, first: str, second: str) -> DataFrame:
    """(src, dst) of paths `first.second` over a stream of edges (src, label, dst), each batch adding only what it makes new.

    A batch that is run again replaces its own rows.
    """
    spark = edges.sparkSession
    path = f"{shared_folder(spark)}/delta-{uuid.uuid4().hex}"
    pair = "src long, dst long"

    def stored(name: str, batch: int) -> DataFrame:
        all_ = spark.read.schema("src long, label string, dst long, batch int" if name == "edges" else f"{pair}, batch int")
        return all_.parquet(f"{path}/{name}").where(F.col("batch") < batch)

    def step(batch: DataFrame, number: int) -> None:
        batch = batch.select("src", "label", "dst").distinct()
        batch.write.mode("overwrite").parquet(f"{path}/edges/batch={number}")
        new = spark.read.schema("src long, label string, dst long").parquet(f"{path}/edges/batch={number}")
        old = stored("edges", number).select("src", "label", "dst") if number else new.limit(0)
        one = lambda e, c, d: e.where(F.col("label") == (first if c == "src" else second)).select(F.col("src").alias(c), F.col("dst").alias(d))
        made = one(new, "src", "mid").join(one(old.union(new), "mid", "dst"), "mid").union(one(old, "src", "mid").join(one(new, "mid", "dst"), "mid")).select("src", "dst").distinct()
        if number:
            made = made.join(stored("pairs", number).select("src", "dst"), ["src", "dst"], "left_anti")
        made.write.mode("overwrite").parquet(f"{path}/pairs/batch={number}")

    edges.writeStream.trigger(availableNow=True).option("checkpointLocation", f"{path}/state").foreachBatch(step).start().awaitTermination()
    return spark.read.schema(f"{pair}, batch int").parquet(f"{path}/pairs").select("src", "dst")
