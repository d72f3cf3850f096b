"""Path queries over arrays inside one task: on a graph small enough to be sent to every task, or on parts that no edge leaves."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lang.automata import Nfa

SENT_EDGES = 2_000_000  # a graph of so many edges is sent to the tasks; larger ones go in shuffled rounds
PART_EDGES = 2_000_000  # edges of a part that a task holds
CHUNK = 50_000  # edges of whole parts that are answered together
ROOM = 1 << 23  # rows times origins that are marked at once


def spread(begin: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(which of the rows, place in the table) of every entry of the rows in a compressed table."""
    n = begin[rows + 1] - begin[rows]
    which = np.repeat(np.arange(len(rows)), n)
    return which, np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n) + begin[rows][which]


class Product:
    """Moves of a graph times an automaton that can still lead to an end: a row is a node in a state, and holds the rows one move further.

    src and dst are numbers of nodes; parts, if given, are the first nodes of
    parts that no edge leaves, in order, and a node's reach is sought in its part only.
    """

    def __init__(self, src: np.ndarray, label: np.ndarray, dst: np.ndarray, nfa: Nfa, codes: dict[str, int], nodes: int, parts: np.ndarray | None = None):
        size = nfa.size
        src, dst = src.astype(np.int64), dst.astype(np.int64)
        by = [np.flatnonzero(label == code) for code in range(len(codes))]
        triples = [(s, by[codes[a]], t) for s, a, t in nfa.triples() if a in codes]
        sign = np.concatenate([np.zeros(0, np.int16), *(np.full(len(by[codes[x]]), codes[x], np.int16) for _, x, _ in nfa.triples() if x in codes)])
        none = np.zeros(0, np.int64)
        a = np.concatenate([none, *(src[e] * size + s for s, e, _ in triples)])
        b = np.concatenate([none, *(dst[e] * size + t for _, e, t in triples)])
        rows, place = np.unique(np.concatenate([a, b]), return_inverse=True)
        a, b = place[: len(a)], place[len(a) :]
        ends = np.isin(rows % size, sorted(nfa.finals))
        good = self._backward(a, b, ends)
        kept = good[b]
        a, b, sign = a[kept], b[kept], sign[kept]
        number = np.cumsum(good) - 1
        rows, a, b = rows[good], number[a], number[b]
        order = np.argsort(a, kind="stable")
        self.to = b[order].astype(np.int32)
        self.begin, self.label = np.searchsorted(a[order], np.arange(len(rows) + 1)), sign[order]
        self.node, self.state, self.ends = (rows // size).astype(np.int32), (rows % size).astype(np.int32), ends[good]
        self.origins = np.flatnonzero((rows % size == min(nfa.starts)) & (np.diff(self.begin) > 0)) if nfa.starts else none
        bounds = np.append(parts if parts is not None else [0], nodes)
        mine = np.searchsorted(bounds, self.node[self.origins], "right") - 1
        at = np.searchsorted(rows // size, bounds)
        self.low, self.width = at[mine], at[mine + 1] - at[mine]

    @staticmethod
    def _backward(a: np.ndarray, b: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Rows from which an end can be reached."""
        order = np.argsort(b, kind="stable")
        begin, back = np.searchsorted(b[order], np.arange(len(ends) + 1)), a[order]
        good = ends.copy()
        now = np.flatnonzero(ends)
        while len(now):
            before = np.unique(back[spread(begin, now)[1]])
            now = before[~good[before]]
            good[now] = True
        return good

    def from_starts(self) -> np.ndarray:
        """Rows that some origin reaches."""
        met = np.zeros(len(self.node), bool)
        met[self.origins] = True
        now = self.origins
        while len(now):
            after = np.unique(self.to[spread(self.begin, now)[1]])
            now = after[~met[after]]
            met[now] = True
        return np.flatnonzero(met)

    def reached(self, asked: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(source node, end node), each pair once, of the origins asked for, which are places in `origins`."""
        total = np.cumsum(self.width[asked])
        i = 0
        while i < len(asked):
            j = max(i + 1, int(np.searchsorted(total, (total[i - 1] if i else 0) + ROOM, "right")))
            yield self._batch(asked[i:j])
            i = j

    def _batch(self, asked: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        width = self.width[asked]
        base = np.cumsum(width) - width - self.low[asked]
        seen = np.zeros(int(width.sum()), bool)
        first = np.empty(len(seen), np.int32)
        who, row = np.arange(len(asked)), self.origins[asked]
        seen[base + row] = True
        out = []
        while len(who):
            end = self.ends[row]
            out.append((who[end], self.node[row[end]]))
            which, at = spread(self.begin, row)
            who, row = who[which], self.to[at]
            key = base[who] + row
            new = ~seen[key]
            who, row, key = who[new], row[new], key[new]
            turn = np.arange(len(key), dtype=np.int32)
            first[key] = turn
            one = first[key] == turn
            who, row = who[one], row[one]
            seen[key] = True
        who, node = np.concatenate([o[0] for o in out]), np.concatenate([o[1] for o in out])
        pair = np.unique(who.astype(np.int64) << 32 | node)  # a node may be reached in several final states
        return self.node[self.origins[asked[pair >> 32]]], (pair & 0xFFFFFFFF).astype(np.int32)


def coded(edges: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, dict[str, int], pa.Array]:
    """(src, label, dst) as numbers, the labels' numbers, and the nodes in order of theirs."""
    ends = pa.chunked_array([*edges["src"].chunks, *edges["dst"].chunks], edges["src"].type).combine_chunks().dictionary_encode()
    label = edges["label"].combine_chunks().dictionary_encode()
    n = edges.num_rows
    at = ends.indices.to_numpy(zero_copy_only=False)
    return at[:n], label.indices.to_numpy(zero_copy_only=False), at[n:], {a: i for i, a in enumerate(label.dictionary.to_pylist())}, ends.dictionary


def sent_pairs(edges: DataFrame, nfa: Nfa, origins: DataFrame) -> DataFrame:
    """(src, dst) of a path query from the origins (node): every task gets the graph's moves and answers some of them."""
    spark = edges.sparkSession
    src, label, dst, codes, names = coded(edges.select("src", "label", "dst").toArrow())
    product = Product(src, label, dst, nfa, codes, len(names))
    wanted = origins.select("node").toArrow()["node"]
    asked = np.flatnonzero(pa.compute.is_in(names.take(pa.array(product.node[product.origins])), value_set=wanted.combine_chunks()).to_numpy(zero_copy_only=False))
    sent = spark.sparkContext.broadcast((product, names, asked))
    kind = edges.schema["src"].dataType.simpleString()

    def part(batches):
        product, names, asked = sent.value
        for batch in batches:
            for a, b in product.reached(asked[batch.column(0).to_numpy()]):
                yield pa.RecordBatch.from_arrays([names.take(pa.array(a)), names.take(pa.array(b))], names=["src", "dst"])

    tasks = max(1, min(4 * spark.sparkContext.defaultParallelism, len(asked) // 64))
    return spark.range(0, len(asked), 1, tasks).select((F.col("id")).alias("id")).mapInArrow(part, f"src {kind}, dst {kind}")


def sent_moves(edges: DataFrame, nfa: Nfa) -> DataFrame:
    """(x, s, label, y, t): moves of graph and automaton that lie on some path from its start to its end, each once."""
    spark = edges.sparkSession
    src, label, dst, codes, names = coded(edges.select("src", "label", "dst").distinct().toArrow())
    product = Product(src, label, dst, nfa, codes, len(names))
    sent = spark.sparkContext.broadcast((product, names, pa.array(codes, pa.string()), product.from_starts()))
    kind = edges.schema["src"].dataType.simpleString()

    def part(batches):
        product, names, labels, rows = sent.value
        for batch in batches:
            mine = rows[batch.column(0).to_numpy()]
            which, at = spread(product.begin, mine)
            a, b = mine[which], product.to[at]
            columns = [names.take(pa.array(product.node[a])), pa.array(product.state[a]), labels.take(pa.array(product.label[at])), names.take(pa.array(product.node[b])), pa.array(product.state[b])]
            yield pa.RecordBatch.from_arrays(columns, names=["x", "s", "label", "y", "t"])

    return spark.range(len(sent.value[3])).mapInArrow(part, f"x {kind}, s int, label string, y {kind}, t int")


def parted_pairs(table: pa.Table, nfa: Nfa) -> Iterator[pa.RecordBatch]:
    """(src, dst) of edges (part, src, label, dst) of whole parts, rows of a part together; a node belongs to one part."""
    part = table["part"].combine_chunks().dictionary_encode().indices.to_numpy(zero_copy_only=False).astype(np.int64)
    src, label, dst, codes, names = coded(table)
    home = np.zeros(len(names), np.int64)
    home[src], home[dst] = part, part
    order = np.argsort(home, kind="stable")
    number = np.empty(len(order), np.int64)
    number[order] = np.arange(len(order))
    sorted_home = home[order]
    firsts = np.searchsorted(sorted_home, np.unique(sorted_home))
    product = Product(number[src], label, number[dst], nfa, codes, len(names), firsts)
    for a, b in product.reached(np.arange(len(product.origins))):
        yield pa.RecordBatch.from_arrays([names.take(pa.array(order[a])), names.take(pa.array(order[b]))], names=["src", "dst"])


def whole_parts(batches: Iterator[pa.RecordBatch], least: int = CHUNK) -> Iterator[pa.Table]:
    """Tables of whole parts out of batches that are sorted by part."""
    held, rows, last = [], 0, None
    for batch in batches:
        if not batch.num_rows:
            continue
        part = batch.column("part")
        codes = part.dictionary_encode()
        cut = int(np.searchsorted(codes.indices.to_numpy(), len(codes.dictionary) - 1)) if last is not None and rows >= least and len(codes.dictionary) > 1 else 0
        if rows >= least and (cut or part[0].as_py() != last):
            yield pa.Table.from_batches([*held, batch.slice(0, cut)] if cut else held)
            held, rows, batch = [], 0, batch.slice(cut)
        held.append(batch)
        rows, last = rows + batch.num_rows, part[-1].as_py()
    if held:
        yield pa.Table.from_batches(held)


def evaluate_parts(edges: DataFrame, nfa: Nfa) -> DataFrame | None:
    """(src, dst) of a path query without the empty word over edges (part, src, label, dst) where no edge leaves its part: one shuffle by part.

    None if a part has more edges than a task may hold.
    """
    nfa = nfa.trim().single_start().trim()
    if nfa.starts & nfa.finals:
        raise ValueError("the empty word also answers nodes without edges")
    largest = edges.groupBy("part").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
    if largest > PART_EDGES:
        return None
    kind = edges.schema["src"].dataType.simpleString()

    def part(batches):
        for table in whole_parts(batches):
            yield from parted_pairs(table, nfa)

    return edges.select("part", "src", "label", "dst").repartition("part").sortWithinPartitions("part").mapInArrow(part, f"src {kind}, dst {kind}")
