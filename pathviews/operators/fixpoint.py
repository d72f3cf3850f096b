"""Rounds of product steps over frames, and the ledger of what they read."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from ..lang.automata import Nfa
from ..plans.store import settle

COMPACT = 8


@dataclass
class Ledger:
    """Base accesses by round: nodes probed, edges fetched, labels loaded, view rows read."""

    query: str = ""
    strategy: str = ""
    rows: list[tuple[int, int, int, int, int]] = field(default_factory=list)

    def note(self, round_: int, probes: int = 0, edges: int = 0, labels: int = 0, views: int = 0) -> None:
        self.rows.append((round_, probes, edges, labels, views))

    def total(self, column: str) -> int:
        return sum(r[("round", "probes", "edges", "labels", "views").index(column)] for r in self.rows)

    def base_read_ratio(self, edges: int) -> float:
        """Edges read as a share of the `edges` of the base graph."""
        return self.total("edges") / max(edges, 1)

    @property
    def rounds(self) -> int:
        return max((r[0] for r in self.rows), default=0)

    def frame(self, spark: SparkSession) -> DataFrame:
        schema = "query string, strategy string, round int, probes long, edges_fetched long, labels_loaded int, view_rows long"
        return spark.createDataFrame([(self.query, self.strategy, *r) for r in self.rows], schema)


def moves_frame(spark: SparkSession, nfa: Nfa) -> DataFrame:
    """Transitions for a broadcast; their number is bounded by the rewriting's limit of states."""
    return F.broadcast(spark.createDataFrame(sorted(nfa.triples()), "state int, label string, next int"))


def product_step(frontier: DataFrame, moves: DataFrame, edges: DataFrame) -> DataFrame:
    """(origin, node, state) one move further: state by broadcast, then node and label by a shuffled or broadcast join."""
    wanted = frontier.join(moves, "state").select("origin", F.col("node").alias("src"), "label", F.col("next").alias("state"))
    return wanted.join(edges, ["src", "label"]).select("origin", F.col("dst").alias("node"), "state")


class Reach:
    """Rows found so far, as settled pieces that are merged now and then."""

    def __init__(self, first: DataFrame):
        self.pieces = [settle(first, "reach")]

    @property
    def frontier(self) -> DataFrame:
        return self.pieces[-1]

    def all(self) -> DataFrame:
        out = self.pieces[0]
        for p in self.pieces[1:]:
            out = out.union(p)
        return out

    def extend(self, rows: DataFrame) -> bool:
        """Keep what is new; whether there is any."""
        keys = rows.columns
        new = settle(rows.distinct().join(self.all(), keys, "left_anti"), "reach")
        if new.isEmpty():
            return False
        if len(self.pieces) >= COMPACT:
            self.pieces = [settle(self.all(), "reach")]
        self.pieces.append(new)
        return True


def iterate(reach: Reach, step: Callable[[DataFrame, int], DataFrame], most_rounds: int = 10_000) -> int:
    """Rounds until nothing new is found; the number of rounds."""
    for round_ in range(1, most_rounds + 1):
        if not reach.extend(step(reach.frontier, round_)):
            return round_
    raise RuntimeError(f"no end after {most_rounds} rounds")


def pairs(reach: DataFrame, nfa: Nfa) -> DataFrame:
    return reach.where(F.col("state").isin(*nfa.finals)).select(F.col("origin").alias("src"), F.col("node").alias("dst")).distinct() if nfa.finals else reach.select(F.col("origin").alias("src"), F.col("node").alias("dst")).limit(0)


__all__ = ["Ledger", "Reach", "Row", "iterate", "moves_frame", "pairs", "product_step"]
