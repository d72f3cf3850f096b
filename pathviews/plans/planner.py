"""Choice of a strategy for a query over cached views, and its execution."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame

from ..lang.automata import Nfa, TooLarge
from ..operators.evaluate import compared, evaluate_direct, evaluate_lazy, evaluate_on_views, evaluate_verified
from ..operators.fixpoint import Ledger
from ..rewrite import rewriting as rw
from ..rewrite.catalog import ViewCatalog

STRATEGIES = ("auto", "direct", "complete_lower", "complete_or_direct", "partial_lower", "partial_possibility", "lower_plus_residue", "possibility")


class StaleViews(RuntimeError):
    """Cached pairs belong to another snapshot of the base graph."""


@dataclass
class ViewCache:
    """Cached pairs and derivations of a catalog, valid for one snapshot of the graph.

    assumption: 'exact', or 'sound' (pairs may be missing) or 'complete'
    (pairs may be surplus); only exact views give exact answers.
    """

    catalog: ViewCatalog
    pairs: DataFrame
    provenance: DataFrame | None = None
    snapshot: int = 0
    assumption: str = "exact"

    def add_answer(self, name: str, query: str, pairs: DataFrame, snapshot: int) -> None:
        """Keep the answer of an earlier query as one more view."""
        from pyspark.sql import functions as F

        if snapshot != self.snapshot:
            raise StaleViews(f"answer of snapshot {snapshot}, views of {self.snapshot}")
        self.catalog.add(name, query)
        self.pairs = self.pairs.union(pairs.select("src", F.lit(name).alias("view"), "dst", F.lit(snapshot).cast("long").alias("snapshot")))
        self.provenance = None


@dataclass
class Plan:
    strategy: str
    kind: str
    exact: bool
    rewriting: Nfa | None
    query: Nfa
    why: str

    def __str__(self) -> str:
        text = self.rewriting.minimize().to_regex() if self.rewriting is not None else self.query.minimize().to_regex()
        return f"{self.strategy} ({self.kind}{', exact' if self.exact else ''}): {text}; {self.why}"


def explain_plan(text: str, catalog: ViewCatalog, strategy: str = "auto", provenance: bool = True, most: int = rw.LIMIT) -> Plan:
    """The strategy for a query, from the definitions alone; constructions that grow too large fall back to direct evaluation."""
    if strategy not in STRATEGIES:
        raise ValueError(f"no strategy {strategy!r}")
    query = catalog.query(text)
    direct = lambda why: Plan("direct", "none", True, None, query, why)
    try:
        if strategy == "direct":
            return direct("asked for")
        if strategy == "possibility":
            return Plan(strategy, "complete possible", False, rw.possibility(query, catalog), query, "a superset where views can spell every word of the query")
        if strategy in ("auto", "complete_lower", "complete_or_direct"):
            low = rw.lower(query, catalog, most=most)
            exact = rw.is_exact(low, query, catalog).exact
            if exact or strategy == "complete_lower":
                return Plan("complete_lower", "complete", exact, low, query, "views alone answer it" if exact else "a subset, as views do not spell all of it")
            if strategy == "complete_or_direct":
                return direct("no exact complete rewriting")
        if strategy in ("auto", "partial_lower", "lower_plus_residue"):
            part = rw.partial_lower(query, catalog, most=most)
            exact = rw.is_exact(part, query, catalog).exact
            if exact and strategy != "lower_plus_residue" or strategy == "partial_lower":
                return Plan("partial_lower", "partial", exact, part, query, "lazy, needs no check" if exact else "a subset of the answer")
            if strategy == "lower_plus_residue":
                return Plan(strategy, "partial", True, part, query, "lazy, and direct for the words it misses")
        part = rw.partial_possibility(query, catalog, most=most)
        if strategy == "partial_possibility" or provenance and any(a in catalog.views for _, a, _ in part.triples()):
            return Plan("partial_possibility", "partial possible", provenance, part, query, "lazy superset" + (", then checked against derivations" if provenance else ""))
        return direct("no view helps")
    except TooLarge as e:
        return direct(f"rewriting given up: {e}")


def answer(text: str, edges: DataFrame, cache: ViewCache, strategy: str = "auto", verify: bool = True, snapshot: int | None = None, ledger: Ledger | None = None, probe: str = "needed", require_exact: bool = False, settled: bool = False) -> DataFrame:
    """(src, dst) of a query by a strategy; see explain_plan for what each promises.  settled: the edges and the cached pairs are stored tables."""
    if snapshot is not None and snapshot != cache.snapshot:
        raise StaleViews(f"graph of snapshot {snapshot}, views of {cache.snapshot}")
    plan = explain_plan(text, cache.catalog, strategy, cache.provenance is not None and verify)
    if require_exact and plan.strategy != "direct" and (cache.assumption != "exact" or not plan.exact):
        raise ValueError(f"no exact answer from {cache.assumption} views by {plan.strategy}")
    if ledger is not None:
        ledger.query, ledger.strategy = text, plan.strategy
    catalog = cache.catalog
    if plan.strategy == "direct":
        return evaluate_direct(edges, plan.query, ledger=ledger, settled=settled)
    if plan.strategy in ("complete_lower", "possibility"):
        if ledger is not None:
            ledger.note(0, views=cache.pairs.count())
        if plan.query.starts & plan.query.finals:  # the empty word also answers nodes that no view touches
            return evaluate_lazy(plan.rewriting, catalog, cache.pairs, edges, gather=False, settled=settled).pairs
        return evaluate_on_views(plan.rewriting, cache.pairs)
    if plan.strategy == "partial_possibility" and verify and cache.provenance is not None:
        return evaluate_verified(plan.rewriting, plan.query, catalog, cache.pairs, edges, cache.provenance, ledger, settled)
    found = evaluate_lazy(plan.rewriting, catalog, cache.pairs, edges, probe, ledger=ledger, gather=False, settled=settled).pairs
    if plan.strategy == "lower_plus_residue":
        rest = rw.residue(plan.rewriting, plan.query, catalog)
        if not rest.is_empty():
            found = found.union(evaluate_direct(edges, rest, ledger=ledger, settled=settled)).distinct()
    return found


def rpq_sql(spark, statement: str, graphs: dict[str, DataFrame], cache: ViewCache | None = None) -> DataFrame:
    """`PATHS <expression> IN <graph> [USING VIEWS] [AS <view name>]`: runs it and registers the pairs as a temporary view."""
    import re

    m = re.fullmatch(r"\s*PATHS\s+(.+?)\s+IN\s+(\w+)(\s+USING\s+VIEWS)?(?:\s+AS\s+(\w+))?\s*;?\s*", statement, re.I | re.S)
    if not m or m[2] not in graphs:
        raise ValueError("expected: PATHS <expression> IN <graph> [USING VIEWS] [AS <name>]")
    edges = graphs[m[2]]
    if m[3]:
        if cache is None:
            raise ValueError("no views are cached")
        out = answer(m[1], edges, cache)
    else:
        from ..lang.regex import automaton
        from ..sources.graphs import labels_of

        out = evaluate_direct(edges, automaton(m[1], labels_of(edges)))
    if m[4]:
        out.createOrReplaceTempView(m[4])
    return out


__all__ = ["Plan", "StaleViews", "ViewCache", "answer", "compared", "explain_plan", "rpq_sql"]
