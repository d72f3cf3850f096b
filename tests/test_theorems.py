"""Evaluation over views against a plain evaluator on random graphs: direct = lazy with exact rewritings, supersets, verified answers."""

import random

import pytest
from pyspark.sql import functions as F

from pathviews.lang.regex import automaton
from pathviews.operators import evaluate as ev
from pathviews.operators.fixpoint import Ledger
from pathviews.plans.planner import StaleViews, ViewCache, answer, explain_plan, rpq_sql
from pathviews.plans.views import load_views, save_views
from pathviews.rewrite import rewriting as rw
from pathviews.rewrite.catalog import ViewCatalog
from pathviews.sources.graphs import import_edges

VIEWS = {"v1": "R.S", "v2": "S.S*", "v3": "R|T.R"}
QUERIES = ("R.S.T", "(R.S)*", "(R|T).S*")


def brute(edges, nfa):
    """Pairs by a search from every node over the product."""
    nfa, out = nfa.trim(), set()
    moves = list(nfa.triples())
    for origin in {x for a, _, b in edges for x in (a, b)}:
        seen = {(origin, s) for s in nfa.starts}
        todo = list(seen)
        while todo:
            node, state = todo.pop()
            for s, a, t in moves:
                for x, label, y in edges:
                    if s == state and x == node and a == label and (y, t) not in seen:
                        seen.add((y, t))
                        todo.append((y, t))
        out |= {(origin, n) for n, s in seen if s in nfa.finals}
    return out


def graph(seed, n=6, m=11):
    rng = random.Random(seed)
    return sorted({(rng.randrange(n), rng.choice("RST"), rng.randrange(n)) for _ in range(m)})


def of(frame):
    rows = [(r["src"], r["dst"]) for r in frame.collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


@pytest.fixture(scope="module", params=(2,))
def world(spark, request):
    rows = graph(request.param)
    edges = spark.createDataFrame(rows, "src long, label string, dst long")
    catalog = ViewCatalog.of("RST", VIEWS)
    pairs, prov = ev.materialize_views(edges, catalog)
    return rows, edges, ViewCache(catalog, pairs, prov)


@pytest.mark.parametrize("text", QUERIES)
def test_strategies(world, text):
    rows, edges, cache = world
    query = cache.catalog.query(text)
    want = brute(rows, query)
    assert of(answer(text, edges, cache, "direct")) == want
    assert of(answer(text, edges, cache)) == want  # whatever is chosen is exact or verified
    lazy = of(answer(text, edges, cache, "partial_lower"))
    assert lazy == want if rw.is_exact(rw.partial_lower(query, cache.catalog), query, cache.catalog).exact else lazy <= want
    assert of(answer(text, edges, cache, "partial_possibility", verify=False)) >= want
    assert of(answer(text, edges, cache, "partial_possibility")) == want
    assert of(answer(text, edges, cache, "complete_lower")) <= want
    assert of(answer(text, edges, cache, "lower_plus_residue")) == want


@pytest.mark.parametrize("probe,fetch", [("needed", "node"), ("needed", "node_label"), ("literal", "node"), ("literal", "node_label")])
def test_lazy_accesses(world, probe, fetch):
    rows, edges, cache = world
    query = cache.catalog.query("R.S.T")
    ledger = Ledger()
    run = ev.evaluate_lazy(rw.partial_lower(query, cache.catalog), cache.catalog, cache.pairs, edges, probe, fetch, ledger)
    assert of(run.pairs) == brute(rows, query) and ledger.rounds >= 2
    ends = {b for a, b in brute(rows, cache.catalog.views["v1"])}
    if probe == "needed":
        assert ledger.total("probes") == len(ends)
        fetched = [e for e in rows if e[0] in ends and (fetch == "node" or e[1] == "T")]
        assert ledger.total("edges") == len(fetched) and ledger.base_read_ratio(len(rows)) == len(fetched) / len(rows)
    one_plan = ev.evaluate_lazy(rw.partial_lower(query, cache.catalog), cache.catalog, cache.pairs, edges, gather=False)
    assert one_plan.graph is None and of(one_plan.pairs) == brute(rows, query)


def test_derivations_and_single_pairs(world):
    """Moves that derive given pairs of a view are those on its paths; one pair is confirmed exactly if it is an answer."""
    rows, edges, cache = world
    pairs = cache.pairs.where("view = 'v2'").select("src", "dst")
    got = ev.derivations(cache.provenance, cache.catalog, "v2", pairs).collect()
    s_edges = {(a, b) for a, l, b in rows if l == "S"}
    reach = brute([e for e in rows if e[1] == "S"], automaton("S*", "S")) | {(x, x) for e in rows for x in e[::2]}
    want = {(a, b, x, y) for a, b in of(pairs) for x, y in s_edges if (a, x) in reach and (y, b) in reach}
    assert {(r["src"], r["dst"], r["x"], r["y"]) for r in got} == want
    query = cache.catalog.query("(R.S)*.T")
    possible = rw.partial_possibility(query, cache.catalog)
    run = ev.evaluate_lazy(possible, cache.catalog, cache.pairs, edges)
    symbols = sorted(cache.catalog.symbols)
    used = run.graph.where(F.col("label").isin(*symbols)).select("src", F.col("label").alias("view"), "dst")
    grown = ev.expanded_graph(run.graph.where(~F.col("label").isin(*symbols)), used, cache.provenance, cache.catalog)
    want = brute(rows, query)
    candidates = sorted(of(run.pairs))
    assert want <= set(candidates)
    for a, b in candidates[:3]:
        assert ev.verify_pair(a, b, query, grown) == ((a, b) in want)


def test_witnesses(world):
    rows, edges, cache = world
    query = automaton("(R|S)*.T", "RST")
    found = ev.with_witness(edges, query, ev.sources_frame(edges.sparkSession, {a for a, _, _ in rows})).collect()
    assert {(r["src"], r["dst"]) for r in found} == {p for p in brute(rows, query) if p[0] in {a for a, _, _ in rows}}
    for r in found:
        at = {r["src"]}
        for label in r["labels"]:
            at = {y for x, l, y in rows if l == label and x in at}
        assert r["dst"] in at and query.accepts(tuple(r["labels"]))


def test_snapshots_assumptions_and_statements(spark, world, tmp_path):
    rows, edges, cache = world
    with pytest.raises(StaleViews):
        answer("R.S", edges, cache, snapshot=3)
    with pytest.raises(ValueError):
        answer("R.S", edges, ViewCache(cache.catalog, cache.pairs, cache.provenance, assumption="sound"), "partial_lower", require_exact=True)
    assert "v1" in str(explain_plan("R.S", cache.catalog))
    out = rpq_sql(spark, "PATHS R.S IN g USING VIEWS AS found", {"g": edges}, cache)
    assert of(out) == of(spark.table("found")) == brute(rows, automaton("R.S", "RST"))
    assert of(rpq_sql(spark, "paths R.S* in g;", {"g": edges})) == brute(rows, automaton("R.S*", "RST"))
    with pytest.raises(ValueError):
        rpq_sql(spark, "PATHS R IN nowhere", {"g": edges})
    # views in a folder, two snapshots, and an answer kept as a further view
    path = str(tmp_path / "views")
    save_views(cache, path)
    save_views(ViewCache(cache.catalog, cache.pairs.limit(0), None, 1, "sound"), path)
    again = load_views(spark, path, 0)
    assert of(answer("R.S.T", edges, again)) == brute(rows, automaton("R.S.T", "RST")) and again.provenance.count() == cache.provenance.count()
    assert load_views(spark, path, 1).pairs.isEmpty() and load_views(spark, path, 1).assumption == "sound"
    with pytest.raises(StaleViews):
        load_views(spark, path, 7)
    again.add_answer("t", "T.T", answer("T.T", edges, again), 0)
    assert str(explain_plan("T.T.T", again.catalog, "partial_lower")).startswith("partial_lower (partial, exact)")
    assert of(answer("T.T.T", edges, again, "partial_lower")) == brute(rows, automaton("T.T.T", "RST"))
    with pytest.raises(StaleViews):
        again.add_answer("u", "T", cache.pairs.select("src", "dst"), 2)


@pytest.mark.parametrize("form,text", [("csv", "1,R,2\n1,R,2\n3,S,4\n"), ("json", '{"src":1,"label":"R","dst":2}\n{"src":3,"label":"S","dst":4}\n'), ("text", "1 R 2\n\n 3\tS  4\n")])
def test_imports(spark, tmp_path, form, text):
    (tmp_path / "edges").write_text(text)
    assert {tuple(r) for r in import_edges(spark, str(tmp_path / "edges"), form).collect()} == {(1, "R", 2), (3, "S", 4)}
