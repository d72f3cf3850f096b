"""Evaluation inside tasks equals evaluation in shuffled rounds."""

import os
import random

import pyarrow as pa
import pytest

from pathviews.lang.regex import automaton
from pathviews.operators import evaluate as ev
from pathviews.operators import local
from pathviews.plans.store import shared_folder
from pathviews.sources import graphs as g
from pathviews.workloads import paths

SF = "/root/testdata/sf0.001"


def rows(frame):
    found = [tuple(r) for r in frame.collect()]
    assert len(found) == len(set(found))
    return set(found)


def plain_pairs(edges, nfa, sources=None):
    out = set()
    for origin in {x for a, _, b in edges for x in (a, b)} if sources is None else sources:
        seen = todo = {(origin, s) for s in nfa.starts}
        while todo:
            todo = {(b, t) for n, s in todo for a, x, b in edges if a == n for t in nfa.moves[s].get(x, ())} - seen
            seen = seen | todo
        out |= {(origin, n) for n, s in seen if s in nfa.finals}
    return out


@pytest.mark.parametrize("text", ["(a.b)*", "a.(a|b)*.c", "_*.a._*.b", "a*", "(a|b.c)*.a"])
def test_sent_graph(spark, text, monkeypatch):
    rng = random.Random(text)
    edges = sorted({(rng.randrange(12), rng.choice("abc"), rng.randrange(12)) for _ in range(30)})
    nfa, frame = automaton(text, "abc"), spark.createDataFrame(edges, "src long, label string, dst long")
    want = plain_pairs(edges, nfa)
    assert rows(ev.evaluate_direct(frame, nfa)) == want
    sources = spark.createDataFrame([(n,) for n in (1, 5, 99)], "node long")
    mine = plain_pairs(edges, nfa, (1, 5, 99))
    assert rows(ev.evaluate_direct(frame, nfa, sources)) == mine
    monkeypatch.setattr(local, "SENT_EDGES", -1)
    assert rows(ev.evaluate_direct(frame, nfa)) == want


def test_small_room(monkeypatch):
    """Marks of few origins at once, and parts cut at any batch."""
    rng = random.Random(5)
    edges = sorted({(p, p * 10 + rng.randrange(10), rng.choice("ab"), p * 10 + rng.randrange(10)) for p in range(7) for _ in range(25)})
    nfa = automaton("a.(a|b)*.b", "ab").trim().single_start().trim()
    monkeypatch.setattr(local, "ROOM", 15)
    table = pa.table([pa.array(c) for c in zip(*edges, strict=True)], names=["part", "src", "label", "dst"])
    for size in (1, 3, 20, 1000):
        parts = list(local.whole_parts(iter(table.to_batches(size)), least=30))
        assert sum(t.num_rows for t in parts) == len(edges)
        homes = [set(t["part"].to_pylist()) for t in parts]
        assert sum(map(len, homes)) == 7 and (len(parts) > 1 or size == 1000)
        found = [(a, b) for t in parts for batch in local.parted_pairs(t, nfa) for a, b in zip(*(c.to_pylist() for c in batch.columns), strict=True)]
        assert len(found) == len(set(found)) and set(found) == plain_pairs([e[1:] for e in edges], nfa)


def test_sent_derivations(spark, monkeypatch):
    edges = g.user_hop(spark, SF)
    catalog = paths.hop_catalog()
    sent = rows(ev.view_derivations(edges, catalog))
    monkeypatch.setattr(local, "SENT_EDGES", -1)
    assert sent == rows(ev.view_derivations(edges, catalog)) and sent


def test_article_ref_goes_by_user_without_rounds(spark):
    before = set(os.listdir(shared_folder(spark).removeprefix("file:"))) if os.path.isdir(shared_folder(spark).removeprefix("file:")) else set()
    found = rows(paths.rpq_article_ref(spark, SF))
    folder = shared_folder(spark).removeprefix("file:")
    assert set(os.listdir(folder) if os.path.isdir(folder) else ()) == before
    assert found == rows(ev.evaluate_direct(g.event_chain(spark, SF), paths.ARTICLE_REF))


def test_dom_pairs(spark, tmp_path):
    """Each page in its parser's task, ids that repeat together, with no edges written."""
    folder = shared_folder(spark).removeprefix("file:")
    for name, ids in (("single", "page_id"), ("repeated", "page_id div 2 AS page_id")):
        spark.read.parquet(f"{SF}/pages.parquet").selectExpr(ids, "html").write.parquet(f"{tmp_path}/{name}/pages.parquet")
        before = set(os.listdir(folder) if os.path.isdir(folder) else ())
        found = rows(paths.rpq_dom_article(spark, f"{tmp_path}/{name}"))
        assert set(os.listdir(folder) if os.path.isdir(folder) else ()) == before
        edges = g.dom_tree(spark, f"{tmp_path}/{name}")
        assert found == rows(ev.evaluate_direct(edges, automaton("_*.article._*.(b|a)", g.labels_of(edges) | {"article", "a", "b"}))) and found


def test_counted_rounds_hold_no_origins(spark, monkeypatch):
    """Accesses are counted over places; the answer is that of the graph gathered."""
    edges, cache = paths.hop_cache(spark, SF)
    seen = []
    monkeypatch.setattr(ev, "iterate", (lambda reach, step, kept=ev.iterate: (seen.append(reach.frontier.columns), kept(reach, step))[1]))
    run = ev.evaluate_lazy(paths._POSSIBLE, cache.catalog, cache.pairs, edges)
    assert seen == [["node", "state"]]
    assert rows(run.pairs) == rows(paths.lazy_pp_superset(spark, SF))


@pytest.mark.parametrize("text", ["a.b", "a.(a|b).c", "a.b|c.a|b", "(a|b){3}"])
def test_few_ends_go_as_bits(spark, text, monkeypatch):
    """A finite query over settled edges goes from its ends; more ends than one word of bits, and too many of them."""
    rng = random.Random(text)
    edges = sorted({(rng.randrange(90), rng.choice("abc"), rng.randrange(90)) for _ in range(900)})
    nfa, frame = automaton(text, "abc"), spark.createDataFrame([*edges, (3, "b", None), (3, "c", None), (None, "a", 4)], "src long, label string, dst long")
    plain = rows(ev.evaluate_direct(frame, nfa))
    assert {p for p in plain if None not in p} == plain_pairs(edges, nfa) and any(p[1] is None for p in plain)
    assert rows(ev.mask_chain(frame, nfa)) == plain == rows(ev.evaluate_direct(frame, nfa, settled=True))
    monkeypatch.setattr(ev, "FEW_ENDS", 20)
    assert ev.mask_chain(frame, nfa) is None and rows(ev.evaluate_direct(frame, nfa, settled=True)) == plain


def test_ledger_copies_no_settled_rows(spark):
    """Accesses and answers over settled pairs and edges are those over copies, and no copy is written."""
    folder = shared_folder(spark).removeprefix("file:")
    for (edges, cache), text in ((paths.supply_cache(spark, SF), paths.SUPPLY), (paths.hop_cache(spark, SF), "(view.click)*")):
        part, runs = paths.rw.partial_possibility(cache.catalog.query(text), cache.catalog), []
        for settled in (False, True):
            before = set(os.listdir(folder))
            run = ev.evaluate_lazy(part, cache.catalog, cache.pairs, edges, ledger=paths.Ledger(), settled=settled)
            made = {name.split("-")[0] for name in set(os.listdir(folder)) - before}
            assert {"cached", "loaded", "gathered"} & made == (set() if settled else {"cached", "loaded", "gathered"})
            runs.append((run.ledger.rows, rows(run.pairs), rows(run.graph.distinct())))
        assert runs[0] == runs[1]
