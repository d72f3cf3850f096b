"""Evaluation of path queries: directly, over view pairs, lazily over both, and verified."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..lang.automata import Nfa
from ..plans.store import settle
from ..rewrite.catalog import ViewCatalog
from . import local
from .fixpoint import Ledger, Reach, iterate, moves_frame, pairs, product_step

TREE_LIMIT = 512  # words of a finite query that are run as joins
UNROLL = 4
SENT_NODES = 2_000_000  # so many nodes are sent to the edges they are joined with; more are shuffled
BRANCHES = 16  # states times labels of a round that are joined apart


def nodes_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("node")).union(edges.select("dst")).distinct()


def used_labels(nfa: Nfa) -> set[str]:
    return {a for _, a, _ in nfa.trim().triples()}


def start_nodes(edges: DataFrame, nfa: Nfa) -> DataFrame:
    """Nodes with an edge that leaves a start state: only they can reach anything but themselves."""
    labels = {a for s in nfa.starts for a in nfa.moves[s]}
    return edges.where(F.col("label").isin(*labels)).select(F.col("src").alias("node")).distinct()


def words_of(nfa: Nfa) -> list[tuple[str, ...]] | None:
    """The words of a finite query; None if it is infinite or has too many."""
    nfa = nfa.trim()
    depth = nfa.longest()
    if depth is None:
        return None
    words = []
    for w in nfa.enumerate_words(depth):
        words.append(w)
        if len(words) > TREE_LIMIT or sum(map(len, words)) > TREE_LIMIT:
            return None
    return words


def join_chain(edges: DataFrame, nfa: Nfa, sources: DataFrame | None = None, once: bool = False) -> DataFrame | None:
    """Pairs of a finite query as one plan of joins along the tree of its words; None if it is infinite or has too many words.  once: the edges have no repeats."""
    words = words_of(nfa)
    if words is None:
        return None
    if once and len(words) == 1 and len(words[0]) == 1 and sources is None:
        return edges.where(F.col("label") == words[0][0]).select("src", "dst")
    none = edges.select("src", "dst").limit(0)
    at: dict[tuple[str, ...], DataFrame] = {}

    def walk(word: tuple[str, ...]) -> DataFrame:
        if word not in at:
            last = edges.where(F.col("label") == word[-1]).select(F.col("src").alias("mid"), "dst")
            if len(word) == 1:
                first = last.select(F.col("mid").alias("src"), "dst")
                at[word] = first.join(sources.select(F.col("node").alias("src")), "src", "left_semi") if sources is not None else first
            else:
                # repeats are put out after each join, so that the rows stay bounded by the pairs
                at[word] = walk(word[:-1]).select("src", F.col("dst").alias("mid")).join(last, "mid").select("src", "dst").distinct()
        return at[word]

    parts = [walk(w) for w in words if w]
    if () in words:
        own = sources if sources is not None else nodes_of(edges)
        parts.append(own.select(F.col("node").alias("src"), F.col("node").alias("dst")))
    out = none
    for p in parts:
        out = out.union(p)
    return out.distinct()


FEW_ENDS = 1024  # so many ends are carried as bits
BITS = 64
GLANCE = 20_000


def few_ends(edges: DataFrame, words: list[tuple[str, ...]]) -> DataFrame | None:
    """(end, chunk, bit): the ends of the words' last labels by number, for a broadcast; None if there are more than FEW_ENDS."""
    ends = edges.where(F.col("label").isin(*{w[-1] for w in words})).select(F.col("dst").alias("end"))
    if ends.limit(GLANCE).distinct().limit(FEW_ENDS + 1).count() > FEW_ENDS:
        return None
    found = [r[0] for r in ends.distinct().limit(FEW_ENDS + 1).collect()]
    if len(found) > FEW_ENDS:
        return None
    rows = [(end, i // BITS, (1 << i % BITS) - (1 << BITS if i % BITS == BITS - 1 else 0)) for i, end in enumerate(found)]
    return F.broadcast(edges.sparkSession.createDataFrame(rows, f"end {edges.schema['dst'].dataType.simpleString()}, chunk int, bit long"))


def mask_chain(edges: DataFrame, nfa: Nfa) -> DataFrame | None:
    """Pairs of a finite query by joins from its last label to its first, where its ends are few: a row is a node and the bits of up to BITS
    ends, so that no step has more rows than nodes times chunks of ends; None if the query is no such."""
    words = words_of(nfa)
    if not words or min(map(len, words)) < 1 or max(map(len, words)) < 2:
        return None
    ends = few_ends(edges, words)
    if ends is None:
        return None
    at: dict[tuple[str, ...], DataFrame] = {}
    joined = lambda rows: rows.groupBy("src", "chunk").agg(F.bit_or("bits").alias("bits"))

    def walk(word: tuple[str, ...]) -> DataFrame:
        if word not in at:
            first = edges.where(F.col("label") == word[0]).select("src", "dst")
            if len(word) == 1:
                rows = first.join(ends, F.col("dst").eqNullSafe(F.col("end"))).select("src", "chunk", F.col("bit").alias("bits"))
            else:
                rest = settle(walk(word[1:]), "masks").withColumnRenamed("src", "dst")
                rows = first.join(F.broadcast(rest) if rest.count() <= SENT_NODES else rest.hint("shuffle_hash"), "dst").select("src", "chunk", "bits")
            at[word] = joined(rows)
        return at[word]

    out = walk(words[0])
    for w in words[1:]:
        out = out.union(walk(w))
    return (joined(out) if len(words) > 1 else out).join(ends, "chunk").where(F.col("bits").bitwiseAND(F.col("bit")) != 0).select("src", F.col("end").alias("dst"))


def evaluate_direct(edges: DataFrame, nfa: Nfa, sources: DataFrame | None = None, targets: DataFrame | None = None, ledger: Ledger | None = None, prune: bool | None = None, settled: bool = False, nodes: DataFrame | None = None) -> DataFrame:
    """(src, dst) of all nodes joined by a path of the query.

    sources and targets are frames (node) that restrict the ends.  Finite
    queries become joins over the edges as they are, from the ends if those are few and the edges settled, which says too that each is there once.  Others take a copy of the edges of their labels, or the edges themselves if
    they are settled: a graph below local.SENT_EDGES is sent to tasks that answer some of the nodes each, a larger one goes round by
    round, several moves a round.  prune asks for rounds and cuts rows that can reach no end there;
    by default where the labels that enter an end are rare.
    """
    nfa = nfa.trim().single_start().trim()
    every = nodes
    if settled and nfa.starts & nfa.finals and every is None:
        every = nodes_of(edges)
    if not settled and (ledger is not None or nfa.starts & nfa.finals or words_of(nfa) is None):
        used = edges.where(F.col("label").isin(*used_labels(nfa))) if used_labels(nfa) else edges.limit(0)
        if nfa.starts & nfa.finals and every is None:
            every = nodes_of(edges)
        edges = settle(used, "edges")
    elif used_labels(nfa):
        edges = edges.where(F.col("label").isin(*used_labels(nfa)))
    if ledger is not None:
        ledger.note(0, edges=edges.count())
    own = nfa.starts & nfa.finals
    out = mask_chain(edges, nfa) if settled and not own and sources is None else None
    if out is None and not own:
        out = join_chain(edges, nfa, sources, settled)
    if out is None:
        if prune is None and edges.limit(local.SENT_EDGES + 1).count() <= local.SENT_EDGES:
            origins = start_nodes(edges, nfa)
            out = local.sent_pairs(edges, nfa, origins if sources is None else origins.join(sources, "node", "left_semi"))
            if ledger is not None:
                ledger.note(1)
        else:
            out = _rounds(edges, nfa, sources, ends_are_rare(edges, nfa) if prune is None else prune, ledger)
        if own:
            everyone = sources if sources is not None else every if every is not None else nodes_of(edges)
            out = out.union(everyone.select(F.col("node").alias("src"), F.col("node").alias("dst"))).distinct()
    if targets is not None:
        out = out.join(targets.select(F.col("node").alias("dst")), "dst", "left_semi").select("src", "dst")
    return out


RARE = 8


def ends_are_rare(edges: DataFrame, nfa: Nfa) -> bool:
    """Whether the labels that enter an end have less than an RARE-th of the edges; a loop's label is both, so a plain star is not pruned."""
    last = {a for _, a, t in nfa.triples() if t in nfa.finals}
    inner = {a for _, a, t in nfa.triples() if t not in nfa.finals}
    if not inner - last:
        return False
    own, every = edges.where(F.col("label").isin(*used_labels(nfa))).agg(F.count_if(F.col("label").isin(*last)), F.count("*")).first()
    return own * RARE < every


def _rounds(edges: DataFrame, nfa: Nfa, sources: DataFrame | None, prune: bool, ledger: Ledger | None) -> DataFrame:
    spark = edges.sparkSession
    moves = moves_frame(spark, nfa)
    origins = start_nodes(edges, nfa)
    if sources is not None:
        origins = origins.join(sources, "node", "left_semi")
    if prune:
        useful = useful_states(edges, nfa)
        origins = origins.join(useful.where(F.col("state").isin(*nfa.starts)).select("node"), "node", "left_semi")
    start = min(nfa.starts)
    reach = Reach(origins.select(F.col("node").alias("origin"), "node", F.lit(start).alias("state")))

    def step(frontier: DataFrame, _: int) -> DataFrame:
        out, now = None, frontier
        for _ in range(UNROLL):
            now = product_step(now, moves, edges)
            if prune:
                now = now.join(useful, ["node", "state"], "left_semi").select("origin", "node", "state")
            now = now.distinct()
            out = now if out is None else out.union(now)
        return out

    rounds = iterate(reach, step)
    if ledger is not None:
        ledger.note(rounds)
    return pairs(reach.all(), nfa)


def useful_states(edges: DataFrame, nfa: Nfa) -> DataFrame:
    """(node, state) from which some final state can be reached, found backward without origins: nodes times states at most."""
    spark = edges.sparkSession
    back = moves_frame(spark, nfa)
    turned = edges.select(F.col("dst").alias("node"), "label", "src")
    last = back.where(F.col("next").isin(*nfa.finals)).select("label", "state").distinct()
    final = turned.join(last, "label").select(F.col("src").alias("node"), "state")
    ends = turned.join(back.where(F.col("next").isin(*nfa.finals)).select("label", "next").distinct(), "label").select("node", F.col("next").alias("state"))
    reach = Reach(final.union(ends).distinct())

    def step(frontier: DataFrame, _: int) -> DataFrame:
        out, now = None, frontier
        for _ in range(UNROLL):
            wanted = now.select("node", F.col("state").alias("next")).join(back, "next").select("node", "label", "state")
            now = wanted.join(turned, ["node", "label"]).select(F.col("src").alias("node"), "state").distinct()
            out = now if out is None else out.union(now)
        return out

    iterate(reach, step)
    return settle(reach.all().distinct(), "useful")


def doubled_star(body: DataFrame, nodes: DataFrame) -> DataFrame:
    """Reflexive closure of a pair relation by squaring: rounds grow with the logarithm of the longest chain."""
    now = settle(body.select("src", "dst").distinct(), "closure")
    while True:
        step = now.select("src", F.col("dst").alias("mid")).join(now.select(F.col("src").alias("mid"), "dst"), "mid").select("src", "dst")
        new = settle(step.distinct().join(now, ["src", "dst"], "left_anti"), "closure-new")
        if new.isEmpty():
            return now.union(nodes.select(F.col("node").alias("src"), F.col("node").alias("dst"))).distinct()
        now = settle(now.union(new), "closure")


def materialize_views(edges: DataFrame, catalog: ViewCatalog, snapshot: int = 0, provenance: bool = True, settled: bool = False) -> tuple[DataFrame, DataFrame | None]:
    """(view pairs (src, view, dst, snapshot), product edges (view, x, s, label, y, t) that derive them)."""
    got = None
    for name, v in catalog.views.items():
        found = evaluate_direct(edges, v, settled=settled).select("src", F.lit(name).alias("view"), "dst", F.lit(snapshot).cast("long").alias("snapshot"))
        got = found if got is None else got.union(found)
    if got is None:
        got = edges.select("src", F.col("label").alias("view"), "dst", F.lit(snapshot).cast("long").alias("snapshot")).limit(0)
    return settle(got, "views", ("view",)), view_derivations(edges, catalog) if provenance else None


def view_derivations(edges: DataFrame, catalog: ViewCatalog) -> DataFrame | None:
    """Product edges (view, x, s, label, y, t) that derive the pairs of all views; None without views."""
    prov = None
    for name, v in catalog.views.items():
        made = product_edges(edges, name, v)
        prov = made if prov is None else prov.union(made)
    return settle(prov, "provenance") if prov is not None else None


def product_edges(edges: DataFrame, name: str, v: Nfa) -> DataFrame:
    """Moves of the product of graph and view that lie on some path from the view's start to its end, each once."""
    v = v.single_start().trim()
    mine = settle(edges.where(F.col("label").isin(*used_labels(v))), "view-edges")
    if mine.limit(local.SENT_EDGES + 1).count() <= local.SENT_EDGES:
        return local.sent_moves(mine, v).select(F.lit(name).alias("view"), "x", "s", "label", "y", "t")
    moves = moves_frame(edges.sparkSession, v)
    ahead = useful_states(mine, v)
    first = start_nodes(mine, v).withColumn("state", F.lit(min(v.starts))).join(ahead, ["node", "state"], "left_semi")
    reach = Reach(first.select("node", "state"))

    def step(frontier: DataFrame, _: int) -> DataFrame:
        wanted = frontier.join(moves, "state").select(F.col("node").alias("src"), "label", F.col("next").alias("state"))
        return wanted.join(mine, ["src", "label"]).select(F.col("dst").alias("node"), "state").join(ahead, ["node", "state"], "left_semi").select("node", "state")

    iterate(reach, step)
    states = settle(reach.all().distinct(), "view-states")
    out = states.join(moves, "state").select(F.col("node").alias("src"), F.col("state").alias("s"), "label", F.col("next").alias("t"))
    out = out.join(mine, ["src", "label"]).select(F.lit(name).alias("view"), F.col("src").alias("x"), "s", "label", F.col("dst").alias("y"), "t")
    return out.join(states.select(F.col("node").alias("y"), F.col("state").alias("t")), ["y", "t"], "left_semi").select("view", "x", "s", "label", "y", "t")


def derivations(prov: DataFrame, catalog: ViewCatalog, view: str, pairs_: DataFrame) -> DataFrame:
    """(src, dst, x, s, label, y, t): for given pairs of a view, the product moves between their ends."""
    v = catalog.views[view].single_start().trim()
    mine = prov.where(F.col("view") == view).select("x", "s", "label", "y", "t")
    forth = Reach(pairs_.select("src", F.col("src").alias("node"), F.lit(min(v.starts)).alias("state")).distinct())
    iterate(forth, lambda f, _: f.join(mine, (F.col("node") == F.col("x")) & (F.col("state") == F.col("s"))).select("src", F.col("y").alias("node"), F.col("t").alias("state")))
    finals = None
    for q in sorted(v.finals):
        one = pairs_.select("dst", F.col("dst").alias("node"), F.lit(q).alias("state"))
        finals = one if finals is None else finals.union(one)
    back = Reach(finals.distinct())
    iterate(back, lambda f, _: f.join(mine, (F.col("node") == F.col("y")) & (F.col("state") == F.col("t"))).select("dst", F.col("x").alias("node"), F.col("s").alias("state")))
    ahead = forth.all().select("src", F.col("node").alias("x"), F.col("state").alias("s"))
    behind = back.all().select("dst", F.col("node").alias("y"), F.col("state").alias("t"))
    return mine.join(ahead, ["x", "s"]).join(behind, ["y", "t"]).join(pairs_.select("src", "dst").distinct(), ["src", "dst"], "left_semi").select("src", "dst", "x", "s", "label", "y", "t").distinct()


def evaluate_on_views(rewriting: Nfa, view_edges: DataFrame) -> DataFrame:
    """Answer of a view-only rewriting over the cached pairs; the base graph is not read."""
    return evaluate_direct(view_edges.select("src", F.col("view").alias("label"), "dst"), rewriting)


@dataclass
class LazyRun:
    """Answer of a lazy run, the graph it gathered, and its accesses; None where they were not wanted."""

    pairs: DataFrame
    graph: DataFrame | None
    ledger: Ledger | None


def evaluate_lazy(rewriting: Nfa, catalog: ViewCatalog, view_edges: DataFrame, edges: DataFrame, probe: str = "needed", fetch: str = "node", ledger: Ledger | None = None, sources: DataFrame | None = None, gather: bool = True, account: bool = True, settled: bool = False) -> LazyRun:
    """Run a mixed rewriting over cached pairs, going to the base graph only where a label's edges are not known.

    probe 'needed' asks for a node's edges only for a label that is not yet
    complete there; 'literal' asks whenever any move, of a view too, finds no
    edge.  fetch 'node' takes all edges of a node once; 'node_label' only those
    of the missing labels.  Probes of a round go together as one semi join; rounds are over places (node, state), and the
    answer is then that of the graph gathered.
    Where no ledger is given and the accesses (account) or the graph gathered are not wanted, the rewriting runs over the cached
    pairs and the base edges of its own labels, which are then the graph gathered; a finite one is one plan of joins.
    Pairs and edges that are settled are read where they are, and not written again.
    """
    if probe not in ("needed", "literal") or fetch not in ("node", "node_label"):
        raise ValueError("probe is needed or literal, fetch is node or node_label")
    spark = edges.sparkSession
    nfa = rewriting.trim().single_start().trim()
    if ledger is None and not (gather and account):
        used = used_labels(nfa)
        both = view_edges.where(F.col("view").isin(*(used & catalog.symbols))).select("src", F.col("view").alias("label"), "dst") if used & catalog.symbols else edges.select("src", "label", "dst").limit(0)
        if used - catalog.symbols:
            both = both.union(edges.where(F.col("label").isin(*(used - catalog.symbols))).select("src", "label", "dst"))
        finite = not nfa.starts & nfa.finals and words_of(nfa) is not None
        if (gather or not finite) and not settled:
            both = settle(both, "gathered")
        every = sources if sources is not None else nodes_of(edges) if nfa.starts & nfa.finals else None
        return LazyRun(join_chain(both, nfa, sources) if finite and not settled else evaluate_direct(both, nfa, sources, settled=True, nodes=every), both if gather else None, None)
    ledger = ledger if ledger is not None else Ledger(strategy="lazy")
    moves = moves_frame(spark, nfa)
    used = used_labels(nfa)
    keep = (lambda frame, label: frame) if settled else settle
    cached = keep(view_edges.where(F.col("view").isin(*(used & catalog.symbols))).select("src", F.col("view").alias("label"), "dst") if used & catalog.symbols else edges.select("src", "label", "dst").limit(0), "cached")
    plain = sorted({a for s in nfa.starts for a in nfa.moves[s]} - catalog.symbols)
    loaded = keep((edges.where(F.col("label").isin(*plain)) if plain else edges.limit(0)).select("src", "label", "dst"), "loaded")
    ledger.note(0, edges=loaded.count(), labels=len(plain), views=cached.count())
    work = [cached, loaded]
    start = min(nfa.starts)
    origins = start_nodes(cached.union(loaded), nfa)  # other nodes reach nothing but themselves
    whole = nfa.starts & nfa.finals
    if whole:  # every node of the base answers itself: the node list is one more access
        origins = origins.union(nodes_of(edges)).distinct()
        ledger.note(0, edges=edges.count(), labels=1)
    if sources is not None:
        origins = origins.join(sources, "node", "left_semi")
    reach = Reach(origins.select("node", F.lit(start).alias("state")))  # what is asked for depends on places, not on where they were begun
    keys = ["src"] if fetch == "node" else ["src", "label"]
    asked = settle(edges.select(*keys).limit(0), "asked")
    known_labels = plain
    states = {start}  # those the frontier may be in

    def united(pieces: list[DataFrame]) -> DataFrame:
        out = pieces[0]
        for p in pieces[1:]:
            out = out.union(p)
        return out

    def step(frontier: DataFrame, round_: int) -> DataFrame:
        nonlocal asked, states
        now, labels = states, {a for s in states for a in nfa.moves[s]}
        states = {t for s in states for ts in nfa.moves[s].values() for t in ts}
        missed = labels - catalog.symbols - set(known_labels)
        missing = None
        if probe == "literal":
            at = frontier.select(F.col("node").alias("src"), "state").distinct().join(moves, "state").select("src", "label").distinct()
            missing = at.join(united(work).select("src", "label").distinct(), ["src", "label"], "left_anti")
            if fetch == "node_label":
                missing = missing.where(~F.col("label").isin(*catalog.symbols)) if catalog.symbols else missing
        elif missed:
            missing = frontier.join(moves.where(F.col("label").isin(*missed)), "state").select(F.col("node").alias("src"), "label")
        if missing is not None:
            need = settle(missing.select(*keys).distinct().join(asked, keys, "left_anti"), "need")
            probes = need.count()
            if probes:
                got = edges.join(F.broadcast(need) if probes <= SENT_NODES // 8 else need, keys, "left_semi").select("src", "label", "dst")
                if known_labels:
                    got = got.where(~F.col("label").isin(*known_labels))
                got = settle(got, "fetched")
                work.append(got)
                asked = settle(asked.union(need), "asked")
                ledger.note(round_, probes=probes, edges=got.count())
        if not labels:
            return frontier.limit(0)
        graph = united(work).where(F.col("label").isin(*labels))
        branches = [(s, a) for s in sorted(now) for a in sorted(nfa.moves[s])]
        if len(branches) <= BRANCHES:  # by node alone, so that edges need no shuffle where the nodes can be sent to them
            sent = frontier.count() <= SENT_NODES
            out = None
            for s, a in branches:
                nodes = frontier.where(F.col("state") == s).select(F.col("node").alias("src"))
                met = graph.where(F.col("label") == a).join(F.broadcast(nodes) if sent else nodes.hint("shuffle_hash"), "src", "left_semi")
                for t in sorted(nfa.moves[s][a]):
                    part = met.select(F.col("dst").alias("node"), F.lit(t).alias("state"))
                    out = part if out is None else out.union(part)
            return out
        wanted = frontier.join(moves, "state").select(F.col("node").alias("src"), "label", F.col("next").alias("state"))
        return wanted.hint("shuffle_hash").join(graph, ["src", "label"]).select(F.col("dst").alias("node"), "state")

    ledger.note(iterate(reach, step))
    graph = united(work)
    if not settled:
        graph = settle(graph.distinct(), "gathered")
    found = evaluate_direct(graph, nfa, sources, settled=True, nodes=origins if whole else None)
    return LazyRun(found, graph if gather else None, ledger)


def evaluate_verified(possible: Nfa, query: Nfa, catalog: ViewCatalog, view_edges: DataFrame, edges: DataFrame, prov: DataFrame, ledger: Ledger | None = None, settled: bool = False) -> DataFrame:
    """The lazy superset, cut to the pairs that a path over fetched edges and stored derivations confirms."""
    run = evaluate_lazy(possible, catalog, view_edges, edges, ledger=ledger, account=ledger is not None, settled=settled)
    candidates = settle(run.pairs, "candidates")
    of_view = F.col("label").isin(*catalog.symbols) if catalog.symbols else F.lit(False)
    plain, used = run.graph.where(~of_view), run.graph.where(of_view).select("src", F.col("label").alias("view"), "dst")
    grown = expanded_graph(plain, used, prov, catalog)
    sources, targets = candidates.select(F.col("src").alias("node")).distinct(), candidates.select(F.col("dst").alias("node")).distinct()
    confirmed = _evaluate_expanded(grown, query, sources)
    own = query.starts & query.finals
    out = confirmed.join(candidates, ["src", "dst"], "left_semi")
    if own:
        out = out.union(candidates.where("src = dst")).distinct()
    return out.join(targets.select(F.col("node").alias("dst")), "dst", "left_semi").select("src", "dst")


def expanded_graph(plain: DataFrame, used: DataFrame, prov: DataFrame, catalog: ViewCatalog) -> DataFrame:
    """Edges (a, label, b) over nodes named by texts: base nodes by their number, inner places of a derivation by view, node and state.

    A derivation is entered at its view's start and left at its end, where it
    meets the base nodes; places in between are fresh, one for each view.
    """
    base = lambda c: F.col(c).cast("string")
    inner = lambda n, s: F.concat_ws("/", "view", base(n), base(s))
    out = plain.select(base("src").alias("a"), "label", base("dst").alias("b"))
    for name, v in catalog.views.items():
        v = v.single_start().trim()
        start = min(v.starts)
        mine = prov.where(F.col("view") == name)
        ends = used.where(F.col("view") == name)
        enters = ends.select(F.col("src").alias("x")).distinct()
        leaves = ends.select(F.col("dst").alias("y")).distinct()
        final = F.col("t").isin(*v.finals)
        begin = F.col("s") == start
        out = out.union(mine.select(inner("x", "s").alias("a"), "label", inner("y", "t").alias("b")))
        out = out.union(mine.where(begin).join(enters, "x", "left_semi").select(base("x").alias("a"), "label", inner("y", "t").alias("b")))
        out = out.union(mine.where(final).join(leaves, "y", "left_semi").select(inner("x", "s").alias("a"), "label", base("y").alias("b")))
        out = out.union(mine.where(begin & final).join(enters, "x", "left_semi").join(leaves, "y", "left_semi").select(base("x").alias("a"), "label", base("y").alias("b")))
    return settle(out.distinct(), "expanded")


def _evaluate_expanded(grown: DataFrame, query: Nfa, sources: DataFrame) -> DataFrame:
    edges = grown.select(F.col("a").alias("src"), "label", F.col("b").alias("dst"))
    found = evaluate_direct(edges, query, sources=sources.select(F.col("node").cast("string").alias("node")), settled=True, nodes=sources.select(F.col("node").cast("string").alias("node")))
    whole = found.where("src NOT LIKE '%/%' AND dst NOT LIKE '%/%'")
    return whole.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))


def verify_pair(a: int, b: int, query: Nfa, grown: DataFrame) -> bool:
    """Whether one pair is confirmed by the expanded graph."""
    spark = grown.sparkSession
    sources = spark.createDataFrame([(a,)], "node long")
    return not _evaluate_expanded(grown, query, sources).where(F.col("dst") == b).isEmpty()


def with_witness(edges: DataFrame, nfa: Nfa, sources: DataFrame) -> DataFrame:
    """(src, dst, labels): for each answer from the sources, the labels of one shortest path, the smallest among them."""
    nfa = nfa.trim().single_start().trim()
    moves = moves_frame(edges.sparkSession, nfa)
    start = sources.select(F.col("node").alias("origin"), "node", F.lit(min(nfa.starts)).alias("state"), F.array().cast("array<string>").alias("path"))
    pieces = [settle(start, "paths")]
    while True:
        wanted = pieces[-1].join(moves, "state").select("origin", F.col("node").alias("src"), "label", F.col("next").alias("state"), "path")
        after = wanted.join(edges, ["src", "label"]).select("origin", F.col("dst").alias("node"), "state", F.concat("path", F.array("label")).alias("path"))
        best = after.groupBy("origin", "node", "state").agg(F.min("path").alias("path"))
        seen = pieces[0]
        for p in pieces[1:]:
            seen = seen.union(p)
        new = settle(best.join(seen, ["origin", "node", "state"], "left_anti"), "paths")
        if new.isEmpty():
            break
        pieces.append(new)
    done = seen.where(F.col("state").isin(*nfa.finals))
    return done.groupBy(F.col("origin").alias("src"), F.col("node").alias("dst")).agg(F.min(F.struct(F.size("path").alias("n"), "path")).alias("p")).select("src", "dst", F.col("p.path").alias("labels"))


def compared(got: DataFrame, want: DataFrame) -> DataFrame:
    """One row: pairs of both, true and false hits, precision and recall of `got` against `want`."""
    both = got.select("src", "dst", F.lit(True).alias("g")).join(want.select("src", "dst", F.lit(True).alias("w")), ["src", "dst"], "full_outer")
    hit, ours, theirs = F.count_if(F.col("g") & F.col("w")), F.count_if(F.col("g")), F.count_if(F.col("w"))
    return both.agg(ours.alias("got"), theirs.alias("want"), hit.alias("hits"), (ours - hit).alias("false_hits"), F.round(hit / F.greatest(ours, F.lit(1)), 6).alias("precision"), F.round(hit / F.greatest(theirs, F.lit(1)), 6).alias("recall"))


def sources_frame(spark, nodes: Iterable[int]) -> DataFrame:
    return spark.createDataFrame([(n,) for n in nodes], "node long")
