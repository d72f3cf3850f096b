"""Path-query workloads over the graphs, each with its oracle where SQL can tell it."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.words import path_matches
from ..lang.automata import Nfa
from ..lang.regex import automaton
from ..operators import evaluate as ev
from ..operators import local
from ..operators.fixpoint import Ledger
from ..plans.planner import ViewCache, answer
from ..plans.store import settle, settle_edges
from ..rewrite import rewriting as rw
from ..rewrite.catalog import ViewCatalog
from ..rewrite.replacement import avoids, hardness_identity
from ..sources import graphs as g
from . import oracle as o

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


HOP_VIEWS = {"v1": "view|click.click", "v2": "click", "v3": "click.view", "v4": "(view.click){2}"}


def hop_catalog() -> ViewCatalog:
    return ViewCatalog.of(g.EVENTS, HOP_VIEWS)


def plain(name: str, graph: str, build, labels, text: str):
    """A query evaluated directly on a graph."""
    nfa = automaton(text, labels)

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return ev.evaluate_direct(build(spark, sf_dir), nfa)

    query(name, o.paths(graph, nfa))(run)


COMMERCE = lambda *labels: lambda spark, sf_dir: g.commerce(spark, sf_dir, labels)

plain("rpq_two_words", "user_hop", g.user_hop, g.EVENTS, "click.view|error")
plain("rpq_cycle_star", "user_hop", g.user_hop, g.EVENTS, "(view.click)*")
plain("rpq_chain_star", "event_chain", g.event_chain, g.EVENTS, "(view.click)*")
plain("rpq_click_purchase", "event_chain", g.event_chain, g.EVENTS, "click*.purchase")
plain("rpq_orders_star", "commerce", g.commerce, g.COMMERCE, "(then_F.then_O)*")
plain("rpq_orders_returned", "commerce", COMMERCE("placed", "then_F", "item_R"), g.COMMERCE, "placed.then_F*.item_R")
plain("rpq_starfree_joins", "commerce", COMMERCE("placed", "item_R", "supplied_by", "supp_in"), g.COMMERCE, "placed.item_R.supplied_by.supp_in")
plain("rpq_conversation", "conversation", g.conversation_chain, g.ROLES, "user.(assistant.user)*")
ARTICLE_REF = automaton("_*.signup._*.purchase._*.(error|click)", g.EVENTS)


@query("rpq_article_ref", o.paths("event_chain", ARTICLE_REF))
def rpq_article_ref(spark, sf_dir):
    """No edge leaves a user's events, so users are answered apart, in the tasks that hold their chains."""
    edges = g.event_chain(spark, sf_dir, parts=True)
    found = local.evaluate_parts(edges, ARTICLE_REF)
    return found if found is not None else ev.evaluate_direct(edges.select("src", "label", "dst"), ARTICLE_REF)


WEB = ("link", "host", "^link", "^host")
plain("web_cocite", "web", g.web_links, WEB, "link.^link")
plain("doc_source_paths", "document", g.document_graph, ("src", "lang", "good", "bad", "toxic"), "src|good|toxic")


@query("rpq_dom_article")
def rpq_dom_article(spark, sf_dir):
    """Pages whose id no other has are answered as they are read; pages of one id together."""
    return g.dom_pairs(spark, sf_dir, "_*.article._*.(b|a)", ("article", "a", "b"))


@query("knn_paths")
def knn_paths(spark, sf_dir):
    return ev.evaluate_direct(g.knn_graph(spark, sf_dir), automaton("near_same{1,2}", ["near_same"]))


@query("rpq_chain_doubling", ORACLES["rpq_chain_star"])
def rpq_chain_doubling(spark, sf_dir):
    """The starred chain query by squaring the pairs of its body."""
    edges = settle(g.event_chain(spark, sf_dir), "edges")
    body = ev.evaluate_direct(edges, automaton("view.click", g.EVENTS))
    return ev.doubled_star(body, ev.nodes_of(edges))


# views and rewritings at work


_KEPT: dict[tuple, tuple[DataFrame, ViewCache]] = {}


def kept(make):
    """A settled graph and its cached views are made once for a session and tables, as a cache is."""

    def get(spark, sf_dir) -> tuple[DataFrame, ViewCache]:
        key = (make.__name__, spark.sparkContext.applicationId, sf_dir)
        if key not in _KEPT:
            _KEPT[key] = make(spark, sf_dir)
        return _KEPT[key]

    return get


@kept
def hop_cache(spark, sf_dir) -> tuple[DataFrame, ViewCache]:
    edges = settle_edges(g.user_hop(spark, sf_dir))
    c = hop_catalog()
    return edges, ViewCache(c, ev.materialize_views(edges, c, provenance=False, settled=True)[0])


@kept
def hop_proved(spark, sf_dir) -> tuple[DataFrame, ViewCache]:
    """The same views with their derivations, which only verified strategies read."""
    edges, cache = hop_cache(spark, sf_dir)
    return edges, ViewCache(cache.catalog, cache.pairs, ev.view_derivations(edges, cache.catalog))


_HOP = hop_catalog()
_Q = _HOP.query("(view.click)*")
_POSSIBLE = automaton("(v4|v1.v3*.v2)*", _HOP.symbols)  # worked by hand for these views
_LOWER = automaton("v4*", _HOP.symbols)


def on_views(nfa: Nfa, every_node: bool) -> str:
    """Pairs of a view-only language over the view pairs; the empty word answers every base node or those of the views."""
    own = "SELECT src AS node FROM edges UNION SELECT dst FROM edges" if every_node else "SELECT src AS node FROM view_edges UNION SELECT dst FROM view_edges"
    return f"WITH RECURSIVE {o.views('user_hop', _HOP)}, {o.reach_ctes(nfa, 'view_edges', '_w')} SELECT DISTINCT src, dst FROM (SELECT origin AS src, node AS dst FROM reach_w WHERE {o.final_test(nfa)} UNION SELECT node, node FROM ({own}))"


@query("lazy_pp_superset", on_views(_POSSIBLE, True))
def lazy_pp_superset(spark, sf_dir):
    edges, cache = hop_cache(spark, sf_dir)
    return answer("(view.click)*", edges, cache, "partial_possibility", verify=False)


@query("verified_pp", o.paths("user_hop", _Q))
def verified_pp(spark, sf_dir):
    edges, cache = hop_proved(spark, sf_dir)
    return answer("(view.click)*", edges, cache, "partial_possibility")


@query("lower_plus_residue", o.paths("user_hop", _Q))
def lower_plus_residue(spark, sf_dir):
    edges, cache = hop_cache(spark, sf_dir)
    return answer("(view.click)*", edges, cache, "lower_plus_residue")


@query("lr_subset", on_views(_LOWER, False))
def lr_subset(spark, sf_dir):
    _, cache = hop_cache(spark, sf_dir)
    return ev.evaluate_on_views(rw.lower(_Q, _HOP), cache.pairs)


@query("pr_superset", on_views(_POSSIBLE, False))
def pr_superset(spark, sf_dir):
    _, cache = hop_cache(spark, sf_dir)
    return ev.evaluate_on_views(rw.possibility(_Q, _HOP), cache.pairs)


_QUALITY = f"""WITH RECURSIVE {o.views("user_hop", _HOP)}, {o.reach_ctes(_Q, name="_q")}, {o.reach_ctes(_LOWER, "view_edges", "_l")}, {o.reach_ctes(_POSSIBLE, "view_edges", "_p")},
want AS (SELECT DISTINCT origin AS src, node AS dst FROM reach_q WHERE {o.final_test(_Q)}),
got AS (SELECT DISTINCT 'LR' AS kind, origin AS src, node AS dst FROM reach_l WHERE {o.final_test(_LOWER)} UNION ALL SELECT DISTINCT 'PR', origin, node FROM reach_p WHERE {o.final_test(_POSSIBLE)})
SELECT kind, count(*) AS got, (SELECT count(*) FROM want) AS want, count(want.src) AS hits, count(*) - count(want.src) AS false_hits, round(count(want.src) / count(*), 6) AS precision, round(count(want.src) / (SELECT count(*) FROM want), 6) AS recall
FROM got LEFT JOIN want ON got.src = want.src AND got.dst = want.dst GROUP BY kind"""


@query("containment_quality", _QUALITY)
def containment_quality(spark, sf_dir):
    edges, cache = hop_cache(spark, sf_dir)
    want = settle(ev.evaluate_direct(edges, _Q), "want")
    parts = [ev.compared(ev.evaluate_on_views(f(_Q, _HOP), cache.pairs), want).withColumn("kind", F.lit(k)) for k, f in (("LR", rw.lower), ("PR", rw.possibility))]
    return parts[0].unionByName(parts[1]).select("kind", "got", "want", "hits", "false_hits", "precision", "recall")


SUPPLY = "placed.item_R.supplied_by.supp_in"


@kept
def supply_cache(spark, sf_dir) -> tuple[DataFrame, ViewCache]:
    edges = settle_edges(g.commerce(spark, sf_dir, ("placed", "item_R", "supplied_by", "supp_in", "cust_in"), together=True))
    c = ViewCatalog.of(g.COMMERCE, {"v1": "placed.item_R", "v2": "supplied_by"})
    pairs, _ = ev.materialize_views(edges, c, provenance=False, settled=True)  # derivations serve verified strategies only
    return edges, ViewCache(c, pairs)


@query("lazy_pl_exact", o.paths("commerce", automaton(SUPPLY, g.COMMERCE)))
def lazy_pl_exact(spark, sf_dir):
    edges, cache = supply_cache(spark, sf_dir)
    return answer(SUPPLY, edges, cache, settled=True)


@query("supply_direct", o.paths("commerce", automaton(SUPPLY, g.COMMERCE)))
def supply_direct(spark, sf_dir):
    """The baseline of lazy_pl_exact: the same query over the same stored graph without views."""
    edges, cache = supply_cache(spark, sf_dir)
    return answer(SUPPLY, edges, cache, "direct", settled=True)


@query("complete_or_direct", o.paths("commerce", automaton(SUPPLY, g.COMMERCE)))
def complete_or_direct(spark, sf_dir):
    edges, cache = supply_cache(spark, sf_dir)
    return answer(SUPPLY, edges, cache, "complete_or_direct", settled=True)


_ORDER_VIEWS = ViewCatalog.of(g.COMMERCE, {"w1": "then_F.then_O", "w2": "placed.item_R", "w3": "supplied_by"})


@query("view_graph", f"WITH RECURSIVE {o.views('commerce', _ORDER_VIEWS)} SELECT src, label AS view, dst FROM view_edges")
def view_graph(spark, sf_dir):
    edges = settle(g.commerce(spark, sf_dir, ("then_F", "then_O", "placed", "item_R", "supplied_by")), "edges")
    return ev.materialize_views(edges, _ORDER_VIEWS, provenance=False)[0].select("src", "view", "dst")


# a long chain: the labels of one user's events


def chain_of(spark, sf_dir) -> list[str]:
    """Types of the first user's events in order, the last left out as it has no edge: one word, which is the query."""
    e = g.table(spark, sf_dir, "events")
    user = e.agg(F.min("user_id")).first()[0]
    return [r[0] for r in e.where(F.col("user_id") == user).orderBy("ts", "event_id").select("event_type").collect()][:-1]


_CHAIN_SQL = """WITH RECURSIVE w AS (SELECT event_type AS label, row_number() OVER (ORDER BY ts, event_id) AS i, count(*) OVER () AS n FROM events WHERE user_id = (SELECT min(user_id) FROM events)),
e AS (%s), r(origin, node, i) AS (SELECT src, src, 0 FROM (SELECT src FROM e UNION SELECT dst FROM e) UNION SELECT r.origin, e.dst, r.i + 1 FROM r JOIN w ON w.i = r.i + 1 AND w.i < w.n JOIN e ON e.src = r.node AND e.label = w.label)
SELECT strategy, origin AS src, node AS dst FROM r, (VALUES ('direct'), ('lazy')) s(strategy) WHERE i = (SELECT max(n) - 1 FROM w)""" % o.EDGES["event_chain"]


def chain_run(spark, sf_dir, lazy: Ledger, direct: Ledger) -> tuple[DataFrame, DataFrame]:
    edges = settle(g.event_chain(spark, sf_dir), "edges")
    word = chain_of(spark, sf_dir)
    mid = len(word) // 2
    c = ViewCatalog.of(g.EVENTS, {"v1": ".".join(word[:mid]), "v2": ".".join(word[mid + 1 :])})
    pairs, prov = ev.materialize_views(edges, c, provenance=False)
    text = ".".join(word)
    return answer(text, edges, ViewCache(c, pairs, prov), "partial_lower", ledger=lazy), answer(text, edges, ViewCache(c, pairs, prov), "direct", ledger=direct)


@query("lazy_long_chain", _CHAIN_SQL)
def lazy_long_chain(spark, sf_dir):
    lazy, direct = chain_run(spark, sf_dir, Ledger(), Ledger())
    named = lambda f, n: f.select(F.lit(n).alias("strategy"), "src", "dst")
    return named(direct, "direct").union(named(lazy, "lazy"))


@query("measures_ledger")
def measures_ledger(spark, sf_dir):
    """Accesses of each strategy: probes, edges fetched, labels loaded, view rows."""
    rows = []

    def run(text, edges, cache, strategies):
        base = edges.count()
        for strategy in strategies:
            ledger = Ledger()
            answer(text, edges, cache, strategy, ledger=ledger, settled=True).count()
            rows.append((text, strategy, ledger.strategy, ledger.rounds, *(ledger.total(c) for c in ("probes", "edges", "labels", "views")), ledger.base_read_ratio(base)))

    edges, cache = supply_cache(spark, sf_dir)
    run(SUPPLY, edges, cache, ("direct", "complete_lower", "complete_or_direct", "partial_lower", "partial_possibility", "lower_plus_residue"))
    edges, cache = hop_proved(spark, sf_dir)
    run("(view.click)*", edges, cache, ("direct", "possibility", "partial_possibility", "lower_plus_residue"))
    return spark.createDataFrame(rows, "query string, asked string, strategy string, rounds int, probes long, edges_fetched long, labels_loaded long, view_rows long, base_read_ratio double")


_ACCESSES = f"""WITH edges AS ({o.EDGES["commerce"]}), used AS (SELECT * FROM edges WHERE label IN ('placed', 'item_R', 'supplied_by', 'supp_in', 'cust_in')),
s AS (SELECT DISTINCT c.dst AS node FROM edges a JOIN edges b ON b.src = a.dst AND b.label = 'item_R' JOIN edges c ON c.src = b.dst AND c.label = 'supplied_by' WHERE a.label = 'placed'),
base AS (SELECT count(*) AS n FROM used)
SELECT 'direct' AS strategy, 0 AS probes, count(*) FILTER (WHERE label <> 'cust_in') AS edges_fetched, round(count(*) FILTER (WHERE label <> 'cust_in') / max(base.n), 6) AS base_read_ratio FROM used, base
UNION ALL SELECT 'partial_lower', (SELECT count(*) FROM s), count(*), round(count(*) / max(base.n), 6) FROM used JOIN s ON used.src = s.node, base"""


@query("lazy_accesses", _ACCESSES)
def lazy_accesses(spark, sf_dir):
    """Nodes probed and base edges read by direct and by lazy evaluation of the supply query, and their share of the graph."""
    edges, cache = supply_cache(spark, sf_dir)
    base, rows = edges.count(), []
    for strategy in ("direct", "partial_lower"):
        ledger = Ledger()
        answer(SUPPLY, edges, cache, strategy, ledger=ledger, settled=True)
        rows.append((strategy, ledger.total("probes"), ledger.total("edges"), round(ledger.base_read_ratio(base), 6)))
    return spark.createDataFrame(rows, "strategy string, probes long, edges_fetched long, base_read_ratio double")


@query("probe_ablation")
def probe_ablation(spark, sf_dir):
    edges, cache = supply_cache(spark, sf_dir)
    part = rw.partial_lower(cache.catalog.query(SUPPLY), cache.catalog)
    rows = []
    for probe in ("needed", "literal"):
        run = ev.evaluate_lazy(part, cache.catalog, cache.pairs, edges, probe)
        rows.append((probe, run.ledger.total("probes"), run.ledger.total("edges"), run.pairs.count()))
    return spark.createDataFrame(rows, "probe string, probes long, edges_fetched long, pairs long")


_ELEMENTARY = f"""WITH edges AS ({o.EDGES["commerce"]}) SELECT 'supp_in' AS labels, true AS exact, count(*) AS rows_to_store FROM edges WHERE label = 'supp_in'"""


@query("elementary_views", _ELEMENTARY)
def elementary_views(spark, sf_dir):
    edges = g.commerce(spark, sf_dir, ("placed", "item_R", "supplied_by", "supp_in"))
    counts = {r["label"]: r["count"] for r in edges.groupBy("label").count().collect()}
    c = ViewCatalog.of(g.COMMERCE, {"v1": "placed.item_R", "v2": "supplied_by"})
    p = rw.elementary_view_plan(c.query(SUPPLY), c, counts)
    return spark.createDataFrame([(",".join(p.labels), p.exact, p.rows)], "labels string, exact boolean, rows_to_store long")


_CHAIN_VIEW = ViewCatalog.of(g.COMMERCE, {"u": "then_F.then_F*"})
_PROV = f"""WITH e AS (SELECT src, dst FROM ({o.EDGES["commerce"]}) WHERE label = 'then_F')
SELECT 'u' AS view, src AS x, dst AS y, s, t FROM (SELECT src, dst, 0 AS s, 1 AS t FROM e UNION SELECT a.src, a.dst, 1, 2 FROM e a SEMI JOIN e b ON b.dst = a.src UNION SELECT a.src, a.dst, 2, 2 FROM e a SEMI JOIN e b ON b.dst = a.src SEMI JOIN (SELECT b2.dst FROM e b2 SEMI JOIN e b1 ON b1.dst = b2.src) c ON c.dst = a.src)"""


@query("provenance_pairs", _PROV)
def provenance_pairs(spark, sf_dir):
    """Product moves that derive the pairs of a view."""
    edges = settle(g.commerce(spark, sf_dir, ("then_F",)), "edges")
    return ev.materialize_views(edges, _CHAIN_VIEW)[1].select("view", "x", "y", "s", "t")


# definitions alone


LONGEST = 5
#: Event types read as the views and labels of the small catalog; errors are its two labels in turn.
SYMBOLS = "CASE event_type WHEN 'click' THEN 'v1' WHEN 'purchase' THEN 'v2' WHEN 'view' THEN 'v3' WHEN 'signup' THEN 'v4' WHEN 'error' THEN CASE WHEN event_id % 2 = 0 THEN 'R' ELSE 'S' END ELSE 'other' END"
#: Event types read as labels.
LABELS = "CASE event_type WHEN 'view' THEN 'R' WHEN 'click' THEN 'S' WHEN 'signup' THEN 'mark' ELSE 'other' END"


def event_words(spark, sf_dir, symbol: str, longest: int = LONGEST) -> DataFrame:
    """(word, n): the words of up to some events in a row of one user, joined by dots, and how often each occurs; the empty one once an event."""
    ahead = F.collect_list("symbol").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(0, longest - 1))
    e = g.table(spark, sf_dir, "events").select("user_id", "ts", "event_id", F.expr(symbol).alias("symbol")).select(ahead.alias("ahead"))
    words = F.transform(F.sequence(F.lit(0), F.size("ahead")), lambda i: F.array_join(F.slice("ahead", 1, i), "."))
    return e.select(F.explode(words).alias("word")).groupBy("word").agg(F.count("*").alias("n"))


def event_words_sql(symbol: str) -> str:
    return f"""a AS (SELECT list({symbol}) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN CURRENT ROW AND {LONGEST - 1} FOLLOWING) AS l FROM events),
words AS (SELECT array_to_string(l[1:i], '.') AS word, count(*) AS n FROM a, range(0, {LONGEST + 1}) r(i) WHERE i <= len(l) GROUP BY 1)"""


def in_language(nfa: Nfa) -> Column:
    """Whether the dotted word of a row is in a language."""
    return path_matches(F.filter(F.split("word", r"\."), lambda x: x != ""), nfa)


def hundreds(spark, sf_dir) -> DataFrame:
    """(spelled): the labels r1 to r100 of each hundred of events by id, in order."""
    e = g.table(spark, sf_dir, "events").select("event_id", F.expr("event_id div 100").alias("block"))
    label = F.struct("event_id", F.concat(F.lit("r"), F.expr("1 + pmod(event_id, 100)").cast("string")).alias("label"))
    return e.groupBy("block").agg(F.array_join(F.transform(F.array_sort(F.collect_list(label)), lambda r: r["label"]), ".").alias("spelled"))


HUNDRED = [f"r{i}" for i in range(1, 101)]
_HUNDREDS = f"(SELECT count(*) FROM (SELECT string_agg('r' || (1 + event_id % 100), '.' ORDER BY event_id) AS w FROM events GROUP BY event_id // 100) WHERE w = '{'.'.join(HUNDRED)}')"


def _small():
    c = ViewCatalog.of("RS", {"v1": "R|S.S", "v2": "S", "v3": "S.R", "v4": "(R.S){2}"})
    return c, c.query("(R.S)*")


# worked by hand for these views, over dotted words
_LOW = r"(v4(\.v4)*)?"
_ONE = r"(v4|v1(\.v3)*\.v2)"
_POSS = rf"({_ONE}(\.{_ONE})*)?"


@query("rw_section2_lower", f"WITH {event_words_sql(SYMBOLS)} SELECT word, n FROM words WHERE regexp_full_match(word, '{_LOW}')")
def rw_section2_lower(spark, sf_dir):
    """Words of events, read as views and labels, that are in the lower rewriting."""
    c, q = _small()
    return event_words(spark, sf_dir, SYMBOLS).where(in_language(rw.lower(q, c)))


@query("rw_section2_possibility", f"WITH {event_words_sql(SYMBOLS)} SELECT word, n FROM words WHERE regexp_full_match(word, '{_POSS}')")
def rw_section2_possibility(spark, sf_dir):
    c, q = _small()
    return event_words(spark, sf_dir, SYMBOLS).where(in_language(rw.possibility(q, c)))


@query("rw_section2_partial", f"WITH {event_words_sql(SYMBOLS)} SELECT 'PL' AS kind, word, n FROM words WHERE regexp_full_match(word, '{_LOW}') UNION ALL SELECT 'PP', word, n FROM words WHERE regexp_full_match(word, '{_POSS}')")
def rw_section2_partial(spark, sf_dir):
    c, q = _small()
    kinds = [F.when(in_language(f(q, c)), k) for k, f in (("PP", rw.partial_possibility), ("PL", rw.partial_lower))]
    return event_words(spark, sf_dir, SYMBOLS).select(F.explode(F.array_compact(F.array(*kinds))).alias("kind"), "word", "n")


@query("rw_hundred_labels", f"SELECT kind, 'v1.r50.v2' AS word, 0.99::DOUBLE AS coverage, {_HUNDREDS} AS n FROM (VALUES ('PP'), ('PL')) t(kind)")
def rw_hundred_labels(spark, sf_dir):
    """Words of the rewritings, and how many hundreds of events spell one out."""
    c = ViewCatalog.of(HUNDRED, {"v1": ".".join(HUNDRED[:49]), "v2": ".".join(HUNDRED[50:])})
    q = c.query(".".join(HUNDRED))
    share = rw.coverage_of(tuple(HUNDRED), c.views)
    of = {name: next(iter(v.enumerate_words(100))) for name, v in c.views.items()}
    rows = [(k, ".".join(w), share, ".".join(x for a in w for x in of.get(a, (a,)))) for k, f in (("PP", rw.partial_possibility), ("PL", rw.partial_lower), ("LR", rw.lower)) for w in f(q, c).enumerate_words(100)]
    words = F.broadcast(spark.createDataFrame(rows, "kind string, word string, coverage double, spelled string"))
    counts = hundreds(spark, sf_dir).join(words.select("spelled").distinct(), "spelled", "left_semi").groupBy("spelled").agg(F.count("*").alias("n"))
    return words.join(counts, "spelled", "left").select("kind", "word", "coverage", F.coalesce("n", F.lit(0)).alias("n"))


_SUM = "(SELECT coalesce(sum(n), 0)::BIGINT FROM words WHERE regexp_full_match(word, '%s'))"
_RS, _ODD, _R = _SUM % r"(R\.S(\.R\.S)*)?", _SUM % r"R\.S(\.R\.S\.R\.S)*", _SUM % "R"
_EXACT = f"""WITH {event_words_sql(LABELS)} SELECT 'hundred' AS "case", true AS exact, '' AS witness, {_HUNDREDS} AS found, 0::BIGINT AS missed
UNION ALL SELECT 'alternating', false, 'R.S', {_RS}, {_ODD} UNION ALL SELECT 'covered', true, '', {_RS}, 0 UNION ALL SELECT 'surplus', false, 'R', {_R}, {_R} UNION ALL SELECT 'surplus, unmasked', true, '', {_R}, 0"""


@query("exactness_report", _EXACT)
def exactness_report(spark, sf_dir):
    """Exactness of lower rewritings, and how many words of events are in the query, and of them in none of the rewriting's expansions."""
    cases = [("hundred", HUNDRED, {"v1": ".".join(HUNDRED[:49]), "v2": ".".join(HUNDRED[50:])}, ".".join(HUNDRED), "exhaustive"), ("alternating", "RS", {"v1": "R|S.S", "v2": "S", "v3": "S.R", "v4": "(R.S){2}"}, "(R.S)*", "exhaustive"), ("covered", "RS", {"v": "R.S"}, "(R.S)*", "exhaustive"), ("surplus", "RS", {"v": "R|S"}, "R", "exhaustive"), ("surplus, unmasked", "RS", {"v": "R|S"}, "R", "none")]
    rows, sums = [], []
    for i, (name, labels, views, text, mask) in enumerate(cases):
        c = ViewCatalog.of(labels, views)
        q, part = c.query(text), rw.partial_lower(c.query(text), c, mask=mask)
        e, rest = rw.is_exact(part, q, c), rw.residue(part, q, c)
        rows.append((name, e.exact, ".".join(e.witness) if e.witness is not None else ""))
        if name == "hundred":
            spelled = lambda nfa: [".".join(w) for w in nfa.enumerate_words(100)]
            there = lambda col, words: F.col(col).isin(*words) if words else F.lit(False)
            blocks = hundreds(spark, sf_dir).agg(F.count_if(there("spelled", spelled(q))), F.count_if(there("spelled", spelled(rest)))).first()
        else:
            sums += [F.coalesce(F.sum(F.when(in_language(x), F.col("n"))), F.lit(0)) for x in (q, rest)]
    counts = [*blocks, *event_words(spark, sf_dir, LABELS).agg(*(x.alias(f"c{i}") for i, x in enumerate(sums))).first()]
    return spark.createDataFrame([(*r, counts[2 * i], counts[2 * i + 1]) for i, r in enumerate(rows)], "case string, exact boolean, witness string, found long, missed long")


@query("rewrite_growth")
def rewrite_growth(spark, sf_dir):
    """Sizes and times of the rewriting steps as the expressions grow, and how many words of events the view of each size has."""
    rows, sizes = [], range(2, 9)
    views = {size: ViewCatalog.of("RS", {"v": "R.(R|S){%d}.S" % size}) for size in sizes}
    words = event_words(spark, sf_dir, LABELS, max(sizes) + 2)
    found = words.agg(*(F.coalesce(F.sum(F.when(in_language(c.views["v"]), F.col("n"))), F.lit(0)).alias(f"n{size}") for size, c in views.items())).first()
    for size, c in views.items():
        for family, f in (("partial possibility", rw.partial_possibility), ("partial lower", rw.partial_lower)):
            trace = rw.Trace()
            f(c.query("(R|S)*.R.(R|S){%d}" % size), c, trace=trace)
            rows += [(family, size, step, states, moves, millis, found[f"n{size}"]) for step, states, moves, millis in trace.steps]
    return spark.createDataFrame(rows, "family string, n int, step string, states int, moves int, millis double, found long")


_PLAIN = "replace(replace(word, 'mark', 'm'), '.', '')"
_HARD = f"WITH {event_words_sql(LABELS)} " + " UNION ALL ".join(
    f"SELECT '{a}' AS a, '{b}' AS b, true AS equal, {empty} AS empty, (SELECT coalesce(sum(n), 0)::BIGINT FROM words WHERE regexp_full_match({_PLAIN}, '{whole}') AND NOT contains({_PLAIN}, '{part}')) AS n"
    for a, b, empty, whole, part in (("R*.mark.S*", "R.S", "false", "R*mS*", "RS"), ("(R|mark)*", "R.R", "false", "[Rm]*", "RR"), ("R.R.mark*.R.R", "R.R", "true", "RRm*RR", "RR"))
)


@query("hardness_cases", _HARD)
def hardness_cases(spark, sf_dir):
    """Identities between languages, whether A has no word free of B's words, and how many words of events are such."""
    rows, sums = [], []
    for a, b in (("R*.mark.S*", "R.S"), ("(R|mark)*", "R.R"), ("R.R.mark*.R.R", "R.R")):
        x, y = automaton(a, ("R", "S", "mark")), automaton(b, ("R", "S"))
        left, right = hardness_identity(x, y, "mark")
        rows.append((a, b, left.equivalent(right), avoids(x, y)))
        sums.append(F.coalesce(F.sum(F.when(in_language(x) & ~in_language(automaton(f"_*.({b})._*", ("R", "S", "mark"))), F.col("n"))), F.lit(0)))
    counts = event_words(spark, sf_dir, LABELS).agg(*(c.alias(f"c{i}") for i, c in enumerate(sums))).first()
    return spark.createDataFrame([(*r, n) for r, n in zip(rows, counts, strict=True)], "a string, b string, equal boolean, empty boolean, n long")


__all__ = ["ORACLES", "QUERIES", "Window"]
