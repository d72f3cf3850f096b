"""The relational operators the methods rest on, each phrased on graph data, with its oracle."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..lang.regex import automaton
from ..operators import evaluate as ev
from ..operators import vectors
from ..operators.fixpoint import moves_frame
from ..plans.store import fresh_path
from ..sources import graphs as g
from . import oracle as o

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
E = f"edges AS ({o.EDGES['commerce']})"
STAR = automaton("(view.click)*", g.EVENTS)
STAR_SQL = o.paths("user_hop", STAR)
TWO = automaton("click.view|error", g.EVENTS)
TWO_SQL = o.paths("user_hop", TWO)


def query(name, sql=None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def t(spark, sf_dir, name):
    return g.table(spark, sf_dir, name)


@query("op_scan_edges_commerce", f"WITH {E} SELECT label, count(*) AS n FROM edges GROUP BY label")
def op_scan_edges_commerce(spark, sf_dir):
    return g.commerce(spark, sf_dir).groupBy("label").agg(F.count("*").alias("n"))


@query("op_label_prune", f"WITH {E} SELECT src, label, dst FROM edges WHERE label = 'placed'")
def op_label_prune(spark, sf_dir):
    path = fresh_path(spark, "edge-store")
    g.write_edges(g.commerce(spark, sf_dir), path)
    return g.read_edges(spark, path, ["placed"])


@query("op_nodes", f"WITH {E} SELECT node // {g.SCALE} AS kind, count(*) AS n FROM (SELECT src AS node FROM edges UNION SELECT dst FROM edges) GROUP BY 1")
def op_nodes(spark, sf_dir):
    return ev.nodes_of(g.commerce(spark, sf_dir)).groupBy(F.floor(F.col("node") / g.SCALE).cast("long").alias("kind")).agg(F.count("*").alias("n"))


@query("op_project_filter", "SELECT event_id, user_id, event_type FROM events WHERE value >= 150")
def op_project_filter(spark, sf_dir):
    return t(spark, sf_dir, "events").where("value >= 150").select("event_id", "user_id", "event_type")


_STAR = STAR.single_start().trim()


@query("op_broadcast_join", f"WITH edges AS ({o.EDGES['event_chain']}), trans(state, label, nxt) AS (VALUES {o.values(sorted(_STAR.triples()))}) SELECT state, label, nxt, count(*) AS n FROM edges JOIN trans USING (label) GROUP BY ALL")
def op_broadcast_join(spark, sf_dir):
    moves = moves_frame(spark, _STAR).withColumnRenamed("next", "nxt")
    return g.event_chain(spark, sf_dir).join(moves, "label").groupBy("state", "label", "nxt").agg(F.count("*").alias("n"))


@query("op_sortmerge_join", "SELECT o_orderstatus, count(*) AS n, sum(l_linenumber)::BIGINT AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def op_sortmerge_join(spark, sf_dir):
    x = t(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus").hint("merge").join(t(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber"), F.expr("o_orderkey = l_orderkey"))
    return x.groupBy("o_orderstatus").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("lines"))


@query("op_shuffle_hash_join", "SELECT p_brand, count(*) AS n FROM part JOIN lineitem ON p_partkey = l_partkey GROUP BY 1")
def op_shuffle_hash_join(spark, sf_dir):
    x = t(spark, sf_dir, "lineitem").select("l_partkey").join(t(spark, sf_dir, "part").select("p_partkey", "p_brand").hint("shuffle_hash"), F.expr("p_partkey = l_partkey"))
    return x.groupBy("p_brand").agg(F.count("*").alias("n"))


@query("op_left_semi", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R')")
def op_left_semi(spark, sf_dir):
    got = t(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").select(F.col("l_orderkey").alias("o_orderkey"))
    return t(spark, sf_dir, "orders").select("o_orderkey").join(got, "o_orderkey", "left_semi")


@query("op_left_anti", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def op_left_anti(spark, sf_dir):
    return t(spark, sf_dir, "orders").select("o_orderkey").join(t(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("o_orderkey")), "o_orderkey", "left_anti")


@query("op_left_outer", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1")
def op_left_outer(spark, sf_dir):
    counts = t(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("n"))
    return t(spark, sf_dir, "customer").select("c_custkey").join(counts, "c_custkey", "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n"))


@query("op_full_outer", f"WITH a AS ({STAR_SQL}), b AS ({TWO_SQL}) SELECT coalesce(a.src, b.src) AS src, coalesce(a.dst, b.dst) AS dst, a.src IS NOT NULL AS in_star, b.src IS NOT NULL AS in_two FROM a FULL JOIN b ON a.src = b.src AND a.dst = b.dst")
def op_full_outer(spark, sf_dir):
    edges = g.user_hop(spark, sf_dir)
    a = ev.evaluate_direct(edges, STAR).withColumn("in_star", F.lit(True))
    b = ev.evaluate_direct(edges, TWO).withColumn("in_two", F.lit(True))
    return a.join(b, ["src", "dst"], "full_outer").select("src", "dst", F.coalesce("in_star", F.lit(False)).alias("in_star"), F.coalesce("in_two", F.lit(False)).alias("in_two"))


@query("op_cross_join", "SELECT n_nationkey, r_regionkey FROM nation, region WHERE n_nationkey % 2 = r_regionkey % 2")
def op_cross_join(spark, sf_dir):
    return t(spark, sf_dir, "nation").select("n_nationkey").crossJoin(t(spark, sf_dir, "region").select("r_regionkey")).where("n_nationkey % 2 = r_regionkey % 2")


SECONDS = lambda c: F.unix_seconds(F.col(c).cast("timestamp"))


def near(spark, sf_dir, hours: int):
    """Pairs of events of a user whose times differ by at most some hours, later second: equal buckets or the next one."""
    e = t(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("at"))
    wide = hours * 3_600_000_000
    left = e.withColumn("b", F.floor(F.col("at") / wide)).alias("x")
    right = e.withColumn("b", F.explode(F.array(F.floor(F.col("at") / wide), F.floor(F.col("at") / wide) - 1))).alias("y")
    return left.join(right, F.expr(f"x.user_id = y.user_id AND x.b = y.b AND y.at BETWEEN x.at AND x.at + {wide}"))


@query("op_range_join", "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts BETWEEN x.ts AND x.ts + INTERVAL 2 HOUR AND x.event_id <> y.event_id")
def op_range_join(spark, sf_dir):
    return near(spark, sf_dir, 2).where("x.event_id <> y.event_id").select(F.col("x.event_id").alias("a"), F.col("y.event_id").alias("b"))


@query("op_interval_join", "SELECT x.event_id AS click, y.event_id AS purchase FROM events x JOIN events y ON x.user_id = y.user_id AND x.event_type = 'click' AND y.event_type = 'purchase' AND y.ts BETWEEN x.ts AND x.ts + INTERVAL 2 HOUR")
def op_interval_join(spark, sf_dir):
    return near(spark, sf_dir, 2).where("x.event_type = 'click' AND y.event_type = 'purchase'").select(F.col("x.event_id").alias("click"), F.col("y.event_id").alias("purchase"))


@query("op_asof_join", "SELECT p.event_id, v.event_id AS viewed FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts")
def op_asof_join(spark, sf_dir):
    """For each purchase the user's latest view before it, by one window over both."""
    e = t(spark, sf_dir, "events").where("event_type IN ('purchase', 'view')")
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0))
    return e.withColumn("viewed", last).where("event_type = 'purchase'").select("event_id", "viewed")


_PAGE_LINK = "SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS href FROM pages"


@query("op_self_join_cocite", f"WITH l AS ({_PAGE_LINK}) SELECT DISTINCT a.page_id AS a, b.page_id AS b FROM l a JOIN l b ON a.href = b.href AND a.page_id < b.page_id")
def op_self_join_cocite(spark, sf_dir):
    link = t(spark, sf_dir, "pages").select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(g.HREF), F.lit(1)))).alias("href"))
    return link.alias("x").join(link.alias("y"), F.expr("x.href = y.href AND x.page_id < y.page_id")).select(F.col("x.page_id").alias("a"), F.col("y.page_id").alias("b")).distinct()


@query("op_hash_agg", f"WITH {E} SELECT label, count(*) AS n, min(dst) AS lo, max(dst) AS hi FROM edges GROUP BY label")
def op_hash_agg(spark, sf_dir):
    return g.commerce(spark, sf_dir).groupBy("label").agg(F.count("*").alias("n"), F.min("dst").alias("lo"), F.max("dst").alias("hi"))


@query("op_count_distinct", f"WITH {E} SELECT label, count(DISTINCT dst) AS targets FROM edges GROUP BY label")
def op_count_distinct(spark, sf_dir):
    return g.commerce(spark, sf_dir).groupBy("label").agg(F.count_distinct("dst").alias("targets"))


@query("op_approx_distinct")
def op_approx_distinct(spark, sf_dir):
    return t(spark, sf_dir, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"))


@query("op_bit_or_states", f"WITH RECURSIVE edges AS MATERIALIZED ({o.EDGES['user_hop']}), {o.reach_ctes(STAR)} SELECT origin, node, bit_or(1::BIGINT << state) AS states FROM reach GROUP BY 1, 2")
def op_bit_or_states(spark, sf_dir):
    """States of each (origin, node), packed into one integer."""
    from ..operators.fixpoint import Reach, iterate, product_step
    from ..plans.store import settle

    edges = settle(g.user_hop(spark, sf_dir), "edges")
    nfa = STAR.single_start().trim()
    moves = moves_frame(spark, nfa)
    reach = Reach(ev.nodes_of(edges).select(F.col("node").alias("origin"), "node", F.lit(0).alias("state")))
    iterate(reach, lambda f, _: product_step(f, moves, edges))
    return reach.all().groupBy("origin", "node").agg(F.bit_or(F.expr("shiftleft(1L, state)")).alias("states"))


_TYPE_DAY = "SELECT {c}, count(*) AS n, grouping(event_type)::INTEGER AS g_type, grouping(day)::INTEGER AS g_day FROM (SELECT event_type, ts::DATE AS day FROM events) GROUP BY {g}"


def typed_days(spark, sf_dir):
    return t(spark, sf_dir, "events").select("event_type", F.to_date("ts").alias("day"))


def grouped(x):
    return x.agg(F.count("*").alias("n"), F.grouping("event_type").cast("int").alias("g_type"), F.grouping("day").cast("int").alias("g_day"))


@query("op_rollup", _TYPE_DAY.format(c="event_type, day", g="ROLLUP (event_type, day)"))
def op_rollup(spark, sf_dir):
    return grouped(typed_days(spark, sf_dir).rollup("event_type", "day"))


@query("op_cube", _TYPE_DAY.format(c="event_type, day", g="CUBE (event_type, day)"))
def op_cube(spark, sf_dir):
    return grouped(typed_days(spark, sf_dir).cube("event_type", "day"))


@query("op_grouping_sets", _TYPE_DAY.format(c="event_type, day", g="GROUPING SETS ((event_type), (day), ())"))
def op_grouping_sets(spark, sf_dir):
    return grouped(typed_days(spark, sf_dir).groupingSets([["event_type"], ["day"], []], "event_type", "day"))


@query("op_pivot", "SELECT l_linestatus, count(*) FILTER (l_returnflag = 'A') AS A, count(*) FILTER (l_returnflag = 'N') AS N, count(*) FILTER (l_returnflag = 'R') AS R FROM lineitem GROUP BY 1")
def op_pivot(spark, sf_dir):
    return t(spark, sf_dir, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).count().na.fill(0)


@query("op_lead_edges", o.EDGES["event_chain"])
def op_lead_edges(spark, sf_dir):
    return g.event_chain(spark, sf_dir)


_PER = "SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2"


@query("op_row_number_topk", f"SELECT user_id, event_type, n FROM ({_PER}) QUALIFY row_number() OVER (PARTITION BY user_id ORDER BY n DESC, event_type) <= 3")
def op_row_number_topk(spark, sf_dir):
    x = t(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    return x.withColumn("r", F.row_number().over(Window.partitionBy("user_id").orderBy(F.desc("n"), "event_type"))).where("r <= 3").drop("r")


@query("op_rank_family", f"SELECT user_id, event_type, rank() OVER w AS rank, dense_rank() OVER w AS dense, ntile(2) OVER (PARTITION BY user_id ORDER BY n, event_type) AS half, round(percent_rank() OVER w, 6) AS share, round(cume_dist() OVER w, 6) AS below, first_value(event_type) OVER (PARTITION BY user_id ORDER BY n, event_type) AS least FROM ({_PER}) WINDOW w AS (PARTITION BY user_id ORDER BY n)")
def op_rank_family(spark, sf_dir):
    x = t(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    w, u = Window.partitionBy("user_id").orderBy("n"), Window.partitionBy("user_id").orderBy("n", "event_type")
    return x.select("user_id", "event_type", F.rank().over(w).cast("long").alias("rank"), F.dense_rank().over(w).cast("long").alias("dense"), F.ntile(2).over(u).cast("long").alias("half"), F.round(F.percent_rank().over(w), 6).alias("share"), F.round(F.cume_dist().over(w), 6).alias("below"), F.first("event_type").over(u).alias("least"))


@query("op_running_frame", "SELECT event_id, count(*) FILTER (event_type = 'signup') OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS signups FROM events")
def op_running_frame(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return t(spark, sf_dir, "events").select("event_id", F.count_if(F.col("event_type") == "signup").over(w).alias("signups"))


@query("op_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) // 1000000 RANGE BETWEEN 21600 PRECEDING AND 0 FOLLOWING) AS recent FROM events")
def op_range_frame(spark, sf_dir):
    e = t(spark, sf_dir, "events").withColumn("at", SECONDS("ts"))
    return e.select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy("at").rangeBetween(-21600, 0)).alias("recent"))


@query("op_session_batch", "SELECT event_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS session FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 12 HOUR THEN 0 ELSE 1 END AS new FROM events)")
def op_session_batch(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    e = t(spark, sf_dir, "events").withColumn("at", at)
    new = F.when(F.col("at") - F.lag("at").over(w) <= 12 * 3_600_000_000, 0).otherwise(1)
    return e.withColumn("new", new).select("event_id", F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("session"))


_COUNTS = "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1"


def order_counts(spark, sf_dir):
    return t(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count("*").alias("n"))


@query("op_sort_limit", f"SELECT * FROM ({_COUNTS}) ORDER BY n DESC, o_custkey LIMIT 10")
def op_sort_limit(spark, sf_dir):
    return order_counts(spark, sf_dir).orderBy(F.desc("n"), "o_custkey").limit(10)


@query("op_offset", f"SELECT * FROM ({_COUNTS}) ORDER BY n DESC, o_custkey LIMIT 5 OFFSET 10")
def op_offset(spark, sf_dir):
    return order_counts(spark, sf_dir).orderBy(F.desc("n"), "o_custkey").offset(10).limit(5)


def returned(spark, sf_dir, flag):
    return t(spark, sf_dir, "lineitem").where(F.col("l_returnflag") == flag).select("l_partkey")


for _name, _sql, _f in (
    ("union", "UNION", lambda a, b: a.union(b).distinct()),
    ("intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("except", "EXCEPT", lambda a, b: a.subtract(b)),
    ("intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
    ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):
    query(f"op_{_name}", f"SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R' {_sql} SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A'")(lambda spark, sf_dir, f=_f: f(returned(spark, sf_dir, "R"), returned(spark, sf_dir, "A")))


@query("op_string_href", f"SELECT page_id, href, regexp_extract(href, '^[a-z]+://([^/]+)', 1) AS host FROM ({_PAGE_LINK})")
def op_string_href(spark, sf_dir):
    link = t(spark, sf_dir, "pages").select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(g.HREF), F.lit(1)))).alias("href"))
    return link.withColumn("host", F.regexp_extract("href", r"^[a-z]+://([^/]+)", 1))


@query("op_date_bucket", "SELECT date_trunc('day', ts)::DATE AS day, extract(hour FROM ts)::BIGINT AS hour, count(*) AS n FROM events GROUP BY 1, 2")
def op_date_bucket(spark, sf_dir):
    return t(spark, sf_dir, "events").groupBy(F.to_date(F.date_trunc("day", "ts")).alias("day"), F.hour("ts").cast("long").alias("hour")).agg(F.count("*").alias("n"))


@query("op_math_ids", f"SELECT o_orderkey, {6 * g.SCALE} + o_orderkey AS node, ({6 * g.SCALE} + o_orderkey) % {g.SCALE} AS key, ({6 * g.SCALE} + o_orderkey) // {g.SCALE} AS kind FROM orders")
def op_math_ids(spark, sf_dir):
    x = t(spark, sf_dir, "orders").select("o_orderkey", g.node("order", "o_orderkey").alias("node"))
    return x.select("o_orderkey", "node", g.key_of("node").alias("key"), F.expr(f"node div {g.SCALE}").alias("kind"))


@query("op_json_props", "SELECT event_type, json_extract(props, '$.k')::BIGINT // 10 AS bucket, count(*) AS n FROM events GROUP BY 1, 2")
def op_json_props(spark, sf_dir):
    k = F.from_json("props", "k long")["k"]
    return t(spark, sf_dir, "events").groupBy("event_type", F.floor(k / 10).cast("long").alias("bucket")).agg(F.count("*").alias("n"))


@query("op_struct_nested", f"WITH edges AS ({o.EDGES['event_chain']}), trans(state, label, nxt) AS (VALUES {o.values(sorted(_STAR.triples()))}) SELECT src AS node, state, label, dst AS after, nxt FROM edges JOIN trans USING (label)")
def op_struct_nested(spark, sf_dir):
    """Product moves kept nested by label and flattened again."""
    moves = moves_frame(spark, _STAR).groupBy("label").agg(F.collect_list(F.struct("state", F.col("next").alias("nxt"))).alias("m"))
    x = g.event_chain(spark, sf_dir).join(F.broadcast(moves), "label")
    return x.selectExpr("src", "label", "dst", "inline(m)").select(F.col("src").alias("node"), "state", "label", F.col("dst").alias("after"), "nxt")


_COS = "list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[])"


@query("op_vector_cosine", f"SELECT a.label, count(*) AS pairs FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id < b.vec_id WHERE {_COS} > 0.2 GROUP BY 1")
def op_vector_cosine(spark, sf_dir):
    """All pairs of a label, as products of blocks of vectors; labels with odd vectors by comparing each two."""
    v, odd = vectors.regular(t(spark, sf_dir, "embeddings"))
    x = odd.alias("x").join(odd.alias("y"), F.expr("x.label = y.label AND x.vec_id < y.vec_id")).where(g.cosine(F.col("x.embedding"), F.col("y.embedding")) > 0.2)
    return vectors.count_above(v, 0.2).union(x.groupBy(F.col("x.label").alias("label")).agg(F.count("*").alias("pairs")))


@query("op_benchmark_quotes", "SELECT item_id, doc_id FROM benchmark b JOIN documents d ON contains(d.text, b.text)")
def op_benchmark_quotes(spark, sf_dir):
    """Items quoted in documents; the benchmark is a fixed, small table, and is broadcast only below a checked size."""
    items = t(spark, sf_dir, "benchmark").select("item_id", F.col("text").alias("item"))
    rows, size = items.agg(F.count("*"), F.sum(F.octet_length("item"))).first()
    if rows > 100_000 or (size or 0) > 64_000_000:
        raise ValueError("the benchmark is too large for a broadcast")
    return t(spark, sf_dir, "documents").select("doc_id", "text").join(F.broadcast(items), F.expr("contains(text, item)")).select("item_id", "doc_id")


@query("op_labels_join", "SELECT lang, count(*) AS n FROM documents JOIN labels USING (doc_id) WHERE quality = 1 AND toxic = 0 GROUP BY 1")
def op_labels_join(spark, sf_dir):
    good = t(spark, sf_dir, "labels").where("quality = 1 AND toxic = 0").select("doc_id")
    return t(spark, sf_dir, "documents").select("doc_id", "lang").join(good, "doc_id").groupBy("lang").agg(F.count("*").alias("n"))
