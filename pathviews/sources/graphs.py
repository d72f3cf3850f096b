"""Edge-labelled graphs built from the given tables: edges (src long, label string, dst long), each edge once.

Keyed nodes are kind times 10**15 plus key; nodes named by a text are minus one
minus the first 15 hex digits of the MD5 of kind:text.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..lang.regex import automaton
from ..operators import local, vectors

KIND = {name: i + 1 for i, name in enumerate(("region", "nation", "customer", "supplier", "part", "order", "event", "user", "page", "document", "turn", "vector", "item"))}
SCALE = 10**15

COMMERCE = ("placed", "then_F", "then_O", "then_P", "item_A", "item_N", "item_R", "supplied_by", "cust_in", "supp_in", "in_region")
EVENTS = ("click", "error", "purchase", "signup", "view")
ROLES = ("assistant", "system", "user")


def node(kind: str, key: Column | str) -> Column:
    return (F.lit(KIND[kind] * SCALE) + (F.col(key) if isinstance(key, str) else key).cast("long")).cast("long")


def key_of(column: Column | str) -> Column:
    return F.pmod(F.col(column) if isinstance(column, str) else column, F.lit(SCALE))


def named_node(kind: str, value: Column | str) -> Column:
    value = F.col(value) if isinstance(value, str) else value
    return (-1 - F.conv(F.substring(F.md5(F.concat(F.lit(f"{kind}:"), value)), 1, 15), 16, 10).cast("long")).cast("long")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edge(source: Column, label: Column | str, target: Column) -> list[Column]:
    return [source.alias("src"), (F.lit(label) if isinstance(label, str) else label).alias("label"), target.alias("dst")]


def united(parts: Iterable[DataFrame]) -> DataFrame:
    parts = list(parts)
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def commerce(spark: SparkSession, sf_dir: str, labels: Iterable[str] | None = None, inverse: bool = False, together: bool = False) -> DataFrame:
    """Customers, orders, parts, suppliers, nations, regions; only the tables of the labels asked for are read.

    together, for a store: edges of a label that leave a node come from one task, each once even where keys are repeated.
    """
    wanted = set(COMMERCE if labels is None else labels)
    t = lambda name: table(spark, sf_dir, name)
    once = lambda rows: rows if together else rows.distinct()
    parts = []
    if "placed" in wanted:
        parts.append(t("orders").select(*edge(node("customer", "o_custkey"), "placed", node("order", "o_orderkey"))))
    if wanted & {"then_F", "then_O", "then_P"}:
        after = F.lead("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
        chain = t("orders").select("o_orderkey", "o_orderstatus", after.alias("after")).where("after IS NOT NULL")
        parts.append(chain.select(*edge(node("order", "o_orderkey"), F.concat(F.lit("then_"), "o_orderstatus"), node("order", "after"))))
    if wanted & {"item_A", "item_N", "item_R"}:
        parts.append(once(t("lineitem").select(*edge(node("order", "l_orderkey"), F.concat(F.lit("item_"), "l_returnflag"), node("part", "l_partkey")))))
    if "supplied_by" in wanted:
        parts.append(once(t("lineitem").select(*edge(node("part", "l_partkey"), "supplied_by", node("supplier", "l_suppkey")))))
    if "cust_in" in wanted:
        parts.append(t("customer").select(*edge(node("customer", "c_custkey"), "cust_in", node("nation", "c_nationkey"))))
    if "supp_in" in wanted:
        parts.append(t("supplier").select(*edge(node("supplier", "s_suppkey"), "supp_in", node("nation", "s_nationkey"))))
    if "in_region" in wanted:
        parts.append(t("nation").select(*edge(node("nation", "n_nationkey"), "in_region", node("region", "n_regionkey"))))
    if together:
        parts = [p.repartition("src").distinct() for p in parts]
    out = united(parts).where(F.col("label").isin(*wanted))
    return with_inverse(out) if inverse else out


def with_inverse(edges: DataFrame) -> DataFrame:
    """The edges and, under ^label, their reverses."""
    return edges.unionByName(edges.select(F.col("dst").alias("src"), F.concat(F.lit("^"), "label").alias("label"), F.col("src").alias("dst")))


def event_chain(spark: SparkSession, sf_dir: str, parts: bool = False) -> DataFrame:
    """Each event to the next of its user, labelled by its type; with the user as `part` if asked for."""
    after = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    e = table(spark, sf_dir, "events").select(F.col("user_id").alias("part"), "event_id", "event_type", after.alias("after")).where("after IS NOT NULL")
    return e.select(*(["part"] if parts else []), *edge(node("event", "event_id"), F.col("event_type"), node("event", "after")))


def with_next(rows: DataFrame, key: str, value: str, bucket: int, levels: int) -> DataFrame:
    """Rows with `after`: the value of the row that follows by the whole-number key.

    Inside a bucket of keys a window finds it, over its end the first row of the
    next bucket that has one, found in the same way among the buckets.  The last
    window has a row per bucket**levels keys.
    """
    if not levels:
        return rows.withColumn("after", F.lead(value).over(Window.orderBy(key)))
    b = f"bucket{levels}"
    rows = rows.withColumn(b, F.floor(F.col(key) / bucket))
    first = rows.groupBy(b).agg(F.min_by(value, key).alias("first"))
    ahead = with_next(first, b, "first", bucket, levels - 1).select(b, F.col("after").alias("over"))
    inside = rows.withColumn("after", F.lead(value).over(Window.partitionBy(b).orderBy(key)))
    return inside.join(ahead, b).withColumn("after", F.coalesce("after", "over")).drop(b, "over")


def user_hop(spark: SparkSession, sf_dir: str, least: float = 150.0, bucket: int = 4096) -> DataFrame:
    """Each user to the user of the next event in time, among events of at least a value; the order of event ids is that of time."""
    e = table(spark, sf_dir, "events").where(F.col("value") >= least).select("event_id", "user_id", "event_type")
    hops = with_next(e, "event_id", "user_id", bucket, 2).where("after IS NOT NULL")
    return hops.select(*edge(node("user", "user_id"), F.col("event_type"), node("user", "after"))).distinct()


def conversation_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each turn to the next of its conversation, labelled by its role."""
    after = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    t = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", after.alias("after")).where("after IS NOT NULL")
    at = lambda c: node("turn", F.col("conv_id") * 1000 + F.col(c))
    return t.select(*edge(at("turn"), F.col("role"), at("after")))


HREF = r'href="([^"]+)"'


def web_links(spark: SparkSession, sf_dir: str, inverse: bool = True) -> DataFrame:
    """Pages to the targets of their anchors and to their hosts."""
    p = table(spark, sf_dir, "pages")
    link = p.select("page_id", F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(HREF), F.lit(1)))).alias("href"))
    out = link.select(*edge(node("page", "page_id"), "link", named_node("anchor", "href")))
    host = p.select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host")).where("host <> ''")
    out = out.unionByName(host.select(*edge(node("page", "page_id"), "host", named_node("host", "host"))))
    return with_inverse(out) if inverse else out


VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())


def dom_edges_of(page: int, html: str | None) -> list[tuple[int, str, int]]:
    """(parent, tag, child) of a page; node 0 is the page; unclosed paragraphs and list items end at the next one."""
    from html.parser import HTMLParser

    out: list[tuple[int, str, int]] = []
    stack: list[tuple[str, int]] = [("", 0)]

    class Reader(HTMLParser):
        def handle_starttag(self, tag, attrs):
            if tag in ("p", "li") and stack[-1][0] == tag:
                stack.pop()
            out.append((stack[-1][1], tag, len(out) + 1))
            if tag not in VOID:
                stack.append((tag, len(out)))

        def handle_startendtag(self, tag, attrs):
            out.append((stack[-1][1], tag, len(out) + 1))

        def handle_endtag(self, tag):
            names = [s[0] for s in stack]
            if tag in names[1:]:
                del stack[len(names) - 1 - names[::-1].index(tag) :]

    Reader(convert_charrefs=True).feed(html or "")
    base = KIND["page"] * SCALE + page * 1_000_000
    return [(base + a, t, base + b) for a, t, b in out]


def dom_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Elements to their child elements, labelled by the child's tag."""

    def part(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            for page, html in zip(f["page_id"], f["html"], strict=True):
                yield pd.DataFrame(dom_edges_of(page, html), columns=["src", "label", "dst"])

    return table(spark, sf_dir, "pages").select("page_id", "html").mapInPandas(part, "src long, label string, dst long")


def dom_pairs(spark: SparkSession, sf_dir: str, text: str, labels: Iterable[str]) -> DataFrame:
    """(src, dst) of a path query of the labels named, and of any tag, over the pages' elements; it may not hold the empty word.

    A page's elements meet no other page's, so pages are answered by the task that parses them, and no edge is written or
    shuffled.  Only if ids repeat, pages go by id to the tasks that answer them.
    """
    pages = table(spark, sf_dir, "pages").select(F.col("page_id").cast("long").alias("part"), "html")
    single = pages.groupBy("part").count().where("count > 1").isEmpty()
    own = frozenset(labels)

    def answered(rows: list[tuple[int, int, str, int]]) -> Iterator[pa.RecordBatch]:
        if rows:
            edges = pa.table([pa.array(c) for c in zip(*rows, strict=True)], names=["part", "src", "label", "dst"])
            yield from local.parted_pairs(edges, automaton(text, own | {r[2] for r in rows}).trim().single_start().trim())

    def part(batches):
        rows, last = [], None
        for batch in batches:
            for i in range(batch.num_rows):
                page = batch.column(0)[i].as_py()
                if page != last and len(rows) >= local.CHUNK:
                    yield from answered(rows)
                    rows = []
                rows += [(page, *e) for e in dom_edges_of(page, batch.column(1)[i].as_py())]
                last = page
        yield from answered(rows)

    return (pages if single else pages.repartition("part").sortWithinPartitions("part")).mapInArrow(part, "src long, dst long")


def document_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents to their source, language and labels."""
    d = table(spark, sf_dir, "documents").select("doc_id", "source", "lang")
    l = table(spark, sf_dir, "labels")  # noqa: E741
    me = node("document", "doc_id")
    mark = lambda name: named_node("mark", F.lit(name))
    return united(
        [
            d.where("source IS NOT NULL").select(*edge(me, "src", named_node("source", "source"))),
            d.where("lang IS NOT NULL").select(*edge(me, "lang", named_node("lang", "lang"))),
            l.where("quality = 1").select(*edge(me, "good", mark("good"))),
            l.where("quality = 0").select(*edge(me, "bad", mark("bad"))),
            l.where("toxic = 1").select(*edge(me, "toxic", mark("toxic"))),
        ]
    ).distinct()


def cosine(a: str | Column, b: str | Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def knn_graph(spark: SparkSession, sf_dir: str, k: int = 3) -> DataFrame:
    """Vectors to their k nearest of the same label (near_same), by exact cosine within each label's block, ties by id."""
    v, odd = vectors.regular(table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label"))
    near = vectors.nearest(v, k, cosine).unionByName(knn_plain(odd, k))
    return near.select(*edge(node("vector", "a"), "near_same", node("vector", "b")))


def knn_plain(v: DataFrame, k: int) -> DataFrame:
    """(a, b): the same for any vectors, by comparing each two of a label."""
    near = v.alias("x").join(v.alias("y"), F.expr("x.label = y.label AND x.vec_id <> y.vec_id"))
    score = near.select(F.col("x.vec_id").alias("a"), F.col("y.vec_id").alias("b"), F.round(cosine(F.col("x.embedding"), F.col("y.embedding")), 6).alias("c"))
    best = F.row_number().over(Window.partitionBy("a").orderBy(F.desc("c"), "b"))
    return score.withColumn("r", best).where(F.col("r") <= k).select("a", "b")


def labels_of(edges: DataFrame) -> frozenset[str]:
    """The label alphabet, by one aggregation; labels are schema, not data."""
    return frozenset(r[0] for r in edges.select("label").distinct().collect())


def write_edges(edges: DataFrame, path: str) -> None:
    """Store for lazy evaluation: a folder per label, rows of a node together and in order."""
    edges.repartition("label", "src").sortWithinPartitions("src").write.partitionBy("label").parquet(path)


def read_edges(spark: SparkSession, path: str, labels: Iterable[str] | None = None) -> DataFrame:
    out = spark.read.parquet(path).select("src", F.col("label").cast("string").alias("label"), "dst")
    return out if labels is None else out.where(F.col("label").isin(*labels))


def import_edges(spark: SparkSession, path: str, form: str = "csv") -> DataFrame:
    """Edge lists from CSV, JSON lines or text ("src label dst"), with a fixed schema; repeats are put out."""
    schema = "src long, label string, dst long"
    if form == "text":
        part = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).where("trim(value) <> ''").select(part[0].cast("long").alias("src"), part[1].alias("label"), part[2].cast("long").alias("dst"))
    else:
        rows = spark.read.schema(schema).format(form).load(path)
    return rows.distinct()
