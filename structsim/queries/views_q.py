"""Views, node tables and operators over them.  Oracles for built collections never see markup:
they derive the expected nodes from keys alone."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from structsim.functions import scan, views
from structsim.plans import pairs
from structsim.sources import tables

QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


def text_of(v: DataFrame) -> DataFrame:
    return v.select("doc_id", F.size("tokens").cast("long").alias("n_tokens"), F.array_join("tokens", " ").alias("tokens"))


#: Tags of a page as written, in DuckDB: the same removals, then the quote-aware tag pattern.
PAGE_TAGS = r"""
tags AS (SELECT page_id AS doc_id, regexp_extract_all(regexp_replace(regexp_replace(regexp_replace(regexp_replace(regexp_replace(html,
  '(?s)<!\[CDATA\[.*?\]\]>', '', 'g'), '(?s)<!--.*?-->', '', 'g'), '(?s)<[!?][^>]*>', '', 'g'),
  '(?is)(<script[^>]*>).*?(</script)', '\1\2', 'g'), '(?is)(<style[^>]*>).*?(</style)', '\1\2', 'g'),
  '</?[A-Za-z_][^<>"'']*(?:(?:"[^"]*"|''[^'']*'')[^<>"'']*)*>') AS t FROM pages),
views AS (SELECT doc_id, list_transform(t, lambda x: lower(CASE WHEN x LIKE '</%' THEN '</' || regexp_extract(x, '^</?([^\s/>]+)', 1) || '>'
  ELSE '<' || array_to_string(list_concat([regexp_extract(x, '^</?([^\s/>]+)', 1)],
    regexp_extract_all(x, '[\s]([A-Za-z_:][A-Za-z0-9_:.-]*)(?:\s*=\s*(?:"[^"]*"|''[^'']*''|[^\s"''<>]+))?', 1)), ' ') || '>' END)) AS tokens FROM tags)
"""

#: Nodes of built collections from keys: (doc_id, path of sort keys, names from the root, own token).
ORDER_NODES = """
lines AS (SELECT l_orderkey AS d, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS n, * FROM lineitem),
n AS (
  SELECT o_orderkey AS doc_id, 0 AS a, 0 AS b, 1 AS depth, ['order'] AS names, 'order+key' AS own FROM orders
  UNION ALL SELECT o_orderkey, -2, 0, 2, ['order', 'status'], 'status' FROM orders
  UNION ALL SELECT o_orderkey, -1, 0, 2, ['order', 'priority'], 'priority' FROM orders
  UNION ALL SELECT o_orderkey, n, 0, 2, ['order', 'line'], 'line+key' FROM orders JOIN lines ON o_orderkey = d
  UNION ALL SELECT o_orderkey, n, 1, 3, ['order', 'line', 'part'], 'part' FROM orders JOIN lines ON o_orderkey = d
  UNION ALL SELECT o_orderkey, n, 2, 3, ['order', 'line', 'qty'], 'qty' FROM orders JOIN lines ON o_orderkey = d
  UNION ALL SELECT o_orderkey, n, 3, 3, ['order', 'line', 'discount'], 'discount' FROM orders JOIN lines ON o_orderkey = d WHERE l_discount > 0
  UNION ALL SELECT o_orderkey, n, 4, 3, ['order', 'line', 'returned'], 'returned' FROM orders JOIN lines ON o_orderkey = d WHERE l_returnflag = 'R'
)"""
CUSTOMER_NODES = """
o AS (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS n FROM orders JOIN customer ON o_custkey = c_custkey),
n AS (
  SELECT c_custkey AS doc_id, 0 AS a, 0 AS b, 1 AS depth, ['customer'] AS names, 'customer+key' AS own FROM customer
  UNION ALL SELECT c_custkey, -1, 0, 2, ['customer', 'segment'], 'segment' FROM customer
  UNION ALL SELECT c_custkey, n, 0, 2, ['customer', 'order'], 'order+key' FROM o
  UNION ALL SELECT c_custkey, n, 1, 3, ['customer', 'order', 'status'], 'status' FROM o
  UNION ALL SELECT c_custkey, n, 2, 3, ['customer', 'order', 'date'], 'date' FROM o
)"""
CONVERSATION_NODES = """
t AS (SELECT conv_id, coalesce(role, 'unknown') AS role, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role) AS n FROM conversations),
n AS (
  SELECT DISTINCT conv_id AS doc_id, 0 AS a, 0 AS b, 1 AS depth, ['conversation'] AS names, 'conversation' AS own FROM conversations
  UNION ALL SELECT conv_id, n, 0, 2, ['conversation', role], role FROM t
  UNION ALL SELECT conv_id, n, 1, 3, ['conversation', role, 'text'], 'text' FROM t
)"""
NODES = {"orders": ORDER_NODES, "customers": CUSTOMER_NODES, "conversations": CONVERSATION_NODES}
#: A node's key (a, b): a places it below the root, b below that; the root sorts first in document order.
_TOKEN = {
    "pairwise": "CASE WHEN depth = 1 THEN own ELSE names[depth - 1] || '/' || own END",
    "full_path": "CASE WHEN depth = 1 THEN own WHEN depth = 2 THEN names[1] || '/' || own ELSE names[1] || '/' || names[2] || '/' || own END",
    "family": "own",
    "breadth_first": "own",
}
_DOCUMENT = "depth > 1, a, b"
#: Children of a second-level node come out before it and its siblings: deepest families first.
_ORDER = {"pairwise": _DOCUMENT, "full_path": _DOCUMENT, "family": "CASE WHEN depth = 3 THEN 0 WHEN depth = 2 THEN 1 ELSE 2 END, a, b", "breadth_first": "depth, a, b"}


def view_sql(collection: str, view: str) -> str:
    return f"WITH {NODES[collection]} SELECT doc_id, count(*) AS n_tokens, string_agg({_TOKEN[view]}, ' ' ORDER BY {_ORDER[view]}) AS tokens FROM n GROUP BY doc_id"


def _view_query(collection: str, view: str):
    def run(spark, sf_dir):
        return text_of(views.structure_view(getattr(tables, collection)(spark, sf_dir), view, html=False))

    query(view_sql(collection, view), f"{view}_view_{collection}")(run)


for _c in NODES:
    for _v in _TOKEN:
        _view_query(_c, _v)


@query("SELECT page_id AS doc_id, strlen(html) AS n_bytes, length(html) AS n_chars FROM pages")
def raw_lengths(spark, sf_dir):
    d = tables.pages(spark, sf_dir)
    return d.select("doc_id", F.octet_length("markup").cast("long").alias("n_bytes"), F.length("markup").cast("long").alias("n_chars"))


@query(f"WITH {PAGE_TAGS} SELECT doc_id, len(tokens) AS n_tokens, array_to_string(tokens, ' ') AS tokens FROM views")
def tags_view(spark, sf_dir):
    return text_of(views.structure_view(tables.pages(spark, sf_dir), "tags", written=True))


@query(f"WITH {PAGE_TAGS} SELECT min(doc_id) AS doc_id, len(tokens) AS n_tokens, count(*) AS weight FROM views GROUP BY tokens")
def distinct_structures(spark, sf_dir):
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)
    return pairs.distinct_structures(v).select("doc_id", "n_tokens", "weight")


@query(f"WITH {PAGE_TAGS} SELECT count(DISTINCT tokens) AS structures, count(*) AS documents FROM views")
def agg_distinct_structures(spark, sf_dir):
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)
    return v.agg(F.count_distinct("tokens").alias("structures"), F.count(F.lit(1)).alias("documents"))


_NODE_SQL = f"""WITH {ORDER_NODES},
p AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY {_DOCUMENT}) - 1 AS pre, row_number() OVER (PARTITION BY doc_id ORDER BY depth = 1, a, b = 0 AND depth < 3, b) - 1 AS post FROM n)
SELECT p.doc_id, p.pre, p.post, CASE WHEN p.depth = 1 THEN -1 WHEN p.depth = 2 THEN 0 ELSE q.pre END AS parent_pre, p.depth, p.names[p.depth] AS name
FROM p LEFT JOIN (SELECT doc_id, a, pre FROM p WHERE depth = 2) q ON p.depth = 3 AND q.doc_id = p.doc_id AND q.a = p.a"""


@query(_NODE_SQL)
def node_table_orders(spark, sf_dir):
    t = views.node_table(tables.orders(spark, sf_dir), html=False)
    return t.select("doc_id", *[F.col(c).cast("long").alias(c) for c in ("pre", "post", "parent_pre")], F.col("depth").alias("depth"), "name")


@query(_NODE_SQL)
def win_node_table_orders(spark, sf_dir):
    t = views.nodes_by_windows(scan.tag_events(tables.orders(spark, sf_dir), html=False))
    return t.select("doc_id", *[F.col(c).cast("long").alias(c) for c in ("pre", "post", "parent_pre")], F.col("depth").cast("int").alias("depth"), "name")


@query(f"WITH {PAGE_TAGS} SELECT token, count(*) AS n, count(DISTINCT doc_id) AS documents FROM (SELECT doc_id, unnest(tokens) AS token FROM views) GROUP BY token")
def agg_tag_histogram(spark, sf_dir):
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)
    return v.select("doc_id", F.explode("tokens").alias("token")).groupBy("token").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("doc_id").alias("documents"))


@query(f"WITH {PAGE_TAGS} SELECT quantile_cont(len(tokens), 0.5) AS median, quantile_cont(len(tokens), 0.9) AS p90, min(len(tokens)) AS low, max(len(tokens)) AS high FROM views")
def agg_size_quantiles(spark, sf_dir):
    n = F.size("tokens").cast("long")
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True).select(n.alias("n"))
    return v.agg(F.percentile("n", F.lit(0.5)).alias("median"), F.percentile("n", F.lit(0.9)).alias("p90"), F.min("n").alias("low"), F.max("n").alias("high"))


@query("SELECT page_id FROM pages WHERE NOT contains(html, '</html>')")
def filter_truncated(spark, sf_dir):
    return tables.load(spark, sf_dir, "pages").where(~F.col("html").contains("</html>")).select("page_id")


@query(f"WITH {PAGE_TAGS} SELECT doc_id FROM views WHERE list_contains(list_transform(tokens, lambda x: x LIKE '<a %' OR x = '<a>'), true)")
def filter_has_link(spark, sf_dir):
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)
    return v.where(F.exists("tokens", lambda t: t.startswith("<a ") | (t == "<a>"))).select("doc_id")


@query("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, len(string_split(url, '/')) AS url_parts FROM pages")
def fn_url_parts(spark, sf_dir):
    p = tables.load(spark, sf_dir, "pages")
    return p.select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.size(F.split("url", "/")).cast("long").alias("url_parts"))


@query(f"WITH {PAGE_TAGS}, e AS (SELECT doc_id, tokens, generate_subscripts(tokens, 1) AS i FROM views) SELECT tokens[i] AS first, tokens[i + 1] AS second, count(*) AS n FROM e WHERE i < len(tokens) GROUP BY ALL")
def win_bigrams(spark, sf_dir):
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True).select("doc_id", F.posexplode("tokens").alias("i", "first"))
    v = v.withColumn("second", F.lead("first").over(Window.partitionBy("doc_id").orderBy("i")))
    return v.where("second IS NOT NULL").groupBy("first", "second").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {PAGE_TAGS}, {CONVERSATION_NODES} SELECT DISTINCT token FROM (SELECT unnest(tokens) AS token FROM views) WHERE token NOT IN (SELECT '<' || own || '>' FROM n)")
def set_missing_tags(spark, sf_dir):
    opened = lambda v: v.select(F.explode("tokens").alias("token"))
    pages_ = opened(views.structure_view(tables.pages(spark, sf_dir), "tags", written=True))
    return pages_.subtract(opened(views.structure_view(tables.conversations(spark, sf_dir), "tags", html=False, written=True)))


@query(f"WITH {ORDER_NODES.replace('lines AS', 'ol AS').replace('JOIN lines', 'JOIN ol').replace('n AS (', 'x AS (')}, {CUSTOMER_NODES.replace('n AS (', 'y AS (')} SELECT names[depth] AS name FROM x INTERSECT SELECT names[depth] FROM y")
def set_common_tags(spark, sf_dir):
    name = lambda d: views.node_table(d, html=False).select("name")
    return name(tables.orders(spark, sf_dir)).intersect(name(tables.customers(spark, sf_dir)))


@query("""WITH n AS (SELECT DISTINCT l_orderkey, l_linenumber FROM lineitem) SELECT o_orderpriority AS priority, date_trunc('month', o_orderdate) AS month, count(*) AS orders, sum(CASE WHEN k IS NULL THEN 0 ELSE k END)::BIGINT AS lines
FROM orders LEFT JOIN (SELECT l_orderkey, count(*) AS k FROM lineitem GROUP BY 1) ON l_orderkey = o_orderkey GROUP BY 1, 2""")
def fn_order_month_trees(spark, sf_dir):
    n = views.structure_view(tables.orders(spark, sf_dir), "breadth_first", html=False).select("doc_id", F.size(F.filter("tokens", lambda t: t == "line+key")).alias("k"))
    o = tables.load(spark, sf_dir, "orders").withColumnRenamed("o_orderkey", "doc_id")
    month = F.date_trunc("month", "o_orderdate").cast("timestamp_ntz")
    return o.join(n, "doc_id").groupBy(F.col("o_orderpriority").alias("priority"), month.alias("month")).agg(F.count(F.lit(1)).alias("orders"), F.sum("k").cast("long").alias("lines"))


@query("SELECT event_id, json_extract_string(props, '$.k') AS k, len(json_keys(props)) AS n_keys FROM events")
def fn_props_keys(spark, sf_dir):
    e = tables.load(spark, sf_dir, "events")
    return e.select("event_id", F.get_json_object("props", "$.k").alias("k"), F.size(F.json_object_keys("props")).cast("long").alias("n_keys"))
