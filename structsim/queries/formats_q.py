"""Readers and sinks of other formats, sketches, maps, XPath, and the recursive twin of cross-parsing."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structsim.functions import scan, views
from structsim.plans import pairs, relational
from structsim.plans.store import folder, written
from structsim.queries.measures_q import _conversation_structures, _cross_parse_sql, conversation_structures
from structsim.queries.views_q import PAGE_TAGS
from structsim.sources import files, tables

QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


# ---- files ---------------------------------------------------------------------------


@query("SELECT count(*) AS lines, CAST(sum(length(line)) AS BIGINT) AS chars FROM (SELECT unnest(string_split(html, chr(10))) AS line FROM pages)")
def read_text_lines(spark, sf_dir):
    """Pages as lines of text files, read line by line."""
    path = folder(spark)
    tables.pages(spark, sf_dir).select("markup").write.option("lineSep", "\n").text(path)
    return files.lines(spark, path).agg(F.count(F.lit(1)).alias("lines"), F.sum(F.length("line")).alias("chars"))


@query(f"WITH {PAGE_TAGS} SELECT doc_id, len(tokens) AS n_tokens FROM views")
def read_whole_files(spark, sf_dir):
    """One file for each page, each read whole as one document."""
    path = folder(spark)
    tables.pages(spark, sf_dir).repartition("doc_id").write.partitionBy("doc_id").text(path)
    docs = files.documents(spark, path, "doc_id bigint")
    return views.structure_view(docs, "tags", written=True).select("doc_id", F.size("tokens").cast("long").alias("n_tokens"))


@query("SELECT c_custkey, c_mktsegment AS segment, coalesce(n, 0) AS n_orders FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON o_custkey = c_custkey")
def read_xml(spark, sf_dir):
    """Customer trees as XML files, read by Spark's XML source with a schema."""
    path = folder(spark)
    files.write_xml(tables.customers(spark, sf_dir), path, "customers")
    schema = "_key bigint, segment string, order array<struct<_key: bigint, status: string, date: string>>"
    rows = files.xml(spark, path, "customer", schema)
    return rows.select(F.col("_key").alias("c_custkey"), "segment", F.coalesce(F.size("order"), F.lit(0)).cast("long").alias("n_orders"))


_ORDERS = "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_orderpriority string"

for _format in ("json", "csv", "orc"):

    def _run(spark, sf_dir, kind=_format):
        path = folder(spark)
        names = [c.split()[0] for c in _ORDERS.split(", ")]
        tables.load(spark, sf_dir, "orders").select(*names).write.format(kind).save(path)
        return files.records(spark, path, kind, _ORDERS)

    query("SELECT o_orderkey, o_custkey, o_orderstatus, o_orderpriority FROM orders", f"read_{_format}")(_run)


_PAGE_HOST = "regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1)"


@query(f"WITH {PAGE_TAGS} SELECT {_PAGE_HOST} AS host, count(*) AS documents, CAST(sum(len(tokens)) AS BIGINT) AS n_tokens FROM views JOIN pages ON page_id = doc_id GROUP BY 1")
def sink_views_by_host(spark, sf_dir):
    """Views written to a table that is partitioned by host, and read again."""
    path = folder(spark)
    host = tables.load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.parse_url("url", F.lit("HOST")).alias("host"))
    views.structure_view(tables.pages(spark, sf_dir), "tags", written=True).join(host, "doc_id").write.partitionBy("host").parquet(path)
    return spark.read.parquet(path).groupBy("host").agg(F.count(F.lit(1)).alias("documents"), F.sum(F.size("tokens")).alias("n_tokens"))


# ---- sketches, collected tokens, maps, XPath -----------------------------------------


def _structure_hashes(spark, sf_dir) -> DataFrame:
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)
    return v.select("doc_id", F.xxhash64(F.array_join("tokens", "\x1f")).alias("h"))


@query(f"WITH {PAGE_TAGS} SELECT count(DISTINCT tokens) AS structures, true AS near FROM views")
def agg_approx_structures(spark, sf_dir):
    """Different structures, and whether a sketch of fixed size is within five percent of them."""
    h = _structure_hashes(spark, sf_dir)
    r = h.agg(F.count_distinct("h").alias("structures"), F.approx_count_distinct("h", 0.02).alias("about"))
    return r.select("structures", (F.abs(F.col("about") - F.col("structures")) <= 0.05 * F.col("structures")).alias("near"))


@query(f"WITH {PAGE_TAGS} SELECT count(DISTINCT tokens) AS structures, count(DISTINCT {_PAGE_HOST}) AS hosts, true AS near FROM views JOIN pages ON page_id = doc_id")
def agg_sketch_union(spark, sf_dir):
    """Sketches of each host's structures, merged into one of the whole collection."""
    host = tables.load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.parse_url("url", F.lit("HOST")).alias("host"))
    h = written(_structure_hashes(spark, sf_dir).join(host, "doc_id"))
    merged = h.groupBy("host").agg(F.hll_sketch_agg("h", 12).alias("s")).agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("about"), F.count(F.lit(1)).alias("hosts"))
    exact = h.agg(F.count_distinct("h").alias("structures"))
    return exact.join(merged, F.lit(True)).select("structures", "hosts", (F.abs(F.col("about") - F.col("structures")) <= 0.05 * F.col("structures")).alias("near"))


@query(f"WITH {PAGE_TAGS} SELECT doc_id, array_to_string(tokens, ' ') AS tokens FROM views WHERE len(tokens) > 0")
def agg_tokens_string(spark, sf_dir):
    """The tags view put together again from its long form."""
    rows = tables.pages(spark, sf_dir).select("doc_id", F.posexplode(scan.tag_view(F.col("markup"))).alias("pos", "token"))
    held = F.array_sort(F.collect_list(F.struct("pos", "token")))
    return rows.groupBy("doc_id").agg(F.array_join(F.transform(held, lambda r: r["token"]), " ").alias("tokens"))


@query(f"""WITH {PAGE_TAGS}, s AS (SELECT min(doc_id) AS id, tokens, len(tokens) AS n FROM views GROUP BY tokens), h AS (SELECT id, t, count(*) AS k FROM (SELECT id, unnest(tokens) AS t FROM s) GROUP BY 1, 2),
p AS (SELECT a.id AS id_a, b.id AS id_b FROM s a JOIN s b ON a.id < b.id AND abs(a.n - b.n) <= 4),
e AS (SELECT id_a, id_b, t, k FROM p JOIN h ON id = id_a UNION ALL SELECT id_a, id_b, t, -k FROM p JOIN h ON id = id_b)
SELECT id_a, id_b, CAST(coalesce(sum(abs(k)), 0) AS BIGINT) AS difference FROM p LEFT JOIN (SELECT id_a, id_b, t, sum(k) AS k FROM e GROUP BY 1, 2, 3) USING (id_a, id_b) GROUP BY 1, 2""")
def fn_map_difference(spark, sf_dir):
    """How far the tag numbers of two structures of about one size differ: maps of numbers, zipped."""
    s = pairs.distinct_structures(views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)).select("doc_id", "tokens", "n_tokens")
    s = written(s)
    number = s.select("doc_id", F.explode("tokens").alias("t")).groupBy("doc_id", "t").agg(F.count(F.lit(1)).alias("k"))
    maps = number.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("t", "k"))).alias("m"))
    maps = s.select("doc_id").join(maps, "doc_id", "left").select("doc_id", F.coalesce("m", F.create_map().cast("map<string,bigint>")).alias("m"))
    band = pairs.size_band(s.select("doc_id", "n_tokens"), 4).select("id_a", "id_b")
    rows = band.join(maps.select(F.col("doc_id").alias("id_a"), F.col("m").alias("ma")), "id_a").join(maps.select(F.col("doc_id").alias("id_b"), F.col("m").alias("mb")), "id_b")
    apart = F.map_zip_with("ma", "mb", lambda _, x, y: F.abs(F.coalesce(x, F.lit(0)) - F.coalesce(y, F.lit(0))))
    return rows.select("id_a", "id_b", F.aggregate(F.map_values(apart), F.lit(0).cast("bigint"), lambda t, x: t + x).alias("difference"))


@query("SELECT c_custkey AS doc_id, 'customer' AS root, coalesce(n, 0) AS n_orders, 2 + 3 * coalesce(n, 0) AS n_nodes FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON o_custkey = c_custkey")
def fn_xpath(spark, sf_dir):
    """XPath beside the node table: roots, orders and all elements of the customer trees."""
    c = tables.customers(spark, sf_dir)
    count = lambda path: F.xpath_long("markup", F.lit(f"count({path})"))
    return c.select("doc_id", F.xpath_string("markup", F.lit("name(/*)")).alias("root"), count("//order").alias("n_orders"), count("//*").alias("n_nodes"))


@query(_cross_parse_sql(_conversation_structures("pairwise")))
def cross_parse_relational(spark, sf_dir):
    """Cross-parsing without a kernel: runs along diagonals, then a recursive walk in Spark SQL."""
    s = written(views.structure_view(conversation_structures(spark, sf_dir), "pairwise", html=False))
    return relational.cross_parse(s)
