"""Further operators around the views: windows, projections, strings, top-k, relational runs."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from structsim.functions import scan, views
from structsim.plans import measures, pairs, relational
from structsim.queries.measures_q import _PAGE_STRUCTURES, _conversation_structures, _shingle_sql, _SYMBOLS, conversation_structures, shingle_tags
from structsim.queries.views_q import CUSTOMER_NODES, PAGE_TAGS
from structsim.sources import tables

QUERIES: dict = {}
ORACLES: dict = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def _page_tags(spark, sf_dir):
    return views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)


@query(f"WITH {PAGE_TAGS} SELECT doc_id, len(list_filter(tokens, lambda x: x LIKE '</%')) AS n_close, len(tokens) - len(list_filter(tokens, lambda x: x LIKE '</%')) AS n_open FROM views")
def proj_token_counts(spark, sf_dir):
    closing = F.size(F.filter("tokens", lambda t: t.startswith("</"))).cast("long")
    return _page_tags(spark, sf_dir).select("doc_id", closing.alias("n_close"), (F.size("tokens") - closing).alias("n_open"))


@query(f"""WITH {PAGE_TAGS}, e AS (SELECT doc_id, generate_subscripts(tokens, 1) - 1 AS pos, unnest(tokens) AS t FROM views)
SELECT doc_id, pos, CAST(sum(CASE WHEN t LIKE '</%' THEN -1 ELSE 1 END) OVER (PARTITION BY doc_id ORDER BY pos) - CASE WHEN t LIKE '</%' THEN 0 ELSE 1 END AS BIGINT) AS depth FROM e""")
def win_depth(spark, sf_dir):
    """Open tags above each written tag: a running sum of openings less closings."""
    return scan.tag_events(tables.pages(spark, sf_dir)).select("doc_id", F.col("pos").cast("long").alias("pos"), F.col("depth").cast("long").alias("depth"))


@query(f"""WITH {PAGE_TAGS}, e AS (SELECT doc_id, tokens, generate_subscripts(tokens, 1) AS i FROM views)
SELECT doc_id, count(DISTINCT tokens[i] || ' ' || tokens[i + 1] || ' ' || tokens[i + 2]) AS n_shingles FROM e WHERE i <= len(tokens) - 2 GROUP BY doc_id""")
def win_shingle_rows(spark, sf_dir):
    """Shingles of three as a sliding frame of rows."""
    rows = _page_tags(spark, sf_dir).select("doc_id", F.posexplode("tokens").alias("i", "t"))
    frame = Window.partitionBy("doc_id").orderBy("i").rowsBetween(0, 2)
    rows = rows.withColumn("s", F.collect_list("t").over(frame)).where(F.size("s") == 3)
    return rows.groupBy("doc_id").agg(F.count_distinct(F.array_join("s", " ")).alias("n_shingles"))


@query(f"""WITH {PAGE_TAGS}, n AS (SELECT DISTINCT regexp_extract(unnest(tokens), '^</?([^ >]+)', 1) AS name FROM views)
SELECT a.name AS name_a, b.name AS name_b, levenshtein(a.name, b.name) AS edits FROM n a JOIN n b ON a.name < b.name""")
def fn_strings(spark, sf_dir):
    """Edits between tag names, as a relabelling cost; the alphabet is small."""
    n = _page_tags(spark, sf_dir).select(F.explode("tokens").alias("t")).select(F.regexp_extract("t", "^</?([^ >]+)", 1).alias("name")).distinct()
    a, b = n.select(F.col("name").alias("name_a")), n.select(F.col("name").alias("name_b"))
    return a.join(b, F.col("name_a") < F.col("name_b")).select("name_a", "name_b", F.levenshtein("name_a", "name_b").cast("long").alias("edits"))


@query(f"SELECT * FROM ({_shingle_sql(_PAGE_STRUCTURES)}) ORDER BY distance, id_a, id_b LIMIT 10")
def topk_pairs(spark, sf_dir):
    """The ten nearest pairs of page structures by shingles."""
    return shingle_tags(spark, sf_dir).orderBy("distance", "id_a", "id_b").limit(10)


@query(f"""WITH {_conversation_structures('pairwise')},
tok AS (SELECT id, generate_subscripts(tokens, 1) AS i, unnest(tokens) AS t FROM s),
m AS (SELECT a.id AS x, b.id AS y, a.i AS i, a.i - b.i AS diag, a.i - row_number() OVER (PARTITION BY a.id, b.id, a.i - b.i ORDER BY a.i) AS run FROM tok a JOIN tok b ON a.t = b.t AND a.id <> b.id)
SELECT x, y, max(n) AS longest FROM (SELECT x, y, count(*) AS n FROM m GROUP BY x, y, diag, run) GROUP BY x, y""")
def win_diagonal_runs(spark, sf_dir):
    """The longest common run of every ordered pair, by gaps and islands."""
    v = views.structure_view(conversation_structures(spark, sf_dir), "pairwise", html=False)
    return relational.diagonal_runs(v).groupBy("x", "y").agg(F.max("length").alias("longest"))


@query(f"""WITH {_SYMBOLS}, codes AS (SELECT symbol, row_number() OVER (ORDER BY symbol) AS code FROM (SELECT DISTINCT names[len(names)] AS symbol FROM z))
SELECT doc_id, CAST(sum(code) AS DOUBLE) AS total FROM z JOIN codes ON symbol = names[len(names)] GROUP BY doc_id""")
def join_tag_codes(spark, sf_dir):
    """Codes joined to nodes: the code table has one row for each tag name, so it is sent to the tasks."""
    d = tables.customers(spark, sf_dir)
    rows = measures.symbols(d, "direct", html=False).join(F.broadcast(measures.tag_codes(d, "direct", html=False)), "symbol")
    return rows.groupBy("doc_id").agg(F.sum("code").alias("total"))


@query(f"WITH {CUSTOMER_NODES} SELECT ntile, count(*) AS n, min(k) AS low, max(k) AS high FROM (SELECT doc_id, k, ntile(4) OVER (ORDER BY k, doc_id) AS ntile FROM (SELECT doc_id, count(*) AS k FROM n GROUP BY doc_id)) GROUP BY ntile")
def win_size_strata(spark, sf_dir):
    """Quarters of the customer trees by size: quantile bounds first, then ranks inside."""
    n = views.structure_view(tables.customers(spark, sf_dir), "breadth_first", html=False).select("doc_id", F.size("tokens").cast("long").alias("k"))
    n = n.withColumn("ntile", F.ntile(4).over(Window.orderBy("k", "doc_id")))
    return n.groupBy("ntile").agg(F.count(F.lit(1)).alias("n"), F.min("k").alias("low"), F.max("k").alias("high"))


@query(f"WITH {PAGE_TAGS}, s AS (SELECT DISTINCT tokens FROM views) SELECT count(*) AS n, avg(len(tokens)) AS mean FROM s")
def agg_structure_mean(spark, sf_dir):
    s = pairs.distinct_structures(_page_tags(spark, sf_dir))
    return s.agg(F.count(F.lit(1)).alias("n"), F.avg("n_tokens").alias("mean"))
