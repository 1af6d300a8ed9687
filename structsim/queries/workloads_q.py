"""The experiments on given and generated collections, joins and windows around them, stream twins."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from structsim.functions import views
from structsim.operators import cluster, evaluate
from structsim.plans import measures, pairs
from structsim.plans.store import written
from structsim.queries import measures_q
from structsim.queries.measures_q import _PAGE_STRUCTURES, _cross_parse_sql, cross_parse_tags, page_structures
from structsim.queries.views_q import CUSTOMER_NODES, PAGE_TAGS
from structsim.sources import generate, tables
from structsim.streaming import streams

QUERIES: dict = {}
ORACLES: dict = {}
#: Measures of the workload queries: all published rows, and the readings of two of them that the text leaves open.
EVERY = [*measures.PUBLISHED, "shingle_full_path_multiset", "spectral_pairwise_ml_nodes", "spectral_pairwise_ml_wide", "spectral_pairwise_ml_pad"]
#: Nodes after which a high-repeat document of w_gram_high begins no further repeat; w_error_table has whole documents.
HIGH_NODES = 500


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return add


# ---- collections ---------------------------------------------------------------------


def sample_each(docs: DataFrame, n: int) -> DataFrame:
    """n documents of each label, chosen by a hash of the id: the size of a published collection."""
    order = Window.partitionBy("label").orderBy(F.xxhash64("doc_id"), "doc_id")
    return docs.withColumn("_k", F.row_number().over(order)).where(F.col("_k") <= n).drop("_k")


#: Where the ids of large collections are: builders that then make the chosen documents only.
_IDS = {"customer": ("customer", "c_custkey"), "order": ("orders", "o_orderkey"), "supplier": ("supplier", "s_suppkey")}


def _chosen(spark: SparkSession, sf_dir: str, label: str, make, each: int) -> DataFrame:
    """sample_each of a builder's documents; it looks at ids alone, so where these stand in a table, documents that
    are not chosen are never built."""
    if label not in _IDS:
        return sample_each(make(spark, sf_dir).withColumn("label", F.lit(label)), each)
    table, key = _IDS[label]
    ids = sample_each(tables.load(spark, sf_dir, table).select(F.col(key).alias("doc_id"), F.lit(label).alias("label")), each)
    return make(spark, sf_dir, written(ids.select("doc_id"))).withColumn("label", F.lit(label))


def _numbered(parts: list[DataFrame]) -> DataFrame:
    """A union of (doc_id, markup) tables with ids that stay apart."""
    rows = [p.select((F.col("doc_id") * len(parts) + i).alias("doc_id"), "markup", "label") for i, p in enumerate(parts)]
    return reduce(DataFrame.unionAll, rows)


def real1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All different page structures; the label is the page's shape, found by patterns on the text."""
    p = page_structures(spark, sf_dir)
    blocks = F.least(F.lit(4), F.regexp_count("markup", F.lit(r"<p[^>]*>\s*<b")))
    return p.select("doc_id", "markup", F.concat_ws(":", blocks, F.col("markup").contains("</html>")).alias("label"))


def real2(spark: SparkSession, sf_dir: str, each: int = 10) -> DataFrame:
    """Heterogeneous: ten documents of each of six builders, sixty in all."""
    makers = {"page": tables.pages, "conversation": tables.conversations, "customer": tables.customers, "order": tables.orders, "part": tables.parts, "session": tables.sessions}
    return _numbered([_chosen(spark, sf_dir, k, f, each) for k, f in makers.items()])


def real3(spark: SparkSession, sf_dir: str, each: int = 17) -> DataFrame:
    """Two classes with a large spread of sizes: nations with all customers' orders, suppliers with all lines."""
    return _numbered([_chosen(spark, sf_dir, k, f, each) for k, f in (("nation", tables.nations), ("supplier", tables.suppliers))])


def _workload(name: str, docs, names: list[str], html: bool = False):
    def run(spark, sf_dir):
        return evaluate.evaluate(docs(spark, sf_dir), names, name, html)

    query(None, f"w_{name}")(run)


_workload("real1", real1, EVERY, True)
_workload("real2", real2, EVERY)
_workload("real3", real3, EVERY)
_workload("gram_low", lambda s, d: generate.grammar_collection(s, "low"), EVERY)
_workload("gram_high", lambda s, d: generate.grammar_collection(s, "high", max_nodes=HIGH_NODES), EVERY)
for _kind in ("element", "frequency", "position", "depth"):
    _workload(_kind, lambda s, d, k=_kind: generate.varied_collection(s, k), EVERY)


def published_collections(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """The nine collections at their published sizes, all documents whole."""
    made = {"real1": real1(spark, sf_dir), "real2": real2(spark, sf_dir), "real3": real3(spark, sf_dir)}
    made |= {"gram_low": generate.grammar_collection(spark, "low"), "gram_high": generate.grammar_collection(spark, "high")}
    return made | {k: generate.varied_collection(spark, k) for k in ("element", "frequency", "position", "depth")}


@query()
def w_error_table(spark, sf_dir):
    """All published measures on all collections, all four counters, with the pooled rows."""
    made = published_collections(spark, sf_dir)
    rows = reduce(DataFrame.unionAll, [evaluate.evaluate(d, list(measures.PUBLISHED), c, c == "real1") for c, d in made.items()])
    sets = rows.groupingSets([["method", "collection"], ["method"]], "method", "collection").agg(*[F.sum(c).alias(c) for c in ("n_docs", *evaluate.COUNTERS)])
    return sets.withColumn("error_percent", F.round(100.0 * F.col("subtree") / F.col("n_docs"), 2))


@query()
def w_shingle_width(spark, sf_dir):
    """Widths 1 to 4 on the real pages and the low-repeat grammars."""
    names = ["shingle_full_path", "shingle_full_path_w2", "shingle_full_path_w3", "shingle_full_path_w4"]
    pages = evaluate.evaluate(real1(spark, sf_dir), names, "real1", True)
    return pages.unionAll(evaluate.evaluate(generate.grammar_collection(spark, "low"), names, "gram_low"))


_FAST = ["xparse_pairwise", "xparse_tags", "ncd_pairwise", "shingle_full_path", "shingle_full_path_spelled", "shingle_pairwise", "spectral_pairwise_ml", "edit_subtree"]


def _runtime(family: str, last: dict[str, int]):
    def run(spark, sf_dir):
        return evaluate.normalised_runtime(evaluate.measure_times(spark, _FAST, family, range(2, 11), last=last))

    query(None, f"w_runtime_{family}")(run)


_runtime("shallow", {})
#: Paths written out take memory with the square of the depth: 3 GB of text at the last step.
_runtime("deep", {"shingle_full_path_spelled": 8})

_HEAD, _TAIL = _cross_parse_sql(_PAGE_STRUCTURES).rsplit("\nSELECT ", 1)
_TOPK = f"""{_HEAD}, d AS (SELECT {_TAIL})
SELECT doc_id, neighbour, distance, rank FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY distance, neighbour) AS rank
  FROM (SELECT id_a AS doc_id, id_b AS neighbour, distance FROM d UNION ALL SELECT id_b, id_a, distance FROM d)) WHERE rank <= 3"""


@query(_TOPK)
def w_pages_topk(spark, sf_dir):
    """The three nearest structures of every page structure: query by example."""
    return pairs.nearest(cross_parse_tags(spark, sf_dir), 3)


@query()
def w_pages_cluster(spark, sf_dir):
    """Every page with its cluster: structures are clustered, then all pages take theirs."""
    k = 8
    dist = cross_parse_tags(spark, sf_dir).select("id_a", "id_b", "distance")

    def run(_: tuple, pdf):
        import pandas as pd

        ids, matrix = cluster.to_matrix(pdf)
        of = cluster.cut(cluster.linkage(ids, matrix), ids, k)
        return pd.DataFrame(list(of.items()), columns=["doc_id", "cluster"])

    of = cluster.grouped_locally(dist, (), run, "doc_id bigint, cluster bigint")
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)
    s = pairs.distinct_structures(v).select("doc_id", "structure_key").join(of, "doc_id").select("structure_key", "cluster")
    key = F.sha2(F.array_join(F.col("tokens"), "\x1f", "\x1e"), 256)
    return v.select("doc_id", key.alias("structure_key")).join(s, "structure_key").select("doc_id", "cluster")


_HOST = "regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1)"
#: d: cross-parse distances of page structures; b: both ways round, within a host, by the first page's host.
_WITHIN = f"""{_HEAD}, d AS (SELECT {_TAIL}), h AS (SELECT page_id AS id, {_HOST} AS cluster FROM pages),
b AS (SELECT e.id, e.distance, p.cluster FROM (SELECT id_a AS id, id_b AS other, distance FROM d UNION ALL SELECT id_b, id_a, distance FROM d) e JOIN h p ON p.id = e.id JOIN h q ON q.id = e.other WHERE p.cluster = q.cluster)"""


@query(f"""{_WITHIN}, means AS (SELECT id, cluster, round(avg(distance), 6) AS mean_distance FROM b GROUP BY 1, 2),
bounds AS (SELECT cluster, quantile_cont(mean_distance, 0.95) AS bound FROM means GROUP BY 1)
SELECT id AS doc_id, means.cluster, mean_distance FROM means JOIN bounds ON bounds.cluster = means.cluster WHERE mean_distance > bound""")
def w_pages_outliers(spark, sf_dir):
    """Structures far from the others of their host: to be looked at before a schema is extracted."""
    host = tables.load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.parse_url("url", F.lit("HOST")).alias("cluster"))
    docs = page_structures(spark, sf_dir)
    return evaluate.out_of_place(docs.select("doc_id").join(host, "doc_id"), cross_parse_tags(spark, sf_dir).select("id_a", "id_b", "distance"))


_EXAMPLE = "<html><head><meta charset='x'><style></style></head><body><p><b></b></p><br></body></html>"
_EXAMPLE_TAGS = ["<html>", "<head>", "<meta charset>", "<style>", "</style>", "</head>", "<body>", "<p>", "<b>", "</b>", "</p>", "<br>", "</body>", "</html>"]
_WITH_EXAMPLE = _PAGE_STRUCTURES.replace("FROM views GROUP BY tokens)", f"FROM views GROUP BY tokens UNION ALL SELECT -1, {_EXAMPLE_TAGS}, {len(_EXAMPLE_TAGS)})")
_EXAMPLE_HEAD, _EXAMPLE_TAIL = _cross_parse_sql(_WITH_EXAMPLE).rsplit("\nSELECT ", 1)


@query(f"""{_EXAMPLE_HEAD}, d AS (SELECT {_EXAMPLE_TAIL}), e AS (SELECT id_b AS id, distance FROM d WHERE id_a = -1)
SELECT CAST(-1 AS BIGINT) AS query_id, row_number() OVER (ORDER BY distance, v.doc_id) AS rank, v.doc_id, distance FROM views v JOIN s ON s.tokens = v.tokens JOIN e ON e.id = s.id WHERE s.id >= 0 QUALIFY rank <= 10""")
def w_nearest_example(spark, sf_dir):
    """Search by example: a page shape as the query, all pages as written as the collection."""
    q = spark.createDataFrame([(-1, _EXAMPLE)], "doc_id bigint, markup string")
    return evaluate.nearest_to(q, tables.pages(spark, sf_dir), "xparse_written", 10)


@query(f"""{_WITHIN}, t AS (SELECT id, cluster, sum(distance) AS total FROM b GROUP BY 1, 2 UNION ALL SELECT s.id, h.cluster, 0 FROM s JOIN h ON h.id = s.id WHERE s.id NOT IN (SELECT id FROM b))
SELECT cluster, id AS doc_id FROM (SELECT *, row_number() OVER (PARTITION BY cluster ORDER BY round(total, 9), id) AS k FROM t) WHERE k = 1""")
def medoids(spark, sf_dir):
    host = tables.load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.parse_url("url", F.lit("HOST")).alias("cluster"))
    return cluster.medoid(cross_parse_tags(spark, sf_dir).select("id_a", "id_b", "distance"), page_structures(spark, sf_dir).select("doc_id").join(host, "doc_id"))


#: d: cross-parse distances; g: one less the overlap of tag sets, of the same pairs of page structures.
_BOTH = f"""{_HEAD}, d AS (SELECT {_TAIL}), u AS (SELECT DISTINCT id, unnest(tokens) AS g FROM s), k AS (SELECT s.id, count(u.g) AS k FROM s LEFT JOIN u USING (id) GROUP BY s.id),
o AS (SELECT a.id AS x, b.id AS y, count(*) AS b FROM u a JOIN u b USING (g) WHERE a.id < b.id GROUP BY 1, 2),
g AS (SELECT p.id AS id_a, q.id AS id_b, CASE WHEN p.k + q.k = 0 THEN 0.0 ELSE 1 - coalesce(b, 0) / CAST(p.k + q.k - coalesce(b, 0) AS DOUBLE) END AS distance FROM k p JOIN k q ON p.id < q.id LEFT JOIN o ON x = p.id AND y = q.id)"""


@query(f"{_BOTH} SELECT count(*) AS pairs, round(corr(d.distance, g.distance), 6) AS correlation FROM d JOIN g USING (id_a, id_b)")
def agg_corr_measures(spark, sf_dir):
    """How far two measures agree over all pairs."""
    return evaluate.agreement(cross_parse_tags(spark, sf_dir).select("id_a", "id_b", "distance"), measures_q._shingle_tags(spark, sf_dir))


@query()
def agg_corr_edit(spark, sf_dir):
    d = page_structures(spark, sf_dir)
    return evaluate.agreement(measures.distances(d, "xparse_tags"), measures.distances(d, "edit_subtree"))


@query(f"{_BOTH} SELECT id_a, id_b, round(d.distance * g.distance, 6) AS distance FROM d JOIN g USING (id_a, id_b)")
def join_hybrid(spark, sf_dir):
    """A hybrid as the product of two stored distance tables, here cross-parsing and tag sets."""
    both = measures.hybrid(measures_q._shingle_tags(spark, sf_dir), cross_parse_tags(spark, sf_dir).select("id_a", "id_b", "distance"))
    return both.withColumn("distance", F.round("distance", 6))


# ---- joins, windows, sampling around the methods -------------------------------------

_SIZES = f"WITH {PAGE_TAGS}, s AS (SELECT min(doc_id) AS doc_id, len(tokens) AS n FROM views GROUP BY tokens)"


def _structures(spark, sf_dir) -> DataFrame:
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)
    return pairs.distinct_structures(v)


@query(f"{_SIZES} SELECT a.doc_id AS id_a, b.doc_id AS id_b FROM s a JOIN s b ON a.doc_id < b.doc_id")
def pairs_all(spark, sf_dir):
    return pairs.all_pairs(_structures(spark, sf_dir))


@query(f"{_SIZES} SELECT a.doc_id AS id_a, b.doc_id AS id_b, a.n AS n_a, b.n AS n_b FROM s a JOIN s b ON a.doc_id < b.doc_id AND abs(a.n - b.n) <= 4")
def pairs_size_band(spark, sf_dir):
    return pairs.size_band(_structures(spark, sf_dir), 4)


@query(f"WITH {PAGE_TAGS}, k AS (SELECT tokens, count(*) AS k FROM views GROUP BY tokens) SELECT doc_id FROM views JOIN k USING (tokens) WHERE k > 1")
def semi_has_twin(spark, sf_dir):
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True).select("doc_id", F.sha2(F.array_join("tokens", "\x1f"), 256).alias("key"))
    return v.join(v.groupBy("key").agg(F.count(F.lit(1)).alias("k")).where("k > 1"), "key", "left_semi").select("doc_id")


@query(f"WITH {PAGE_TAGS}, k AS (SELECT tokens, count(*) AS k FROM views GROUP BY tokens) SELECT doc_id FROM views JOIN k USING (tokens) WHERE k = 1")
def anti_singletons(spark, sf_dir):
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True).select("doc_id", F.sha2(F.array_join("tokens", "\x1f"), 256).alias("key"))
    return v.join(v.groupBy("key").agg(F.count(F.lit(1)).alias("k")).where("k > 1"), "key", "left_anti").select("doc_id")


@query(f"""WITH {CUSTOMER_NODES}, p AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY depth > 1, a, b) - 1 AS pre FROM n)
SELECT d.doc_id, CAST(d.pre AS INT) AS pre, count(*) AS n_ancestors FROM p d JOIN p a ON a.doc_id = d.doc_id AND (a.depth = 1 AND d.depth > 1 OR a.depth = 2 AND d.depth = 3 AND a.a = d.a) GROUP BY 1, 2""")
def join_ancestors(spark, sf_dir):
    """Containment join: an ancestor's interval holds its descendants'; both sides share the document key."""
    t = views.node_table(tables.customers(spark, sf_dir), html=False).select("doc_id", "pre", "post")
    a, d = t.alias("a"), t.alias("d")
    on = (F.col("a.doc_id") == F.col("d.doc_id")) & (F.col("a.pre") < F.col("d.pre")) & (F.col("d.post") < F.col("a.post"))
    return a.join(d, on).groupBy("d.doc_id", "d.pre").agg(F.count(F.lit(1)).alias("n_ancestors"))


@query(f"""WITH {CUSTOMER_NODES} SELECT names[depth] AS child, CASE WHEN depth > 1 THEN names[depth - 1] ELSE '' END AS parent, count(*) AS n FROM n GROUP BY 1, 2""")
def join_parent(spark, sf_dir):
    t = views.node_table(tables.customers(spark, sf_dir), html=False).select("doc_id", "pre", "parent_pre", "name")
    p = t.select("doc_id", F.col("pre").alias("parent_pre"), F.col("name").alias("parent"))
    return t.join(p, ["doc_id", "parent_pre"], "left").groupBy(F.col("name").alias("child"), F.coalesce("parent", F.lit("")).alias("parent")).agg(F.count(F.lit(1)).alias("n"))


@query("""SELECT e.event_id, r.event_id AS last_view FROM (SELECT * FROM events WHERE event_type = 'purchase') e
ASOF LEFT JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY ALL) r ON e.user_id = r.user_id AND e.ts >= r.ts""")
def join_asof_session(spark, sf_dir):
    """For each purchase the user's latest view before it: a union in order of time, last value carried on."""
    e = tables.load(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type").where("event_type IN ('view', 'purchase')")
    order = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "view", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    e = e.withColumn("last_view", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(order))
    return e.where("event_type = 'purchase'").select("event_id", "last_view")


@query("SELECT page_id FROM pages WHERE page_id % 7 = 3")
def sample_mod(spark, sf_dir):
    """Deterministic sampling as an operator: every seventh id."""
    return tables.load(spark, sf_dir, "pages").where(F.col("page_id") % 7 == 3).select("page_id")


@query(f"""WITH {PAGE_TAGS}, c AS (SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host, len(tokens) // 20 AS band FROM views JOIN pages ON page_id = doc_id)
SELECT host, band, count(*) AS n FROM c GROUP BY CUBE (host, band)""")
def agg_cube_host_size(spark, sf_dir):
    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)
    u = tables.load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.parse_url("url", F.lit("HOST")).alias("host"))
    return v.join(u, "doc_id").withColumn("band", F.floor(F.size("tokens") / 20)).cube("host", "band").agg(F.count(F.lit(1)).alias("n"))


@query(f"""WITH {_PAGE_STRUCTURES}, h AS (SELECT id, t, count(*) AS k FROM (SELECT id, unnest(tokens) AS t FROM s) GROUP BY 1, 2),
p AS (SELECT a.id AS id_a, b.id AS id_b, a.n AS n_a, b.n AS n_b FROM s a JOIN s b ON a.id < b.id),
o AS (SELECT id_a, id_b, sum(CASE WHEN y.id IS NULL THEN x.k ELSE 0 END) AS miss_a, max(CASE WHEN y.id IS NULL THEN 0 ELSE 1 END) AS hit_a FROM p JOIN h x ON x.id = id_a LEFT JOIN h y ON y.id = id_b AND y.t = x.t GROUP BY 1, 2)
SELECT p.id_a, p.id_b, CAST(greatest(miss_a + hit_a, ceil(n_a / CAST(n_b AS DOUBLE))) AS BIGINT) AS at_least FROM p JOIN o USING (id_a, id_b)""")
def fn_histogram_bound(spark, sf_dir):
    """A lower bound of the pieces of a against b from token histograms alone."""
    s = _structures(spark, sf_dir).select("doc_id", "tokens", "n_tokens")
    h = s.select("doc_id", "n_tokens", F.col("tokens"), F.array_distinct("tokens").alias("d"))
    a, b = h.alias("a"), h.alias("b")
    every = pairs.all_pairs(s)
    rows = every.join(a, F.col("id_a") == F.col("a.doc_id")).join(b, F.col("id_b") == F.col("b.doc_id"))
    miss = F.size(F.filter("a.tokens", lambda t: ~F.array_contains("b.d", t)))
    hit = F.arrays_overlap("a.d", "b.d").cast("int")
    return rows.select("id_a", "id_b", F.greatest(miss + hit, F.ceil(F.col("a.n_tokens") / F.col("b.n_tokens"))).cast("long").alias("at_least"))


# ---- batch twins of the streams ------------------------------------------------------

_SEQ = "string_agg(event_type, ' ' ORDER BY ts, event_id) AS tokens"


@query(f"SELECT user_id, date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n, {_SEQ} FROM events GROUP BY 1, 2")
def stream_tumbling_structs(spark, sf_dir):
    return streams.tumbling(tables.load(spark, sf_dir, "events"))


@query("""SELECT event_type, (w - INTERVAL (6 * k) HOUR)::TIMESTAMP AS start, count(*) AS n
FROM (SELECT event_type, time_bucket(INTERVAL '6 hours', ts, TIMESTAMP '1970-01-01') AS w FROM events), range(4) AS r(k) GROUP BY 1, 2""")
def stream_sliding_counts(spark, sf_dir):
    return streams.sliding_counts(tables.load(spark, sf_dir, "events"))


@query(f"""WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL '6 hours' THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
k AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM g)
SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS n, {_SEQ} FROM k GROUP BY user_id, s""")
def stream_session_structs(spark, sf_dir):
    return streams.sessions(tables.load(spark, sf_dir, "events"))


@query(f"""{_HEAD}, d AS (SELECT {_TAIL}), known AS (SELECT s.id, s.tokens FROM s JOIN views USING (tokens) GROUP BY 1, 2 HAVING count(*) > 1),
e AS (SELECT id_a AS id, id_b AS ref, distance FROM d UNION ALL SELECT id_b, id_a, distance FROM d UNION ALL SELECT id, id, 0.5 FROM known)
SELECT v.doc_id AS page_id, k.id AS reference_id, e.distance FROM views v JOIN s ON s.tokens = v.tokens JOIN e ON e.id = s.id JOIN known k ON k.id = e.ref QUALIFY row_number() OVER (PARTITION BY v.doc_id ORDER BY e.distance, k.id) = 1""")
def stream_nearest_reference(spark, sf_dir):
    refs = page_structures(spark, sf_dir).where("weight > 1").select(F.col("doc_id").alias("reference_id"), "markup")
    return streams.against_references(tables.load(spark, sf_dir, "pages"), refs)


@query("SELECT page_id, url, strlen(html) AS n_bytes FROM pages")
def sink_roundtrip(spark, sf_dir):
    """The pages' sizes through a table in the shared folder."""
    t = tables.load(spark, sf_dir, "pages").select("page_id", "url", F.octet_length("html").cast("long").alias("n_bytes"))
    return written(t)
