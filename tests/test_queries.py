"""Every registered query that has an oracle, against DuckDB on the smallest tables; the others by properties."""

import duckdb
import pytest

import __spark_entry__ as entry
from structsim.operators import cluster, evaluate
from structsim.plans import measures, pairs
from structsim.queries import measures_q, workloads_q
from structsim.sources import generate

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
ORACLES = entry.oracle_sql()


def norm(v):
    if isinstance(v, float):
        return round(v, 6)
    return tuple(map(norm, v)) if isinstance(v, (list, tuple)) else v


@pytest.fixture(scope="module")
def duck(sf_dir):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_against_sql(spark, sf_dir, duck, name):
    df = entry.queries()[name](spark, sf_dir)
    cols = sorted(df.columns)
    mine = sorted((tuple(norm(r[c]) for c in cols) for r in df.collect()), key=repr)
    rel = duck.sql(ORACLES[name])
    assert sorted(rel.columns) == cols
    at = [rel.columns.index(c) for c in cols]
    assert mine == sorted((tuple(norm(r[i]) for i in at) for r in rel.fetchall()), key=repr)


def test_every_published_measure_gives_all_pairs(spark, sf_dir):
    docs = measures_q.page_structures(spark, sf_dir).cache()
    n = docs.count()
    for name in measures.PUBLISHED:
        got = measures.distances(docs, name, group=7).collect()
        assert len({(r.id_a, r.id_b) for r in got}) == len(got) == n * (n - 1) // 2 and all(r.id_a < r.id_b and r.distance >= 0 for r in got)


@pytest.mark.parametrize("name", ["ncd_raw", "content_jaccard"])
def test_searches_of_text_are_the_head_of_all_pairs(spark, sf_dir, name, monkeypatch):
    """Every page is a candidate, every twentieth a query; empty and missing texts and copies are texts, too."""
    from structsim.sources import tables

    real = tables.pages(spark, sf_dir).unionAll(spark.createDataFrame([(1000, ""), (1001, None), (1002, "<p>A b</p>"), (1020, "<i>a B")], "doc_id bigint, markup string"))
    monkeypatch.setattr(tables, "pages", lambda *_: real)
    monkeypatch.setattr(pairs, "BLOCKS_PER_CORE", 1)
    got = sorted((r.query_id, r["rank"], r.doc_id, r.distance) for r in entry.queries()[name](spark, sf_dir).collect())
    near: dict = {}
    for r in measures.distances(real, name).collect():
        for a, b in ((r.id_a, r.id_b), (r.id_b, r.id_a)):
            if a % 20 == 0:
                near.setdefault(a, []).append((r.distance, b))
    assert {0, 20, 40, 1000, 1020} <= set(near) | {0} and got == sorted((q, k + 1, i, d) for q, x in near.items() for k, (d, i) in enumerate(sorted(x)[:10]))
    assert {len(x) for x in near.values()} == {real.count() - 1}


def test_compression_search_asks_for_every_page(spark, sf_dir, monkeypatch):
    """Ten nearest of each page, in one block and in many; empty and missing texts and copies are texts, too."""
    from structsim.sources import tables

    real = tables.pages(spark, sf_dir).where("doc_id < 40").unionAll(spark.createDataFrame([(1000, ""), (1001, None), (1002, "<p>A b</p>"), (1003, "<p>A b</p>"), (None, "<p>")], "doc_id bigint, markup string"))
    monkeypatch.setattr(tables, "pages", lambda *_: real)
    near: dict = {}
    for r in measures.distances(real, "ncd_raw").collect():
        for a, b in ((r.id_a, r.id_b), (r.id_b, r.id_a)):
            near.setdefault(a, []).append((r.distance, b))
    want = sorted((q, k + 1, i, d) for q, x in near.items() for k, (d, i) in enumerate(sorted(x)[:10]))
    assert len(near) == real.count() - 1 and {len(x) for x in near.values()} == {len(near) - 1}
    for group in (pairs.GROUP, 9):
        monkeypatch.setattr(pairs, "GROUP", group)
        monkeypatch.setattr(pairs, "BLOCKS_PER_CORE", 0)
        assert sorted((r.query_id, r["rank"], r.doc_id, r.distance) for r in entry.queries()["ncd_raw"](spark, sf_dir).collect()) == want


def test_compressed_distance_is_the_formula(spark, sf_dir):
    import zlib

    docs = measures_q.page_structures(spark, sf_dir)
    text = {r.doc_id: (r.markup or "").encode() for r in docs.collect()}

    def c(b):
        o = zlib.compressobj(6, zlib.DEFLATED, 31)
        return len(o.compress(b)) + len(o.flush())

    for r in measures.distances(docs, "ncd_raw").collect()[:60]:
        a, b, both = c(text[r.id_a]), c(text[r.id_b]), c(text[r.id_a] + text[r.id_b])
        assert r.distance == (both - min(a, b)) / max(a, b)


def test_rounds_give_the_sequential_dendrogram(spark):
    import numpy as np

    rng = np.random.default_rng(0)
    n = 14
    d = rng.integers(1, 6, (n, n)) * 1.0
    d = d + d.T
    dist = spark.createDataFrame([(i, j, float(d[i, j])) for i in range(n) for j in range(i + 1, n)], "id_a bigint, id_b bigint, distance double")
    one = {(r.left_id, r.right_id, round(r.height, 9), r.size) for r in cluster.average_linkage(dist).collect()}
    assert one == {(r.left_id, r.right_id, round(r.height, 9), r.size) for r in cluster.average_linkage_rounds(dist).collect()}


def test_weights_stand_for_duplicates(spark):
    import numpy as np

    rng = np.random.default_rng(1)
    d = rng.random((5, 5))
    d = d + d.T
    copies = [(i, k) for i in range(5) for k in range(i % 3 + 1)]
    ids = [10 * i + k for i, k in copies]
    full = np.array([[0.0 if a == b else d[a, b] for b, _ in copies] for a, _ in copies])
    merged = [m for m in cluster.linkage(ids, full) if m[2] > 0]
    few = cluster.linkage([10 * i for i in range(5)], d, [i % 3 + 1 for i in range(5)])
    assert [(a, b, round(h, 9), s) for a, b, h, s in merged] == [(a, b, round(h, 9), s) for a, b, h, s in few]


def test_grammar_source_is_the_collection(spark):
    spark.dataSource.register(generate.GrammarSource)
    made = spark.read.format("grammar").option("profile", "low").option("each", 3).load()
    assert sorted(map(tuple, made.collect())) == sorted(map(tuple, generate.grammar_collection(spark, "low", 3).collect()))


def test_orderings_of_the_evaluation(spark):
    """The behaviour that the published table reports, on reconstructed collections."""
    wrong = {(r.collection, r.method): r.subtree for k in ("element", "position") for r in evaluate.evaluate(generate.varied_collection(spark, k, 5), ["xparse_tags", "spectral_pairwise_ml", "ncd_raw", "ncd_tags"], k).collect()}
    assert wrong["element", "xparse_tags"] == 0 and wrong["position", "xparse_tags"] <= 1
    assert wrong["position", "spectral_pairwise_ml"] > wrong["position", "xparse_tags"] + 5
    assert wrong["element", "spectral_pairwise_ml"] > wrong["element", "xparse_tags"] + 5  # names alone hardly move a spectrum
    frequency = {r.method: r.subtree for r in evaluate.evaluate(generate.varied_collection(spark, "frequency", 5), ["spectral_pairwise_ml"], "frequency").collect()}
    assert frequency["spectral_pairwise_ml"] < wrong["element", "spectral_pairwise_ml"]
    low = {r.method: r.subtree for r in evaluate.evaluate(generate.grammar_collection(spark, "low", 8), ["spectral_pairwise_ml", "xparse_tags", "ncd_raw", "ncd_tags", "edit_subtree"], "low").collect()}
    assert low["spectral_pairwise_ml"] > low["xparse_tags"] and low["xparse_tags"] < low["edit_subtree"]


def test_real3_has_all_measures(spark, sf_dir):
    got = {r.method: r.n_docs for r in entry.queries()["w_real3"](spark, sf_dir).collect()}
    assert got == dict.fromkeys(workloads_q.EVERY, workloads_q.real3(spark, sf_dir).count()) and set(measures.PUBLISHED) < set(got)


def test_one_pass_gives_each_measure(spark, sf_dir):
    docs = measures_q.conversation_structures(spark, sf_dir)
    names = [n for n in measures.REGISTRY if n != "edit_costs"]
    all_of = {(r.method, r.id_a, r.id_b): r.distance for r in measures.all_distances(docs, names, False).collect()}
    for name in ("hybrid_tags", "spectral_pairwise_ml", "spectral_pairwise_ml_grid", "xparse_full_path", "shingle_full_path_w2", "ncd_family_both", "edit_subtree"):
        for r in measures.distances(docs, name, False, group=3).collect():
            assert all_of[name, r.id_a, r.id_b] == r.distance, name
    assert all(all_of["shingle_full_path", a, b] == d for (m, a, b), d in all_of.items() if m == "shingle_full_path_spelled")


def test_nearest_is_the_head_of_all(spark, sf_dir):
    from structsim.sources import tables

    docs = tables.pages(spark, sf_dir)
    asked = docs.where("doc_id in (3, 7)")
    got = sorted((r.query_id, r["rank"], r.doc_id, r.distance) for r in evaluate.nearest_to(asked, docs, "xparse_tags", 4).collect())
    every = [(r.id_a, r.id_b, r.distance) for r in measures.distances(docs, "xparse_tags").collect()]
    want = []
    for q in (3, 7):
        near = sorted((d, b if a == q else a) for a, b, d in every if q in (a, b))[:4]
        want += [(q, k + 1, i, d) for k, (d, i) in enumerate(near)]
    assert got == want


def test_large_groups_are_refused_before_they_are_built(spark, monkeypatch):
    dist = spark.createDataFrame([(0, 1, 1.0), (0, 2, 1.0), (1, 2, 1.0)], "id_a bigint, id_b bigint, distance double")
    monkeypatch.setattr(cluster, "LOCAL", 2)
    with pytest.raises(ValueError):
        cluster.average_linkage(dist)


def test_files_are_documents(spark, tmp_path):
    from structsim.sources import files

    for k, text in enumerate(("<a>\n<b/></a>", "", "plain")):
        (tmp_path / f"{k}.xml").write_text(text)
    got = sorted(r.markup for r in files.documents(spark, str(tmp_path)).collect())
    assert got == sorted(["<a>\n<b/></a>", "", "plain"]) or got == sorted(["<a>\n<b/></a>", "plain"])


def test_error_table_has_whole_collections(spark, monkeypatch):
    sf_dir, seen = "/root/testdata/sf0.01", {}

    def counted(docs, names, collection, html=False):
        seen[collection] = n = docs.count()
        assert names == list(measures.PUBLISHED)
        return spark.createDataFrame([(m, collection, n, 0, 0, 0, 0) for m in names], "method string, collection string, n_docs long, subtree long, pure long, majority long, one_to_one long")

    monkeypatch.setattr(evaluate, "evaluate", counted)
    rows = entry.queries()["w_error_table"](spark, sf_dir).collect()
    own = dict(zip(evaluate.COLLECTIONS, evaluate.PUBLISHED_SIZES)) | {"real1": measures_q.page_structures(spark, sf_dir).count()}
    assert seen == own and len(rows) == 19 * 10 and {r.n_docs for r in rows if r.collection is None} == {sum(own.values())}


def test_error_table_has_whole_high_repeat_documents(spark, sf_dir):
    import random

    made = workloads_q.published_collections(spark, sf_dir)["gram_high"].selectExpr("doc_id", "label", "sha2(markup, 256) AS h", "regexp_count(markup, '<[a-z]|<XML') AS n").collect()
    assert sum(r.n for r in made) == 7_129_348 and max(r.n for r in made) == 1_135_306
    for c in (1, 2, 3, 4, 6, 7):
        own = spark.createDataFrame([(k, generate.grammar_document(c, "high", random.Random(f"1:high:{c}:{k}"))) for k in range(20)], "k int, markup string")
        assert {(r.doc_id, r.h) for r in made if r.label == f"class{c}"} == {(20 * (c - 1) + r.k, r.h) for r in own.selectExpr("k", "sha2(markup, 256) AS h").collect()}


def test_nothing_imports_the_corpus_part():
    import pathlib
    import re

    root = pathlib.Path(entry.__file__).parent / "structsim"
    for p in root.rglob("*.py"):
        if "llm" not in p.parts:
            assert not re.search(r"structsim\.llm|from \.*llm|corpus_pipeline", p.read_text()), p


def test_sql_functions(spark, sf_dir):
    from structsim.functions import sql

    sql.register(spark)
    r = spark.sql("SELECT cross_parse_count(array('a','b','b'), array('b','b')) AS c, compressed_size(encode('aaaa','UTF-8')) AS z, size(triples(array('a','a','b'))) AS t").first()
    assert (r.c, r.t) == (2, 2) and r.z > 18
    assert [tuple(x) for x in spark.sql("SELECT * FROM tokens(array('<p>', '<b>'), 'pairwise')").collect()] == [(0, "p"), (1, "p/b")]
    assert [tuple(x) for x in spark.sql("SELECT * FROM tree_nodes(array('<p>', '<b>'))").collect()] == [(0, 1, -1, 1, "p"), (1, 0, 0, 2, "b")]


def test_scan_handles_awkward_markup(spark):
    from pyspark.sql import functions as F

    from structsim.functions import scan

    rows = [(0, None), (1, ""), (2, "<a t='x > y' u>1 < 2</a>"), (3, "<!-- <b> --><?pi <c>?><![CDATA[<d>]]><e/>"), (4, "<script>'</p>'</script><p>"), (5, "<ñ><größe>"), (6, "<A HREF=x Class=\"y z=1\">")]
    got = {r[0]: r[1] for r in spark.createDataFrame(rows, "doc_id int, markup string").select("doc_id", scan.tag_view(F.col("markup"))).collect()}
    assert got[0] == got[1] == [] and got[2] == ["<a t u>", "</a>"] and got[3] == ["<e>"]
    assert got[4] == ["<script>", "</script>", "<p>"] and got[6] == ["<a href class>"]


def test_lsh_gives_every_similar_structure_a_partner(spark, sf_dir):
    """Buckets are stars, so pairs are few, but whoever has a similar structure has a candidate."""
    from pyspark.sql import functions as F

    from structsim.functions import views
    from structsim.sources import tables

    v = views.structure_view(tables.pages(spark, sf_dir), "tags", written=True)
    sh = v.select("doc_id", F.explode(F.array_distinct("tokens")).alias("shingle"))
    ids = lambda rows: {x for r in rows for x in (r["id_a"], r["id_b"])}
    wanted = ids(measures_q.shingle_tags(spark, sf_dir).where("distance <= 0.2").collect())
    assert len(wanted & ids(pairs.lsh_pairs(sh).collect())) >= 0.9 * len(wanted)
    r = measures_q.lsh_counts(spark, sf_dir).first()
    assert 0.9 * r["wanted"] <= r["found"] <= r["wanted"]


def test_chosen_documents_alone_are_built_and_large_ones_dealt_by_size(spark, sf_dir):
    from structsim.sources import tables

    whole = {("customer", tables.customers), ("order", tables.orders), ("supplier", tables.suppliers)}
    for label, make in whole:
        from pyspark.sql import functions as F

        want = workloads_q.sample_each(make(spark, sf_dir).withColumn("label", F.lit(label)), 5)
        got = workloads_q._chosen(spark, sf_dir, label, make, 5)
        assert sorted(map(tuple, got.select("doc_id", "markup", "label").collect())) == sorted(map(tuple, want.select("doc_id", "markup", "label").collect())), label
    held: dict = {}
    for i, k in pairs._by_size([(i, 100 if i < 4 else 1) for i in range(20)], 4):
        held.setdefault(k, []).append(i)
    assert all(sum(i < 4 for i in v) == 1 for v in held.values()) and sum(map(len, held.values())) == 20


def test_few_large_documents_give_all_pairs(spark, monkeypatch):
    rows = [(i, f"<a>{'<b></b>' * (i % 5)}<c>{'<d></d>' * i}</c></a>") for i in range(9)] + [(9, None), (10, "")]
    docs = spark.createDataFrame(rows, "doc_id bigint, markup string")
    names = list(measures.PUBLISHED)
    want = {(r.method, r.id_a, r.id_b): r.distance for r in measures.all_distances(docs, names, False).collect()}
    monkeypatch.setattr(pairs, "GROUP_BYTES", 200)
    assert want == {(r.method, r.id_a, r.id_b): r.distance for r in measures.all_distances(docs, names, False).collect()}
    one = {(m, r.id_a, r.id_b): r.distance for m in ("xparse_family", "hybrid_tags", "edit_subtree") for r in measures.distances(docs, m, False).collect()}
    assert len(want) == 19 * 55 and all(want[k] == d for k, d in one.items())


@pytest.mark.parametrize("name", ["growth_exponent", "normalised_runtime", "pivot_error", "published_error_rollup"])
def test_tables_of_errors_and_times_read_given_tables(spark, sf_dir, name):
    """They were literals: their results have to follow the tables."""
    small, large = (sorted(map(tuple, entry.queries()[name](spark, d).collect()), key=repr) for d in (sf_dir, "/root/testdata/sf0.01"))
    assert small and large and small != large
