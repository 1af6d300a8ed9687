"""Given tables by name, and the collections that are built from them as markup strings."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, markup) of the web pages; only these two columns are read."""
    return load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), F.col("html").alias("markup"))


def _only(table: DataFrame, key: str, ids: DataFrame | None) -> DataFrame:
    """The rows of the documents in ids (doc_id), a few; all rows if None."""
    return table if ids is None else table.join(F.broadcast(ids.select(F.col("doc_id").alias(key))), key, "left_semi")


def _element(name: str | Column, body: Column | str = "", key: Column | None = None) -> Column:
    name = F.lit(name) if isinstance(name, str) else name
    body = F.lit(body) if isinstance(body, str) else body
    head = F.concat(F.lit("<"), name) if key is None else F.concat(F.lit("<"), name, F.lit(' key="'), key.cast("string"), F.lit('"'))
    return F.concat(head, F.lit(">"), body, F.lit("</"), name, F.lit(">"))


def _children(order: list[str], body: Column) -> Column:
    """The bodies of a group, in the order of its keys, as one string."""
    rows = F.array_sort(F.collect_list(F.struct(*order, body.alias("body"))))
    return F.array_join(F.transform(rows, lambda r: r["body"]), "")


def orders(spark: SparkSession, sf_dir: str, ids: DataFrame | None = None) -> DataFrame:
    """order[key]: status, priority, then for each line: part, qty, a discount and a returned mark."""
    lines = _only(load(spark, sf_dir, "lineitem"), "l_orderkey", ids)
    optional = lambda test, name: F.when(test, _element(name)).otherwise(F.lit(""))
    body = F.concat(_element("part", F.col("l_partkey").cast("string")), _element("qty", F.col("l_quantity").cast("string")), optional(F.col("l_discount") > 0, "discount"), optional(F.col("l_returnflag") == "R", "returned"))
    line = _element("line", body, F.col("l_linenumber"))
    grouped = lines.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(_children(["l_linenumber", "l_partkey", "l_suppkey"], line).alias("lines"))
    o = _only(load(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus", "o_orderpriority"), "o_orderkey", ids)
    inner = F.concat(_element("status", F.col("o_orderstatus")), _element("priority", F.col("o_orderpriority")), F.coalesce("lines", F.lit("")))
    return o.join(grouped, "o_orderkey", "left").select(F.col("o_orderkey").alias("doc_id"), _element("order", inner, F.col("o_orderkey")).alias("markup"))


def customers(spark: SparkSession, sf_dir: str, ids: DataFrame | None = None) -> DataFrame:
    """customer[key]: segment, then for each order: status, date."""
    o = _only(load(spark, sf_dir, "orders"), "o_custkey", ids)
    body = _element("order", F.concat(_element("status", F.col("o_orderstatus")), _element("date", F.date_format("o_orderdate", "yyyy-MM-dd"))), F.col("o_orderkey"))
    grouped = o.groupBy(F.col("o_custkey").alias("c_custkey")).agg(_children(["o_orderkey"], body).alias("orders"))
    c = _only(load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment"), "c_custkey", ids)
    inner = F.concat(_element("segment", F.col("c_mktsegment")), F.coalesce("orders", F.lit("")))
    return c.join(grouped, "c_custkey", "left").select(F.col("c_custkey").alias("doc_id"), _element("customer", inner, F.col("c_custkey")).alias("markup"))


def conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conversation: one element for each turn, named by its role, with the text inside."""
    t = load(spark, sf_dir, "conversations")
    escaped = F.regexp_replace(F.regexp_replace(F.coalesce("text", F.lit("")), "&", "&amp;"), "<", "&lt;")
    body = _element(F.coalesce("role", F.lit("unknown")), _element("text", escaped))
    return t.groupBy(F.col("conv_id").alias("doc_id")).agg(_element("conversation", _children(["turn", "role"], body)).alias("markup"))


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """part[key]: brand, type, size."""
    p = load(spark, sf_dir, "part")
    inner = F.concat(_element("brand", F.col("p_brand")), _element("type", F.col("p_type")), _element("size", F.col("p_size").cast("string")))
    return p.select(F.col("p_partkey").alias("doc_id"), _element("part", inner, F.col("p_partkey")).alias("markup"))


def sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """session[user] for each user and day: one element for each event, named by its type; the day is part of the id."""
    e = load(spark, sf_dir, "events")
    day = F.date_diff(F.col("ts").cast("date"), F.lit("1970-01-01").cast("date"))
    body = _element(F.col("event_type"), F.concat(_element("value", F.col("value").cast("string")), _element("k", F.get_json_object("props", "$.k"))))
    rows = e.groupBy("user_id", day.alias("day")).agg(_children(["ts", "event_id"], F.coalesce(body, _element(F.col("event_type")))).alias("events"))
    return rows.select((F.col("user_id") * 100_000 + F.col("day")).alias("doc_id"), _element("session", F.col("events"), F.col("user_id")).alias("markup"))


def nations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """nation[key]: each customer with each of its orders; trees of very different sizes."""
    o = load(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(_children(["o_orderkey"], _element("order", F.col("o_orderstatus"))).alias("orders"))
    c = load(spark, sf_dir, "customer").join(o, "c_custkey", "left")
    rows = c.groupBy(F.col("c_nationkey").alias("doc_id")).agg(_children(["c_custkey"], _element("customer", F.coalesce("orders", F.lit("")))).alias("body"))
    return rows.select(F.col("doc_id").cast("long").alias("doc_id"), _element("nation", F.col("body"), F.col("doc_id")).alias("markup"))


def suppliers(spark: SparkSession, sf_dir: str, ids: DataFrame | None = None) -> DataFrame:
    """supplier[key]: nation, then each supply with its part and whether it was shipped late in the year."""
    supply = _only(load(spark, sf_dir, "lineitem"), "l_suppkey", ids)
    body = _element("supply", F.concat(_element("part", F.col("l_partkey").cast("string")), F.when(F.month("l_shipdate") > 6, _element("shipped")).otherwise(F.lit(""))))
    rows = supply.groupBy(F.col("l_suppkey").alias("s_suppkey")).agg(_children(["l_orderkey", "l_linenumber"], body).alias("body"))
    s = _only(load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey"), "s_suppkey", ids).join(rows, "s_suppkey", "left")
    inner = F.concat(_element("nation", F.col("s_nationkey").cast("string")), F.coalesce("body", F.lit("")))
    return s.select(F.col("s_suppkey").alias("doc_id"), _element("supplier", inner, F.col("s_suppkey")).alias("markup"))


def prose(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc: one line element for each line of a document's text."""
    d = load(spark, sf_dir, "documents")
    n = F.size(F.split(F.coalesce("text", F.lit("")), "\n", -1))
    return d.select("doc_id", _element("doc", F.repeat(F.lit("<line></line>"), n)).alias("markup"))
