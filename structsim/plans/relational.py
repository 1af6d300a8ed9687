"""Relational twins of the parsing kernels, for small inputs and for checking."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def diagonal_runs(structures: DataFrame) -> DataFrame:
    """(x, y, i, length): for each ordered pair of structures (doc_id, tokens) and each place i of x (from 0),
    the longest run that begins there and occurs in y.

    Equal tokens are joined; along a diagonal, consecutive matches have one value of place less
    row number, so runs are islands.  Quadratic in repeated tokens.
    """
    t = structures.select("doc_id", F.posexplode("tokens").alias("i", "t"))
    a, b = t.alias("a"), t.alias("b")
    m = a.join(b, (F.col("a.t") == F.col("b.t")) & (F.col("a.doc_id") != F.col("b.doc_id")))
    m = m.select(F.col("a.doc_id").alias("x"), F.col("b.doc_id").alias("y"), F.col("a.i").alias("i"), (F.col("a.i") - F.col("b.i")).alias("diagonal"))
    m = m.withColumn("run", F.col("i") - F.row_number().over(Window.partitionBy("x", "y", "diagonal").orderBy("i")))
    m = m.withColumn("length", F.max("i").over(Window.partitionBy("x", "y", "diagonal", "run")) - F.col("i") + 1)
    return m.groupBy("x", "y", "i").agg(F.max("length").cast("long").alias("length"))


def cross_parse(structures: DataFrame) -> DataFrame:
    """(id_a, id_b, c_ab, c_ba, distance) of every pair of structures (doc_id, tokens), in SQL alone.

    A recursive query walks over x by its longest runs in y.  One level of the recursion is one piece of
    every pair, so the levels are as many as the most pieces of a pair, and Spark's own limit on
    levels holds.
    """
    spark = structures.sparkSession
    diagonal_runs(structures).createOrReplaceTempView("_runs")
    structures.select("doc_id", F.size("tokens").cast("long").alias("n")).createOrReplaceTempView("_sizes")
    return spark.sql("""
        WITH RECURSIVE walk(x, y, n, pos, pieces) AS (
            SELECT a.doc_id, b.doc_id, a.n, CAST(0 AS BIGINT), CAST(0 AS BIGINT) FROM _sizes a JOIN _sizes b ON a.doc_id <> b.doc_id
            UNION ALL
            SELECT w.x, w.y, w.n, w.pos + coalesce(r.length, 1), w.pieces + 1 FROM walk w LEFT JOIN _runs r ON r.x = w.x AND r.y = w.y AND r.i = w.pos WHERE w.pos < w.n
        ), c AS (SELECT x, y, max(pieces) AS c FROM walk GROUP BY x, y)
        SELECT p.x AS id_a, p.y AS id_b, p.c AS c_ab, q.c AS c_ba, (p.c + q.c - 1) / 2 AS distance FROM c p JOIN c q ON p.x = q.y AND p.y = q.x WHERE p.x < p.y
    """)
