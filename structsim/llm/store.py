"""Shared scratch tables, size-checked joins and connected components."""

from __future__ import annotations

import tempfile
import uuid
import weakref

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A side is broadcast only when it has at most this many rows and bytes.
BROADCAST_ROWS = 400_000
BROADCAST_BYTES = 48 << 20


def shared_dir(spark: SparkSession) -> str:
    """Folder in spark.checkpoint.dir.  A local one is made only where that is unset and the session runs
    in one process on this machine; on a cluster the setting is demanded."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="structsim-")
        spark.conf.set("spark.checkpoint.dir", base)
    return f"{base.rstrip('/')}/structsim"


def materialize(df: DataFrame) -> DataFrame:
    """Write df as Parquet in the shared folder and read it again: it is computed once, cuts
    lineage, and survives the loss of any executor."""
    path = f"{shared_dir(df.sparkSession)}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    _PLACES[id(out)] = path
    weakref.finalize(out, _PLACES.pop, id(out), None)
    return out


#: Paths of the tables that materialize() has returned and that are still in use here.
_PLACES: dict[int, str] = {}


def discard(*tables: DataFrame | None) -> None:
    """Delete tables that materialize() made; nothing that is still to be computed may read them."""
    for df in tables:
        path = _PLACES.pop(id(df), None)
        if path:
            jvm, context = df.sparkSession._jvm, df.sparkSession._jsc.hadoopConfiguration()
            place = jvm.org.apache.hadoop.fs.Path(path)
            place.getFileSystem(context).delete(place, True)


def attach(big: DataFrame, small: DataFrame, on: str | list[str], how: str = "left", row_bytes: str | None = None) -> DataFrame:
    """Join a materialized side to a wide one: by broadcast if its rows and bytes are within
    the bounds above, otherwise by an ordinary shuffled join.  row_bytes is an SQL expression."""
    n, size = small.agg(F.count(F.lit(1)), F.sum(F.expr(row_bytes or "16"))).first()
    fits = n <= BROADCAST_ROWS and (size or 0) <= BROADCAST_BYTES
    return big.join(F.broadcast(small) if fits else small, on, how)


def components(edges: DataFrame) -> DataFrame:
    """Connected components of (a, b) by alternating large-star and small-star contraction.

    Returns (id, component) for every id that has an edge; component is the smallest id.
    Edges are rewritten in place of labels, so no step gathers a component or a hub's neighbours in
    a list.  Minima are pre-aggregated and a table of their own: they are broadcast while they fit, and
    otherwise AQE may cut the edges of a hub into several tasks.  Each round's table replaces the last.
    """
    e = materialize(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct())
    seen = None
    while True:
        mark = tuple(e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first())
        if mark == seen or not mark[0]:
            break
        seen = mark
        both = e.unionAll(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = materialize(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")))
        large = attach(both, low, "u", "inner").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        after = materialize(small.unionAll(least.select("u", F.col("m").alias("v"))).distinct())
        discard(e, low)
        e = after
    own = e.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    return e.select(F.col("u").alias("id"), F.col("v").alias("component")).unionAll(own)
