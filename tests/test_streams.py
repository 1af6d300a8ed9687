"""Streams against their batch twins on the same rows."""

import pytest
from pyspark.sql import functions as F

from structsim.sources import tables
from structsim.streaming import streams


def run(df, mode="append"):
    q = df.writeStream.format("memory").queryName("stream_out").outputMode(mode).start()
    q.processAllAvailable()
    q.stop()
    return sorted(map(tuple, df.sparkSession.table("stream_out").collect()), key=repr)


@pytest.fixture()
def event_files(spark, sf_dir, tmp_path):
    e = tables.load(spark, sf_dir, "events").orderBy("ts").coalesce(1)
    n = e.count()
    rows = e.withColumn("part", F.floor(F.row_number().over(__import__("pyspark").sql.Window.orderBy("ts", "event_id")) * 4 / (n + 1)))
    for k in range(4):
        rows.where(F.col("part") == k).drop("part").coalesce(1).write.mode("append").parquet(str(tmp_path))
    return str(tmp_path)


def test_sliding_counts(spark, sf_dir, event_files):
    batch = tables.load(spark, sf_dir, "events")
    stream = spark.readStream.schema(batch.schema).option("maxFilesPerTrigger", 1).parquet(event_files)
    assert run(streams.sliding_counts(stream), "complete") == sorted(map(tuple, streams.sliding_counts(batch).collect()), key=repr)


def test_tumbling_and_session_sequences(spark, sf_dir, event_files):
    batch = tables.load(spark, sf_dir, "events")
    for f in (streams.tumbling, streams.sessions):
        stream = spark.readStream.schema(batch.schema).option("maxFilesPerTrigger", 1).parquet(event_files)
        mine, want = run(f(stream)), sorted(map(tuple, f(batch).collect()), key=repr)
        assert set(mine) <= set(want) and len(mine) >= 0.9 * len(want)  # the last windows stay open


def test_pages(spark, sf_dir, tmp_path):
    pages = tables.load(spark, sf_dir, "pages")
    pages.repartition(3).write.parquet(str(tmp_path / "p"))
    refs = pages.orderBy("page_id").limit(3).select(F.col("page_id").alias("reference_id"), F.col("html").alias("markup"))
    want = sorted(map(tuple, streams.against_references(pages, refs).collect()), key=repr)
    assert run(streams.against_references(streams.read_pages(spark, str(tmp_path / "p")), refs)) == want
    got = run(streams.novelty(streams.read_pages(spark, str(tmp_path / "p"))))
    assert len(got) == pages.count() and sum(g[2] == -1 for g in got) == len({g[0] for g in got})
    first = streams.first_seen(streams.read_pages(spark, str(tmp_path / "p")).withColumn("at", F.current_timestamp()), "at").select("structure_key")
    assert len(run(first)) == pages.select(streams.structure_key(F.col("html"))).distinct().count()
