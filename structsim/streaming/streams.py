"""Structured Streaming uses of the views, each with a batch twin."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from structsim.functions import kernels, scan

PAGE_SCHEMA = "page_id bigint, url string, html string"


def read_pages(spark: SparkSession, path: str, files: int = 1) -> DataFrame:
    """Pages arriving as Parquet files, some files at a time."""
    return spark.readStream.schema(PAGE_SCHEMA).option("maxFilesPerTrigger", files).parquet(path)


def event_time(events: DataFrame) -> DataFrame:
    """events with ts as a timestamp of the session's zone (UTC), as watermarks need it."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def sequences(events: DataFrame, window: Column, delay: str | None = "1 hour") -> DataFrame:
    """(user_id, start, n, tokens): event types in each window in order of time; late rows beyond delay are dropped."""
    e = event_time(events)
    e = e.withWatermark("ts", delay) if delay and e.isStreaming else e
    rows = e.groupBy("user_id", window.alias("w")).agg(F.count(F.lit(1)).alias("n"), F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type"))).alias("s"))
    return rows.select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n", F.array_join(F.transform("s", lambda r: r["event_type"]), " ").alias("tokens"))


def tumbling(events: DataFrame, size: str = "1 day") -> DataFrame:
    return sequences(events, F.window("ts", size))


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    return sequences(events, F.session_window("ts", gap))


def sliding_counts(events: DataFrame, size: str = "1 day", slide: str = "6 hours") -> DataFrame:
    """(event_type, start, n) of sliding windows."""
    e = event_time(events)
    e = e.withWatermark("ts", "1 hour") if e.isStreaming else e
    rows = e.groupBy("event_type", F.window("ts", size, slide).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return rows.select("event_type", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def structure_key(markup: Column) -> Column:
    return F.sha2(F.array_join(scan.tag_view(markup), "\x1f"), 256)


def first_seen(pages: DataFrame, arrived: str, delay: str = "1 hour") -> DataFrame:
    """Pages whose structure has not been seen within the watermark."""
    return pages.withColumn("structure_key", structure_key(F.col("html"))).withWatermark(arrived, delay).dropDuplicatesWithinWatermark(["structure_key"])


def against_references(pages: DataFrame, references: DataFrame) -> DataFrame:
    """(page_id, reference_id, distance): the nearest reference structure of each page, by cross-parsing
    of tags; works on streams.  References are a stated, small set, sent to the tasks."""
    known = [(r[0], list(r[1])) for r in references.select("reference_id", scan.tag_view(F.col("markup"))).collect()]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ready = [(i, t, kernels.Automaton(t)) for i, t in sorted(known)]
        memo: dict = {}
        for pdf in batches:
            out = []
            for page, tags in zip(pdf.page_id, pdf.tags):
                key = tuple(tags)
                if key not in memo:
                    own = kernels.Automaton(key)
                    memo[key] = min(((own.count(t) + a.count(key) - 1) / 2, i) for i, t, a in ready) if ready else (None, None)
                out.append((page, memo[key][1], memo[key][0]))
            yield pd.DataFrame(out, columns=["page_id", "reference_id", "distance"])

    return pages.select("page_id", scan.tag_view(F.col("html")).alias("tags")).mapInPandas(run, "page_id bigint, reference_id bigint, distance double")


def novelty(pages: DataFrame, keep: int = 8) -> DataFrame:
    """(host, page_id, pieces): for each page, the fewest pieces by which the structures that its host
    has shown so far cover it; -1 for a host's first page.  State: the last keep different structures of a host.
    """

    def step(key, pdfs: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        seen = [tuple(x) for x in json.loads(state.get[0])] if state.exists else []
        out = []
        rows = pd.concat(list(pdfs)).sort_values("page_id")
        for page, tags in zip(rows.page_id, rows.tags):
            t = tuple(tags)
            out.append((key[0], page, min((kernels.Automaton(s).count(t) for s in seen), default=-1)))
            if t not in seen:
                seen = [*seen, t][-keep:]
        state.update((json.dumps(seen),))
        yield pd.DataFrame(out, columns=["host", "page_id", "pieces"])

    rows = pages.select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), scan.tag_view(F.col("html")).alias("tags"))
    return rows.groupBy("host").applyInPandasWithState(step, "host string, page_id bigint, pieces bigint", "seen string", "append", "NoTimeout")


__all__ = ["against_references", "first_seen", "novelty", "read_pages", "sequences", "sessions", "sliding_counts", "tumbling"]
