"""The registered queries of this subpackage: digests of what the operators return."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from structsim.llm import ann, fingerprint, linededup, mixing, neardup, packing, pii, sharding, substring, toxicity
from structsim.llm.store import materialize


def _documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def tokenizer_path() -> str:
    from structsim import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _documents(spark, sf_dir).select("doc_id", "text", "source")
    rows = mixing.copies(docs, mixing.mix_plan(docs))
    return rows.select("doc_id", F.col("mix_size").alias("size"), F.col("mix_source_size").alias("source_size"), F.col("mix_target").alias("target"), (F.col("mix_copies") * F.col("mix_size")).alias("taken"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _documents(spark, sf_dir).select("doc_id", "text")
    model = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    scored = toxicity.score(docs, model)
    return scored.select("doc_id", toxicity.held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = neardup.near_duplicates(_documents(spark, sf_dir))
    return got.select(F.col("id").alias("doc_id"), "n_shingles", "component_id", (F.col("id") == F.col("component_id")).alias("kept"))


def op4_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    parts = materialize(packing.pieces(_documents(spark, sf_dir), tokenizer_path()))
    return packing.pack(parts).withColumnRenamed("id", "doc_id")


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = F.coalesce("text", F.lit(""))
    rows = _documents(spark, sf_dir).select("doc_id", (F.octet_length(text) + 16).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    out = sharding.shard(rows, 40)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = substring.remove_repeats(_documents(spark, sf_dir).select("doc_id", "text"))
    return cut.select("doc_id", "n_words", "n_removed", F.sha2("kept_text", 256).alias("kept_sha256"))


def op7_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.search(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), F.col("vec_id") % 50 == 0, 5)


def op8_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _documents(spark, sf_dir).select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    rows = fingerprint.with_next(docs, "doc_id", ["doc_id", "text", "s"], derived={"s": fingerprint.sketch(F.col("text"))})
    n = F.length("text")
    changed = F.floor(n / 4).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), n - changed), F.substring("next.text", F.lit(1), changed))
    rows = rows.select("doc_id", n.cast("long").alias("n_chars"), "s", F.col("next.s").alias("next_s"), edited.alias("edited"))
    rows = rows.withColumn("edited_s", fingerprint.sketch(F.col("edited")))
    return rows.select(
        "doc_id", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), fingerprint.as_string(F.col("s")).alias("fingerprint"), fingerprint.as_string(F.col("edited_s")).alias("edited_fingerprint"),
        fingerprint.resemblance(F.col("s"), F.col("edited_s")).alias("near_edited"), fingerprint.resemblance(F.col("s"), F.col("next_s")).alias("near_next"),
    )


def op9_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.find(_documents(spark, sf_dir))
    joined = lambda c: F.array_join(F.transform(c, lambda s: F.concat_ws(":", s["kind"], s["start"], s["stop"])), ",")
    number = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    counts = [number(k) for k in pii.BASE]
    return found.select(F.col("id").alias("doc_id"), *counts, F.sha2(joined("base"), 256).alias("base_sha256"), joined("spans").alias("spans"))


def op10_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Per document: its lines, how many go, and the SHA-256 of the text that is kept (null: empty)."""
    docs = _documents(spark, sf_dir).select("doc_id", "text")
    feeds = F.octet_length("text") - F.octet_length(F.replace(F.col("text"), F.lit("\n"), F.lit("")))
    kept = linededup.dedup_lines(docs.withColumn("n_lines", F.coalesce(feeds + 1, F.lit(0)).cast("long")), count="n_removed")
    return kept.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_mix_sources, op2_toxicity, op3_near_duplicates, op4_best_fit_packing, op5_sharding, op6_substring_dedup, op7_nearest_neighbours, op8_fingerprints, op9_personal_data, op10_line_dedup, pipeline)}
