"""Documents and tables from text, XML, JSON, CSV and ORC files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def lines(spark: SparkSession, path: str) -> DataFrame:
    """(line) of all text files below path; lines end with a line feed."""
    return spark.read.option("lineSep", "\n").text(path).select(F.col("value").alias("line"))


def documents(spark: SparkSession, path: str, key: str | None = None) -> DataFrame:
    """(doc_id, markup): each file below path is one document.

    key: name and type of the partition column that holds the id; without it the id is a hash of the
    file's path.  A file is one row, so it must fit in a task's memory.
    """
    rows = spark.read.text(path, wholetext=True)
    if key:
        name, kind = key.split()
        return rows.select(F.col(name).cast(kind).alias("doc_id"), F.col("value").alias("markup"))
    return rows.select(F.xxhash64(F.input_file_name()).alias("doc_id"), F.col("value").alias("markup"))


def xml(spark: SparkSession, path: str, row_tag: str, schema: str) -> DataFrame:
    """Elements row_tag of the XML files below path as rows; attributes are columns that begin with '_'."""
    return spark.read.schema(schema).option("rowTag", row_tag).format("xml").load(path)


def records(spark: SparkSession, path: str, kind: str, schema: str) -> DataFrame:
    """Rows of JSON (one object a line), CSV or ORC files; the schema is given, so no file is read to guess it."""
    return spark.read.schema(schema).format(kind).load(path)


def write_xml(rows: DataFrame, path: str, root: str, files: int = 8) -> None:
    """Rows (doc_id, markup) as XML files of one root element each, in the order of their ids."""
    part = F.pmod(F.xxhash64("doc_id"), F.lit(files)).cast("int").alias("part")
    ends = rows.sparkSession.range(files).select(F.col("id").cast("int").alias("part"), F.explode(F.array(F.struct(F.lit(0).alias("k"), F.lit(f"<{root}>").alias("value")), F.struct(F.lit(2).alias("k"), F.lit(f"</{root}>").alias("value")))).alias("e"))
    lines = rows.select(part, F.lit(1).alias("k"), "doc_id", F.col("markup").alias("value"))
    lines = lines.unionByName(ends.select("part", "e.k", F.lit(None).cast(rows.schema["doc_id"].dataType).alias("doc_id"), "e.value"))
    lines = lines.repartition(files, "part").sortWithinPartitions("part", "k", "doc_id")
    lines.select("part", "value").write.partitionBy("part").text(path)
