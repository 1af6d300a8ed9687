"""Structure views of documents as DataFrames."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from structsim.functions import flat, scan, tree


def structure_view(docs: DataFrame, name: str, html: bool = True, written: bool = False) -> DataFrame:
    """(doc_id, tokens) of docs (doc_id, markup).  Well-formed documents that are no HTML are taken as whole batches.

    written: the tags view of the tags as written, a built-in expression without tree repair.
    """
    if name == "raw":
        return docs.select("doc_id", F.array(F.coalesce("markup", F.lit(""))).alias("tokens"))
    if name == "tags" and written:
        return docs.select("doc_id", scan.tag_view(F.col("markup"), html).alias("tokens"))

    def run(batches):
        for batch in batches:
            whole = flat.Nodes(batch.column(1)) if not html and name in flat.VIEWS else None
            if whole and whole.well_formed:
                tokens = whole.view(name)
            else:
                tokens = pa.array([tree.view(tree.build(t or [], html), name) for t in batch.column(1).to_pylist()], pa.list_(pa.string()))
            yield pa.RecordBatch.from_arrays([batch.column(0), tokens], names=["doc_id", "tokens"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", scan.raw_tags(F.col("markup")).alias("tags")).mapInArrow(run, f"doc_id {kind}, tokens array<string>")


def node_table(docs: DataFrame, html: bool = True, attrs: str = "glue") -> DataFrame:
    """(doc_id, pre, post, parent_pre, depth, ordinal, name, attr_names) of every node; the root has parent -1."""

    names = ["doc_id", "pre", "post", "parent_pre", "depth", "ordinal", "name", "attr_names"]

    def run(batches):
        for batch in batches:
            whole = flat.Nodes(batch.column(1)) if not html and attrs != "child" else None
            if whole and whole.well_formed:
                numbers = [pa.array(x, pa.int32()) for x in (whole.pre, whole.post, whole.parent, whole.depth, whole.ordinal)]
                found = whole.attr_column() if attrs == "glue" else pa.array([[]] * len(whole.row), pa.list_(pa.string()))
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(whole.row)), *numbers, whole.name_column(), found], names=names)
                continue
            out: list[list] = [[] for _ in range(8)]
            for i, tags in enumerate(batch.column(1).to_pylist()):
                t = tree.build(tags or [], html, attrs)
                place = {c: k for kids in t.children for k, c in enumerate(kids)}
                for n in range(len(t.names)):
                    for column, v in zip(out, (i, n, t.post[n], t.parent[n], t.depth[n], place.get(n, 0), t.names[n], list(t.attrs[n]))):
                        column.append(v)
            kinds = [*[pa.int32()] * 5, pa.string(), pa.list_(pa.string())]
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(out[0], pa.int64())), *[pa.array(c, k) for c, k in zip(out[1:], kinds)]], names=names)

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", scan.raw_tags(F.col("markup")).alias("tags")).mapInArrow(run, f"doc_id {kind}, pre int, post int, parent_pre int, depth int, ordinal int, name string, attr_names array<string>")


def nodes_by_windows(events: DataFrame) -> DataFrame:
    """The node table of well-formed documents from tag_events(), by windows alone.

    Openings and closings of one depth take turns, so a node's closing is the next row of its
    depth; its parent is the node one level up whose interval holds it.
    """
    here, level = Window.partitionBy("doc_id").orderBy("pos"), Window.partitionBy("doc_id", "depth").orderBy("pos")
    e = events.withColumn("pre", F.sum((F.col("kind") == 1).cast("int")).over(here) - 1)
    e = e.withColumn("closed", F.sum((F.col("kind") == -1).cast("int")).over(here) - 1)
    e = e.withColumn("post", F.lead("closed").over(level))
    opens = e.where("kind = 1").select("doc_id", "pos", "pre", "depth", "name", "attr_names", "post")
    paths = opens.alias("c").join(opens.alias("p"), (F.col("c.doc_id") == F.col("p.doc_id")) & (F.col("c.depth") == F.col("p.depth") + 1) & (F.col("p.pre") < F.col("c.pre")) & (F.col("c.post") < F.col("p.post")), "left")
    return paths.select("c.doc_id", "c.pre", "c.post", F.coalesce("p.pre", F.lit(-1)).alias("parent_pre"), (F.col("c.depth") + 1).alias("depth"), "c.name", "c.attr_names")


def serialised(tokens: Column, name: str) -> Column:
    """The bytes a view is compressed as: tags run on, other tokens are parted by a blank, and the
    marks between names are left out."""
    if name in ("raw", "tags"):
        return F.encode(F.array_join(tokens, ""), "UTF-8")
    return F.encode(F.regexp_replace(F.array_join(tokens, " "), r"[/+]", ""), "UTF-8")
