"""Content stripping and the tag scan, as built-in expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: What is taken out before tags are read, in this order, and a tag with quoted values.
#: The patterns keep to what Java and RE2 both read alike.
CDATA = r"(?s)<!\[CDATA\[.*?\]\]>"
COMMENT = r"(?s)<!--.*?-->"
DECLARATION = r"(?s)<[!?][^>]*>"
OPAQUE = (r"(?is)(<script[^>]*>).*?(</script)", r"(?is)(<style[^>]*>).*?(</style)")
TAG = r"""</?[A-Za-z_][^<>"']*(?:(?:"[^"]*"|'[^']*')[^<>"']*)*>"""
ATTRIBUTE = r"""[\s]([A-Za-z_:][A-Za-z0-9_:.-]*)(?:\s*=\s*(?:"[^"]*"|'[^']*'|[^\s"'<>]+))?"""
#: Elements that never have content, in HTML; a fixed list.
VOID = ("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr")


def raw_tags(markup: Column) -> Column:
    """Every tag as written, in document order; comments, declarations and opaque bodies skipped."""
    clean = F.coalesce(markup, F.lit(""))
    for pattern in (CDATA, COMMENT, DECLARATION):
        clean = F.regexp_replace(clean, pattern, "")
    for pattern in OPAQUE:
        clean = F.regexp_replace(clean, pattern, "$1$2")
    return F.regexp_extract_all(clean, F.lit(TAG), F.lit(0))


def tag_token(tag: Column, html: bool = True) -> Column:
    """A written tag without content: '<name attributes>' or '</name>'."""
    name = F.regexp_extract(tag, r"^</?([^\s/>]+)", 1)
    names = F.regexp_extract_all(tag, F.lit(ATTRIBUTE), F.lit(1))
    token = F.when(tag.startswith("</"), F.concat(F.lit("</"), name, F.lit(">"))).otherwise(F.concat(F.lit("<"), F.array_join(F.concat(F.array(name), names), " "), F.lit(">")))
    return F.lower(token) if html else token


def tag_view(markup: Column, html: bool = True) -> Column:
    """The tags view of a document as written: one narrow expression, nothing leaves the JVM."""
    return F.transform(raw_tags(markup), lambda t: tag_token(t, html))


def tag_events(docs: DataFrame, html: bool = True) -> DataFrame:
    """Long form: (doc_id, pos, kind, name, depth, attr_names) with the running depth of open tags."""
    from pyspark.sql import Window

    rows = docs.select("doc_id", F.posexplode(raw_tags(F.col("markup"))).alias("pos", "tag"))
    name = F.regexp_extract("tag", r"^</?([^\s/>]+)", 1)
    kind = F.when(F.col("tag").startswith("</"), -1).otherwise(1)
    rows = rows.select("doc_id", "pos", kind.alias("kind"), (F.lower(name) if html else name).alias("name"), F.when(kind == 1, F.regexp_extract_all("tag", F.lit(ATTRIBUTE), F.lit(1))).otherwise(F.array()).alias("attr_names"))
    depth = F.sum("kind").over(Window.partitionBy("doc_id").orderBy("pos"))
    return rows.withColumn("depth", depth - (F.col("kind") == 1).cast("int"))
