"""Kernels as SQL functions: structsim.functions.sql.register(spark)."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from structsim.functions import kernels, tree


@F.pandas_udf("long")
def compressed_size(data: pd.Series) -> pd.Series:
    return data.map(lambda b: None if b is None else kernels.compressed_size(bytes(b)))


@F.pandas_udf("long")
def cross_parse_count(x: pd.Series, y: pd.Series) -> pd.Series:
    return pd.Series([kernels.Automaton(b).count(a) for a, b in zip(x, y)], dtype="int64")


@F.pandas_udf("double")
def cross_parse_distance(x: pd.Series, y: pd.Series) -> pd.Series:
    return pd.Series([kernels.cross_parse_distance(list(a), list(b)) for a, b in zip(x, y)], dtype="float64")


@F.pandas_udf("double")
def subtree_edit(x: pd.Series, y: pd.Series) -> pd.Series:
    """Of two arrays of written tags."""
    forest = kernels.Forest()
    edit = kernels.SubtreeEdit(forest)

    def cls(tags):
        t = tree.build(list(tags), False, "drop")
        return forest.add(t.names, t.parent)

    return pd.Series([edit.distance(cls(a), cls(b)) for a, b in zip(x, y)], dtype="float64")


@F.pandas_udf("double")
def spectral_distance(x: pd.Series, y: pd.Series) -> pd.Series:
    """Of two series."""
    return pd.Series([kernels.spectral_distance(a, b) for a, b in zip(x, y)], dtype="float64")


@F.pandas_udf("array<struct<distance:int,length:int,symbol:string>>")
def triples(tokens: pd.Series) -> pd.Series:
    return tokens.map(lambda t: [{"distance": d, "length": n, "symbol": s} for d, n, s in kernels.encode_triples(list(t))])


@F.udtf(returnType="start int, length int")
class Phrases:
    """phrases(x, y): the pieces that cover x, each the longest that y has."""

    def eval(self, x: list, y: list) -> Iterator[tuple[int, int]]:
        yield from kernels.Automaton(y).pieces(x)


@F.udtf(returnType="pos int, token string")
class Tokens:
    """tokens(written_tags, view): a structure view, row by row."""

    def eval(self, tags: list, view: str) -> Iterator[tuple[int, str]]:
        yield from enumerate(tree.view(tree.build(tags), view))


@F.udtf(returnType="pre int, post int, parent_pre int, depth int, name string")
class TreeNodes:
    """tree_nodes(written_tags): the node table of one document."""

    def eval(self, tags: list) -> Iterator[tuple]:
        t = tree.build(tags)
        yield from zip(range(len(t.names)), t.post, t.parent, t.depth, t.names)


def register(spark: SparkSession) -> None:
    for f in (compressed_size, cross_parse_count, cross_parse_distance, subtree_edit, spectral_distance, triples):
        spark.udf.register(f.__name__ if hasattr(f, "__name__") else f._name, f)
    for name, f in (("phrases", Phrases), ("tokens", Tokens), ("tree_nodes", TreeNodes)):
        spark.udtf.register(name, f)
