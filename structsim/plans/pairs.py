"""Pairs of documents: structural dedup, blocks for all pairs, candidates by size, search or hash."""

from __future__ import annotations

import heapq
import math
from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Structures, and bytes of their payload, that a group holds at most; a block holds two groups.
GROUP, GROUP_BYTES = 1_024, 32 << 20
#: Blocks for each task that can run at a time, where there are rows enough.
BLOCKS_PER_CORE = 3


def distinct_structures(views: DataFrame) -> DataFrame:
    """(doc_id, tokens, n_tokens, weight): one row for each different view, with its smallest id.

    The group key is a hash of the tokens, counts are pre-aggregated before the shuffle, and a view that a
    third of all documents share is one partial row in each task.
    """
    key = F.sha2(F.array_join(F.col("tokens"), "\x1f", "\x1e"), 256)
    rows = views.select("doc_id", "tokens", key.alias("structure_key"))
    grouped = rows.groupBy("structure_key").agg(F.min("doc_id").alias("doc_id"), F.first("tokens").alias("tokens"), F.count(F.lit(1)).alias("weight"))
    return grouped.select("structure_key", "doc_id", "tokens", F.size("tokens").cast("long").alias("n_tokens"), "weight")


def all_pairs(ids: DataFrame, id_col: str = "doc_id", group: int | None = None) -> DataFrame:
    """Every unordered pair (id_a, id_b), id_a < id_b, by blocks of two groups."""

    def pair(_: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        a, b, same = sorted(rows[rows.side <= 1].id), sorted(rows[rows.side != 1].id), (rows.side == 0).any()
        found = [(min(x, y), max(x, y)) for x in a for y in b if (x < y if same else True)]
        return pd.DataFrame(found, columns=["id_a", "id_b"])

    return in_blocks(ids.select(F.col(id_col).alias("id")), group).groupBy("block").applyInPandas(pair, "id_a bigint, id_b bigint")


def in_blocks(rows: DataFrame, group: int | None = None) -> DataFrame:
    """Each row (id, payload...) copied to the blocks of its group: every two groups meet in one block.

    With g groups a row is copied g times, and what is prepared for it is made g times, so groups are as
    large as rows, bytes and the number of tasks allow: g is about the square root of twice the blocks that keep
    all tasks busy, and more only if a group would not fit.  No cartesian product is planned.
    """
    if group is None:
        payload = [F.octet_length(F.col(f.name)) if f.dataType.simpleString() == "string" else F.size(F.col(f.name)) * 16 for f in rows.schema if f.dataType.simpleString() == "string" or f.dataType.simpleString().startswith("array")]
        weight = sum((F.coalesce(c, F.lit(0)) for c in payload), F.lit(16)).cast("long")
        count, size = rows.agg(F.count(F.lit(1)), F.sum(weight)).first()
        busy = math.ceil((2 * BLOCKS_PER_CORE * rows.sparkSession.sparkContext.defaultParallelism) ** 0.5)
        n = max(1, -(-count // GROUP), -(-(size or 0) // GROUP_BYTES), min(busy, count // 4))
    else:
        n = max(1, -(-rows.count() // group))
    if group is None and count <= GROUP and (size or 0) > GROUP_BYTES:  # few and large: by size, as a hash may put the largest together
        own = _by_size(rows.where("id IS NOT NULL").groupBy("id").agg(F.sum(weight).alias("w")).collect(), n)
        mine = rows.sparkSession.createDataFrame(own, f"id {rows.schema['id'].dataType.simpleString()}, _mine int")
        dealt = rows.join(F.broadcast(mine), "id")
    else:
        dealt = rows.withColumn("_mine", F.pmod(F.xxhash64("id"), F.lit(n)).cast("int"))
    dealt = dealt.withColumn("_other", F.explode(F.sequence(F.lit(0), F.lit(n - 1))))
    low, high = F.least("_mine", "_other"), F.greatest("_mine", "_other")
    side = F.when(low == high, 0).when(F.col("_mine") == low, 1).otherwise(2)
    dealt = dealt.withColumn("block", (low.cast("long") * n + high)).withColumn("side", side).drop("_mine", "_other")
    return dealt.repartition(min(n * (n + 1) // 2, 1 << 16), "block") if group is None else dealt


def _by_size(rows: list, n: int) -> list[tuple]:
    """(id, group) of each row (id, w), in n groups: the largest first, each to the lightest group."""
    total, own = [(0, 0, k) for k in range(n)], []
    for i, w in sorted(rows, key=lambda r: (-r[1], r[0])):
        held, members, k = heapq.heappop(total)
        own.append((i, k))
        heapq.heappush(total, (held + w, members + 1, k))
    return own


def compare_blocks(rows: DataFrame, compare: Callable, group: int | None = None, columns: str = "distance double") -> DataFrame:
    """compare(a, b) for every pair of rows (id, payload...): (id_a, id_b, *columns), id_a < id_b.

    compare is made by calling compare() once in each block, so that what it prepares for a row
    is made once and reused for all of the row's partners there.  If that has a function all, it gets the
    block's pairs at once and returns a column for each of columns.
    """
    names = [c.split()[0] for c in columns.split(", ")]
    id_type = rows.schema["id"].dataType.simpleString()

    def run(table: pa.Table) -> pa.Table:
        kernel = compare()
        recs = sorted((r for r in records(table) if r["id"] is not None), key=lambda r: r["id"])
        left, right = [r for r in recs if r["side"] <= 1], [r for r in recs if r["side"] != 1]
        both = [(a, b) if a["id"] < b["id"] else (b, a) for a in left for b in right if a["side"] != 0 or a["id"] < b["id"]]
        values = kernel.all(both) if hasattr(kernel, "all") else list(zip(*(kernel(x, y) for x, y in both))) or [()] * len(names)
        ids = [pa.array([p[k]["id"] for p in both], table.schema.field("id").type) for k in (0, 1)]
        made = [pa.array(v, t) for v, t in zip(values, kinds)]
        return pa.Table.from_arrays([*ids, *made], names=["id_a", "id_b", *names])

    kinds = [{"double": pa.float64(), "bigint": pa.int64(), "boolean": pa.bool_()}[c.split()[1]] for c in columns.split(", ")]
    return in_blocks(rows, group).groupBy("block").applyInArrow(run, f"id_a {id_type}, id_b {id_type}, {columns}")


class Coded:
    """A list of strings, many of them equal, as numbers of the different ones."""

    def __init__(self, values: pa.Array):
        coded = values.dictionary_encode()
        self.codes, self.words = coded.indices.to_numpy(), coded.dictionary.to_pylist()

    def __len__(self) -> int:
        return len(self.codes)

    def __iter__(self):
        return map(self.words.__getitem__, self.codes.tolist())


def records(table: pa.Table) -> list[dict]:
    """The rows; lists of strings as Coded and lists of numbers as arrays, which take a small part of the memory of
    Python's objects."""
    columns = {}
    for name, column in zip(table.column_names, table.columns):
        if pa.types.is_list(column.type) or pa.types.is_large_list(column.type):
            make = Coded if pa.types.is_string(column.type.value_type) or pa.types.is_large_string(column.type.value_type) else (lambda v: v.to_numpy(zero_copy_only=False))
            columns[name] = [make(x.values) if x.is_valid else None for x in column]
        else:
            columns[name] = column.to_pylist()
    return [dict(zip(columns, r)) for r in zip(*columns.values())]


def search(rows: DataFrame, asked: str, k: int, compare: Callable, queries: int, others: int) -> DataFrame:
    """(query_id, rank, doc_id, distance): the k nearest of all other rows (id, payload...) to each row that is asked
    for; ties go to the smaller id.

    Every group of queries meets every group of rows in one block.  compare(queries, rows), both in order of id,
    yields (rows from, to, distances of these rows to all queries); a block hands on its k best of a query.
    queries, others: how many a group holds at most.
    """
    kind = rows.schema["id"].dataType.simpleString()
    rows = rows.where("id IS NOT NULL")
    n, q = rows.agg(F.count(F.lit(1)), F.count_if(F.expr(asked))).first()
    busy = BLOCKS_PER_CORE * rows.sparkSession.sparkContext.defaultParallelism
    across = max(1, -(-q // queries))
    down = max(1, -(-n // others), min(busy // across, n // 64))

    def dealt(df: DataFrame, mine: int, other: int, asks: bool) -> DataFrame:
        own = F.pmod(F.xxhash64("id"), F.lit(mine))
        df = df.withColumn("_o", F.explode(F.sequence(F.lit(0), F.lit(other - 1))).alias("_o"))
        return df.withColumn("block", own * other + F.col("_o") if asks else F.col("_o") * F.lit(mine).cast("long") + own).withColumn("asks", F.lit(asks)).drop("_o")

    def run(table: pa.Table) -> pa.Table:
        recs = sorted(records(table), key=lambda r: r["id"])
        ask, have = [r for r in recs if r["asks"]], [r for r in recs if not r["asks"]]
        ids = np.array([r["id"] for r in have])
        own = np.array([r["id"] for r in ask])
        best, near = np.zeros((0, len(ask)), np.int64), np.zeros((0, len(ask)))
        for start, end, d in compare(ask, have) if ask else ():
            d = np.where(ids[start:end, None] == own, np.inf, d)
            near = np.concatenate([near, d])
            best = np.concatenate([best, np.broadcast_to(np.arange(start, end)[:, None], d.shape)])
            first = np.argsort(near, axis=0, kind="stable")[:k]
            near, best = np.take_along_axis(near, first, 0), np.take_along_axis(best, first, 0)
        at, of = np.nonzero(np.isfinite(near))
        id_kind = table.schema.field("id").type
        return pa.Table.from_arrays([pa.array(own[of].tolist(), id_kind), pa.array(ids[best[at, of]].tolist() if len(at) else [], id_kind), pa.array(near[at, of], pa.float64())], names=["query_id", "doc_id", "distance"])

    blocks = dealt(rows.where(asked), across, down, True).unionByName(dealt(rows, down, across, False)).repartitionByRange(min(across * down, 1 << 16), "block")
    found = blocks.groupBy("block").applyInArrow(run, f"query_id {kind}, doc_id {kind}, distance double")
    order = Window.partitionBy("query_id").orderBy("distance", "doc_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "doc_id", "distance")


def nearest_of_each(rows: DataFrame, k: int, compare: Callable) -> DataFrame:
    """(query_id, rank, doc_id, distance): the k nearest of all other rows (id, payload...) to each row; ties go to the
    smaller id.

    Every two groups of rows meet in one block, so a pair is compared once and counts for both of its rows.
    compare(left, right), both in order of id, gives the distances of left (down) to right (across); right is None
    where a group meets itself.  A block hands on its k best of a row.
    """
    kind = rows.schema["id"].dataType.simpleString()

    def run(table: pa.Table) -> pa.Table:
        recs = sorted(records(table), key=lambda r: r["id"])
        same = any(r["side"] == 0 for r in recs)
        left, right = [r for r in recs if r["side"] <= 1], [r for r in recs if r["side"] != 1]
        down, across = (np.array([r["id"] for r in side]) for side in (left, right))
        found: list[list] = [[], [], []]
        if left and right:
            d = compare(left, None if same else right)
            d = np.where(down[:, None] == across, np.inf, d)
            for own, other, near in ((down, across, d), (across, down, d.T))[: 1 if same else 2]:
                first = np.argsort(near, axis=1, kind="stable")[:, :k]
                near = np.take_along_axis(near, first, 1)
                of, at = np.nonzero(np.isfinite(near))
                for column, v in zip(found, (own[of], other[first[of, at]], near[of, at])):
                    column += v.tolist()
        id_kind = table.schema.field("id").type
        return pa.Table.from_arrays([pa.array(found[0], id_kind), pa.array(found[1], id_kind), pa.array(found[2], pa.float64())], names=["query_id", "doc_id", "distance"])

    found = in_blocks(rows.where("id IS NOT NULL")).groupBy("block").applyInArrow(run, f"query_id {kind}, doc_id {kind}, distance double")
    order = Window.partitionBy("query_id").orderBy("distance", "doc_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "doc_id", "distance")


def size_band(rows: DataFrame, width: int) -> DataFrame:
    """Pairs of rows (doc_id, n_tokens) whose sizes differ by at most width: an equi-join on size
    buckets and their neighbours instead of a comparison of all."""
    b = F.floor(F.col("n_tokens") / width)
    left = rows.select(F.col("doc_id").alias("id_a"), F.col("n_tokens").alias("n_a"), F.explode(F.array(b - 1, b, b + 1)).alias("bucket"))
    right = rows.select(F.col("doc_id").alias("id_b"), F.col("n_tokens").alias("n_b"), b.alias("bucket"))
    return left.join(right, "bucket").where((F.col("id_a") < F.col("id_b")) & (F.abs(F.col("n_a") - F.col("n_b")) <= width)).drop("bucket")


def minhash(shingles: DataFrame, k: int = 32) -> DataFrame:
    """(doc_id, i, value): for each of k hash functions the smallest hash of a document's shingles."""
    seeds = shingles.withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(k - 1))))
    return seeds.groupBy("doc_id", "i").agg(F.min(F.xxhash64("i", "shingle")).alias("value"))


def lsh_buckets(shingles: DataFrame, bands: int = 16, rows: int = 2) -> DataFrame:
    """(doc_id, band, key): the buckets of each document.  Documents of similarity s share one with a chance
    of 1 - (1 - s^rows)^bands; a large bucket is as many rows as it has members."""
    sig = minhash(shingles, bands * rows)
    return sig.groupBy("doc_id", F.floor(F.col("i") / rows).alias("band")).agg(F.xxhash64(F.sort_array(F.collect_list(F.struct("i", "value")))).alias("key"))


def lsh_pairs(shingles: DataFrame, bands: int = 16, rows: int = 2) -> DataFrame:
    """Links of each document to the smallest id of its buckets: representatives, not all candidate pairs."""
    band = lsh_buckets(shingles, bands, rows)
    low = band.groupBy("band", "key").agg(F.min("doc_id").alias("id_a"))
    return band.join(low, ["band", "key"]).where("doc_id <> id_a").select("id_a", F.col("doc_id").alias("id_b")).distinct()


def sharing_buckets(pairs: DataFrame, buckets: DataFrame) -> DataFrame:
    """The pairs (id_a, id_b) that share a bucket: candidates are tested by membership, never listed."""
    own = buckets.groupBy("doc_id").agg(F.collect_set(F.xxhash64("band", "key")).alias("k"))
    rows = pairs.join(own.select(F.col("doc_id").alias("id_a"), F.col("k").alias("ka")), "id_a").join(own.select(F.col("doc_id").alias("id_b"), F.col("k").alias("kb")), "id_b")
    return rows.where(F.arrays_overlap("ka", "kb")).select("id_a", "id_b")


def recall(found: DataFrame, wanted: DataFrame) -> DataFrame:
    """One row (wanted, found): pairs wanted, and how many of them were found."""
    hit = wanted.select("id_a", "id_b").distinct().join(found.select("id_a", "id_b", F.lit(1).alias("hit")).distinct(), ["id_a", "id_b"], "left")
    return hit.agg(F.count(F.lit(1)).alias("wanted"), F.coalesce(F.sum("hit"), F.lit(0)).alias("found"))


def nearest(dist: DataFrame, k: int) -> DataFrame:
    """(doc_id, rank, neighbour, distance): each document's k nearest; ties to the smaller id."""
    both = dist.select(F.col("id_a").alias("doc_id"), F.col("id_b").alias("neighbour"), "distance").unionAll(dist.select("id_b", "id_a", "distance"))
    order = Window.partitionBy("doc_id").orderBy("distance", "neighbour")
    return both.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)
