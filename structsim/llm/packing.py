"""Best-fit packing of tokenized documents into fixed-length sequences."""

from __future__ import annotations

import functools
import json
import zlib
from bisect import bisect_left, insort
from collections import deque

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from structsim.llm.store import attach, materialize
from structsim.llm.text import slices

#: Splitting pattern of the byte-level vocabulary files; a fixed value of their format.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
#: Pieces of one length are ranked in slices of about so many, each sorted on its own.
SLICE = 1_000


@functools.lru_cache(maxsize=2)
def encoder(path: str):
    """An encoder that gives the ids of the byte-level BPE file at path.

    The file's vocabulary becomes byte ranks, which is how the faster library takes it;
    ids equal the file's own if merges are numbered in the order of their ranks, which is checked.
    Added tokens part a text wherever they stand and have their own ids, as in the file.
    """
    import tiktoken

    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    shown = {chr(b): b for b in plain}
    shown |= {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(plain))}
    with open(path, encoding="utf-8") as f:
        data = json.load(f)
    if any(t["single_word"] or t["lstrip"] or t["rstrip"] for t in data["added_tokens"]):
        raise ValueError("added tokens that look at their neighbours are not supported")
    before, vocabulary = data["pre_tokenizer"] or {}, data["model"]["vocab"]
    made = [vocabulary["".join(m if isinstance(m, list) else m.split(" "))] for m in data["model"]["merges"]]
    if data["normalizer"] or before.get("type") != "ByteLevel" or before.get("add_prefix_space") or not before.get("use_regex", True) or any(a >= b for a, b in zip(made, made[1:])):
        raise ValueError(f"{path} is not a plain byte-level vocabulary with its merges in the order of their ids")
    special = {t["content"]: t["id"] for t in data["added_tokens"]}
    ranks = {bytes(shown[c] for c in t): i for t, i in vocabulary.items() if t not in special}
    return tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens=special)


def pieces(docs: DataFrame, tokenizer: str, length: int = 1024, end_id: int = 2, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """Token pieces: (id, piece, start, length, ids_crc32[, ids]).

    A document is the ids of its whole text, then end_id; null and empty texts have end_id
    alone.  Only documents above length are cut, from their end, so that the first piece may be
    shorter.  The file's added tokens keep their own ids where a text holds them.
    """

    def run(batches):
        enc = encoder(tokenizer)
        for batch in slices(batches, 1):
            rows: list[list] = [[], [], [], [], [], []]
            for doc, text in zip(batch.column(0), batch.column(1)):
                ids = np.array([*enc.encode(text.as_py() or "", allowed_special="all"), end_id], "<u4")
                first = len(ids) - (len(ids) - 1) // length * length
                cuts = [0, *range(first, len(ids) + 1, length)]
                for k, (a, b) in enumerate(zip(cuts, cuts[1:])):
                    for column, v in zip(rows, (doc.as_py(), k, a, b - a, zlib.crc32(ids[a:b].tobytes()), ids[a:b].astype(np.int32) if with_ids else None)):
                        column.append(v)
            types = [batch.schema.field(0).type, pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())][: 5 + with_ids]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(rows, types)], names=["id", "piece", "start", "length", "ids_crc32", "ids"][: 5 + with_ids])

    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"id {kind}, piece int, start bigint, length bigint, ids_crc32 bigint" + ", ids array<int>" * with_ids
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, schema)


def match_runs(counts: dict[int, int], capacity: int) -> list[tuple[int, int, int, int, int]]:
    """Best-fit matching of runs of equal pieces to runs of equal gaps.

    Returns runs (length, low, high, sequence, offset): the piece of that length whose rank r
    is in [low, high) goes to sequence + r - low, at offset.  Lengths are swept from the
    longest; for each, the successor sweep gives the smallest gap that holds it, conflicts
    inside a run are resolved by rank, and the gaps left over return to the sorted gaps.
    Work depends on the number of different lengths, not on the number of pieces.
    """
    gaps: dict[int, deque] = {}
    order: list[int] = []
    runs, fresh = [], 0

    def put(gap: int, first: int, n: int) -> None:
        if gap > 0 and n > 0:
            if not gaps.get(gap):
                insort(order, gap)
                gaps[gap] = deque()
            gaps[gap].append((first, n))

    for size in sorted(counts, reverse=True):
        rank, left = 0, counts[size]
        while left and (at := bisect_left(order, size)) < len(order):
            gap = order[at]
            first, n = gaps[gap].popleft()
            if n > left:
                gaps[gap].appendleft((first + left, n - left))
            elif not gaps[gap]:
                order.pop(at)
            n = min(n, left)
            runs.append((size, rank, rank + n, first, capacity - gap))
            put(gap - size, first, n)
            rank, left = rank + n, left - n
        each = capacity // size
        for n, per in ((left // each, each), (min(1, left % each), left % each)):
            if n and per:
                for k in range(per):
                    runs.append((size, rank, rank + n, fresh, k * size))
                    rank += n
                put(capacity - per * size, fresh, n)
                fresh += n
    return runs


def pack(parts: DataFrame, capacity: int = 1024) -> DataFrame:
    """parts (id, piece, length, ...) with sequence_id, offset and copy: gapless, none above capacity.

    Pieces are counted by length, which makes at most capacity rows for the driver; the sweeps
    over these runs say which ranks go where; each piece then looks up its own rank.  Ranks
    are dealt in slices of a hash, so a length that a third of all pieces share is sorted in many
    tasks, and a slice meets the runs that its own ranks touch only.  An empty table stays empty.
    Equal rows are packed one by one; copy numbers them from 0.  parts is read
    several times and must be materialized.
    """
    spark, kept = parts.sparkSession, parts.columns
    counts = {r["length"]: r["count"] for r in parts.groupBy("length").count().collect()}
    deal = spark.createDataFrame([(k, -(-n // SLICE)) for k, n in counts.items()], "length bigint, _slices bigint")
    parts = parts.join(F.broadcast(deal), "length").withColumn("_slice", F.pmod(F.xxhash64("id", "piece"), F.col("_slices"))).drop("_slices")
    sizes = materialize(parts.groupBy("length", "_slice").agg(F.count(F.lit(1)).alias("n")))
    runs = spark.createDataFrame(match_runs(counts, capacity), "length bigint, low bigint, high bigint, first bigint, offset bigint")
    ahead = Window.partitionBy("length").orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    base = sizes.withColumn("_base", F.coalesce(F.sum("n").over(ahead), F.lit(0))).alias("b")
    touched = (F.col("r.length") == F.col("b.length")) & (F.col("r.low") < F.col("_base") + F.col("n")) & (F.col("r.high") > F.col("_base"))
    met = base.join(runs.alias("r"), touched).groupBy("b.length", "_slice", "_base").agg(F.collect_list(F.struct("low", "high", "first", "offset")).alias("_runs"))
    met = materialize(met)
    inside = Window.partitionBy("length", "_slice").orderBy("id", "piece", "start")
    nth = F.row_number().over(inside)
    ranked = parts.withColumn("_nth", nth - 1).withColumn("copy", nth - F.rank().over(inside))
    ranked = attach(ranked, met, ["length", "_slice"], "inner", "32 + 32 * size(_runs)").withColumn("_rank", F.col("_base") + F.col("_nth"))
    run = F.get(F.filter("_runs", lambda r: (r["low"] <= F.col("_rank")) & (F.col("_rank") < r["high"])), 0)
    out = ranked.withColumn("_run", run).withColumn("sequence_id", F.col("_run.first") + F.col("_rank") - F.col("_run.low"))
    return out.select(*kept, "sequence_id", F.col("_run.offset").alias("offset"), "copy")
