"""Nearest neighbours by multi-index hashing of learned binary codes."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structsim.llm.store import materialize

#: Vectors that the rotations and the radius are learned from, at most.
SAMPLE = 8_000
#: Code bits, and bits of each indexed substring.
BITS, PART = 128, 16
#: Vectors of an index block, and queries that are looked up in it at a time.  Vectors are copied once for
#: so many queries, and queries once for so many vectors.
BLOCK, QUERIES = 65_536, 16_384
#: Blocks at least, with a few thousand vectors each, so that small corpora use several tasks.
LEAST_BLOCKS, LEAST_ROWS = 8, 4_096

_ONES = np.bitwise_count(np.arange(1 << PART, dtype=np.uint16))
#: Differences of one substring, fewest bits first, and how many have at most so many bits.
_MASKS = np.argsort(_ONES, kind="stable").astype(np.uint16)
_WITHIN = np.cumsum(np.bincount(_ONES, minlength=PART + 1))


def learn(sample: np.ndarray, k: int, recall: float = 0.985, seed: int = 5) -> dict:
    """Rotations by iterative quantization, and the Hamming radius that holds the k nearest.

    Each rotation alternates between the codes of the rotated sample and the orthogonal
    matrix nearest to them; several starts give BITS bits.  The radius is the smallest within
    which the wanted part of the sample's true neighbours lies, widened for a larger corpus
    by nothing: nearer neighbours in a denser corpus have nearer codes.
    """
    x = sample / np.linalg.norm(sample, axis=1, keepdims=True)
    rng, d = np.random.default_rng(seed), sample.shape[1]
    mean, rotations = x.mean(axis=0), []
    for _ in range(-(-BITS // d)):
        r = np.linalg.qr(rng.standard_normal((d, d)))[0]
        for _ in range(20):
            signs = np.where((x - mean) @ r >= 0, 1.0, -1.0)
            u, _, v = np.linalg.svd(signs.T @ (x - mean))
            r = (u @ v).T
        rotations.append(r)
    model = {"mean": mean, "rotation": np.concatenate(rotations, axis=1)[:, :BITS]}
    if model["rotation"].shape[1] < BITS:
        model["rotation"] = np.resize(model["rotation"], (d, BITS))
    code = codes(model, x)
    few = rng.choice(len(x), min(len(x), 400), replace=False)
    far = []
    for i in few:
        s = x @ x[i]
        s[i] = -2
        best = np.argsort(-s)[:k]
        far.extend(np.bitwise_count(code[best] ^ code[i]).sum(axis=1).tolist())
    model["radius"] = int(np.quantile(far, recall, method="higher")) if far else BITS
    return model


def codes(model: dict, unit: np.ndarray) -> np.ndarray:
    """Binary codes as BITS / PART numbers of PART bits each."""
    bits = np.packbits((unit - model["mean"]) @ model["rotation"] >= 0, axis=1)
    return np.ascontiguousarray(bits).view(np.uint16)


class Index:
    """One table for each substring of the codes: its values in order, and the rows of each."""

    def __init__(self, code: np.ndarray):
        self.code, self.tables = np.ascontiguousarray(code), []
        self.long = self.code.view(np.uint64)
        for j in range(code.shape[1]):
            order = np.argsort(code[:, j], kind="stable")
            values, first = np.unique(code[order, j], return_index=True)
            self.tables.append((values, np.diff(np.append(first, len(order))), order))

    def within(self, query: np.ndarray, radius: int) -> np.ndarray:
        """Every row whose code is within the radius.

        If two codes differ in at most radius bits, one of the m substrings differs in at most
        radius // m.  Its values so near are probed one by one while they are fewer than the table's,
        and otherwise picked from the table; whole codes decide.
        """
        seen = np.zeros(len(self.code), bool)
        most = min(PART, radius // len(self.tables))
        for q, (values, rows, order) in zip(query, self.tables):
            first = np.cumsum(rows) - rows
            if 8 * _WITHIN[most] < len(values):
                probe = q ^ _MASKS[: _WITHIN[most]]
                at = np.minimum(np.searchsorted(values, probe), len(values) - 1)
                for k in at[values[at] == probe]:
                    seen[order[first[k] : first[k] + rows[k]]] = True
            else:
                seen[order[np.repeat(_ONES[values ^ q] <= most, rows)]] = True
        at = np.flatnonzero(seen)
        whole = np.ascontiguousarray(query).view(np.uint64)
        return at[np.bitwise_count(self.long[at] ^ whole).sum(axis=1, dtype=np.int64) <= radius]


def cosine(rows: np.ndarray, query: np.ndarray) -> np.ndarray:
    """Cosines in double precision; equal rows get equal values."""
    return (rows * query).sum(axis=1) / (np.sqrt((rows * rows).sum(axis=1)) * np.sqrt((query * query).sum()))


def search(vectors: DataFrame, is_query, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", seed: int = 5) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest rows found for each query row, itself excepted.

    Blocks of rows are indexed, every query visits every block, and the best of the blocks are
    merged: queries are a part of the rows, so what moves grows with queries x rows / BLOCK.  If a block has fewer than k rows within the radius, the radius grows until it has
    or covers the block.  Ties go to the smaller id.  Vectors that are null, zero, of another
    length than most, or hold null or non-finite components take no part; an empty table gives an empty
    result; rows with an equal id are rows of their own, but never found for that id.
    """
    v = F.col(vector_col).cast("array<double>")
    good = v.isNotNull() & (F.size(v) > 0) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    rows = vectors.where(F.coalesce(good, F.lit(False))).select(F.col(id_col).cast("long").alias("id"), v.alias("v"), is_query.alias("q"))
    size = rows.groupBy(F.size("v").alias("d")).count().orderBy(F.desc("count"), "d").first()
    out = "query_id bigint, rank int, vec_id bigint, score double"
    if size is None:
        return vectors.sparkSession.createDataFrame([], out)
    rows = materialize(rows.where(F.size("v") == size["d"]))
    n, asked = rows.agg(F.count(F.lit(1)), F.sum(F.col("q").cast("long"))).first()
    picked = rows.orderBy(F.xxhash64("id", F.lit(seed))).limit(SAMPLE).select("v").collect()
    model = learn(np.array([r[0] for r in picked]), k, seed=seed)
    blocks, groups = max(1, -(-n // BLOCK), min(LEAST_BLOCKS, n // LEAST_ROWS)), max(1, -(-(asked or 0) // QUERIES))
    index = rows.select(F.pmod(F.xxhash64("id", "v"), F.lit(blocks)).alias("block"), F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("part"), "id", "v")
    query = rows.where("q").select(F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(blocks - 1).cast("bigint"))).alias("block"), F.pmod(F.xxhash64(F.lit(1), "id"), F.lit(groups)).cast("int").alias("part"), "id", "v")

    def look(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        found = []
        if len(left) and len(right):
            x, ids = np.stack(left["v"].to_numpy()), left["id"].to_numpy()
            unit = x / np.sqrt((x * x).sum(axis=1))[:, None]
            index = Index(codes(model, unit))
            q = np.stack(right["v"].to_numpy())
            q_unit = q / np.sqrt((q * q).sum(axis=1))[:, None]
            q_code = codes(model, q_unit)
            for i, own in enumerate(right["id"].to_numpy()):
                radius = model["radius"]
                at = index.within(q_code[i], radius)
                while (ids[at] != own).sum() < k and radius < BITS:
                    radius = min(BITS, radius + 8)
                    at = index.within(q_code[i], radius)
                at = at[ids[at] != own]
                near = unit[at] @ q_unit[i]
                if len(at) > k:  # all that may be among the best, ties included
                    at = at[near >= np.partition(near, -k)[-k] - 1e-9]
                s = cosine(x[at], q[i])
                best = np.lexsort((ids[at], -s))[:k]
                found.extend((int(own), int(ids[at[j]]), float(s[j])) for j in best)
        return pd.DataFrame(found, columns=["query_id", "vec_id", "score"])

    found = index.groupBy("block", "part").cogroup(query.groupBy("block", "part")).applyInPandas(look, "query_id bigint, vec_id bigint, score double")
    best = F.slice(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("s"), F.col("vec_id")))), 1, k)
    merged = found.groupBy("query_id").agg(best.alias("best")).select("query_id", F.posexplode("best").alias("rank", "b"))
    return merged.select("query_id", (F.col("rank") + 1).alias("rank"), F.col("b.vec_id").alias("vec_id"), (-F.col("b.s")).alias("score"))
