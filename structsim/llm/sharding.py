"""Sharding by an exact hypergeometric communication matrix."""

from __future__ import annotations

import decimal
import functools
import math

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from structsim.llm.store import materialize

#: Input parts are taken together until there are at most this many, so the matrix has at
#: most PARTS x shards numbers however many rows there are.
PARTS = 2048
#: Each shard is permuted in so many slices that are sorted on their own.
SLICES = 512


def communication_matrix(counts: list[int], capacities: list[int], seed: int) -> np.ndarray:
    """How many rows each part sends to each shard, as in a uniform shuffle of all rows.

    Row by row, the number of a part's rows in each shard is drawn from the multivariate
    hypergeometric distribution of the places that are left.  Row sums are the counts and
    column sums the capacities, exactly.
    """
    left, rng = np.array(capacities, np.int64), np.random.default_rng(seed)
    out = np.zeros((len(counts), len(capacities)), np.int64)
    for i, n in enumerate(counts):
        out[i] = _draw(rng, left, int(n))
        left -= out[i]
    return out


#: Numbers of places below which numpy draws; it takes no larger ones.
NUMPY_LIMIT = 1_000_000_000
_CONTEXT = decimal.Context(prec=45)


def _log_factorial(n: int) -> decimal.Decimal:
    """ln n! to 30 digits and more: the product where it is short, else its asymptotic series."""
    if n < 1000:
        return _CONTEXT.ln(decimal.Decimal(math.factorial(n)))
    x, c = decimal.Decimal(n), _CONTEXT
    out = c.subtract(c.multiply(c.add(x, decimal.Decimal("0.5")), c.ln(x)), x)
    out = c.add(out, c.divide(c.ln(c.multiply(decimal.Decimal(2), _PI)), decimal.Decimal(2)))
    for power, divisor in ((1, 12), (3, -360), (5, 1260), (7, -1680), (9, 1188)):
        out = c.add(out, c.divide(decimal.Decimal(1), c.multiply(decimal.Decimal(divisor), c.power(x, power))))
    return out


_PI = decimal.Decimal("3.14159265358979323846264338327950288419716939937510582097494459")


def hypergeometric(rng: np.random.Generator, good: int, bad: int, n: int) -> int:
    """How many of n places drawn from good + bad without replacement are good; exact for any numbers.

    Beyond what numpy takes: rejection by a ratio of uniforms around the mean.  Densities are
    compared at 45 digits, so no rounding shows whatever the size.
    """
    low, high = max(0, n - bad), min(n, good)
    if low == high:
        return low
    if good + bad < NUMPY_LIMIT:
        return int(rng.hypergeometric(good, bad, n))
    total = good + bad
    mode = (n + 1) * (good + 1) // (total + 2)
    weight = lambda k: -functools.reduce(_CONTEXT.add, map(_log_factorial, (k, good - k, n - k, bad - n + k)))
    top = weight(mode)
    share = good / total
    middle = n * share + 0.5
    width = 2 * math.sqrt(2 / math.e) * math.sqrt(n * share * (1 - share) * (total - n) / (total - 1) + 0.5) + 3 - 2 * math.sqrt(3 / math.e)
    while True:
        u = rng.random()
        k = math.floor(middle + width * (rng.random() - 0.5) / u) if u > 0 else low - 1
        if low <= k <= high and 2 * math.log(u) <= float(_CONTEXT.subtract(weight(k), top)):
            return k


def _draw(rng: np.random.Generator, left: np.ndarray, n: int) -> np.ndarray:
    """One multivariate draw by halving the shards."""
    if len(left) == 1:
        return np.array([n])
    half = len(left) // 2
    k = hypergeometric(rng, int(left[:half].sum()), int(left[half:].sum()), n)
    return np.concatenate([_draw(rng, left[:half], k), _draw(rng, left[half:], n - k)])


def shard(rows: DataFrame, shards: int, seed: int = 29) -> DataFrame:
    """A uniform shuffle of rows into shards whose sizes differ by one at most.

    Adds shard (from 0) and slot (from 0, without gaps, in each shard).  Where a row goes
    depends on its place in the input, not on its values, so equal keys, equal rows and
    nulls are spread like any others.  An empty table stays empty.  rows should be narrow:
    they are written once, because their places must not change while they are used.
    Columns named shard and slot are replaced.
    """
    kept = [c for c in rows.columns if c not in ("shard", "slot")]
    placed = rows.select(F.struct(*kept).alias("row"), F.monotonically_increasing_id().alias("place"))
    placed = materialize(placed.withColumn("part", F.pmod(F.shiftright("place", 33), F.lit(PARTS)).cast("int")))
    counts = sorted((r["part"], r["count"]) for r in placed.groupBy("part").count().collect())
    total = sum(n for _, n in counts)
    capacities = [total // shards + (s < total % shards) for s in range(shards)]
    matrix = communication_matrix([n for _, n in counts], capacities, seed).cumsum(axis=1)
    spark = rows.sparkSession
    ends = spark.createDataFrame([(p, m.tolist()) for (p, _), m in zip(counts, matrix)], "part int, ends array<bigint>")
    # a row's place in the random order of its part says which shard's share it belongs to
    mine = Window.partitionBy("part").orderBy(F.xxhash64(F.lit(seed), "place"), "place")
    sent = placed.withColumn("at", F.row_number().over(mine) - 1).join(F.broadcast(ends), "part")
    sent = sent.withColumn("shard", F.size(F.filter("ends", lambda e: e <= F.col("at"))))
    # permute again inside the shard: slices of the random key are counted, then sorted alone
    sent = sent.withColumn("key", F.xxhash64(F.lit(seed + 1), "place"))
    sent = materialize(sent.withColumn("slice", F.shiftrightunsigned("key", 64 - 9).cast("int")).select("row", "place", "shard", "slice", "key"))
    sizes = sent.groupBy("shard", "slice").agg(F.count(F.lit(1)).alias("n"))
    ahead = Window.partitionBy("shard").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    base = sizes.select("shard", "slice", F.coalesce(F.sum("n").over(ahead), F.lit(0)).alias("base"))
    inside = Window.partitionBy("shard", "slice").orderBy("key", "place")
    out = sent.withColumn("nth", F.row_number().over(inside)).join(F.broadcast(base), ["shard", "slice"])
    return out.select("row.*", F.col("shard").cast("int").alias("shard"), (F.col("base") + F.col("nth") - 1).cast("long").alias("slot"))
