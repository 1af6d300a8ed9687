"""Document fingerprints: mergeable bottom-k sketches of word shingles."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Values kept of each document, and the bits of each value.
K = 128
BITS = 48


def shingle_values(text: Column, words: int = 5) -> Column:
    """Distinct 48-bit hashes of all shingles of the lower-cased words, ascending.

    Fewer words than a shingle make one shingle; no words make none.  The word array is
    bound to a lambda variable, so it is made once and not once for each shingle.
    """
    plain = F.translate(F.coalesce(text, F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    split = F.filter(F.split(plain, r"[\x20\x09-\x0D]+"), lambda w: w != "")
    short = lambda h: F.shiftrightunsigned(h, 64 - BITS)

    def values(w: Column) -> Column:
        n = F.size(w)
        runs = F.transform(F.sequence(F.lit(0), n - words), lambda i: short(F.xxhash64(*[F.get(w, i + k) for k in range(words)])))
        one = F.array(short(F.xxhash64(F.concat_ws(" ", w), F.lit(-1))))
        return F.when(n >= words, runs).when(n > 0, one).otherwise(F.array().cast("array<bigint>"))

    return F.sort_array(F.array_distinct(F.get(F.transform(F.array(split), values), 0)))


def sketch(text: Column, k: int = K) -> Column:
    """The k smallest shingle hashes."""
    return F.slice(shingle_values(text), 1, k)


def merge(a: Column, b: Column, k: int = K) -> Column:
    """The sketch of both shingle sets together."""
    return F.slice(F.sort_array(F.array_union(a, b)), 1, k)


def distinct_count(s: Column, k: int = K) -> Column:
    """Estimated number of distinct shingles; exact while there are fewer than k."""
    full = F.size(s) >= k
    return F.when(full, (k - 1) / (F.element_at(s, -1) / F.lit(float(1 << BITS)))).otherwise(F.size(s).cast("double"))


def resemblance(a: Column, b: Column, k: int = K) -> Column:
    """Estimated intersection over union; two empty sets are alike, one empty set is like none."""
    both = merge(a, b, k)
    shared = F.size(F.array_intersect(both, F.array_intersect(a, b)))
    return F.when(F.size(both) == 0, F.lit(1.0)).otherwise(shared / F.size(both))


def containment(a: Column, b: Column, k: int = K) -> Column:
    """Estimated part of a's shingles that b has; an empty set is contained in any."""
    union = distinct_count(merge(a, b, k), k)
    return F.when(F.size(a) == 0, F.lit(1.0)).otherwise(F.least(F.lit(1.0), resemblance(a, b, k) * union / distinct_count(a, k)))


def as_string(s: Column) -> Column:
    """A sketch as text: 8 characters for each value."""
    return F.concat_ws("", F.transform(s, lambda v: F.base64(F.unhex(F.lpad(F.hex(v), BITS // 4, "0")))))


#: Rows of one part of the id range, and parts at most; a larger part is sorted with spilling.
PART_ROWS, MOST_PARTS = 8_000, 1 << 16


def with_next(rows: DataFrame, id_col: str, carried: list[str], parts: int | None = None, derived: dict[str, Column] | None = None) -> DataFrame:
    """rows with the derived columns and a struct next: the carried columns of the next row by id (the last
    row: of the first).

    The id range is cut at quantiles into parts by the number of rows, so each part is sorted on its own.  A
    part's last row looks at the first row of the next part: which rows these are is found on ids
    alone, and only they are read again.  Ids are integers; null ids come first; of rows with equal ids, which
    comes first is open.
    """
    ids = rows.select(id_col)
    if parts is None:
        parts = min(MOST_PARTS, max(64, -(-ids.count() // PART_ROWS)))
    cuts = [i / parts for i in range(1, parts)]
    bounds = sorted(set(ids.select(F.percentile_approx(id_col, cuts, 10 * parts).alias("q")).first()["q"] or [])) if cuts else []
    part = _bucket(F.col(id_col), bounds)
    # part, its first id, and the first id of the next part that has rows
    heads = ids.groupBy(part.alias("_part")).agg(F.min(F.struct(F.col(id_col).isNotNull().alias("k"), F.col(id_col).alias("id"))).alias("_first"))
    after = Window.orderBy("_part")
    whole = after.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    heads = heads.select("_part", F.coalesce(F.lead("_first").over(after), F.first("_first").over(whole))["id"].alias("_after"))
    own = F.struct(*carried)
    few = F.broadcast(heads.select(F.col("_after").alias("_id")).distinct())  # one row for each part, of which there are at most MOST_PARTS
    ends = rows.join(few, F.col(id_col).eqNullSafe(F.col("_id"))).withColumns(derived or {}).groupBy("_id").agg(F.first(own).alias("_after_row"))
    ends = heads.join(ends, F.col("_after").eqNullSafe(F.col("_id"))).select("_part", "_after_row")
    inside = Window.partitionBy("_part").orderBy(id_col)
    dealt = rows.withColumns(derived or {}).withColumn("_part", part).repartition(max(1, len(bounds) + 1), "_part")
    dealt = dealt.withColumn("_lead", F.lead(own).over(inside)).join(ends, "_part")
    return dealt.withColumn("next", F.coalesce("_lead", "_after_row")).drop("_lead", "_after_row", "_part")


def _bucket(value: Column, bounds: list) -> Column:
    """Number of bounds below value, by binary search in a sorted array; null is below all."""
    if not bounds:
        return F.lit(0)
    steps = [1 << k for k in range(len(bounds).bit_length() - 1, -1, -1)]
    sorted_bounds = F.lit(bounds)
    below = lambda at, step: (at + step <= len(bounds)) & (F.get(sorted_bounds, at + step - 1) < value)
    found = F.aggregate(F.lit(steps), F.lit(0), lambda at, step: F.when(below(at, step), at + step).otherwise(at))
    return F.when(value.isNull(), F.lit(0)).otherwise(found)
