"""Average linkage, and how many documents a dendrogram puts with the wrong class."""

from __future__ import annotations

from collections import Counter

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structsim.plans.store import removed, written

#: Documents that one task clusters; above, the rounds of average_linkage_rounds().
LOCAL = 20_000


def linkage(ids: list[int], dist: np.ndarray, weights: list[float] | None = None) -> list[tuple[int, int, float, float]]:
    """Merges (left, right, height, size) of average linkage; clusters are named by their smallest id.

    The closest two clusters merge; ties go to the pair with the smallest ids.  Nearest
    neighbours are remembered and only those that a merge touches are looked up again.
    """
    order = np.argsort(ids)
    ids = [ids[i] for i in order]
    d = np.array(dist, float)[np.ix_(order, order)]
    n = len(ids)
    np.fill_diagonal(d, np.inf)
    size = np.ones(n) if weights is None else np.array(weights, float)[order]
    alive = np.ones(n, bool)
    near = d.argmin(axis=1) if n > 1 else np.zeros(n, int)
    gap = d[np.arange(n), near] if n else np.zeros(0)
    merges = []
    for _ in range(n - 1):
        i = int(np.argmin(np.where(alive, gap, np.inf)))
        j = int(near[i])
        i, j = min(i, j), max(i, j)
        merges.append((ids[i], ids[j], float(d[i, j]), float(size[i] + size[j])))
        new = (d[i] * size[i] + d[j] * size[j]) / (size[i] + size[j])
        new[i] = np.inf
        d[i], d[:, i] = new, new
        d[j], d[:, j] = np.inf, np.inf
        size[i] += size[j]
        alive[j] = False
        for k in np.flatnonzero(alive & ((near == i) | (near == j) | (new <= gap))):
            near[k] = int(d[k].argmin())
            gap[k] = d[k, near[k]]
        near[i] = int(d[i].argmin())
        gap[i] = d[i, near[i]]
    return merges


def average_linkage(dist: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """(*by, step, left_id, right_id, height, size) of each group of complete distance tables."""

    def run(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        ids, matrix = to_matrix(pdf)
        rows = [(*key[: len(by)], k, a, b, h, int(s)) for k, (a, b, h, s) in enumerate(linkage(ids, matrix))]
        return pd.DataFrame(rows, columns=[*by, "step", "left_id", "right_id", "height", "size"])

    schema = ", ".join([*(f"{c} {dist.schema[c].dataType.simpleString()}" for c in by), "step int, left_id bigint, right_id bigint, height double, size bigint"])
    return grouped_locally(dist, by, run, schema)


def grouped_locally(dist: DataFrame, by: tuple[str, ...], run, schema: str) -> DataFrame:
    """run over the complete distance table of each group, one task a group.  The table is written and counted
    first: a group of more than LOCAL documents is refused before a task takes it in."""
    dist = written(dist)
    most = dist.groupBy(*by).count().agg(F.max("count")).first()[0] or 0
    if most > LOCAL * (LOCAL - 1) // 2:
        raise ValueError(f"a group has {most} pairs, more than those of {LOCAL} documents; use average_linkage_rounds")
    keyed = dist if by else dist.withColumn("_all", F.lit(0))
    return keyed.groupBy(*(by or ["_all"])).applyInPandas(run, schema)


def to_matrix(pdf: pd.DataFrame) -> tuple[list[int], np.ndarray]:
    ids = sorted(set(pdf.id_a) | set(pdf.id_b))
    at = {x: i for i, x in enumerate(ids)}
    m = np.zeros((len(ids), len(ids)))
    a, b = pdf.id_a.map(at).to_numpy(), pdf.id_b.map(at).to_numpy()
    m[a, b] = m[b, a] = pdf.distance.to_numpy()
    return ids, m


def average_linkage_rounds(dist: DataFrame, weights: DataFrame | None = None) -> DataFrame:
    """The same merges, found in rounds over a distributed table of cluster pairs.

    State: sums of distances between clusters with their sizes.  In a round all mutually nearest
    pairs merge, which average linkage allows without changing the dendrogram; relabelled
    sums add up in one aggregation.  Each round is written to the shared folder.
    """
    ids = dist.select(F.col("id_a").alias("id")).union(dist.select("id_b")).distinct()
    size = ids.withColumn("n", F.lit(1.0)) if weights is None else weights.select("id", F.col("weight").cast("double").alias("n"))
    named = lambda c: size.select(F.col("id").alias(f"id_{c}"), F.col("n").alias(f"n_{c}"))
    state = dist.join(named("a"), "id_a").join(named("b"), "id_b").select("id_a", "id_b", (F.col("distance") * F.col("n_a") * F.col("n_b")).alias("total"), "n_a", "n_b")
    state, merges = written(state), None
    while not state.isEmpty():
        last = state
        mean = F.round(F.col("total") / (F.col("n_a") * F.col("n_b")), 12)
        both = state.select("id_a", "id_b", mean.alias("height"), F.col("id_a").alias("own"), (F.col("n_a") + F.col("n_b")).alias("size"))
        both = both.unionAll(both.withColumn("own", F.col("id_b")))
        best = both.groupBy("own").agg(F.min(F.struct("height", "id_a", "id_b", "size")).alias("m"))
        pair = written(best.groupBy("m").agg(F.count(F.lit(1)).alias("k")).where("k = 2").select("m.*"))
        merges = pair if merges is None else merges.unionAll(pair)
        joined = pair.select(F.col("id_a").alias("to"), F.col("id_b").alias("from"), "size")
        moved = state
        for side in ("a", "b"):
            gone = joined.select(F.col("from").alias(f"id_{side}"), F.col("to").alias("_to"), F.col("size").alias("_s1"))
            stay = joined.select(F.col("to").alias(f"id_{side}"), F.col("size").alias("_s2"))
            moved = moved.join(gone, f"id_{side}", "left").join(stay, f"id_{side}", "left")
            moved = moved.withColumn(f"n_{side}", F.coalesce("_s1", "_s2", f"n_{side}")).withColumn(f"id_{side}", F.coalesce("_to", f"id_{side}")).drop("_to", "_s1", "_s2")
        flip = F.col("id_a") > F.col("id_b")
        moved = moved.where("id_a <> id_b").select(F.least("id_a", "id_b").alias("id_a"), F.greatest("id_a", "id_b").alias("id_b"), "total", F.when(flip, F.col("n_b")).otherwise(F.col("n_a")).alias("n_a"), F.when(flip, F.col("n_a")).otherwise(F.col("n_b")).alias("n_b"))
        state = written(moved.groupBy("id_a", "id_b", "n_a", "n_b").agg(F.sum("total").alias("total")))
        removed(last)
    if merges is None:
        return dist.sparkSession.createDataFrame([], "left_id bigint, right_id bigint, height double, size bigint")
    return merges.select(F.col("id_a").alias("left_id"), F.col("id_b").alias("right_id"), "height", F.col("size").cast("bigint").alias("size"))


def cut(merges: list[tuple], ids: list[int], k: int) -> dict[int, int]:
    """Cluster of each id when all but the last k - 1 merges are done."""
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b, *_ in merges[: max(0, len(ids) - k)]:
        root[max(find(a), find(b))] = min(find(a), find(b))
    return {i: find(i) for i in ids}


def misclustered(merges: list[tuple], label: dict[int, str], mode: str = "subtree", k: int | None = None) -> int:
    """Documents with the wrong cluster.

    majority: cut into k clusters, documents outside their cluster's most frequent class;
    one_to_one: the same under the best assignment of clusters to classes, one each;
    subtree: for each class the node of the dendrogram with most hits less intruders, members outside it;
    pure: for each class the largest node with that class only, members outside it.
    """
    classes = Counter(label.values())
    if mode in ("majority", "one_to_one"):
        clusters: dict = {}
        for i, c in cut(merges, sorted(label), k or len(classes)).items():
            clusters.setdefault(c, Counter())[label[i]] += 1
        if mode == "majority":
            return sum(sum(c.values()) - max(c.values()) for c in clusters.values())
        names = sorted(classes)
        return len(label) - _assign(np.array([[c[x] for x in names] for c in clusters.values()]))
    held = {i: Counter([x]) for i, x in label.items()}
    best = {x: (2 * 1 - 1, 1) if mode == "subtree" else (1, 1) for x in classes}

    def see(c: Counter) -> None:
        total = sum(c.values())
        for x, hits in c.items():
            worth = 2 * hits - total if mode == "subtree" else hits if hits == total else -1
            if worth > best[x][0]:
                best[x] = (worth, hits)

    for a, b, *_ in merges:
        held[min(a, b)] = held[a] + held[b]
        see(held[min(a, b)])
    return sum(n - best[x][1] for x, n in classes.items())


def _assign(table: np.ndarray) -> int:
    """Largest total of a one-to-one assignment of rows to columns, by augmenting paths on costs."""
    n = max(table.shape)
    cost = np.zeros((n + 1, n + 1))
    cost[1 : table.shape[0] + 1, 1 : table.shape[1] + 1] = -table
    u, v, match = np.zeros(n + 1), np.zeros(n + 1), np.zeros(n + 1, int)
    for i in range(1, n + 1):
        match[0], j0 = i, 0
        low, used, way = np.full(n + 1, np.inf), np.zeros(n + 1, bool), np.zeros(n + 1, int)
        while True:
            used[j0] = True
            i0 = match[j0]
            free = ~used
            free[0] = False
            slack = cost[i0] - u[i0] - v
            better = free & (slack < low)
            low[better], way[better] = slack[better], j0
            j1 = int(np.where(free, low, np.inf).argmin())
            delta = low[j1]
            u[match[used]] += delta
            v[used] -= delta
            low[free] -= delta
            j0 = j1
            if match[j0] == 0:
                break
        while j0:
            match[j0] = match[way[j0]]
            j0 = way[j0]
    return int(round(-sum(cost[match[j], j] for j in range(1, n + 1))))


def parentheses(merges: list[tuple]) -> str:
    """The dendrogram as nested parentheses with heights."""
    text: dict = {}
    for a, b, h, *_ in merges:
        text[min(a, b)] = f"({text.get(a, a)},{text.get(b, b)}):{h:g}"
    return text[min(text)] if text else ""


def medoid(dist: DataFrame, assign: DataFrame) -> DataFrame:
    """(cluster, doc_id): the member with the smallest sum of distances to its cluster; ties to the smaller id."""
    both = dist.select("id_a", "id_b", "distance").unionAll(dist.select("id_b", "id_a", "distance"))
    a = assign.select(F.col("doc_id").alias("id_a"), "cluster")
    b = assign.select(F.col("doc_id").alias("id_b"), F.col("cluster").alias("_c"))
    total = both.join(a, "id_a").join(b, "id_b").where("cluster = _c").groupBy("cluster", "id_a").agg(F.sum("distance").alias("s"))
    total = total.unionByName(assign.join(total.select(F.col("id_a").alias("doc_id")), "doc_id", "left_anti").select("cluster", F.col("doc_id").alias("id_a"), F.lit(0.0).alias("s")))
    return total.groupBy("cluster").agg(F.min(F.struct(F.round("s", 9).alias("s"), "id_a")).alias("m")).select("cluster", F.col("m.id_a").alias("doc_id"))
