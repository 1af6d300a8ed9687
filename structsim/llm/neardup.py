"""Near duplicates: a multi-index join of MinHash signatures, confirmed on whole shingle sets."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from structsim.llm.store import attach, components, discard, materialize
from structsim.llm.text import gram_hashes, mix, slices, words

#: A signature has CHUNKS chunks of CHUNK symbols of 16 bits.  In one chunk at least, two
#: signatures that differ in at most 2 * CHUNKS - 1 symbols differ in one symbol at most (pigeonhole), so
#: looking up every chunk with each of its symbols left out finds all such pairs.
CHUNKS, CHUNK = 12, 4
SYMBOLS = CHUNKS * CHUNK
#: Pairs whose signatures differ in more symbols than this are not confirmed.  For sets of
#: similarity 0.75 the expected number is 12, the standard deviation 3.
FAR = 31
#: Rows of one bucket that are compared in one block; larger buckets are dealt out as pairs of blocks.
BLOCK = 256
#: Classes outside the largest component of a candidate group that are held at a time, and classes that they meet.
CHUNK_ROWS, MET_ROWS = 256, 256

_ODD = mix(np.arange(1, SYMBOLS + 1, dtype=np.uint64)) | np.uint64(1)


def shingle_sets(column: pa.Array, width: int) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text: its lower-cased words in runs of width."""
    h, at = words(column, lower=True)
    out = []
    for a, b in zip(at[:-1], at[1:]):
        own = h[a:b]
        out.append(np.unique(gram_hashes(own, width) if b - a >= width else gram_hashes(own, int(b - a)) + np.uint64(b - a)) if b > a else own)
    return out


def minhash(shingles: np.ndarray) -> bytes:
    """The signature: 16 bits of the smallest value under each of SYMBOLS hash functions."""
    low = np.full(SYMBOLS, np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(shingles), 4096):
        v = shingles[i : i + 4096, None] * _ODD
        v ^= v >> np.uint64(29)
        low = np.minimum(low, v.min(axis=0))
    return mix(low).astype(">u2").tobytes()


def signatures(docs: DataFrame, id_col: str, text_col: str, width: int) -> DataFrame:
    """(id, n, set_key, signature) of every text; set_key is alike for equal shingle sets."""

    def run(batches):
        for batch in slices(batches, 1):
            sets = shingle_sets(batch.column(1), width)
            keys = [b"" if not len(s) else np.array([mix(s).sum(), mix(s ^ np.uint64(0x5BD1E995)).sum()], np.uint64).tobytes() for s in sets]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(keys, pa.binary()), pa.array([minhash(s) if len(s) else b"" for s in sets], pa.binary())], names=["id", "n", "set_key", "signature"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, n bigint, set_key binary, signature binary")


def chunk_keys(signature: Column) -> Column:
    """All lookup keys: each chunk with each one of its symbols left out."""
    part = lambda c, k: F.substring(signature, 2 * (c * CHUNK + k) + 1, 2)
    return F.array(*[F.xxhash64(F.lit(c * CHUNK + out), *[part(c, k) for k in range(CHUNK) if k != out]) for c in range(CHUNKS) for out in range(CHUNK)])


def differing(a: Column, b: Column) -> Column:
    """Number of symbols in which two signatures differ."""
    total = F.lit(0)
    for i in range(SYMBOLS):
        total = total + (F.substring(a, 2 * i + 1, 2) != F.substring(b, 2 * i + 1, 2)).cast("int")
    return total


def confirm(pairs: DataFrame, docs: DataFrame, id_col: str, text_col: str, width: int, percent: int) -> DataFrame:
    """The pairs (a, b) whose whole shingle sets have an intersection of percent of the union."""
    involved = materialize(pairs.select(F.col("a").alias("id")).union(pairs.select(F.col("b").alias("id"))).distinct())
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    texts = attach(texts, involved, "id", "left_semi")

    def run(batches):
        last, kept = None, None
        for batch in slices(batches, 3):
            left, right = batch.column(0).to_pylist(), shingle_sets(batch.column(3), width)
            new = [i for i, a in enumerate(left) if a != (left[i - 1] if i else last)]
            sets = dict(zip(new, shingle_sets(batch.column(2).take(pa.array(new, pa.int64())), width)))
            good = []
            for i, t in enumerate(right):
                kept = sets.get(i, kept)
                both = len(np.intersect1d(kept, t, assume_unique=True))
                good.append(100 * both >= percent * (len(kept) + len(t) - both))
            last = left[-1] if left else last
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(good, pa.bool_()))

    kind = docs.schema[id_col].dataType.simpleString()
    rows = pairs.join(texts.select(F.col("id").alias("b"), F.col("text").alias("text_b")), "b")
    rows = rows.join(texts.select(F.col("id").alias("a"), F.col("text").alias("text_a")), "a")
    return rows.select("a", "b", "text_a", "text_b").mapInArrow(run, f"a {kind}, b {kind}")


def _pairs(a: list, b: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], names=["a", "b"])


def _grid(rows: DataFrame, sizes: DataFrame, key: str, down: int, across: int) -> DataFrame:
    """Rows (key, id, component, ...) dealt so that each row outside its key's main component (side 0) meets each
    row of its key (side 1) in one group: blocks of about down by across.  sizes: (key, main, out, rows)."""
    small = sizes.select(key, "main", F.ceil(F.col("out") / down).alias("_down"), F.ceil(F.col("rows") / across).alias("_across"))
    rows = attach(rows, materialize(small), key, "inner", "48")
    parts = []
    for side, own, other in ((0, "_down", "_across"), (1, "_across", "_down")):
        one = rows.where("component <> main") if side == 0 else rows
        one = one.withColumn("_own", F.pmod(F.xxhash64("id"), F.col(own))).withColumn("_other", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col(other) - 1)))
        at = ("_own", "_other") if side == 0 else ("_other", "_own")
        kept = [c for c in rows.columns if c not in (key, "main", "_down", "_across")]
        parts.append(one.select(F.xxhash64(key, *at).alias("block"), F.lit(side).alias("side"), *kept))
    return parts[0].unionAll(parts[1])


def _main(rows: DataFrame, key: str) -> DataFrame:
    """(key, main, out, rows): the largest component among a key's rows, how many are outside it, and all."""
    sizes = rows.groupBy(key, "component").agg(F.count(F.lit(1)).alias("n"))
    return sizes.groupBy(key).agg(F.max_by("component", F.struct("n", "component")).alias("main"), (F.sum("n") - F.max("n")).alias("out"), F.sum("n").alias("rows")).where("out > 0")


def _block_forest(batches):
    """Pairs of an outsider and any row of its block that may be near and are apart: a spanning forest of
    them, so never more pairs than rows.  The rows come sorted by block."""

    def compare(rows):
        _, side, ids, label, n, sig = rows
        label = label.copy()
        right = np.flatnonzero(side == 1)
        for i in np.flatnonzero(side == 0):
            o = right[(label[right] != label[i]) & (4 * n[right] >= 3 * n[i]) & (4 * n[i] >= 3 * n[right])]
            if len(o):
                o = o[(sig[o] != sig[i]).sum(axis=1) <= FAR]
            for group in np.unique(label[o]):
                if group != label[i]:
                    yield ids[i], ids[o[label[o] == group][0]]
                    label[label == group] = label[i]

    held, out = None, []
    for batch in batches:
        sig = np.frombuffer(b"".join(batch.column(5).to_pylist()), ">u2").reshape(len(batch), SYMBOLS)
        new = [*(batch.column(i).to_numpy(zero_copy_only=False) for i in range(5)), sig]
        held = new if held is None else [np.concatenate([x, y]) for x, y in zip(held, new)]
        cuts = np.flatnonzero(np.diff(held[0])) + 1
        for a, b in zip([0, *cuts[:-1]], cuts):
            out.extend(compare([x[a:b] for x in held]))
        if len(cuts):
            held = [x[cuts[-1] :] for x in held]
        if len(out) >= 10_000:
            yield _pairs(*zip(*out))
            out = []
    out.extend(compare(held) if held is not None else ())
    yield _pairs(*zip(*out)) if out else _pairs([], [])


def _chunk_links(width: int, percent: int):
    """Confirmed links of the outsiders of a block, which come first, with the rows that they meet there;
    rows that are joined already are not compared again."""

    def run(batches):
        key, out = None, []
        ids, sets, sig, n, label = [], [], np.zeros((0, SYMBOLS), np.uint16), np.zeros(0, np.int64), np.zeros(0, np.int64)
        roots: dict = {}

        def find(x):
            while roots.get(x, x) != x:
                x = roots[x]
            return x

        for batch in slices(batches, 6):
            more = shingle_sets(batch.column(6), width)
            sigs = np.frombuffer(b"".join(batch.column(5).to_pylist()), ">u2").reshape(len(batch), SYMBOLS).astype(np.uint16)
            for k, (group, side, own, comp, size) in enumerate(zip(*(batch.column(i).to_pylist() for i in range(5)))):
                if group != key:
                    key, ids, sets, roots = group, [], [], {}
                    sig, n, label = sig[:0], n[:0], label[:0]
                comp = find(comp)
                near = np.flatnonzero((label != comp) & (4 * n >= 3 * size) & (4 * size >= 3 * n)) if side else label[:0]
                if len(near):
                    near = near[(sig[near] != sigs[k]).sum(axis=1) <= FAR]
                for i in near.tolist():
                    if label[i] == comp:
                        continue
                    both = len(np.intersect1d(sets[i], more[k], assume_unique=True))
                    if 100 * both >= percent * (len(sets[i]) + len(more[k]) - both):
                        out.append((ids[i], own))
                        old = label[i]
                        roots[old] = comp
                        label[label == old] = comp
                if side == 0:
                    ids.append(own)
                    sets.append(more[k])
                    sig = np.concatenate([sig, sigs[k : k + 1]])
                    n, label = np.append(n, size), np.append(label, comp)
            if len(out) >= 10_000:
                yield _pairs(*zip(*out))
                out = []
        yield _pairs(*zip(*out)) if out else _pairs([], [])

    return run


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 5, percent: int = 75) -> DataFrame:
    """(id, n_shingles, component_id) of every document with an id; ids are integers.

    Documents link if 100 * intersection >= percent * union of their shingle sets.  Equal sets
    are one class.  Signatures' chunk keys give candidates.  In a first round each
    class is confirmed against the smallest id of its buckets only, which joins large groups of
    copies by few links.  In a second round, the classes of a bucket that are outside its largest
    component meet all of the bucket, in blocks, by their whole signatures: a spanning forest of the pairs
    that may be near gathers candidate groups.  In a group, every class outside its largest component
    meets all classes of the group, in blocks, on whole sets.  So no link between different texts is
    lost; what moves is each class once for every block of outsiders that it meets.

    Null, empty and blank texts have no shingles and link with nothing; rows with an equal id
    count as one document of its first text; an empty table gives an empty one.
    """
    docs = docs.where(F.col(id_col).isNotNull())
    own = materialize(signatures(docs, id_col, text_col, width))
    classes = materialize(own.where("n > 0").groupBy("set_key").agg(F.min("id").alias("id"), F.first("n").alias("n"), F.first("signature").alias("signature")))
    sig = classes.select("id", "n", "signature")
    keys = sig.select("id", F.explode(chunk_keys(F.col("signature"))).alias("key"))
    pivots = materialize(keys.groupBy("key").agg(F.min("id").alias("pivot"), F.count(F.lit(1)).alias("rows")).where("rows > 1"))
    shared = materialize(keys.join(pivots.select("key", "pivot"), "key").select("key", "id", "pivot"))
    first = shared.where("id <> pivot").select("id", "pivot").distinct()
    left = sig.select(F.col("id").alias("pivot"), F.col("n").alias("m"), F.col("signature").alias("other"))
    first = first.join(sig, "id").join(left, "pivot").where("4 * n >= 3 * m and 4 * m >= 3 * n").where(differing(F.col("signature"), F.col("other")) <= FAR)
    first = materialize(first.select(F.col("pivot").alias("a"), F.col("id").alias("b")))
    links = materialize(confirm(first, docs, id_col, text_col, width, percent))
    joined = components(links)
    apart = shared.select("key", "id").join(joined, "id", "left").select("key", "id", F.coalesce("component", "id").alias("component"))
    mixed = materialize(apart.groupBy("key").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("key"))
    apart = materialize(apart.join(mixed, "key"))
    dealt = _grid(apart, _main(apart, "key"), "key", BLOCK, BLOCK).join(sig, "id").select("block", "side", "id", "component", "n", "signature")
    forest = materialize(dealt.repartition("block").sortWithinPartitions("block", "id").mapInArrow(_block_forest, "a bigint, b bigint"))
    discard(pivots, shared, first, mixed, apart)
    found = links
    if not forest.isEmpty():
        found = links.unionAll(_across(forest, links, joined, sig, docs, id_col, text_col, width, percent))
        joined = components(found)
    whole = classes.join(joined, "id", "left").select("set_key", F.coalesce("component", "id").alias("component_id"))
    some = own.where("n > 0").join(whole, "set_key").select("id", F.col("n").alias("n_shingles"), "component_id")
    return some.unionAll(own.where("n = 0").select("id", "n", "id"))


def _across(forest: DataFrame, links: DataFrame, joined: DataFrame, sig: DataFrame, docs: DataFrame, id_col: str, text_col: str, width: int, percent: int) -> DataFrame:
    """Links between components of the same candidate group."""
    group = components(links.unionAll(forest)).withColumnRenamed("component", "group")
    rows = materialize(group.join(joined, "id", "left").withColumn("component", F.coalesce("component", "id")))
    sizes = materialize(_main(rows, "group"))
    rows = materialize(attach(rows, sizes.select("group"), "group", "left_semi").join(sig, "id").select("group", "id", "component", "n", "signature"))
    texts = attach(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), rows.select("id"), "id", "left_semi")
    dealt = _grid(rows, sizes, "group", CHUNK_ROWS, MET_ROWS).join(texts, "id").select("block", "side", "id", "component", "n", "signature", "text")
    return materialize(dealt.repartition("block").sortWithinPartitions("block", "side", "id").mapInArrow(_chunk_links(width, percent), "a bigint, b bigint"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """docs with one document of each group of near duplicates: the one with the smallest id.  Rows without
    an id stay."""
    gone = near_duplicates(docs, id_col, text_col, **options).where("id <> component_id").select(F.col("id").alias(id_col)).distinct()
    return attach(docs, materialize(gone), id_col, "left_anti")
