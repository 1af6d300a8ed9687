"""Removal of long word sequences that occur more than once, and of those of a reference."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structsim.llm.store import attach, discard, materialize
from structsim.llm.text import gram_hashes, slices, words

#: Words of an anchor.  Of every window of words, the anchor with the smallest hash is
#: chosen, so equal windows choose equal anchors.
ANCHOR = 8


def _lowest(h: np.ndarray, span: int) -> np.ndarray:
    """For each run of span hashes, where the smallest is (the last of equal ones)."""
    best = np.arange(len(h))
    width = 1
    while width < span:  # doubling: the smallest of 2 * width from two overlapping halves
        step = min(width, span - width)
        a, b = best[:-step], best[step:]
        best = np.where(h[b] <= h[a], b, a)
        width += step
    return best


def anchors(docs: DataFrame, id_col: str, text_col: str, window: int) -> DataFrame:
    """(id, text_key, n_words, anchors) of each text: distinct anchors of all its windows."""

    def run(batches):
        for batch in slices(batches, 1):
            h, at = words(batch.column(1), lower=False)
            keys, chosen = [], []
            for a, b in zip(at[:-1], at[1:]):
                own = h[a:b]
                grams = gram_hashes(own, ANCHOR) if b - a >= window else own[:0]
                chosen.append(grams[np.unique(_lowest(grams, window - ANCHOR + 1))].view(np.int64) if len(grams) else np.zeros(0, np.int64))
                whole = own * (np.arange(b - a, dtype=np.uint64) * np.uint64(2) + np.uint64(0xD1342543DE82EF95))
                keys.append(np.array([whole.sum(), (whole ^ (own >> np.uint64(7))).sum()], np.uint64).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(keys, pa.binary()), pa.array(np.diff(at), pa.int64()), pa.array(chosen, pa.list_(pa.int64()))], names=["id", "text_key", "n_words", "anchors"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, text_key binary, n_words bigint, anchors array<bigint>")


#: Anchors and windows that are met more often than this are found by a table of their own.
COMMON = 5_000


def _window_rows(window: int):
    """(hash, check, id, at) of the windows whose chosen anchor is in the row's list of repeated ones.

    hash and check are 64 bits each, of independent hashes of the words: together they name the window.
    """

    def run(batches):
        for batch in slices(batches, 1):
            (h, at), (other, _) = (words(batch.column(1), lower=False, which=k) for k in (0, 1))
            ids = batch.column(0)
            hashes, checks, places, owner = [], [], [], []
            for i, (a, b, known) in enumerate(zip(at[:-1], at[1:], batch.column(2))):
                if b - a < window:
                    continue
                grams = gram_hashes(h[a:b], ANCHOR)
                chosen = grams[_lowest(grams, window - ANCHOR + 1)].view(np.int64)
                place = np.flatnonzero(np.isin(chosen, known.values.to_numpy(zero_copy_only=False)))
                hashes.append(gram_hashes(h[a:b], window)[place].view(np.int64))
                checks.append(gram_hashes(other[a:b], window)[place].view(np.int64))
                places.append(place)
                owner.append(np.full(len(place), i))
            if hashes:
                who = ids.take(pa.array(np.concatenate(owner), pa.int64()))
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(hashes), pa.int64()), pa.array(np.concatenate(checks), pa.int64()), who, pa.array(np.concatenate(places), pa.int32())], names=["hash", "check", "id", "at"])

    return run


def _met_again(rows: DataFrame, key: list[str]) -> DataFrame:
    """The rows of a table whose key more than one of them has.  Rows of very common keys are found by a small
    table of these where they are read; the others meet the rest of the keys in a join."""
    often = materialize(rows.groupBy(*key).agg(F.count(F.lit(1)).alias("n")).where("n > 1"))
    most = materialize(often.where(F.col("n") > COMMON).select(*key))
    hot, rest = attach(rows, most, key, "left_semi"), attach(rows, most, key, "left_anti")
    few = often.where(F.col("n") <= COMMON).select(*key)
    return hot.select(*rows.columns).unionAll(rest.join(few, key, "left_semi").select(*rows.columns))


def repeated_runs(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 35) -> DataFrame:
    """(id, lows, highs): runs of places at which windows start that also start elsewhere.

    Equal texts are counted once and marked whole.  Every window names one of its anchors, equal
    windows the same; only windows whose anchor occurs at two places are hashed whole and counted.
    Windows are named by 128 bits.  Counts are pre-aggregated; rows of very common windows are found by a
    small table of these, where they are read, so a passage that a third of all texts share is
    no hot spot.  Texts without an id keep all their words.
    """
    docs = docs.where(F.col(id_col).isNotNull())
    own = materialize(anchors(docs, id_col, text_col, window))
    classes = own.groupBy("text_key").agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("copies"), F.first("n_words").alias("n_words"))
    classes = materialize(classes)
    single = own.join(classes.select("text_key", F.col("id").alias("one")), "text_key").where("id = one and size(anchors) > 0")
    single = materialize(single.select("id", "anchors"))
    known = materialize(_met_again(single.select("id", F.explode("anchors").alias("anchor")), ["anchor"]).groupBy("id").agg(F.collect_set("anchor").alias("anchors")))
    discard(single)
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    texts = attach(texts, known, "id", "inner", "8 * size(anchors) + 32").select("id", "text", "anchors")
    kind = docs.schema[id_col].dataType.simpleString()
    key = ["hash", "check"]
    rows = materialize(texts.mapInArrow(_window_rows(window), f"hash bigint, check bigint, id {kind}, at int"))
    found = _met_again(rows, key)
    found = found.groupBy("id").agg(F.sort_array(F.collect_set("at")).alias("at"))
    copied = own.join(classes.where(f"copies > 1 and n_words >= {window}").select("text_key"), "text_key", "left_semi")
    whole = copied.select("id", F.array(F.lit(0)).alias("lows"), F.array((F.col("n_words") - window).cast("int")).alias("highs")).distinct()

    def runs(batches):
        for batch in batches:
            lows, highs = [], []
            for at in batch.column(1):
                v = at.values.to_numpy(zero_copy_only=False)
                cut = np.flatnonzero(np.diff(v) > 1)
                lows.append(v[np.concatenate([[0], cut + 1])])
                highs.append(v[np.concatenate([cut, [len(v) - 1]])])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(lows, pa.list_(pa.int32())), pa.array(highs, pa.list_(pa.int32()))], names=["id", "lows", "highs"])

    part = found.mapInArrow(runs, f"id {kind}, lows array<int>, highs array<int>")
    return part.join(whole, "id", "left_anti").unionAll(whole)


def cut_runs(docs: DataFrame, runs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 35) -> DataFrame:
    """docs with n_words, n_removed and kept_text (its kept words, joined by one blank)."""

    @F.pandas_udf("n_words long, n_removed long, kept_text string")
    def cut(texts, lows, highs):
        import pandas as pd

        out = []
        for text, lo, hi in zip(texts, lows, highs):
            w = (text or "").encode().split()
            keep = np.ones(len(w), bool)
            for a, b in zip([] if lo is None else lo, [] if hi is None else hi):
                keep[a : b + window] = False
            kept = w if keep.all() else [x for x, k in zip(w, keep) if k]
            out.append((len(w), len(w) - len(kept), b" ".join(kept).decode()))
        return pd.DataFrame(out, columns=["n_words", "n_removed", "kept_text"])

    rows = attach(docs, runs.withColumnRenamed("id", "_id").withColumnRenamed("_id", id_col), id_col, "left", "8 * size(lows) + 48")
    rows = rows.withColumn("_cut", cut(F.col(text_col), F.col("lows"), F.col("highs")))
    return rows.select(*[rows[c] for c in docs.columns], "_cut.*")


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = 35) -> DataFrame:
    """docs with n_words, n_removed and kept_text: every word that lies in a window of that many
    consecutive words which also starts anywhere else, the same text included, is removed.

    Windows are judged on the input.  Null text has no words; texts shorter than the window stay
    whole; rows with equal texts are copies of each other; an id must name one text.
    """
    return cut_runs(docs, materialize(repeated_runs(docs, id_col, text_col, window)), id_col, text_col, window)


def _shards(rows, most: int) -> Iterator[list[list[bytes]]]:
    """Lists of texts, as words, with at most so many words together."""
    held: list[list[bytes]] = []
    n = 0
    for r in rows:
        w = r[0].encode().split()
        if held and n + len(w) > most:
            yield held
            held, n = [], 0
        held.append(w)
        n += len(w)
    if held:
        yield held


def _spans_of(shard, window: int):
    """A function of texts: begins and ends of their runs of window words or more that a broadcast shard has."""

    @F.arrow_udf("array<int>")
    def spans(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        automaton = SuffixAutomaton()
        for w in shard.value:
            automaton.add(w)
        for texts in batches:
            rows = [automaton.matching((t.as_py() or "").encode().split()) for t in texts]
            yield pa.array([[x for i, m in enumerate(row) if m >= window for x in (i - m + 1, i + 1)] for row in rows], pa.list_(pa.int32()))

    return spans


class SuffixAutomaton:
    """The automaton of all word runs of some reference texts."""

    def __init__(self):
        self.next: list[dict] = [{}]
        self.link = [-1]
        self.length = [0]

    def add(self, sequence) -> None:
        last = 0
        for w in sequence:
            last = self._extend(last, w)

    def _clone(self, p: int, q: int, w) -> int:
        copy = len(self.next)
        self.next.append(dict(self.next[q]))
        self.link.append(self.link[q])
        self.length.append(self.length[p] + 1)
        self.link[q] = copy
        while p >= 0 and self.next[p].get(w) == q:
            self.next[p][w] = copy
            p = self.link[p]
        return copy

    def _extend(self, p: int, w) -> int:
        q = self.next[p].get(w)
        if q is not None:  # known from an earlier text
            return q if self.length[q] == self.length[p] + 1 else self._clone(p, q, w)
        state = len(self.next)
        self.next.append({})
        self.link.append(0)
        self.length.append(self.length[p] + 1)
        while p >= 0 and w not in self.next[p]:
            self.next[p][w] = state
            p = self.link[p]
        if p >= 0:
            q = self.next[p][w]
            self.link[state] = q if self.length[q] == self.length[p] + 1 else self._clone(p, q, w)
        return state

    def matching(self, sequence) -> list[int]:
        """For each place, the length of the longest run ending there that the reference has."""
        state, size, out = 0, 0, []
        for w in sequence:
            while state and w not in self.next[state]:
                state = self.link[state]
                size = self.length[state]
            state = self.next[state].get(w, 0)
            size = size + 1 if state else 0
            out.append(size)
        return out


#: Reference words of one automaton: about 0.7 GB of dictionaries in each Python worker.
SHARD_WORDS = 500_000


def remove_reference(docs: DataFrame, reference: DataFrame, text_col: str = "text", reference_col: str = "text", window: int = 35, shard_words: int = SHARD_WORDS) -> DataFrame:
    """docs with their text rid of maximal spans of window words or more that a reference has.

    The reference is cut into shards of whole texts with at most shard_words words together (a longer text
    is a shard of its own).  One shard at a time is broadcast as a list of its texts, a task builds the
    shard's automaton once and streams its documents past it for matching statistics, and the shard is
    released before the next one.  Shards are judged on the input.  Meant for a reference of bounded size,
    such as benchmarks: the time grows with shards x documents.  Null texts stay null; an empty
    reference leaves all texts as they are; columns keep their names.
    """
    name = "_spans"
    while name in docs.columns:
        name += "_"
    out = docs.withColumn(name, F.array().cast("array<int>"))
    for shard in _shards(reference.where(F.col(reference_col).isNotNull()).select(reference_col).distinct().toLocalIterator(), shard_words):
        sent = docs.sparkSession.sparkContext.broadcast(shard)
        before, out = out, materialize(out.withColumn(name, F.concat(name, _spans_of(sent, window)(F.col(text_col)))))
        sent.destroy()
        discard(before)

    @F.pandas_udf("string")
    def keep(texts, spans):
        import pandas as pd

        kept = []
        for t, s in zip(texts, spans):
            if t is None or not len(s):
                kept.append(t)
                continue
            w = t.encode().split()
            stay = np.ones(len(w), bool)
            for a, b in zip(s[::2], s[1::2]):
                stay[a:b] = False
            kept.append(b" ".join(x for x, k in zip(w, stay) if k).decode())
        return pd.Series(kept)

    return out.withColumn(text_col, keep(F.col(text_col), F.col(name))).drop(name)
