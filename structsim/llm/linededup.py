"""Line dedup: an exact set-similarity join of lines with prefix, position and length filters."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from structsim.llm.store import attach, discard, materialize
from structsim.llm.text import column_bytes, mix, slices, word_hashes, word_spans

#: Words are ranked by how often their slot of this table was seen.  The table has a fixed
#: size; words that share a slot share a rank, which costs candidates but loses none.
SLOTS = 1 << 14
#: Rows that are compared with each other in one block; larger groups are dealt out as blocks.
BLOCK = 2048
#: One line in so many is looked at to tell which groups are large.  Both ways give the same result.
GLANCE = 16
#: 64-bit parities of a line.
PARITIES = 2
_PARITY = [f"parity_{k}" for k in range(PARITIES)]
_LINES = 100_000
_LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))


def _hashes(column: pa.Array, which: int = 0):
    """Word hashes of lower-cased texts, with the bytes, offsets, word starts and ends that they come from."""
    data, offsets = column_bytes(column)
    starts, ends = word_spans(data, offsets)
    return word_hashes(data, starts, ends, True, which), data, offsets, starts, ends


def _line_words(column: pa.Array):
    """The hash of each word, the word's line (numbered over all rows), its row and its number there, and where
    words are in the bytes."""
    h, data, offsets, starts, ends = _hashes(column)
    breaks = np.flatnonzero(data == 10)
    count = lambda at: np.cumsum(np.bincount(np.searchsorted(starts, at), minlength=len(starts) + 1))[: len(starts)]
    row, before = count(offsets[1:-1]), count(breaks)
    return h, row + before, row, before - np.searchsorted(breaks, offsets)[row], (data, starts, ends)


def _second_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Other hashes of some words, whose bytes are brought together first."""
    size = ends - starts
    to = np.cumsum(size) - size
    near = data[np.repeat(starts - to, size) + np.arange(int(size.sum()))]
    return word_hashes(near, to, to + size, True, 1)


def word_slots(docs: DataFrame, text_col: str) -> np.ndarray:
    """Occurrences of words in each slot, over all documents: SLOTS numbers, whatever the input."""

    def run(batches):
        total = np.zeros(SLOTS, np.int64)
        for batch in slices(batches, 0):
            h = _hashes(batch.column(0))[0]
            total += np.bincount((h & np.uint64(SLOTS - 1)).astype(np.int64), minlength=SLOTS)
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(used, pa.int64()), pa.array(total[used], pa.int64())], names=["slot", "n"])

    rows = docs.select(text_col).mapInArrow(run, "slot bigint, n bigint").groupBy("slot").agg(F.sum("n").alias("n")).collect()
    out = np.zeros(SLOTS, np.int64)
    for slot, n in rows:
        out[slot] = n
    return out


def _sets(column: pa.Array, rank: np.ndarray):
    """Distinct words of the lines, rarest first, then by hash: (both hashes, first place of each line,
    row, line)."""
    h, line, row, number, (data, starts, ends) = _line_words(column)
    if not len(h):
        e = np.zeros(0, np.int64)
        return e.view(np.uint64), e.view(np.uint64), e, e, e
    codes, found = pd.factorize(h)
    order = np.argsort(found)
    place = np.empty(len(found), np.int64)
    place[order] = np.arange(len(found))
    word, words = place[codes], found[order]  # the batch's words in the order of their hashes, and their numbers
    some = np.empty(len(words), np.int64)
    some[word] = np.arange(len(h))  # any place of each word
    second = _second_hashes(data, starts[some], ends[some])
    ranks = rank[(words & np.uint64(SLOTS - 1)).astype(np.int64)]
    turn = np.concatenate([[True], line[1:] != line[:-1]])
    first, dense = np.flatnonzero(turn), np.cumsum(turn) - 1
    parts = []
    for a in range(0, len(first), _LINES):
        # line, rank and word in one number: one sort orders and groups everything
        chosen = slice(first[a], first[a + _LINES] if a + _LINES < len(first) else len(h))
        v = ((dense[chosen] - a) << 46) | (ranks[word[chosen]] << 32) | word[chosen]
        v.sort()
        v = v[np.concatenate([[True], np.diff(v) > 0])]
        parts.append((v & 0xFFFFFFFF, (v >> 46) + a))
    word, owner = (np.concatenate(x) for x in zip(*parts))
    begin = np.flatnonzero(np.concatenate([[True], np.diff(owner) > 0]))
    return words[word], second[word], begin, row[first], number[first]


def line_rows(docs: DataFrame, counts: np.ndarray, id_col: str, text_col: str, percent: int) -> DataFrame:
    """(id, line, key_a, key_b, size, parity_0..., prefix) of every line with a word.

    The keys name the word set, each by hashes of its own of all whole words.  The prefix is empty where no other set can be as similar as asked:
    size of size + 1 words in common is the most there is.  The parities have a bit for each of
    64 * PARITIES classes of words, odd or even: the bits in which two lines differ are never more
    than the words in which they differ, and seldom many fewer.
    """
    rank = np.argsort(np.argsort(counts, kind="stable"), kind="stable").astype(np.int64)

    def run(batches):
        for batch in slices(batches, 1):
            words, second, begin, row, number = _sets(batch.column(1), rank)
            if not len(words):
                continue
            size = np.diff(np.append(begin, len(words)))
            m = mix(words)
            keys = [np.add.reduceat(x, begin).view(np.int64) for x in (m, mix(second))]
            bit, part = np.uint64(1) << (m & np.uint64(63)), (m >> np.uint64(6)) % np.uint64(PARITIES)
            parity = [np.bitwise_xor.reduceat(np.where(part == k, bit, np.uint64(0)), begin).view(np.int64) for k in range(PARITIES)]
            long = np.where(100 * size >= percent * (size + 1), size - (percent * size + 99) // 100 + 1, 0)
            place = np.arange(len(words)) - np.repeat(begin, size)
            head = words[place < np.repeat(long, size)].view(np.int64)
            prefix = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(long)]), pa.int32()), pa.array(head, pa.int64()))
            out = [batch.column(0).take(pa.array(row)), pa.array(number, pa.int32()), pa.array(keys[0]), pa.array(keys[1]), pa.array(size, pa.int32()), *map(pa.array, parity), prefix]
            yield pa.RecordBatch.from_arrays(out, names=["id", "line", "key_a", "key_b", "size", *_PARITY, "prefix"])

    kind = docs.schema[id_col].dataType.simpleString()
    parities = "".join(f"{c} bigint, " for c in _PARITY)
    return docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")).mapInArrow(run, f"id {kind}, line int, key_a bigint, key_b bigint, size int, {parities}prefix array<bigint>")


def _groups(batches, columns: int, rows: int = 120_000):
    """Columns of the rows, sorted by the first one, in parts of about so many rows that end where a
    group ends; the work on a part grows with its largest group, so parts are not too small."""
    held: list = [[] for _ in range(columns)]
    n = 0

    def joined():
        return [np.concatenate(x) for x in held]

    for batch in batches:
        for x, c in zip(held, batch.columns):
            x.append(c.to_numpy(zero_copy_only=False))
        n += len(batch)
        if n >= rows:
            part = joined()
            other = part[0][::-1] != part[0][-1]
            end = len(other) - int(np.argmax(other)) if other.any() else 0
            if end:
                yield [x[:end] for x in part]
            held, n = [[x[end:]] for x in part], len(part[0]) - end
    if n:
        yield joined()


def _near(rows: tuple, percent: int, i: np.ndarray, j: np.ndarray):
    """Of the row pairs (i, j), those that pass all filters, with their parities' difference.  Rows of a
    group that was dealt in blocks are sources (1), whose earlier lines are sought, or targets (2)."""
    _, side, ids, line, size, place, parity, _ = rows
    ok = (side[i] + side[j] == 0) | (side[i] == 1) & (side[j] == 2) & ((ids[i] != ids[j]) | (line[i] != line[j]))
    ok &= (100 * size[j] >= percent * size[i]) & (100 * size[i] >= percent * size[j])
    i, j = i[ok], j[ok]
    need = -(-percent * (size[i] + size[j]) // (100 + percent))  # words in common
    rest = np.minimum(size[i] - place[i], size[j] - place[j]) + np.minimum(place[i], place[j])
    ok = rest >= need
    i, j, most = i[ok], j[ok], (size[i] + size[j] - 2 * need)[ok]
    apart = np.bitwise_count(parity[0, i] ^ parity[0, j]).astype(np.int64)
    for p in parity[1:]:
        ok = apart <= most
        i, j, most, apart = i[ok], j[ok], most[ok], apart[ok]
        apart += np.bitwise_count(p[i] ^ p[j])
    ok = apart <= most
    return i[ok], j[ok], apart[ok]


def _columns(part: list) -> tuple:
    """(begin, side, ids, line, size, place, parity, rest) of sorted rows; begin: where each row's group begins."""
    group, ids, line, shape, *more = part
    side, size, place = shape & 3, shape >> 2 & 0x1FFFFFFF, shape >> 31
    first = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
    begin = np.repeat(first, np.diff(np.append(first, len(group))))
    parity = np.stack([x.view(np.uint64) for x in more[:PARITIES]])
    return begin, side, ids, line, size, place, parity, more[PARITIES:]


def _best(percent: int):
    """For each line of one prefix word its nearest earlier line by parity, and whether there are more.

    Rows come sorted by group, id and line, so earlier lines stand before; all rows are compared with the
    row k places before, for k = 1, 2, ... while that is in the same group.
    """

    def run(batches):
        for part in _groups(batches, 4 + PARITIES):
            rows = _columns(part)
            begin, _, ids, line, *_ = rows
            behind = np.arange(len(ids)) - begin
            best, least, found = np.zeros(len(ids), np.int64), np.full(len(ids), 999), np.zeros(len(ids), np.int64)
            todo, k = np.flatnonzero(behind >= 1), 1
            while len(todo):
                i, j, apart = _near(rows, percent, todo, todo - k)
                found[i] += 1
                nearer = apart <= least[i]
                best[i[nearer]], least[i[nearer]] = j[nearer], apart[nearer]
                k += 1
                todo = todo[behind[todo] >= k]
            i = np.flatnonzero(found)
            yield pa.RecordBatch.from_arrays([pa.array(ids[i]), pa.array(line[i]), pa.array(ids[best[i]]), pa.array(line[best[i]]), pa.array(found[i] > 1)], names=["id", "line", "old_id", "old_line", "more"])

    return run


def _every(percent: int):
    """(id, line, old_id, old_line): every earlier line of one prefix word that a source may be similar to."""

    def run(batches):
        for part in _groups(batches, 4 + PARITIES):
            rows = _columns(part)
            begin, side, ids, line, *_ = rows
            found = [np.zeros((2, 0), np.int64)]
            for x in np.flatnonzero(side == 1):
                i, j, _ = _near(rows, percent, np.full(x - begin[x], x), np.arange(begin[x], x))
                found.append(np.stack([i, j]))
            x, j = np.concatenate(found, axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(ids[x]), pa.array(line[x]), pa.array(ids[j]), pa.array(line[j])], names=["id", "line", "old_id", "old_line"])

    return run


def _line_sets(lines: DataFrame, docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, line, words): the word sets of the lines (id, line), read again from their texts."""
    kind = docs.schema[id_col].dataType.simpleString()
    ends = materialize(lines.groupBy("id").agg(F.collect_set("line").alias("lines")))
    texts = attach(docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text")), ends, "id", "inner", "4 * size(lines) + 32").select("id", "text", "lines")

    def sets(batches):
        for batch in slices(batches, 1):
            out: list[list] = [[], [], []]
            for i, (text, wanted) in enumerate(zip(batch.column(1), batch.column(2))):
                every = text.as_py().encode().translate(_LOWER).split(b"\n")
                for k in (k for k in wanted.as_py() if k < len(every)):
                    for column, v in zip(out, (i, k, [w.decode() for w in set(every[k].split())])):
                        column.append(v)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(out[0], pa.int64())), pa.array(out[1], pa.int32()), pa.array(out[2], pa.list_(pa.string()))], names=["id", "line", "words"])

    return texts.mapInArrow(sets, f"id {kind}, line int, words array<string>").dropDuplicates(["id", "line"])


def _similar(pairs: DataFrame, docs: DataFrame, id_col: str, text_col: str, percent: int) -> DataFrame:
    """The pairs of lines whose word sets, compared word by word, share percent of their union."""
    pairs = materialize(pairs)
    lines = materialize(_line_sets(pairs.select("id", "line").union(pairs.select("old_id", "old_line")), docs, id_col, text_col))
    old = lines.select(F.col("id").alias("old_id"), F.col("line").alias("old_line"), F.col("words").alias("old_words"))
    size = "32 + 16 * size({}words)".format
    rows = attach(attach(pairs, lines, ["id", "line"], "inner", size("")), old, ["old_id", "old_line"], "inner", size("old_"))
    both = F.size(F.array_intersect("words", "old_words"))
    out = materialize(rows.where(100 * both >= percent * (F.size("words") + F.size("old_words") - both)).select(*pairs.columns))
    discard(pairs, lines)
    return out


def _shape(size, place, side=0):
    """Size, place and side of a row in one number: these rows are the most that moves."""
    return F.shiftleft(F.col(place).cast("bigint"), 31) + F.shiftleft(F.col(size).cast("bigint"), 2) + F.lit(side)


def _blocks(sources: DataFrame, targets: DataFrame) -> DataFrame:
    """Rows of large groups, dealt so that each source (word, id, line, size, ...) meets each target of
    its word in one block; a block has about BLOCK of both."""
    n = targets.groupBy("word").agg(F.count(F.lit(1)).alias("n")).join(sources.groupBy("word").agg(F.count(F.lit(1)).alias("s")), "word")
    n = materialize(n.select("word", F.ceil(F.col("n") / BLOCK).alias("across"), F.ceil(F.col("s") / BLOCK).alias("down")))
    parts = []
    for rows, side, own, other in ((sources, 1, "down", "across"), (targets, 2, "across", "down")):
        rows = attach(rows, n, "word", "inner", "24").withColumn("own", F.pmod(F.xxhash64("id", "line"), F.col(own))).withColumn("other", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col(other) - 1)))
        row, column = ("own", "other") if side == 1 else ("other", "own")
        parts.append(rows.select(F.xxhash64("word", row, column).alias("group"), "id", "line", _shape("size", "place", side).alias("shape"), *_PARITY))
    return parts[0].unionAll(parts[1])


def _copies(rows: DataFrame, docs: DataFrame, id_col: str, text_col: str, percent: int) -> DataFrame:
    """Pairs of a line with the first line of one of its words, where they are similar."""
    head = rows.groupBy("word").agg(F.min(F.struct("id", "line", "size", *_PARITY)).alias("head"))
    met = attach(rows, materialize(head), "word", "inner", "40").where("id <> head.id or line <> head.line")
    need = F.ceil(F.lit(percent) * (F.col("size") + F.col("head.size")) / (100 + percent))
    apart = sum((F.bit_count(F.col(c).bitwiseXOR(F.col(f"head.{c}"))) for c in _PARITY), F.lit(0))
    met = met.where(apart <= F.col("size") + F.col("head.size") - 2 * need)
    return _similar(met.select("id", "line", F.col("head.id").alias("old_id"), F.col("head.line").alias("old_line")).distinct(), docs, id_col, text_col, percent)


def _sorted(rows: DataFrame) -> DataFrame:
    return rows.repartition("group").sortWithinPartitions("group", "id", "line")


def later_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 90) -> DataFrame:
    """(id, lines): the numbers of each text's lines that an earlier line makes superfluous.

    Lines are what line feeds part; earlier is by id, then by number.  A line goes if any earlier
    line, of any text, has a set of lower-cased words whose intersection is percent of the union with
    its own; lines are judged on the input.  Lines without a word stay, and so do texts without an id.

    Lines with equal sets become one row, their first occurrence, before anything is compared.
    These share a word of their prefixes, rarest first, with every line as similar as asked; the
    length, position and parity filters then leave few pairs, which are compared word by word.

    The rows of a prefix word are one group.  Groups that a glance shows to be large are first held
    against their first line, which decides the near copies of a common line in one step; what is left is dealt
    in blocks.  The first round then confirms each line's best candidate under each of its words
    only, so what moves grows with the lines.  Lines with further candidates that are still undecided,
    which are few, meet them all in a second round.
    """
    docs = docs.where(F.col(id_col).isNotNull())
    rows = materialize(line_rows(docs, word_slots(docs, text_col), id_col, text_col, percent))
    classes = rows.groupBy("key_a", "key_b").agg(F.min(F.struct("id", "line")).alias("first"), F.count(F.lit(1)).alias("n"), F.first("size").alias("size"), *[F.first(c).alias(c) for c in _PARITY], F.first("prefix").alias("prefix"))
    classes = materialize(classes.select("key_a", "key_b", "first.id", "first.line", "n", "size", *_PARITY, "prefix"))
    firsts = classes.where("n > 1").select("key_a", "key_b", F.col("id").alias("first_id"), F.col("line").alias("first_line"))
    repeated = attach(rows.select("key_a", "key_b", "id", "line"), firsts, ["key_a", "key_b"], "inner", "48")
    repeated = materialize(repeated.where("id <> first_id or line <> first_line").select("id", "line"))
    discard(rows)
    pairs = "id bigint, line int, old_id bigint, old_line int"

    def exploded(lines: DataFrame) -> DataFrame:
        return lines.select("id", "line", "size", *_PARITY, F.posexplode("prefix").alias("place", "word"))

    heads = exploded(classes)
    some = exploded(classes.where(F.pmod(F.xxhash64("id", "line"), F.lit(GLANCE)) == 0)).groupBy("word").agg(F.count(F.lit(1)).alias("n"))
    hot = materialize(some.where(F.col("n") * GLANCE > BLOCK).select("word"))
    dealt, large, sure = heads, None, []
    if not hot.isEmpty():
        large = materialize(attach(heads, hot, "word", "left_semi", "8"))
        sure.append(_copies(large, docs, id_col, text_col, percent))
        dealt = attach(heads, hot, "word", "left_anti", "8")
    dealt = dealt.select(F.xxhash64("word").alias("group"), "id", "line", _shape("size", "place").alias("shape"), *_PARITY)
    if large is not None:
        dealt = dealt.unionAll(_blocks(attach(large, sure[0], ["id", "line"], "left_anti", "12"), large))
    tried = materialize(_sorted(dealt).mapInArrow(_best(percent), f"{pairs}, more boolean"))
    sure.append(_similar(tried.drop("more").distinct(), docs, id_col, text_col, percent))

    undecided = tried.where("more").select("id", "line").distinct()
    for found in sure:
        undecided = undecided.join(found, ["id", "line"], "left_anti")
    undecided = materialize(undecided)
    if not undecided.isEmpty():
        sources = materialize(attach(heads, undecided, ["id", "line"], "left_semi", "12"))
        targets = attach(heads, materialize(sources.select("word").distinct()), "word", "left_semi", "8")
        rest = _sorted(_blocks(sources, targets)).mapInArrow(_every(percent), pairs).distinct()
        sure.append(_similar(rest, docs, id_col, text_col, percent))
    gone = reduce(DataFrame.union, [x.select("id", "line") for x in sure], repeated)
    gone = materialize(gone.groupBy("id").agg(F.sort_array(F.collect_set("line")).alias("lines")))
    discard(repeated, classes, hot, large, tried, undecided, *sure)
    return gone


def drop_lines(docs: DataFrame, gone: DataFrame, id_col: str = "doc_id", text_col: str = "text", count: str | None = None) -> DataFrame:
    """docs whose texts are without the lines in gone (id, lines); null texts stay null.

    count names a further column, the number of lines that went.
    """
    few = gone.select(F.col("id").alias(id_col), F.col("lines").alias("_lines"))
    rows = attach(docs, few, id_col, "left", "4 * size(_lines) + 32")
    lines = F.split(F.col(text_col), "\n", -1)
    kept = F.array_join(F.filter(lines, lambda x, i: ~F.array_contains("_lines", i)), "\n")
    rows = rows.withColumn(text_col, F.when(F.col("_lines").isNull(), F.col(text_col)).otherwise(kept))
    more = [F.coalesce(F.size("_lines"), F.lit(0)).cast("long").alias(count)] if count else []
    return rows.select(*docs.columns, *more)


def dedup_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = 90, count: str | None = None) -> DataFrame:
    """docs without their superfluous lines.  Ids are integers and name one text each; rows
    repeated with the same id are treated alike."""
    return drop_lines(docs, later_lines(docs, id_col, text_col, percent), id_col, text_col, count)
