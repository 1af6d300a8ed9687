"""Words of Arrow text columns, hashed as whole batches."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Word separators of every contract: blank, and tab to carriage return.
WORD = r"[^\x20\x09-\x0D]+"

_SEPARATOR = np.zeros(256, bool)
_SEPARATOR[[32, 9, 10, 11, 12, 13]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BASE = np.uint64(0x9E3779B97F4A7C15)
_WINDOW = 256 << 10


def mix(h: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: bijective, every input bit reaches every output bit."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


def column_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string column and its n + 1 offsets; nulls are empty."""
    column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type)
    if not wide and not pa.types.is_string(column.type):
        column, wide = column.cast(pa.large_string()), True
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return (raw[at[0] : at[-1]], at - at[0]) if len(at) else (raw[:0], np.zeros(1, np.int64))


def slices(batches, column: int, limit: int = 2 << 20):
    """The record batches in slices of about limit bytes of text, so that arrays made of the words
    of a slice stay small; a single longer text is a slice of its own."""
    for batch in batches:
        _, offsets = column_bytes(batch.column(column))
        step = (offsets[:-1] // limit) if len(offsets) > 1 else offsets[:0]
        cuts = [0, *(np.flatnonzero(np.diff(step)) + 1).tolist(), len(batch)]
        for a, b in zip(cuts, cuts[1:]):
            if b > a:
                yield batch.slice(a, b - a)
    release()


def release() -> None:
    """Give freed memory back to the system at the end of a task: Spark keeps its Python workers
    for later stages, and what they hold adds up."""
    import ctypes
    import gc

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except AttributeError:  # not glibc
        pass


def word_spans(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end byte of every word; no word crosses from one text to the next."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    gap = _SEPARATOR[data]
    turns = np.flatnonzero(gap[1:] != gap[:-1]) + 1
    turns = np.concatenate([[] if gap[0] else [0], turns, [] if gap[-1] else [len(data)]]).astype(np.int64)
    starts, ends = turns[0::2], turns[1::2]
    inner = np.unique(offsets[(offsets > 0) & (offsets < len(data))])
    inner = inner[~gap[inner] & ~gap[inner - 1]]
    if len(inner):
        starts = np.insert(starts, np.searchsorted(starts, inner), inner)
        ends = np.insert(ends, np.searchsorted(ends, inner), inner)
    return starts, ends


def _tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse, at least n of each."""
    global _POWERS
    if len(_POWERS[0]) < n:
        made = []
        for base in (int(_BASE), pow(int(_BASE), -1, 1 << 64)):
            powers = np.full(n, base, np.uint64)
            powers[0] = 1
            made.append(np.multiply.accumulate(powers))
        _POWERS = tuple(made)
    return _POWERS


_POWERS: tuple = (np.zeros(0, np.uint64), np.zeros(0, np.uint64))


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, lower: bool, which: int = 0) -> np.ndarray:
    """A 64-bit hash of each word, alike in every process; which names one of several that are
    independent of each other.

    Differences of running sums of byte values times powers of a base, shifted back to the
    word's first byte: a few passes over the bytes, whatever the number of words.
    """
    out = np.empty(len(starts), np.uint64)
    values = mix(np.arange(256 * which + 1, 256 * which + 257, dtype=np.uint64))
    values = values[_LOWER] if lower else values
    i = 0
    while i < len(starts):
        j = max(i + 1, int(np.searchsorted(starts, starts[i] + _WINDOW)))
        low, high = int(starts[i]), int(ends[j - 1])
        up, back = _tables(high - low)
        sums = np.zeros(high - low + 1, np.uint64)
        np.cumsum(values[data[low:high]] * up[: high - low], out=sums[1:])
        s, e = starts[i:j] - low, ends[i:j] - low
        out[i:j] = (sums[e] - sums[s]) * back[s] + (e - s).astype(np.uint64)
        i = j
    return mix(out)


def words(column: pa.Array, lower: bool, which: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of a column, and where each row's words begin (n + 1 places)."""
    data, offsets = column_bytes(column)
    starts, ends = word_spans(data, offsets)
    return word_hashes(data, starts, ends, lower, which), np.searchsorted(starts, offsets)


def gram_hashes(h: np.ndarray, n: int) -> np.ndarray:
    """Hashes of all runs of n consecutive word hashes (none if there are fewer)."""
    count = len(h) - n + 1
    if count <= 0:
        return np.zeros(0, np.uint64)
    total, m = np.zeros(count, np.uint64), int(_BASE)
    for k in range(n):
        total += h[k : k + count] * np.uint64(m)
        m = (m * int(_BASE) + 2) & 0xFFFFFFFFFFFFFFFF
    return mix(total)
