"""One registry of distance measures; every consumer takes a measure by its name."""

from __future__ import annotations

import bisect
import math
import re
from collections import Counter
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from structsim.functions import kernels, scan, tree, views
from structsim.plans import pairs
from structsim.plans.store import written

#: Alphabets larger than this are not sent to the tasks of a spectral measure.
MOST_SYMBOLS = 1_000_000
CODE_VIEWS = {"direct": "direct", "pairwise": "pairwise", "nested": "nested"}


@dataclass(frozen=True)
class Measure:
    """family: which kernel; view: what it sees; options: the kernel's own."""

    family: str
    view: str = "tags"
    options: dict = field(default_factory=dict)


def _registry() -> dict[str, Measure]:
    m: dict[str, Measure] = {"edit_subtree": Measure("edit", "tree"), "edit_nodes_only": Measure("edit", "tree", {"subtree_ops": False})}
    m["edit_costs"] = Measure("edit", "tree", {"costs": (1.0, 1.0, 1.0, 0.5, 2.0)})  # general costs: cheap to insert subtrees, dear to delete them
    for code in CODE_VIEWS:
        for short, mode in (("trivial", "trivial"), ("linear", "linear"), ("ml", "multilevel")):
            m[f"spectral_{code}_{short}"] = Measure("spectral", "tree", {"code": code, "mode": mode})
        ml = {"code": code, "mode": "multilevel"}
        m[f"spectral_{code}_ml_nodes"] = Measure("spectral", "tree", ml | {"signed": False})  # without closings
        m[f"spectral_{code}_ml_wide"] = Measure("spectral", "tree", ml | {"wide": True})  # a base above all codes
        m[f"spectral_{code}_ml_pad"] = Measure("spectral", "tree", ml | {"interp": "pad"})  # series padded to the length of both
        m[f"spectral_{code}_ml_grid"] = Measure("spectral", "tree", ml | {"interp": "grid"})  # padded to one length for all: one transform for each document
    for view in ("tags", "pairwise", "full_path", "family"):
        m[f"xparse_{view}"] = Measure("xparse", view)
        m[f"xparse_{view}_chars"] = Measure("xparse", view, {"chars": True})
        m[f"hybrid_{view}"] = Measure("hybrid", view, {"code": "pairwise", "mode": "multilevel"})
    m["xparse_written"] = Measure("xparse", "written")  # the tags as written, without repair
    for view in ("raw", "tags", "pairwise", "full_path", "family"):
        m[f"ncd_{view}"] = Measure("ncd", view)
        m[f"ncd_{view}_both"] = Measure("ncd", view, {"order": "both"})
        for codec in ("lzma", "bz2", "sliding"):
            m[f"ncd_{view}_{codec}"] = Measure("ncd", view, {"codec": codec})
    for view in ("tags", "pairwise", "full_path"):
        m[f"shingle_{view}"] = Measure("shingle", view)
        m[f"shingle_{view}_dice"] = Measure("shingle", view, {"coefficient": "dice"})
        m[f"shingle_{view}_multiset"] = Measure("shingle", view, {"coefficient": "multiset"})
        for w in (2, 3, 4):
            m[f"shingle_{view}_w{w}"] = Measure("shingle", view, {"width": w})
    m["shingle_full_path_spelled"] = Measure("shingle", "full_path", {"spelled": True})  # paths as text, as published
    m["content_jaccard"] = Measure("content", "raw")
    return m


REGISTRY = _registry()
#: The rows of the published table, in its order.
PUBLISHED = (
    "edit_subtree", "spectral_direct_ml", "spectral_pairwise_ml", "shingle_tags", "shingle_pairwise", "shingle_full_path",
    "ncd_raw", "ncd_tags", "ncd_pairwise", "ncd_full_path", "ncd_family", "xparse_tags", "xparse_pairwise", "xparse_full_path", "xparse_family",
    "hybrid_tags", "hybrid_pairwise", "hybrid_full_path", "hybrid_family",
)


# ---- symbols and series --------------------------------------------------------------


def _symbols(t: tree.Tree, code: str) -> list[str]:
    """What each node's code stands for: its name, with its parent's, or with the whole path."""
    return t.names if code == "direct" else tree.view(t, "pairwise" if code == "pairwise" else "full_path")


def symbols(docs: DataFrame, code: str, html: bool = True) -> DataFrame:
    """(doc_id, pre, depth, parent_pre, symbol): each node, attributes included, with the symbol its code stands for."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            trees = [tree.build(t or [], html, "child") for t in batch.column(1).to_pylist()]
            sizes = [len(t.names) for t in trees]
            flat = lambda f, kind: pa.array([x for t in trees for x in f(t)], kind)
            out = [flat(lambda t: range(len(t.names)), pa.int32()), flat(lambda t: t.depth, pa.int32()), flat(lambda t: t.parent, pa.int32()), flat(lambda t: _symbols(t, code), pa.string())]
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(np.repeat(np.arange(len(trees)), sizes), pa.int64())), *out], names=["doc_id", "pre", "depth", "parent_pre", "symbol"])

    return tagged(docs).mapInArrow(run, f"doc_id {kind}, pre int, depth int, parent_pre int, symbol string")


def tagged(docs: DataFrame, *more: str) -> DataFrame:
    """(id, tags, ...) of docs (doc_id, markup, ...): the written tags, all that a structure measure reads."""
    return docs.select(F.col("doc_id").alias("id"), scan.raw_tags(F.col("markup")).alias("tags"), *more)


def alphabet(rows: DataFrame, code: str, html: bool = True) -> DataFrame:
    """(symbol, deepest): the symbols of rows (id, tags), and the deepest level that has each."""

    def run(batches):
        for batch in batches:
            deepest: dict[str, int] = {}
            for tags in batch.column(0).to_pylist():
                t = tree.build(tags or [], html, "child")
                for s, d in zip(_symbols(t, code), t.depth):
                    if d > deepest.get(s, 0):
                        deepest[s] = d
            yield pa.RecordBatch.from_arrays([pa.array(list(deepest), pa.string()), pa.array(list(deepest.values()), pa.int32())], names=["symbol", "deepest"])

    return rows.select("tags").mapInArrow(run, "symbol string, deepest int").groupBy("symbol").agg(F.max("deepest").alias("deepest"))


def tag_codes(docs: DataFrame, code: str, html: bool = True) -> DataFrame:
    """(symbol, code): ranks of the collection's symbols, from 1, so never 0.  One row for each symbol goes
    through one task."""
    return alphabet(tagged(docs), code, html).select("symbol", F.row_number().over(Window.orderBy("symbol")).cast("double").alias("code"))


def code_map(rows: DataFrame, code: str, html: bool = True) -> tuple[dict[str, float], int]:
    """The codes of all symbols of rows (id, tags), and the deepest level."""
    few = alphabet(rows, code, html).limit(MOST_SYMBOLS + 1).collect()
    if len(few) > MOST_SYMBOLS:
        raise ValueError(f"a spectral measure takes at most {MOST_SYMBOLS} symbols")
    deepest = max((r["deepest"] for r in few), default=1)
    return {s: float(k + 1) for k, s in enumerate(sorted(r["symbol"] for r in few))}, deepest


def series(docs: DataFrame, code: str, mode: str, html: bool = True, signed: bool = True) -> DataFrame:
    """(doc_id, series): a document's time series under a tag encoding and a document encoding."""
    rows = tagged(docs)
    few, deepest = code_map(rows, code, html)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            out = [_series(tree.build(t or [], html, "child"), few, deepest, code, mode, signed).tolist() for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.list_(pa.float64()))], names=["doc_id", "series"])

    return rows.mapInArrow(run, f"doc_id {kind}, series array<double>")


def _series(t: tree.Tree, codes: dict, deepest: int, code: str, mode: str, signed: bool, wide: bool = False) -> np.ndarray:
    free = len(codes) + 1
    return kernels.document_series([codes.get(s, free) for s in _symbols(t, code)], t.parent, t.depth, mode, kernels.level_base(len(codes), deepest, wide), signed)


# ---- comparisons ---------------------------------------------------------------------


class _Document:
    """What measures prepare of one document, each part once, when it is first asked for."""

    def __init__(self, row: dict, space: _Space):
        self.row, self.space, self.parts = row, space, {}

    def part(self, name: str, *args):
        key = (name, *args)
        if key not in self.parts:
            self.parts[key] = getattr(self, "_" + name)(*args)
        return self.parts[key]

    def _tree(self, attrs: str) -> tree.Tree:
        t = tree.build(list(self.row["tags"]), self.space.html, attrs)
        t.children = []  # no measure reads them
        return t

    def _tokens(self, view: str) -> list[str]:
        if view == "written":
            return tree.written_tokens(list(self.row["tags"]), self.space.html)
        same = self.space.words  # one string for all equal tokens
        return [same.setdefault(t, t) for t in tree.view(self.part("tree", "glue"), view)]

    def keep(self, *kinds: str) -> None:
        """Drop all parts of other kinds."""
        self.parts = {k: v for k, v in self.parts.items() if k[0] in kinds}

    def _paths(self) -> list[int]:
        """The full-path view with each different path as a number: linear for deep documents too."""
        t, known = self.part("tree", "glue"), self.space.paths
        at, out = [], []
        for n, a, p in zip(t.names, t.attrs, t.parent):
            above = at[p] if p >= 0 else -1
            at.append(known.setdefault((above, n), len(known)))
            out.append(known.setdefault((above, n, *a), len(known)) if a else at[-1])
        return out

    def _symbols_of(self, view: str, chars: bool):
        """The sequence that is parsed or cut in shingles; equal symbols are equal tokens of the view."""
        if chars:
            return list(self.part("bytes", view).decode())
        return self.part("paths") if view == "full_path" else self.part("tokens", view)

    def _automaton(self, view: str, chars: bool) -> kernels.Automaton:
        return kernels.Automaton(self.part("symbols_of", view, chars))

    def _shingles(self, view: str, width: int, spelled: bool) -> Counter:
        return kernels.shingle_set(self.part("tokens", view) if spelled else self.part("symbols_of", view, False), width)

    def _words(self) -> Counter:
        return kernels.shingle_set(_text_words(self.row["markup"]))

    def _bytes(self, view: str) -> bytes:
        if view == "raw":
            return (self.row["markup"] or "").encode()
        t = self.part("tokens", view)
        return "".join(t).encode() if view == "tags" else " ".join(t).replace("/", "").replace("+", "").encode()

    def _packed(self, view: str) -> tuple[int, object, int]:
        """Size of the compressed view, a compressor that has taken it in, and what that has put out so far."""
        data, c = self.part("bytes", view), kernels.deflater()
        head = len(c.compress(data))
        return kernels.compressed_size(data), c, head

    def _size(self, view: str, codec: str) -> int:
        return self.part("packed", view)[0] if codec == "gzip" else len(kernels.encode_triples(self.sequence(view))) if codec == "sliding" else kernels.compressed_size(self.part("bytes", view), codec)

    def sequence(self, view: str):
        return self.part("bytes", view) if view == "raw" else self.part("tokens", view)

    def _series(self, code: str, mode: str, signed: bool, wide: bool) -> np.ndarray:
        return _series(self.part("tree", "child"), *self.space.codes[code], code, mode, signed, wide)

    def _spectrum(self, *series) -> tuple[np.ndarray, np.ndarray]:
        return kernels.spectrum(self.part("series", *series))

    def _magnitudes(self, *series) -> np.ndarray:
        return kernels.magnitudes(self.part("series", *series), self.space.grid)

    def _subtrees(self) -> int:
        t = self.part("tree", "drop")
        return self.space.forest.add(t.names, t.parent)


class _Space:
    """The documents of one block, and what their comparisons share."""

    def __init__(self, html: bool, codes: dict[str, tuple[dict, int]], grid: int):
        self.html, self.codes, self.grid = html, codes, grid
        self.held: dict = {}
        self.paths: dict = {}
        self.words: dict = {}
        self.forest = kernels.Forest()
        self.edits: dict = {}
        self.pair, self.found = None, {}

    def get(self, row: dict) -> _Document:
        if row["id"] not in self.held:
            self.held[row["id"]] = _Document(row, self)
        return self.held[row["id"]]

    def shared(self, a: _Document, b: _Document, key: tuple, make: Callable) -> float:
        """A value of the pair that several measures use."""
        if self.pair != (a.row["id"], b.row["id"]):
            self.pair, self.found = (a.row["id"], b.row["id"]), {}
        if key not in self.found:
            self.found[key] = make()
        return self.found[key]

    def cross(self, a: _Document, b: _Document, view: str, chars: bool) -> float:
        x, y = a.part("symbols_of", view, chars), b.part("symbols_of", view, chars)
        if not x and not y:
            return 0.5
        return (b.part("automaton", view, chars).count(x) + a.part("automaton", view, chars).count(y) - 1) / 2

    def spectral(self, a: _Document, b: _Document, interp: str, series: tuple) -> float:
        if interp == "interpolated":
            return kernels.interpolated_distance(a.part("spectrum", *series), b.part("spectrum", *series))
        if interp == "pad":
            return kernels.spectral_distance(a.part("series", *series), b.part("series", *series))
        d = a.part("magnitudes", *series) - b.part("magnitudes", *series)
        return float(np.sqrt((d * d).sum()))

    def joint(self, a: _Document, b: _Document, view: str, codec: str) -> int:
        if codec == "gzip":
            _, c, head = a.part("packed", view)
            return kernels.joint_size(c, head, b.part("bytes", view))
        if codec == "sliding":
            return len(kernels.encode_triples(a.sequence(view) + b.sequence(view)))
        return kernels.compressed_size(a.part("bytes", view) + b.part("bytes", view), codec)

    def terms(self, name: str) -> list[tuple]:
        """What a measure's distance is the product of; measures may have terms in common."""
        m = REGISTRY[name]
        o = m.options
        found = [("cross", m.view, o.get("chars", False))] if m.family in ("xparse", "hybrid") else []
        if m.family in ("spectral", "hybrid"):
            found.append(("spectral", o.get("interp", "interpolated"), (o["code"], o["mode"], o.get("signed", True), o.get("wide", False))))
        return found or [("own", name)]

    def term(self, key: tuple, a: _Document, b: _Document) -> float:
        if key[0] != "own":
            return getattr(self, key[0])(a, b, *key[1:])
        name = key[1]
        m = REGISTRY[name]
        o = m.options
        if m.family == "edit":
            if name not in self.edits:
                self.edits[name] = kernels.SubtreeEdit(self.forest, **o)
            return self.edits[name].distance(a.part("subtrees"), b.part("subtrees"))
        if m.family in ("shingle", "content"):
            own = ("words",) if m.family == "content" else ("shingles", m.view, o.get("width", 1), o.get("spelled", False))
            return kernels.shingle_distance(a.part(*own), b.part(*own), o.get("coefficient", "jaccard"))
        codec = o.get("codec", "gzip")
        both = self.joint(a, b, m.view, codec)
        if o.get("order") == "both":
            both = min(both, self.joint(b, a, m.view, codec))
        return kernels.ncd(both, a.part("size", m.view, codec), b.part("size", m.view, codec))

    def compare(self, name: str, a: _Document, b: _Document) -> float:
        return math.prod(self.shared(a, b, key, lambda key=key: self.term(key, a, b)) for key in self.terms(name))

    def compare_all(self, names: list[str], both: list[tuple[_Document, _Document]]) -> list[np.ndarray]:
        """The distances of all pairs under each measure, term by term, so that of what is prepared of the documents
        only one term's parts, and tokens, are held at a time."""

        def rank(key: tuple) -> tuple:
            m = REGISTRY[key[1]] if key[0] == "own" else None
            own = "shingles" if m and m.family == "shingle" else m.view if m else key[1]
            return key[0] == "spectral", m is not None and m.family == "edit", own, m is not None, str(key)

        keys = sorted({k for n in names for k in self.terms(n)}, key=rank)
        found = {}
        for key in keys:
            self._prepare(keys, key)
            made = self.cross_all(both, *key[1:]) if key[0] == "cross" else (self.term(key, a, b) for a, b in both)
            found[key] = np.fromiter(made, float, len(both))
        return [math.prod((found[k] for k in self.terms(n)[1:]), start=found[self.terms(n)[0]]) for n in names]

    def _prepare(self, keys: list[tuple], key: tuple) -> None:
        """Before a term: documents lose what it has no use for.  All views come from one tree, and all series from
        another, which go at once; these are the terms' inputs, small beside the trees."""
        kind = "series" if key[0] == "spectral" else "tokens"
        for d in self.held.values():
            d.keep(kind, *["paths"] * (kind == "tokens"))
            if kind in {k[0] for k in d.parts}:
                continue
            if kind == "series":
                for k in keys:
                    if k[0] == "spectral":
                        d.part("series", *k[2])
            elif key[0] == "cross" or REGISTRY[key[1]].family in ("ncd", "shingle"):
                every = [(REGISTRY[k[1]].view, "") if k[0] == "own" else k[1:] for k in keys if k[0] != "spectral"]
                for view in sorted({v for v, *_ in every} - {"raw", "tree"}):
                    d.part("tokens", view)
                if "full_path" in {v for v, *_ in every}:
                    d.part("paths")
            d.keep(kind, "paths")

    def cross_all(self, both: list[tuple[_Document, _Document]], view: str, chars: bool) -> np.ndarray:
        """cross() of all pairs, document by document, so that one automaton is held at a time."""
        at: dict = {}
        for k, (a, b) in enumerate(both):
            at.setdefault(a.row["id"], []).append((k, b))
            at.setdefault(b.row["id"], []).append((k, a))
        total, none = np.zeros(len(both)), np.zeros(len(both), bool)
        for i, partners in at.items():
            own = self.held[i].part("automaton", view, chars)
            for k, other in partners:
                symbols = other.part("symbols_of", view, chars)
                total[k] += own.count(symbols)
                none[k] = len(own) == 1 and not symbols
            del self.held[i].parts["automaton", view, chars]
        return np.where(none, 0.5, (total - 1) / 2)


def kernel(names: str | Iterable[str], html: bool, codes: dict[str, tuple[dict, int]] | None = None, grid: int = 0) -> Callable:
    """A factory of comparisons for one block: (distance, ...) of two rows (id, tags[, markup]) under each named
    measure.  What several measures need of a row or of a pair is made once."""
    wanted = [names] if isinstance(names, str) else list(names)

    def make():
        space = _Space(html, codes or {}, grid)

        def compare(x, y):
            a, b = space.get(x), space.get(y)
            return tuple(space.compare(n, a, b) for n in wanted)

        compare.all = lambda both: space.compare_all(wanted, [(space.get(x), space.get(y)) for x, y in both])
        return compare

    return make


def prepared(docs: DataFrame, names: Iterable[str], html: bool = True) -> tuple[DataFrame, dict, int]:
    """(rows, codes, grid) that kernel() needs for docs: rows (id, tags[, markup]) are written once."""
    wanted = [REGISTRY[n] for n in names]
    rows = written(tagged(docs, *(["markup"] if any(m.view == "raw" for m in wanted) else [])))
    codes = {c: code_map(rows, c, html) for c in sorted({m.options["code"] for m in wanted if "code" in m.options})}
    grid = 0
    if any(m.options.get("interp") == "grid" for m in wanted):  # a power of two above two documents' tags, implied ones included
        most = rows.agg(F.max(F.size("tags"))).first()[0] or 1
        grid = 1 << (4 * most).bit_length()
    return rows, codes, grid


def distances(docs: DataFrame, measure: str, html: bool = True, group: int | None = None) -> DataFrame:
    """(id_a, id_b, distance) of every pair of docs (doc_id, markup) under a measure of the registry."""
    rows, codes, grid = prepared(docs, [measure], html)
    return pairs.compare_blocks(rows, kernel(measure, html, codes, grid), group)


def all_distances(docs: DataFrame, names: Iterable[str], html: bool = True, group: int | None = None) -> DataFrame:
    """(method, id_a, id_b, distance) of every pair under each measure, in one pass over the pairs."""
    names = list(names)
    rows, codes, grid = prepared(docs, names, html)
    columns = ", ".join(f"d{k} double" for k in range(len(names)))
    wide = pairs.compare_blocks(rows, kernel(names, html, codes, grid), group, columns)
    each = F.explode(F.arrays_zip(F.array(*map(F.lit, names)).alias("method"), F.array(*[f"d{k}" for k in range(len(names))]).alias("distance"))).alias("d")
    return wide.select("id_a", "id_b", each).select("d.method", "id_a", "id_b", "d.distance")


def _text_words(markup: str | None) -> list[str]:
    return re.sub(r"<[^>]*>", " ", markup or "").lower().split()


def nearest_by_words(docs: DataFrame, asked: str, k: int) -> DataFrame:
    """pairs.search of docs (doc_id, markup) under content_jaccard: each row's words are looked up in the lists of
    the queries that have them, which counts the words shared with all queries at once."""

    def compare(ask: list[dict], have: list[dict]):
        code: dict = {}
        sets = [{code.setdefault(w, len(code)) for w in _text_words(r["markup"])} for r in ask]
        size = np.array([len(s) for s in sets])
        words = np.fromiter((w for s in sets for w in s), np.int64, int(size.sum()))
        order = np.argsort(words, kind="stable")
        place = np.repeat(np.arange(len(sets)), size)[order]
        starts = np.searchsorted(words[order], np.arange(len(code) + 1)).tolist()
        for start in range(0, len(have), 256):
            rows = []
            for r in have[start : start + 256]:
                own = set(_text_words(r["markup"]))
                lists = [place[starts[c] : starts[c + 1]] for c in map(code.get, own) if c is not None]
                both = np.bincount(np.concatenate(lists), minlength=len(sets)) if lists else np.zeros(len(sets), np.int64)
                union = size + len(own) - both
                rows.append(np.where(union == 0, 0.0, 1 - both / np.maximum(union, 1)))
            yield start, start + len(rows), np.array(rows)

    return pairs.search(docs.select(F.col("doc_id").alias("id"), "markup"), asked, k, compare, 4_096, 8_192)


def nearest_by_compression(docs: DataFrame, k: int) -> DataFrame:
    """pairs.nearest_of_each of docs (doc_id, markup) under ncd_raw.  As in distances(), the document of the smaller
    id comes first in a pair; one compressor is held at a time, and what has come first is compressed once."""

    def compare(left: list[dict], right: list[dict] | None):
        texts = [[(r["id"], (r["markup"] or "").encode()) for r in side] for side in (left, left if right is None else right)]
        sizes = [np.array([kernels.compressed_size(t) for _, t in side]) for side in texts]
        joint = np.zeros((len(texts[0]), len(texts[1])))
        for first, second, out in ((texts[0], texts[1], joint), (texts[1], texts[0], joint.T))[: 1 if right is None else 2]:
            ids = [i for i, _ in second]
            for n, (i, text) in enumerate(first):
                at = bisect.bisect_right(ids, i)
                if at < len(second):
                    c = kernels.deflater()
                    head = len(c.compress(text))
                    out[n, at:] = [kernels.joint_size(c, head, t) for _, t in second[at:]]
        if right is None:
            joint = joint + joint.T
        a, b = sizes[0][:, None], sizes[1][None, :]
        return (joint - np.minimum(a, b)) / np.maximum(a, b)

    return pairs.nearest_of_each(docs.select(F.col("doc_id").alias("id"), "markup"), k, compare)


def near_pairs(docs: DataFrame, limit: float, html: bool = True) -> DataFrame:
    """(id_a, id_b, distance) of the pairs whose cross-parse distance of tags is limit at most.

    Token numbers bound the pieces from below before anything is parsed, and a parse stops once it has too
    many pieces; the result is that of distances() with a filter.
    """
    rows = written(docs.select(F.col("doc_id").alias("id"), scan.tag_view(F.col("markup"), html).alias("tags")))

    def make():
        held: dict = {}

        def get(r):
            if r["id"] not in held:
                t = list(r["tags"])
                held[r["id"]] = t, kernels.Automaton(t), Counter(t)
            return held[r["id"]]

        return lambda x, y: (kernels.cross_parse_within(get(x), get(y), limit),)

    return pairs.compare_blocks(rows, make).where("distance IS NOT NULL")


def work(docs: DataFrame, html: bool = True) -> DataFrame:
    """(doc_id, n_tags, n_tokens, n_states, n_triples, n_bytes, n_compressed): what the measures' steps are counted
    in, for the tags view of each document as written."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            out: list[list] = [[] for _ in range(6)]
            for tags in batch.column(1).to_pylist():
                data = "".join(tags).encode()
                row = (sum(not t.startswith("</") for t in tags), len(tags), len(kernels.Automaton(tags)), len(kernels.encode_triples(tags)), len(data), kernels.compressed_size(data))
                for column, v in zip(out, row):
                    column.append(v)
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, pa.int64()) for c in out]], names=["doc_id", "n_tags", "n_tokens", "n_states", "n_triples", "n_bytes", "n_compressed"])

    names = ("n_tags", "n_tokens", "n_states", "n_triples", "n_bytes", "n_compressed")
    return docs.select("doc_id", scan.tag_view(F.col("markup"), html).alias("tags")).mapInArrow(run, f"doc_id {kind}, " + ", ".join(f"{n} bigint" for n in names))


def pair_work(docs: DataFrame, limit: float, html: bool = True) -> DataFrame:
    """(id_a, id_b, n_tokens, n_pieces, n_cells, at_least, pruned): tokens parsed and pieces found by cross-parsing
    tags, cells of the subtree edit's dynamic programming (those that a block has not had before), the pieces that
    token numbers bound from below, and whether a search within limit needs no parse."""
    rows = written(docs.select(F.col("doc_id").alias("id"), scan.raw_tags(F.col("markup")).alias("tags"), scan.tag_view(F.col("markup"), html).alias("view")))

    def make():
        held: dict = {}
        forest = kernels.Forest()
        edit = kernels.SubtreeEdit(forest)

        def get(r):
            if r["id"] not in held:
                t, own = list(r["view"]), tree.build(list(r["tags"]), html, "drop")
                held[r["id"]] = t, kernels.Automaton(t), Counter(t), forest.add(own.names, own.parent)
            return held[r["id"]]

        def compare(x, y):
            (a, ax, ca, fa), (b, ay, cb, fb) = get(x), get(y)
            before = edit.cells
            edit.distance(fa, fb)
            low = kernels.pieces_at_least(ca, cb, len(a), len(b)) + kernels.pieces_at_least(cb, ca, len(b), len(a))
            return len(a) + len(b), ay.count(a) + ax.count(b), edit.cells - before, low, (low - 1) / 2 > limit

        return compare

    return pairs.compare_blocks(rows, make, columns="n_tokens bigint, n_pieces bigint, n_cells bigint, at_least bigint, pruned boolean")


def hybrid(left: DataFrame, right: DataFrame) -> DataFrame:
    """The product of two distance tables over the pairs that both have."""
    return left.join(right.withColumnRenamed("distance", "_d"), ["id_a", "id_b"]).select("id_a", "id_b", (F.col("distance") * F.col("_d")).alias("distance"))
