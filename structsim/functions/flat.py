"""Node tables and views of whole batches of well-formed documents, without a loop over nodes.

Openings and closings of one level take turns, so sorting events by document and level pairs them; a node's
parent is the node that opened just before it, or its previous sibling's.  Documents that need repair
go through tree.build() instead.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

from structsim.functions import tree

VIEWS = ("tags", "pairwise", "full_path", "family", "breadth_first")


class Nodes:
    """Nodes of all documents of a batch, in document order.

    row: the document's place in the batch; pre, post, parent (pre, -1 for a root), depth, ordinal as in the node table;
    above: place of the parent in these arrays; tag: number of the opening tag among the different ones.
    """

    def __init__(self, tags: pa.ListArray, html: bool = False):
        values = tags.flatten()
        coded = values.dictionary_encode()
        self.parsed = [tree._parse(t, html) for t in coded.dictionary.to_pylist()]
        number: dict[str, int] = {}
        self.name_of = np.array([number.setdefault(p[0], len(number)) for p in self.parsed], np.int64)
        self.names = list(number)
        code = coded.indices.to_numpy().astype(np.int64)
        kind = np.array([-1 if p[1] else 0 if p[3] else 1 for p in self.parsed], np.int64)[code] if len(code) else code
        sizes = np.asarray(tags.value_lengths().fill_null(0), np.int64)
        row = np.repeat(np.arange(len(tags)), sizes)
        twice = np.where(kind == 0, 2, 1)  # an empty element opens and closes
        code, row = np.repeat(code, twice), np.repeat(row, twice)
        step = np.repeat(np.where(kind < 0, -1, 1), twice)
        ends = np.cumsum(twice)
        step[ends[kind == 0] - 1] = -1
        self.rows, self.event_row, self.event_code, self.event_step = len(tags), row, code, step
        self.well_formed = self._pair()

    def _pair(self) -> bool:
        row, step, code = self.event_row, self.event_step, self.event_code
        n = len(row)
        first = np.searchsorted(row, np.arange(self.rows + 1))  # each document's first event
        level = np.concatenate([[0], np.cumsum(step)])
        base = level[first]
        if n and (base[:-1] != 0).any() or base[-1] != 0 or (level < 0).any():
            return False
        depth = np.where(step > 0, level[1:], level[:-1])
        order = np.lexsort((depth, row)) if n else np.zeros(0, np.int64)  # stable, so events keep their order
        opens, closes = order[0::2], order[1::2]
        if n and ((step[opens] != 1).any() or (step[closes] != -1).any() or (self.name_of[code[opens]] != self.name_of[code[closes]]).any()):
            return False
        node = np.cumsum(step > 0) - 1  # number of the node that an opening begins
        closed = np.cumsum(step < 0) - 1
        before = np.searchsorted(np.flatnonzero(step > 0), first[:-1])  # nodes of earlier documents
        at = np.flatnonzero(step > 0)
        self.row, self.tag, self.depth = row[at], code[at], depth[at]
        self.start = before
        self.pre = np.arange(len(at)) - before[self.row]
        self.post = np.empty(len(at), np.int64)
        self.post[node[opens]] = closed[closes]
        self.post -= before[self.row]
        self.above = np.full(len(at), -1)
        child = np.zeros(n, bool)
        child[1:] = (step[1:] > 0) & (step[:-1] > 0) & (row[1:] == row[:-1])
        by_level = node[opens]  # nodes by document and level
        eldest = child[at[by_level]] | (self.depth[by_level] == 1)
        self.above[node[child]] = node[np.flatnonzero(child) - 1]
        head = np.maximum.accumulate(np.where(eldest, np.arange(len(by_level)), 0)) if len(by_level) else by_level
        self.above[by_level] = self.above[by_level[head]]
        self.above[self.depth == 1] = -1
        self.ordinal = np.empty(len(at), np.int64)
        self.ordinal[by_level] = np.arange(len(by_level)) - head
        roots = np.flatnonzero(self.depth == 1)
        self.ordinal[roots] = 0
        self.parent = np.where(self.above >= 0, self.pre[self.above] if len(at) else 0, -1)
        return True

    def name_numbers(self) -> np.ndarray:
        return self.name_of[self.tag]

    def name_column(self) -> pa.Array:
        return pa.array(self.names, pa.string()).take(pa.array(self.name_numbers()))

    def attr_column(self) -> pa.Array:
        return pa.array([list(p[2]) for p in self.parsed], pa.list_(pa.string())).take(pa.array(self.tag))

    def _lists(self, tokens: pa.Array, row: np.ndarray) -> pa.ListArray:
        ends = np.searchsorted(row, np.arange(self.rows + 1))
        return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), tokens)

    def view(self, name: str) -> pa.ListArray:
        """The tokens of a view, one list for each document."""
        own = ["+".join((p[0], *p[2])) for p in self.parsed]
        if name == "tags":
            opened = ["<" + " ".join((p[0], *p[2])) + ">" for p in self.parsed]
            text = pa.array([*opened, *(f"</{p[0]}>" for p in self.parsed)], pa.string())
            return self._lists(text.take(pa.array(self.event_code + np.where(self.event_step < 0, len(opened), 0))), self.event_row)
        if name in ("family", "breadth_first"):
            key = self.depth if name == "breadth_first" else np.where(self.above >= 0, self.post[self.above] if len(self.post) else 0, np.iinfo(np.int64).max)
            order = np.lexsort((self.pre, key, self.row))
            return self._lists(pa.array(own, pa.string()).take(pa.array(self.tag[order])), self.row)
        heads = [""] + [f"{n}/" for n in self.names]
        above = self.name_numbers()[self.above] + 1 if name == "pairwise" else None
        if name == "full_path":
            heads, above = self._paths()
        above = np.where(self.above >= 0, above, 0)
        both, which = np.unique(above * len(own) + self.tag, return_inverse=True)
        text = pa.array([heads[b // len(own)] + own[b % len(own)] for b in both.tolist()], pa.string())
        return self._lists(text.take(pa.array(which)), self.row)

    def _paths(self) -> tuple[list[str], np.ndarray]:
        """Different paths from a root, ending in a slash, and the number of each node's parent's one."""
        texts, names = [""], self.name_numbers()
        mine, above = np.zeros(len(names), np.int64), np.zeros(len(names), np.int64)
        by_depth = np.argsort(self.depth, kind="stable")
        cuts = np.searchsorted(self.depth[by_depth], np.arange(1, (self.depth.max() if len(names) else 0) + 2))
        for a, b in zip(cuts[:-1], cuts[1:]):
            level = by_depth[a:b]
            above[level] = np.where(self.above[level] >= 0, mine[self.above[level]], 0)
            new, which = np.unique(above[level] * len(self.names) + names[level], return_inverse=True)
            mine[level] = which + len(texts)
            texts += [f"{texts[k // len(self.names)]}{self.names[k % len(self.names)]}/" for k in new.tolist()]
        return texts, above
