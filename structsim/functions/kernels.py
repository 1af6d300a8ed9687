"""Comparisons of two prepared documents: parsing, compression, spectra, shingles, tree edits."""

from __future__ import annotations

import bz2
import lzma
import math
import sys
import zlib
from array import array
from collections import Counter

import numpy as np


# ---- cross-parsing -------------------------------------------------------------------


class Automaton:
    """Suffix automaton of one token sequence; has as many steps as there are tokens, about.

    While different tokens are few, states are rows of one array: a target for each token (0: none, as nothing
    leads to the first state), the suffix link and the length; a state is named by where its row begins.
    Beyond that each state is a dictionary.
    """

    #: Different tokens up to which states are rows of an array.
    FEW = 48

    def __init__(self, tokens):
        self.code: dict = {}
        for t in tokens:
            self.code.setdefault(t, len(self.code))
        self.few = len(self.code) <= self.FEW and 2 * len(tokens) * (len(self.code) + 2) < 1 << 31
        self.go = self._rows(tokens) if self.few else self._maps(tokens)

    def _rows(self, tokens) -> array:
        link = len(self.code)
        size, row = link + 1, link + 2
        blank = array("i", bytes(4 * row))
        go = blank[:]
        go[link] = -1
        last = 0
        for c in map(self.code.__getitem__, tokens):
            new = len(go)
            go.extend(blank)
            go[new + size] = go[last + size] + 1
            p = last
            while p >= 0 and not go[p + c]:
                go[p + c] = new
                p = go[p + link]
            if p >= 0:
                q = go[p + c]
                if go[q + size] != go[p + size] + 1:
                    twin = len(go)
                    go.extend(go[q : q + row])
                    go[twin + size] = go[p + size] + 1
                    go[q + link] = go[new + link] = twin
                    while p >= 0 and go[p + c] == q:
                        go[p + c] = twin
                        p = go[p + link]
                else:
                    go[new + link] = q
            last = new
        return go

    def _maps(self, tokens) -> list[dict]:
        go, link, size = [{}], [-1], [0]
        last = 0
        for t in tokens:
            new = len(go)
            go.append({})
            link.append(0)
            size.append(size[last] + 1)
            p = last
            while p != -1 and t not in go[p]:
                go[p][t] = new
                p = link[p]
            if p != -1:
                q = go[p][t]
                if size[q] != size[p] + 1:
                    twin = len(go)
                    go.append(go[q].copy())
                    link.append(link[q])
                    size.append(size[p] + 1)
                    link[q] = link[new] = twin
                    while p != -1 and go[p].get(t) == q:
                        go[p][t] = twin
                        p = link[p]
                else:
                    link[new] = q
            last = new
        return go

    def __len__(self) -> int:
        """Number of states."""
        return len(self.go) // (len(self.code) + 2) if self.few else len(self.go)

    def _to(self, state: int, t) -> int:
        """The state after token t, 0 if there is none."""
        if not self.few:
            return self.go[state].get(t, 0)
        c = self.code.get(t)
        return 0 if c is None else self.go[state + c]

    def pieces(self, tokens) -> list[tuple[int, int]]:
        """(start, length) of the longest pieces that cover tokens from the left; a token that
        the automaton's sequence lacks is a piece of its own."""
        out, state, start = [], 0, 0
        for i, t in enumerate(tokens):
            to = self._to(state, t)
            if not to and state:
                out.append((start, i - start))
                start, state = i, 0
                to = self._to(0, t)
            if not to:
                out.append((i, 1))
                start, state = i + 1, 0
            else:
                state = to
        if start < len(tokens):
            out.append((start, len(tokens) - start))
        return out

    def count(self, tokens, limit: int | None = None) -> int:
        """Number of pieces; stops above limit."""
        most = sys.maxsize if limit is None else limit
        n, state, go = 0, 0, self.go
        if self.few:
            for c in map(self.code.get, tokens):
                to = 0 if c is None else go[state + c]
                if not to:
                    n += state != 0
                    if c is None:
                        n += 1
                    else:
                        to = go[c]
                    if n > most:
                        return n
                state = to
            return n + (state != 0)
        for t in tokens:
            to = go[state].get(t, 0)
            if not to:
                if state:
                    n += 1
                    to = go[0].get(t, 0)
                if not to:
                    n += 1
                if n > most:
                    return n
            state = to
        return n + (state != 0)


def pieces_at_least(x: Counter, y: Counter, len_x: int, len_y: int) -> int:
    """A lower bound of the pieces of x against y from their tokens' numbers: tokens that y lacks are
    pieces of their own, and no piece is longer than y."""
    missing = sum(n for t, n in x.items() if t not in y)
    return max(missing + (missing < len_x), -(-len_x // len_y) if len_y else len_x)


def cross_parse_within(x, y, limit: float) -> float | None:
    """The distance of two (tokens, automaton, numbers of tokens) if it is limit at most, else None; stops as soon
    as that is known."""
    (a, ax, ca), (b, ay, cb) = x, y
    if not a and not b:
        return 0.5 if limit >= 0.5 else None
    most = math.floor(2 * limit + 1)
    low = pieces_at_least(cb, ca, len(b), len(a))
    if pieces_at_least(ca, cb, len(a), len(b)) + low > most:
        return None
    n = ay.count(a, most - low)
    if n + low > most:
        return None
    m = ax.count(b, most - n)
    return (n + m - 1) / 2 if n + m <= most else None


def cross_parse_distance(x, y) -> float:
    """Mean of both parse counts, less one half; both empty: one half."""
    if not x and not y:
        return 0.5
    return (Automaton(y).count(x) + Automaton(x).count(y) - 1) / 2


# ---- dictionary triples --------------------------------------------------------------


def encode_triples(tokens, window: int | None = None) -> list[tuple[int, int, object]]:
    """(distance, length, next symbol): the longest earlier match, overlapping its target if need
    be, ties to the nearest; the last symbol is always literal.

    Positions are indexed by symbol pairs, and a match is extended from each earlier place of its pair.
    """
    out, i, n = [], 0, len(tokens)
    seen: dict = {}
    one: dict = {}
    known = 0
    while i < n:
        while known < i:
            one[tokens[known]] = known
            if known + 1 < n:
                seen.setdefault((tokens[known], tokens[known + 1]), []).append(known)
            known += 1
        best, at = 0, 0
        if i + 1 < n and tokens[i] in one and (window is None or i - one[tokens[i]] <= window):
            best, at = 1, one[tokens[i]]
        if i + 2 < n:
            places = list(seen.get((tokens[i], tokens[i + 1]), ()))
            for j in reversed(places):
                if window is not None and i - j > window:
                    break
                k = 2
                while i + k < n - 1 and tokens[j + k] == tokens[i + k]:
                    k += 1
                if k > best:
                    best, at = k, j
        out.append((i - at if best else 0, best, tokens[i + best]))
        i += best + 1
    return out


def decode_triples(triples) -> list:
    out: list = []
    for distance, length, symbol in triples:
        for _ in range(length):
            out.append(out[-distance])
        out.append(symbol)
    return out


# ---- compression ---------------------------------------------------------------------


def deflater(gzip: bool = True, level: int = 6):
    return zlib.compressobj(level, zlib.DEFLATED, 31 if gzip else -15)


def compressed_size(data: bytes, codec: str = "gzip") -> int:
    """Bytes after compression: gzip (no name, 18 bytes of frame), raw deflate, bz2, lzma or triples."""
    if codec == "lzma":
        return len(lzma.compress(data))
    if codec == "bz2":
        return len(bz2.compress(data))
    if codec == "sliding":
        return len(encode_triples(data))
    c = deflater(codec == "gzip")
    return len(c.compress(data)) + len(c.flush())


def joint_size(left, size_so_far: int, right: bytes) -> int:
    """Size of left followed by right, from a compressor that has taken in left already."""
    c = left.copy()
    return size_so_far + len(c.compress(right)) + len(c.flush())


def ncd(joint: float, a: float, b: float) -> float:
    """Normalised compression distance of three sizes; nothing against nothing is 0."""
    return (joint - min(a, b)) / max(a, b) if max(a, b) else 0.0


# ---- spectra -------------------------------------------------------------------------


#: The base of multi-level series.  It is irrational: no sum of whole multiples of its powers equals another, so
#: symbols and levels do not mix, which the reference has from bases above the number of symbols.
BASE = (3 + math.sqrt(5)) / 2


def level_base(symbols: int, deepest: int, wide: bool = False) -> float:
    """The base of multi-level series over so many symbols and levels; wide: above all codes.

    If the deepest level would fall below the precision of a double, it is the largest base at which it does
    not, so that no structure is lost in deep documents.
    """
    base = max(2.0, symbols + 1.0) if wide else BASE
    room = 42 - math.log2(max(2, symbols))
    return base if deepest * math.log2(base) <= room else 2 ** (room / deepest)


def document_series(names: list[float], parents: list[int], depths: list[int], mode: str, base: float, signed: bool) -> np.ndarray:
    """The time series of a document from the codes of its nodes in document order.

    trivial: code by code; linear: running sums; multilevel: each code weighed by base to minus its
    depth, plus those of its ancestors.  signed: closings count too, as negative codes.
    """
    if signed:
        events: list[int] = []  # nodes as they open, and ~nodes as they close
        stack: list[int] = []
        for i, p in enumerate(parents):
            while stack and stack[-1] != p:
                events.append(~stack.pop())
            events.append(i)
            stack.append(i)
        events += [~i for i in reversed(stack)]
    else:
        events = list(range(len(names)))
    if mode == "multilevel":
        own, above = [0.0] * len(names), [0.0] * len(names)
        for i, (c, p, d) in enumerate(zip(names, parents, depths)):
            own[i] = c * base**-d
            above[i] = above[p] + own[p] if p >= 0 else 0.0
        return np.array([above[e] + own[e] if e >= 0 else above[~e] - own[~e] for e in events], float)
    s = np.array([names[e] if e >= 0 else -names[~e] for e in events], float)
    return np.cumsum(s) if mode == "linear" else s


def magnitudes(series: np.ndarray, grid: int, interp: str = "pad") -> np.ndarray:
    """|transform| at frequencies 1 to grid / 2 of a common grid.

    pad: zero-padding to grid samples, which is trigonometric interpolation; linear: the
    series' own magnitudes, interpolated between its own frequencies.
    """
    if grid < 2 or not len(series):
        return np.zeros(grid // 2)
    if interp == "pad":
        return np.abs(np.fft.rfft(series, n=grid))[1 : grid // 2 + 1]
    own = np.abs(np.fft.rfft(series))
    return np.interp(np.arange(1, grid // 2 + 1) / grid, np.arange(len(own)) / len(series), own)


def spectral_distance(a: np.ndarray, b: np.ndarray, interp: str = "pad", grid: int | None = None) -> float:
    grid = grid or len(a) + len(b)
    d = magnitudes(a, grid, interp) - magnitudes(b, grid, interp)
    return float(np.sqrt((d * d).sum()))


def spectrum(series: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(frequencies, magnitudes) of a series' own transform, from 0 to one half."""
    if not len(series):
        return np.zeros(1), np.zeros(1)
    return np.arange(len(series) // 2 + 1) / len(series), np.abs(np.fft.rfft(series))


def interpolated_distance(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Distance of two spectra at all frequencies that either has, 0 excepted, each interpolated between its own."""
    at = np.concatenate([a[0][1:], b[0][1:]])
    d = np.interp(at, *a) - np.interp(at, *b)
    return float(np.sqrt((d * d).sum()))


# ---- shingles ------------------------------------------------------------------------


def shingle_set(tokens: list[str], width: int = 1) -> Counter:
    """Shingles with their numbers; the plain coefficients look at the keys only."""
    return Counter(tuple(tokens[i : i + width]) for i in range(len(tokens) - width + 1))


def shingle_distance(a: Counter, b: Counter, coefficient: str = "jaccard") -> float:
    """One less the overlap; two empty sets are alike.  multiset counts repeated shingles."""
    if not a and not b:
        return 0.0
    if coefficient == "multiset":
        both = sum((a & b).values())
        return 1 - both / (sum(a.values()) + sum(b.values()) - both)
    both = len(a.keys() & b.keys())
    return 1 - (both / (len(a) + len(b) - both) if coefficient == "jaccard" else 2 * both / (len(a) + len(b)))


# ---- subtree edits -------------------------------------------------------------------


class Forest:
    """Trees with equal subtrees shared: each different subtree is one class."""

    def __init__(self):
        self.number: dict = {}
        self.label: list = []
        self.kids: list[tuple] = []
        self.weight: list[int] = []
        self.inside: list[frozenset] = []

    def add(self, names: list[str], parents: list[int]) -> int:
        kids: list[list[int]] = [[] for _ in names]
        cls = [0] * len(names)
        for i in range(len(names) - 1, -1, -1):
            key = (names[i], tuple(reversed(kids[i])))
            if key not in self.number:
                self.number[key] = len(self.label)
                self.label.append(names[i])
                self.kids.append(key[1])
                self.weight.append(1 + sum(self.weight[k] for k in key[1]))
                self.inside.append(frozenset([self.number[key]]).union(*(self.inside[k] for k in key[1])))
            cls[i] = self.number[key]
            if parents[i] >= 0:
                kids[parents[i]].append(cls[i])
        return cls[0] if names else -1


class SubtreeEdit:
    """Cheapest script of relabelling, inserting and deleting nodes, inserting and deleting subtrees.

    A subtree may be inserted whole only if the source tree has it, deleted whole only if the
    target keeps it; siblings more in the host do no harm.  costs: relabel, insert, delete,
    insert tree, delete tree.  subtree_ops=False allows nodes only.
    """

    #: Product of two trees' nodes from which their tables are filled many at a time, and cells from which a class's are.
    LARGE, FEW_CELLS = 65_536, 512
    #: Cells of tables that are filled at a time, and of what is kept for them.
    CELLS, KEPT = 1 << 16, 1 << 22

    def __init__(self, forest: Forest, costs=(1.0, 1.0, 1.0, 1.0, 1.0), subtree_ops: bool = True):
        self.f, self.costs, self.ops = forest, costs, subtree_ops
        #: Sums and differences of such costs are exact in any order.
        self.exact = all(float(c * 1024).is_integer() for c in costs)
        self.held: dict = {}
        self.hosts: dict = {}
        #: Cells of dynamic programming so far.
        self.cells = 0
        sys.setrecursionlimit(max(sys.getrecursionlimit(), 20_000))

    def _at(self, small: int, host: int) -> bool:
        """Whether small occurs with its root on host's root."""
        if small == host:
            return True
        got = self.held.get((small, host))
        if got is None:
            f = self.f
            got = f.label[small] == f.label[host] and f.weight[small] <= f.weight[host]
            if got:
                hosts = iter(f.kids[host])
                got = all(any(self._at(k, h) for h in hosts) for k in f.kids[small])
            self.held[small, host] = got
        return got

    def _labelled(self, root: int) -> dict:
        """The classes of a tree by their labels."""
        if root not in self.hosts:
            own = self.hosts[root] = {}
            for c in sorted(self.f.inside[root]):
                own.setdefault(self.f.label[c], []).append(c)
        return self.hosts[root]

    def _whole(self, cls: int, root: int, single: float, tree: float, memo: dict) -> float:
        """Cost to insert (or delete) the whole subtree; root: the tree that must have it to do so at once."""
        got = memo.get(cls)
        if got is None:
            got = single + sum(self._whole(k, root, single, tree, memo) for k in self.f.kids[cls])
            if self.ops and tree < got and (cls in self.f.inside[root] or any(self._at(cls, h) for h in self._labelled(root).get(self.f.label[cls], ()))):
                got = tree
            memo[cls] = got
        return got

    def distance(self, a: int, b: int) -> float:
        f, (relabel, ins, dele, ins_tree, del_tree) = self.f, self.costs
        if a < 0 or b < 0:
            return 0.0 if a == b else (f.weight[b] * ins if a < 0 else f.weight[a] * dele)
        grow: dict = {}
        cut: dict = {}
        memo: dict = {}

        def match(x: int, y: int) -> float:
            if x == y:
                return 0.0
            got = memo.get((x, y))
            if got is not None:
                return got
            self.cells += (len(f.kids[x]) + 1) * (len(f.kids[y]) + 1)
            row = [0.0]
            for k in f.kids[y]:
                row.append(row[-1] + self._whole(k, a, ins, ins_tree, grow))
            for i in f.kids[x]:
                gone = self._whole(i, b, dele, del_tree, cut)
                new = [row[0] + gone]
                for n, j in enumerate(f.kids[y]):
                    new.append(min(row[n + 1] + gone, new[-1] + grow[j], row[n] + match(i, j)))
                row = new
            got = memo[x, y] = row[-1] + (relabel if f.label[x] != f.label[y] else 0.0)
            return got

        return self._by_class(a, b, match, memo, grow, cut) if self.exact and f.weight[a] * f.weight[b] >= self.LARGE else match(a, b)

    def _by_class(self, a: int, b: int, match, memo: dict, grow: dict, cut: dict) -> float:
        """match(a, b), whose tables are filled class by class of a, from below, at once for all classes of b that a
        class meets.  A row of a table is kept less the cost to insert all children so far, so that inserting costs
        nothing and a running minimum carries it on."""
        f, (relabel, ins, dele, ins_tree, del_tree) = self.f, self.costs
        kinds: dict = {}
        meets: dict = {a: {b}}
        for x in sorted(f.inside[a], reverse=True):  # a class has a higher number than what is in it
            ys = meets.get(x, set()) - {x}
            if ys:
                below = set().union(*(kinds.setdefault(y, frozenset(f.kids[y])) for y in ys))
                for i in set(f.kids[x]):
                    meets.setdefault(i, set()).update(below)
        plans: dict = {}
        kept = 0
        for x in sorted(meets):
            ys, kids = frozenset(meets.pop(x) - {x}), f.kids[x]
            cells = len(kids) * sum(len(f.kids[y]) for y in ys)
            if cells < self.FEW_CELLS:
                for y in ys:
                    match(x, y)
                continue
            if ys not in plans:
                size = sum(len(f.kids[y]) for y in ys)
                if kept + size > self.KEPT:
                    plans, kept = {}, 0
                kept += size
                plans[ys] = self._plan(ys, {j: self._whole(j, a, ins, ins_tree, grow) for y in ys for j in kinds[y]})
            targets, added, groups = plans[ys]
            self.cells += (len(kids) + 1) * sum(len(f.kids[y]) + 1 for y in ys)
            gone = {i: self._whole(i, b, dele, del_tree, cut) for i in set(kids)}
            net = {i: np.append(np.array([0.0 if i == j else memo[i, j] for j in targets]) - added, np.inf) for i in gone}
            for members, lengths, at, total, plain in groups:
                if plain and len(gone) <= 1:  # equal children against equal children: as many pairs as can be, or none
                    value = total + sum(map(gone.__getitem__, kids))
                    for i in gone:
                        value += np.minimum(0.0, np.minimum(len(kids), lengths) * np.where(lengths > 0, net[i][at[:, 0]] - gone[i], 0.0))
                else:
                    row, known = np.zeros((len(members), at.shape[1] + 1)), {}
                    for i in kids:
                        pair = known.get(i)
                        if pair is None:
                            pair = net[i][at]
                            if (len(known) + 1) * pair.size <= self.KEPT:
                                known[i] = pair
                        new = row + gone[i]
                        np.minimum(new[:, 1:], row[:, :-1] + pair, out=new[:, 1:])
                        row = np.minimum.accumulate(new, axis=1)
                    value = row[np.arange(len(members)), lengths] + total
                for y, v in zip(members, value.tolist()):
                    memo[x, y] = v + (relabel if f.label[x] != f.label[y] else 0.0)
        return match(a, b)

    def _plan(self, ys: frozenset, grow: dict) -> tuple[list, np.ndarray, list]:
        """(classes of the children of ys, costs to insert them, groups): each group's members are alike in length, and
        in whether all children of a member are equal; its children are places in the first list, past its end where there are none."""
        targets = sorted(grow)
        place = {j: n for n, j in enumerate(targets)}
        added = np.array([grow[j] for j in targets])
        sums = np.append(added, 0.0)
        own = sorted((len(set(self.f.kids[y])) > 1, len(self.f.kids[y]), y) for y in ys)
        groups, start = [], 0
        while start < len(own):
            end, used = start + 1, own[start][1] + 1
            while end < len(own) and own[end][0] == own[start][0]:
                used += own[end][1] + 1
                if (end + 1 - start) * (own[end][1] + 1) > min(self.CELLS, used * 1.1 + 512):
                    break
                end += 1
            members = [y for *_, y in own[start:end]]
            at = np.full((len(members), max(1, own[end - 1][1])), len(targets), np.int32)
            for n, y in enumerate(members):
                at[n, : len(self.f.kids[y])] = [place[j] for j in self.f.kids[y]]
            groups.append((members, np.array([len(self.f.kids[y]) for y in members]), at, sums[at].sum(axis=1), not own[start][0]))
            start = end
        return targets, added, groups
