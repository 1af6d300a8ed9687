"""Trees from written tags, and the structure views of trees.

Pure Python over lists: building a tree needs a stack, and a fold over arrays in the JVM copies
the stack and the output at every step, which is quadratic for large documents.  Only the written
tags reach Python, never content.
"""

from __future__ import annotations

import hashlib
import re

from structsim.functions.scan import ATTRIBUTE, VOID

_NAME = re.compile(r"^</?([^\s/>]+)")
_ATTRIBUTE = re.compile(ATTRIBUTE)
_VOID = frozenset(VOID)
#: Elements that a sibling of the same kind closes, and those that bound the search; fixed lists.
_IMPLIED = {"p": {"p"}, "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
_SCOPE = frozenset("html body div table ul ol dl section article td th select".split())
#: Parsed tags that a process remembers: most tags of a collection are written alike.
_REMEMBERED: dict = {}
VIEWS = ("tags", "pairwise", "full_path", "path_hash", "family", "breadth_first")


class Tree:
    """Nodes in document order: names, attribute names, parents, depths and post-order ranks."""

    __slots__ = ("names", "attrs", "parent", "depth", "post", "children")

    def __init__(self):
        self.names, self.attrs, self.parent, self.depth, self.post = [], [], [], [], []
        self.children: list[list[int]] = []

    def open(self, name: str, attrs: tuple, parent: int) -> int:
        node = len(self.names)
        self.names.append(name)
        self.attrs.append(attrs)
        self.parent.append(parent)
        self.depth.append(self.depth[parent] + 1 if parent >= 0 else 1)
        self.post.append(-1)
        self.children.append([])
        if parent >= 0:
            self.children[parent].append(node)
        return node


def _parse(tag: str, html: bool) -> tuple[str, bool, tuple, bool]:
    """Name, whether it closes, attribute names, and whether it has no content, of a written tag."""
    got = _REMEMBERED.get((tag, html))
    if got is None:
        name = _NAME.match(tag)[1]
        closes = tag[1] == "/"
        attrs = () if closes else tuple(a.lower() if html else a for a in _ATTRIBUTE.findall(tag.removesuffix("/>")))
        name = name.lower() if html else name
        got = name, closes, attrs, not closes and (tag.endswith("/>") or html and name in _VOID)
        if len(_REMEMBERED) >= 50_000:
            _REMEMBERED.clear()
        _REMEMBERED[tag, html] = got
    return got


def build(tags: list[str], html: bool = True, attrs: str = "glue") -> Tree:
    """The tree of a document's written tags.

    Void elements close at once, some elements close their like, closings without an opening are
    ignored, and the end closes all.  attrs: 'glue' keeps attribute names with their node, 'child' makes
    each an element of its own, 'drop' forgets them.
    """
    tree, stack, done = Tree(), [], 0

    def close() -> None:
        nonlocal done
        tree.post[stack.pop()] = done
        done += 1

    for tag in tags:
        name, closes, found, empty = _parse(tag, html)
        if closes:
            if any(tree.names[n] == name for n in reversed(stack)):
                while tree.names[stack[-1]] != name:
                    close()
                close()
            continue
        if html and name in _IMPLIED:
            for k in range(len(stack) - 1, -1, -1):
                if tree.names[stack[k]] in _IMPLIED[name]:
                    while len(stack) > k:
                        close()
                    break
                if tree.names[stack[k]] in _SCOPE:
                    break
        stack.append(tree.open(name, found if attrs == "glue" else (), stack[-1] if stack else -1))
        for a in found if attrs == "child" else ():
            stack.append(tree.open("ATTRIB@" + a, (), stack[-1]))
            close()
        if empty:
            close()
    while stack:
        close()
    return tree


def written_tokens(tags: list[str], html: bool = True) -> list[str]:
    """The tags view of the tags as they are written, without repair."""
    out = []
    for tag in tags:
        name, closes, attrs, _ = _parse(tag, html)
        out.append(f"</{name}>" if closes else "<" + " ".join((name, *attrs)) + ">")
    return out


def view(tree: Tree, name: str) -> list[str]:
    """A structure view: tokens of names, with attribute names glued on by '+'."""
    own = ["+".join((n, *a)) for n, a in zip(tree.names, tree.attrs)]
    if name == "tags":
        out: list[str] = []
        open_: list[int] = []
        for i, n in enumerate(tree.names):
            while open_ and open_[-1] != tree.parent[i]:
                out.append(f"</{tree.names[open_.pop()]}>")
            out.append("<" + " ".join((n, *tree.attrs[i])) + ">")
            open_.append(i)
        return out + [f"</{tree.names[i]}>" for i in reversed(open_)]
    if name == "pairwise":
        return [f"{tree.names[p]}/{t}" if p >= 0 else t for p, t in zip(tree.parent, own)]
    if name == "full_path":
        path: list[str] = []
        for n, p in zip(tree.names, tree.parent):
            path.append(f"{path[p]}/{n}" if p >= 0 else n)
        return [f"{path[p]}/{t}" if p >= 0 else t for p, t in zip(tree.parent, own)]
    if name == "path_hash":  # one fixed-size token for each path: linear for deep documents too
        chain: list[str] = []
        out = []
        for n, p, t in zip(tree.names, tree.parent, own):
            above = chain[p] if p >= 0 else ""
            chain.append(hashlib.blake2b(f"{above}/{n}".encode(), digest_size=8).hexdigest())
            out.append(hashlib.blake2b(f"{above}/{t}".encode(), digest_size=8).hexdigest())
        return out
    if name == "family":  # a node comes just before its parent's turn, with its siblings
        order = sorted(range(len(own)), key=lambda i: (tree.post[tree.parent[i]] if tree.parent[i] >= 0 else len(own), i))
        return [own[i] for i in order]
    if name == "breadth_first":
        return [own[i] for i in sorted(range(len(own)), key=lambda i: (tree.depth[i], i))]
    raise ValueError(name)
