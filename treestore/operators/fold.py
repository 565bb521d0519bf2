"""Folding of equal sibling subtrees, on one record or one small tree at a time.

A record is its nodes' depths and names in document order. `Folder.classes` gives every node a class: two
nodes are in one class exactly if repeated merging of equivalent siblings puts them in one index node. A node's shape is
its name with the distinct shapes of its children; its class follows from its parent's class and its shape.
"""

from __future__ import annotations

import hashlib

import numpy as np

EQUIVALENCES = ("ordered", "set", "branch")
#: Lists of children's shapes of at most so many bytes are kept.
LIST_BYTES = 4000


class Folder:
    """Interned shapes and classes; `order` ranks names among siblings (default: by the name itself)."""

    def __init__(self, equiv: str = "ordered", order=None):
        if equiv not in EQUIVALENCES:
            raise ValueError(f"equiv must be one of {EQUIVALENCES}")
        self.equiv, self.order = equiv, order or (lambda name: name)
        self.shapes: dict[tuple, int] = {}
        self.shape_text: list[str] = []
        self.shape_branches: list[tuple] = []
        self.class_of: dict[tuple[str, int], str] = {}
        self.known: dict[tuple, int] = {}
        self.texts: list[str] = []
        self.code_of: dict[str, int] = {}
        self.shape_name: list[str] = []
        self.lists: dict[tuple[str, bytes], int] = {}
        self.pairs: dict[tuple[int, int], int] = {}
        self.counters = {"nodes": 0, "merges": 0, "max_stack": 0, "lookups": 0}

    def shape(self, name: str, children: list[tuple[str, int]]) -> int:
        """Id of a shape, from (name, shape) of the distinct children by first arrival."""
        rank = self.order
        if self.equiv == "set":
            children = sorted(children, key=lambda c: (rank(c[0]), self.shape_text[c[1]]))
        else:
            children = sorted(children, key=lambda c: rank(c[0]))
        kids = tuple(s for _, s in children)
        if self.equiv == "branch":
            branches = tuple((name, *b) for s in kids for b in self.shape_branches[s]) or ((name,),)
            key = ("", branches)
        else:
            branches, key = (), (name, kids)
        held = self.shapes.get(key)
        if held is None:
            held = self.shapes[key] = len(self.shape_text)
            text = repr(branches) if self.equiv == "branch" else f"{name}({','.join(self.shape_text[s] for s in kids)})"
            self.shape_text.append(hashlib.md5(text.encode()).hexdigest())
            self.shape_branches.append(branches)
            self.shape_name.append(name)
        return held

    def listed(self, name: str, kids: bytes) -> int:
        """Id of the shape of a node from the shapes of all its children, as 32-bit integers in order; short lists are kept."""
        held = self.lists.get((name, kids))
        if held is None:
            held = self.shape(name, [(self.shape_name[k], k) for k in dict.fromkeys(np.frombuffer(kids, np.int32).tolist())])
            if len(kids) <= LIST_BYTES:
                self.lists[name, kids] = held
        return held

    def code(self, parent: int, shape: int, above: str) -> int:
        """Position in `texts` of a node's class, from that of its parent's (-1: `above`, of the record's parent) and its shape."""
        held = self.pairs.get((parent, shape))
        if held is None:
            cls = hashlib.md5(f"{self.texts[parent] if parent >= 0 else above}/{self.shape_text[shape]}".encode()).hexdigest()
            held = self.pairs[parent, shape] = self.code_of.setdefault(cls, len(self.texts))
            if held == len(self.texts):
                self.texts.append(cls)
        return held

    def shapes_of(self, depths: list[int], names: list[str]) -> list[int]:
        """One scan with a stack of open elements; a closing element looks its shape up among its closed siblings.

        A name with its children's distinct shapes by arrival is looked up as it is, and sorted only when it is new; a leaf is never put on the stack.
        """
        out, n = [0] * len(depths), len(depths)
        places: list[int] = []
        levels: list[int] = []
        kids: list[dict[int, str]] = []  # shapes of closed children, in order of arrival
        known, lookups, merges, deepest = self.known, 0, 0, self.counters["max_stack"]
        for i in range(n + 1):
            depth = depths[i] if i < n else -1
            while places and levels[-1] >= depth:
                levels.pop()
                at, closed = places.pop(), kids.pop()
                name = names[at]
                s = known.get(key := (name, *closed))
                if s is None:
                    s = known[key] = self.shape(name, [(x, k) for k, x in closed.items()])
                out[at] = s
                if kids:
                    lookups += 1
                    if s in kids[-1]:
                        merges += 1
                    else:
                        kids[-1][s] = name
            if i == n:
                break
            if len(places) >= deepest:
                deepest = len(places) + 1
            if i + 1 < n and depths[i + 1] > depth:
                places.append(i), levels.append(depth), kids.append({})
                continue
            name = names[i]
            s = known.get((name,))
            if s is None:
                s = known[(name,)] = self.shape(name, [])
            out[i] = s
            if kids:
                lookups += 1
                if s in kids[-1]:
                    merges += 1
                else:
                    kids[-1][s] = name
        self.counters |= {"nodes": self.counters["nodes"] + n, "merges": self.counters["merges"] + merges, "lookups": self.counters["lookups"] + lookups, "max_stack": deepest}
        return out

    def size(self, depths: list[int], names: list[str], above: str = "") -> tuple[str, int]:
        """Class of a record's root, and how many classes its nodes have: they are told apart by parent's number and shape, only the root's is hashed."""
        shapes, path, seen = self.shapes_of(depths, names), [], {}
        for depth, shape in zip(depths, shapes, strict=True):
            del path[depth:]
            path.append(seen.setdefault((path[-1] if path else -1, shape), len(seen)))
        return hashlib.md5(f"{above}/{self.shape_text[shapes[0]]}".encode()).hexdigest(), len(seen)

    def classes(self, depths: list[int], names: list[str], above: str = "") -> list[str]:
        """Class of every node; `above` is the class of the record's parent."""
        shapes, path, out = self.shapes_of(depths, names), [], []
        held = self.class_of
        for depth, shape in zip(depths, shapes, strict=True):
            del path[depth:]
            key = (path[-1] if path else above, shape)
            cls = held.get(key)
            if cls is None:
                cls = held[key] = hashlib.md5(f"{key[0]}/{self.shape_text[shape]}".encode()).hexdigest()
            path.append(cls)
            out.append(cls)
        return out


def fold_tree(depths: list[int], names: list[str], equiv: str = "ordered", order=None) -> dict[str, dict]:
    """Index of one small tree (ids in document order from 1): class to name, depth, parent class, extent."""
    classes, path, out = Folder(equiv, order).classes(depths, names), [], {}
    for i, (d, name, cls) in enumerate(zip(depths, names, classes, strict=True), 1):
        del path[d:]
        held = out.setdefault(cls, {"name": name, "depth": d + 1, "parent": path[-1] if path else None, "extent": []})
        held["extent"].append(i)
        path.append(cls)
    return out


def merge(tree: dict, first: int, second: int) -> dict:
    """Merge two equivalent sibling subtrees of a tree {id: {name, parent, children, extent}}: extents unite node by node, the second goes."""
    if first >= second or tree[first]["parent"] != tree[second]["parent"]:
        raise ValueError("only a later sibling merges into an earlier one")
    if shape_of(tree, first) != shape_of(tree, second):
        raise ValueError("the subtrees are not equivalent")
    tree = {k: {**v, "children": list(v["children"]), "extent": set(v["extent"])} for k, v in tree.items()}
    if (parent := tree[first]["parent"]) is not None:
        tree[parent]["children"].remove(second)
    pairs = [(first, second)]
    while pairs:
        a, b = pairs.pop()
        tree[a]["extent"] |= tree[b]["extent"]
        pairs += zip(in_order(tree, a), in_order(tree, b), strict=True)
        del tree[b]
    return tree


def in_order(tree: dict, at: int) -> list[int]:
    return sorted(tree[at]["children"], key=lambda c: (tree[c]["name"], c))


def shape_of(tree: dict, at: int) -> tuple:
    """Name and ordered child shapes, without folding."""
    done, stack = {}, [(at, False)]
    while stack:
        n, ready = stack.pop()
        if ready:
            done[n] = (tree[n]["name"], tuple(done[c] for c in in_order(tree, n)))
        else:
            stack += [(n, True), *((c, False) for c in tree[n]["children"])]
    return done[at]
