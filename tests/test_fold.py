"""Folding: the worked example, equivalence modes, invariants on random trees."""

import random

import pytest

from treestore.operators.fold import Folder, fold_tree, merge, shape_of


def five_auctions():
    """Five records with 2, 0, 1, 0 and 1 bids: (depth, name) in document order."""
    nodes = [(0, "site"), (1, "open_auctions")]
    for bids in (2, 0, 1, 0, 1):
        nodes += [(2, "open_auction"), (3, "@id"), (3, "initial")]
        for _ in range(bids):
            nodes += [(3, "bid"), (4, "date"), (4, "increase")]
        nodes += [(3, "seller"), (4, "@person")]
    return nodes


EIDS = {"site": 1, "open_auctions": 2, "@id": 3, "increase": 9, "open_auction": 17, "bid": 20, "initial": 33, "seller": 69, "@person": 70, "date": 89}


def test_worked_example():
    nodes = five_auctions()
    assert len(nodes) == 39
    index = fold_tree([d for d, _ in nodes], [n for _, n in nodes], order=EIDS.get)
    assert len(index) == 15
    extents = {(v["name"], tuple(v["extent"])) for v in index.values()}
    assert ("open_auction", (3, 19, 32)) in extents and ("open_auction", (14, 27)) in extents
    assert ("bid", (6, 9, 22, 35)) in extents
    parents = {v["parent"] for v in index.values()}
    leaves = {(EIDS[v["name"]], v["extent"][0]) for c, v in index.items() if c not in parents}
    assert leaves == {(3, 4), (9, 8), (89, 7), (33, 5), (70, 13), (3, 15), (33, 16), (70, 18)}


def sizes(tree, equiv):
    return len(fold_tree([d for d, _ in tree], [n for _, n in tree], equiv))


def test_branch_reading_is_coarser():
    tree = [(0, "r"), (1, "a"), (2, "b"), (3, "c"), (3, "d"), (1, "a"), (2, "b"), (3, "c"), (2, "b"), (3, "d")]
    index = fold_tree([d for d, _ in tree], [n for _, n in tree])
    assert sum(v["name"] == "a" for v in index.values()) == 2
    index = fold_tree([d for d, _ in tree], [n for _, n in tree], "branch")
    assert sum(v["name"] == "a" for v in index.values()) == 1


def test_order_matters_only_when_ordered():
    tree = [(0, "r"), (1, "p"), (2, "a"), (3, "x"), (2, "a"), (3, "y"), (1, "p"), (2, "a"), (3, "y"), (2, "a"), (3, "x")]
    assert sizes(tree, "ordered") == 11 and sizes(tree, "set") == 6


def test_deep_and_wide():
    assert sizes([(k, "c") for k in range(1000)], "ordered") == 1000
    assert sizes([(0, "r")] + [(1, "x")] * 100_000, "ordered") == 2
    folder = Folder()
    folder.classes(list(range(50)), ["c"] * 50)
    assert folder.counters["max_stack"] == 50


def random_tree(rng, n):
    out = [(0, "r")]
    while len(out) < n:
        out.append((rng.randint(1, out[-1][0] + 1), rng.choice("abc")))
    return out


def as_tree(nodes):
    tree, path = {}, []
    for i, (d, name) in enumerate(nodes, 1):
        del path[d:]
        tree[i] = {"name": name, "parent": path[-1] if path else None, "children": [], "extent": {i}}
        if path:
            tree[path[-1]]["children"].append(i)
        path.append(i)
    return tree


@pytest.mark.parametrize("seed", range(60))
def test_equals_random_merging(seed):
    """Merging equivalent siblings in any order to a fixpoint gives the classes' partition."""
    rng = random.Random(seed)
    nodes = random_tree(rng, rng.randint(2, 26))
    tree = as_tree(nodes)
    while True:
        pairs = [(a, b) for v in tree.values() for a in v["children"] for b in v["children"] if a < b and shape_of(tree, a) == shape_of(tree, b)]
        if not pairs:
            break
        tree = merge(tree, *rng.choice(pairs))
    brute = {frozenset(v["extent"]) for v in tree.values()}
    index = fold_tree([d for d, _ in nodes], [n for _, n in nodes])
    assert brute == {frozenset(v["extent"]) for v in index.values()}


def test_merge_refuses():
    tree = as_tree([(0, "r"), (1, "a"), (1, "b")])
    with pytest.raises(ValueError):
        merge(tree, 2, 3)
    with pytest.raises(ValueError):
        merge(tree, 3, 2)
