"""The plain node table read by names and columns: joins without an index, the engine on nodes, folding of whole runs."""

import numpy as np
import pytest
from conftest import same

from treestore import store
from treestore.baselines import indexes
from treestore.operators import blocks as B
from treestore.operators import number
from treestore.operators.fold import Folder
from treestore.plans.language import parse
from treestore.queries import ORACLES, QUERIES
from treestore.sources.corpora import CORPORA
from treestore.store import store_of

Q5 = '//customer[(segment = "BUILDING") and orders/order[(total > 400000) and item[(qty ≥ 45) or (discount = 0.1)]]]/@id'


def test_edge_table_reads_the_names_of_its_steps(spark, small, duck):
    """Every scan of the joins takes one name and no more columns than it needs; the answer is the same."""
    s, asked = store_of(spark, small, "trade"), []
    read = indexes.read_of(s)

    def spied(name, columns):
        asked.append((name, columns))
        return read(name, columns)

    got = indexes.edge_table(spied, parse(Q5)).select("name", "value")
    assert {n for n, _ in asked} == {"customer", "segment", "orders", "order", "total", "item", "qty", "discount", "@id"}
    assert not any("anc" in c or "doc_id" in c for _, c in asked)
    same(got, duck.sql(ORACLES["edge_table_q5_trade"]))


def test_node_engine_decodes_the_names_of_its_steps(spark, small, duck, monkeypatch):
    """The engine on plain nodes, where these are decoded, takes the blocks of the names that a query has, and not all parts of them."""
    s, decode, seen = store_of(spark, small, "trade"), B.decode, []

    def spied(blocks, *rest, want=("value", "idx", "anc"), **more):
        seen.append((blocks, want))
        return decode(blocks, *rest, want=want, **more)

    monkeypatch.setattr(B, "decode", spied)
    monkeypatch.setattr(s, "_nodes", None)
    df = QUERIES["engine_nodes_q5_trade"](spark, small)
    names = {s.names.index(n) + 1 for n in ("customer", "segment", "order", "total", "item", "qty", "discount", "@id")}
    assert seen and all("doc_id" not in want and {r["eid"] for r in blocks.select("eid").distinct().collect()} <= names for blocks, want in seen)
    same(df, duck.sql(ORACLES["engine_nodes_q5_trade"]))


def test_partial_index_is_made_once(spark, small, monkeypatch):
    """The pointers read a table, not three scans of the records."""
    pointers, plans = store.pointers, []
    monkeypatch.setattr(store, "pointers", lambda rows: plans.append(rows._jdf.queryExecution().executedPlan().toString()) or pointers(rows))
    store.indexed(spark, CORPORA["geo"](spark, small))
    assert plans and "MapInArrow" not in plans[0]


@pytest.mark.parametrize("equiv", ["ordered", "set", "branch"])
@pytest.mark.parametrize("eid_order", ["name", "first_seen"])
def test_classes_by_levels(equiv, eid_order):
    """Folding a run level by level gives every node the class that a scan with a stack does."""
    names, rng, records = [f"n{9 - k}" for k in range(5)], np.random.default_rng(3), []
    work = number.Numbering(names, (0, 0, 1, 0, 1, 1, "r", 9, [], None, "up"), equiv, eid_order)
    for _ in range(50):
        depths = [0]
        for _ in range(int(rng.integers(0, 40))):
            depths.append(int(rng.integers(1, min(5, depths[-1] + 1) + 1)))
        records.append((depths, [int(rng.integers(0, 2 if rng.random() < 0.8 else 5)) for _ in depths]))
    parents, line = [], []
    depths, place = (np.array([x for r in records for x in r[k]]) for k in (0, 1))
    for i, d in enumerate(depths.tolist()):
        del line[d:]
        parents.append(line[-1] if line else -1)
        line.append(i)
    folder = work.folder()
    got = [folder.texts[k] for k in work.codes(depths, place, np.array(parents), folder)]
    assert got == [c for d, p in records for c in Folder(equiv, work.order).classes(d, [names[k] for k in p], "up")]
