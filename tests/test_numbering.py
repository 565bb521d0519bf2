"""Records are laid out as they came, numbered in bounded runs, and cut into blocks without shuffling nodes."""

import pyarrow as pa
import pytest

from treestore.functions.values import python_number
from treestore.operators.blocks import numeric_zone
from treestore.operators.number import Numbered, runs
from treestore.sources.corpora import CORPORA
from treestore.store import Store

TREE = pa.list_(pa.struct([("d", pa.int32()), ("name", pa.string()), ("v", pa.string())]))


def test_runs_are_bounded():
    """No run mixes parts or skips records; only a record that is too large by itself exceeds the bound."""
    sizes, parts, docs = [3, 4, 9, 1, 1, 2, 0, 5], [0, 0, 0, 0, 0, 1, 1, 1], [0, 1, 2, 3, 4, 9, 10, 11]
    trees = [[{"d": 0, "name": "a", "v": None}] * n for n in sizes]
    batch = pa.RecordBatch.from_arrays([pa.array(parts, pa.int32()), pa.array(docs, pa.int64()), pa.array(docs, pa.int64()), pa.array(trees, TREE)], ["part_id", "doc_id", "base", "tree"])
    got = [r.column(1).to_pylist() for r in runs([batch], 8)]
    assert sum(got, []) == docs
    assert [sum(sizes[docs.index(d)] for d in r) for r in got] == [7, 9, 2, 7]


@pytest.mark.parametrize("corpus", ["trade", "order_book_sparse", "line_table", "feed"])
def test_trees_are_made_after_the_shuffles(spark, small, corpus):
    records = CORPORA[corpus](spark, small)
    assert "tree" not in records.df.columns and records.with_trees().columns == [*records.keys, "tree"]


def test_blocks_are_cut_without_a_shuffle(spark, small):
    """The store of a view with a small index writes no node table, and all nodes are in its blocks."""
    records = CORPORA["trade"](spark, small)
    made = Numbered(spark, records)
    body = made.rows.mapInArrow(made.work.partials, "cls string, pcls string, eid int, name string, depth int, rep_nid bigint, n_ext bigint")
    plan = body._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning" not in plan and "rangepartitioning" not in plan
    s = Store.create(spark, records)
    assert s._nodes is None
    assert s.nodes.count() == s.msi.agg({"n_ext": "sum"}).first()[0] == 70052


def test_zone_of_dates_and_numbers():
    values = ["1995-01-01 00:00:00", "12/5", "0x10", "1e3", " $5 ", "7 %", "inf", "nan", "-2.5", "٣", "1,5"]
    numbers = [x for x in map(python_number, values) if x is not None]
    assert numeric_zone(pa.array(values)) == (min(numbers), max(numbers))
    assert numeric_zone(pa.array(values[:2])) == (None, None)


def test_large_index_writes_the_same_nodes(spark, small, monkeypatch):
    """An index that is too large to broadcast takes the node table; nodes and index are the same."""
    import treestore.store

    records = CORPORA["geo"](spark, small)
    s = Store.create(spark, records)
    monkeypatch.setattr(treestore.store, "BROADCAST_ROWS", 0)
    big = Store.create(spark, records)
    assert s._nodes is None and big._nodes is not None
    columns = ["doc_id", "nid", "pnid", "depth", "eid", "name", "anc", "idx", "value"]
    rows = lambda x: sorted(map(tuple, x.nodes.select(*columns).collect()), key=lambda r: r[1])
    assert rows(s) == rows(big) and len(rows(s)) == s.msi.agg({"n_ext": "sum"}).first()[0]
