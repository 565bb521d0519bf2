"""Measures of whole views that one scan of the records gives, without shuffling nodes."""

import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from treestore import measures, store
from treestore.baselines import indexes
from treestore.operators import blocks as B
from treestore.operators import number
from treestore.operators.index import merge_partials, pointers
from treestore.operators.number import Numbered
from treestore.queries import QUERIES
from treestore.sources.corpora import CORPORA
from treestore.store import store_of
from treestore.workloads import SHARES, cut_points


@pytest.mark.parametrize("corpus, key", [("order_book_sparse", "index_node"), ("line_table", "name")])
def test_sizes_of_one_scan_are_those_of_the_blocks(spark, small, corpus, key):
    """All ways of cutting in one scan count what blocks cut from the nodes do; every index node has a stream of its own."""
    made = Numbered(spark, CORPORA[corpus](spark, small))
    sums = made.cut_sizes([("records", 100), ("bytes", 1024)], key)
    assert "hashpartitioning" not in sums._jdf.queryExecution().executedPlan().toString()
    got = {r[0]: tuple(r)[1:] for r in sums.groupBy("cut").agg(F.sum("blocks"), F.sum("comp_bytes"), F.sum("raw")).collect()}
    idx_of = {r["cls"]: r["idx"] for r in pointers(merge_partials(made.partials())).collect()}
    values = B.decode(made.blocks(idx_of, "gzip").where("vmin is not null"), want=("idx", "anc", "doc_id", "value"))
    if key == "index_node":
        values = values.withColumn("eid", F.dense_rank().over(Window.orderBy("idx")))
    for k, mode in enumerate(("count", "bytes")):
        cut = B.cut_blocks(values, mode, max_records=100, max_bytes=1024)
        assert got[k] == tuple(cut.agg(F.count(F.lit(1)), F.sum("comp_bytes"), F.sum("raw_bytes")).first())


def test_bisimulation_of_the_index_is_that_of_the_nodes(spark, small):
    """Refining the index gives the blocks that refining all nodes does, as index rows with the same sizes; here it has fewer than the index."""
    for corpus, fewer in (("geo", False), ("order_book_sparse", True)):
        s = store_of(spark, small, corpus)
        held = indexes.index_rows(s.msi)
        rows = lambda nodes, blocks: sorted(map(tuple, indexes.block_tree(nodes, blocks).collect()))
        got = rows(held, indexes.fb_of_index(s.msi))
        assert got == rows(held, indexes.fb_index(held)) == rows(s.nodes, indexes.fb_index(s.nodes)) and sum(r[3] for r in got) == s.nodes.count()
        assert len(got) < s.msi.count() if fewer else len(got) <= s.msi.count()


def test_the_bisimulation_query_makes_no_store(spark, small, monkeypatch):
    monkeypatch.setattr(store, "_stores", {})
    monkeypatch.setattr(store.Store, "create", lambda *_: 1 / 0)
    assert QUERIES["fb_index_feed"](spark, small).first()["blocks"] > 1
    assert {r["corpus"] for r in measures.acceleration(spark, small, ("feed",)).collect()} == {"feed"}


@pytest.mark.parametrize("corpus, equiv", [("prose_tree", "ordered"), ("trade_sparse", "ordered"), ("order_book_sparse", "set"), ("web", "ordered")])
def test_sizes_of_records_are_those_of_the_index(spark, small, monkeypatch, corpus, equiv):
    """Sizes and names come from a scan of the records alone, whatever the folder forgets, and are those of the whole store."""
    records = CORPORA[corpus](spark, small)
    s = store_of(spark, small, corpus, equiv)
    monkeypatch.setattr(number, "SIZED_CLASSES", 50)
    want = s.msi.agg(F.sum("n_ext"), F.count(F.lit(1)), F.max("depth")).first()
    assert tuple(number.index_size(records, equiv).first()) == tuple(want)
    counts = lambda df: sorted(map(tuple, df.collect()))
    assert counts(number.name_counts(records)) == counts(s.msi.groupBy("name").agg(F.sum("n_ext")))
    with pytest.raises(ValueError):
        number.index_size(records, "branch")


def test_prose_sizes_make_no_store(spark, small, monkeypatch):
    monkeypatch.setattr(store, "_stores", {})
    monkeypatch.setattr(store.Store, "create", lambda *_: 1 / 0)
    counted = sum(r["n"] for r in QUERIES["names_prose_tree"](spark, small).collect())
    assert QUERIES["msi_size_prose_tree"](spark, small).first()["nodes"] == counted


@pytest.mark.parametrize("text", ["//s[wt/wh]", "//wa[not(descendant::wt)]", "//doc[count(s) > 20]/s/*"])
def test_selection_by_joins_folds_nothing(spark, small, monkeypatch, text):
    """The prose queries number texts laid out as they came, and select what the index does, without one."""
    want = sorted(map(tuple, store_of(spark, small, "prose_tree").query(text).select("nid", "name").collect()))
    assert "tree" not in CORPORA["prose"](spark, small).df.columns
    monkeypatch.setattr(number.Numbering, "codes", lambda *_: 1 / 0)
    monkeypatch.setattr(number, "PLAIN_NODES", 3000)
    assert sorted(map(tuple, store.select_in(spark, small, "prose_tree", text).collect())) == want and want


@pytest.mark.parametrize("corpus, name", [("order_book", "total"), ("line_table", "@ID")])
def test_stream_of_one_name(spark, small, monkeypatch, corpus, name):
    """The values of one name, taken from the records, are those of the store; nothing is folded."""
    s = store_of(spark, small, corpus)
    want = sorted(map(tuple, B.streams(s.nodes).where(F.col("eid") == s.names.index(name) + 1).select("eid", "nid", "value").collect()))
    monkeypatch.setattr(number.Numbering, "codes", lambda *_: 1 / 0)
    monkeypatch.setattr(number, "PLAIN_NODES", 500)
    got = Numbered(spark, CORPORA[corpus](spark, small)).stream(name).select("eid", "nid", "value")
    assert sorted(map(tuple, got.collect())) == want and want


def test_stream_of_one_name_lays_out_no_trees(spark, small, monkeypatch):
    """Only sizes, names and the one name's values are laid out."""
    monkeypatch.setattr(number, "laid_out", lambda *_: 1 / 0)
    assert Numbered(spark, CORPORA["order_book"](spark, small)).stream("total").count() == spark.read.parquet(f"{small}/orders.parquet").count()


@pytest.mark.parametrize("n", [0, 1, 7, 999, 1000])
def test_cut_points_by_counts(spark, monkeypatch, n):
    """Exact percentiles without a task that holds all numbers: equal ones, nulls and an empty column too."""
    values = spark.range(n).select((F.xxhash64("id") % 401).cast("decimal(38,6)").alias("x")).union(spark.range(3).select(F.lit(None).cast("decimal(38,6)")))
    flat = [q for qs in SHARES.values() for q in qs]
    want = list(values.agg(*[F.expr(f"percentile_disc({q}) WITHIN GROUP (ORDER BY x)").alias(f"q{k}") for k, q in enumerate(flat)]).first())
    monkeypatch.setattr(F, "expr", lambda *_: 1 / 0)
    got = cut_points(values)
    assert [x for g in SHARES for x in got[g]] == want and list(got) == list(SHARES)
