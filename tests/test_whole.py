"""Whole jobs: nothing of the tables is left out."""

import re

import pytest
from pyspark.sql import functions as F

from treestore.baselines import indexes
from treestore.plans.distributed import NodeSelector
from treestore.plans.language import UnsupportedQuery, parse
from treestore.queries import QUERIES
from treestore.store import store_of


def test_prose_has_all_words(spark, small):
    """Every English word of every length and place is a node of the prose queries."""
    want = {"corpus": 1}
    for r in spark.read.parquet(f"{small}/documents.parquet").where("lang = 'en'").select("text").collect():
        want["doc"] = want.get("doc", 0) + 1
        want["s"] = want.get("s", 0) + sum(x.strip(" ") != "" for x in re.split(r"[\n.]", r["text"]))
        for w in re.findall("[a-z]+", r["text"].lower()):
            want[f"w{w[0]}"] = want.get(f"w{w[0]}", 0) + 1
    assert {r["name"]: r["n"] for r in QUERIES["names_prose_tree"](spark, small).collect()} == want
    size = QUERIES["msi_size_prose_tree"](spark, small).first()
    assert size["nodes"] == sum(want.values()) and size["depth"] <= 33
    trip = QUERIES["expand_roundtrip_prose_tree"](spark, small).first()
    assert trip["nodes"] == sum(want.values()) and trip["mismatches"] == 0


@pytest.mark.parametrize("text", ["//wt/wh", "//s[wt/wh]", "//wo//wt\\\\s", "//doc[count(s) > 20]/s/*", "//wa[not(descendant::wt)]", "//s[(count(wt) = 0) and not(wo)]"])
def test_selection_without_index(spark, small, text):
    """Joins on the nodes select what the index on the driver does."""
    s = store_of(spark, small, "prose_tree")
    ids = lambda df: sorted(r["nid"] for r in df.collect())
    got = ids(s.select(text, most=0))
    assert got == ids(s.query(text)) and got


def test_selection_without_index_refuses_values(spark, small):
    with pytest.raises(UnsupportedQuery):
        NodeSelector(store_of(spark, small, "geo").nodes).select(parse("//supplier[acctbal > 0]").path)


@pytest.mark.parametrize("name, table, key", [("ops_join_asof", "events", "event_id"), ("locate_line_table", "lineitem", None)])
def test_all_rows_are_answered(spark, small, name, table, key):
    n = spark.read.parquet(f"{small}/{table}.parquet").count()
    out = QUERIES[name](spark, small)
    assert out.count() == (n if key else 11 * n + 1)


def test_range_and_asof_by_brute_force(spark, tmp_path):
    """One hot price, equal parts' prices, one hot day, events before every order; nothing is left out."""
    from datetime import datetime, timedelta

    day = datetime(1995, 3, 1)
    parts = [(k, 900.0 + (k % 7) * 30.0) for k in range(1, 90)]
    prices = [910.0] * 300 + [900.0 + k for k in range(250)]
    orders = [day + timedelta(hours=5 * k) for k in range(40)] + [day + timedelta(days=70)]
    events = [(k, day + timedelta(minutes=97 * k - 500)) for k in range(1200)]
    for name, rows, schema in (("part", parts, "p_partkey long, p_retailprice double"), ("lineitem", [(x,) for x in prices], "l_extendedprice double"), ("orders", [(x,) for x in orders], "o_orderdate timestamp_ntz"), ("events", events, "event_id long, ts timestamp_ntz")):
        spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/{name}.parquet")
    want = {k: sum(p <= x <= p + 50 for x in prices) for k, p in parts}
    assert {r["p_partkey"]: r["n"] for r in QUERIES["ops_join_range"](spark, str(tmp_path)).collect()} == want
    want = {k: max((o for o in orders if o <= t), default=None) for k, t in events}
    assert {r["event_id"]: r["last_order"] for r in QUERIES["ops_join_asof"](spark, str(tmp_path)).collect()} == want


def test_indexes_of_a_deep_tree(spark):
    """A chain of equal names has a block for each level, however deep; a cap that is reached is an error."""
    n = 70
    chain = spark.createDataFrame([(k, k - 1, "a") for k in range(1, n + 1)], "nid long, pnid long, name string").coalesce(1)
    assert indexes.one_index(chain).select("block").distinct().count() == n
    pairs = spark.createDataFrame([(k, k // 2, "a") for k in range(1, 16)], "nid long, pnid long, name string").coalesce(1)
    assert indexes.fb_index(pairs).select("block").distinct().count() == 4
    for make in (indexes.one_index, indexes.fb_index):
        with pytest.raises(RuntimeError):
            make(chain, 3)
