"""SQL surface: functions, table functions, the data source, distributed selection, bitmaps of matches."""

import pytest
from pyspark.sql import functions as F

from treestore.functions.registered import register
from treestore.operators.blocks import matched_bitmaps
from treestore.plans.distributed import closure, distributed
from treestore.plans.language import parse
from treestore.plans.select import on_index
from treestore.sources.datasource import register_source
from treestore.store import store_of


def test_functions(spark):
    register(spark)
    r = spark.sql("SELECT gunzip_block(gzip_block(array('a', 'é', NULL))) AS t, locate_nid(7, array(3, 7, 9)) AS k, locate_nid(8, array(3, 7, 9)) AS none").first()
    assert (r["t"], r["k"], r["none"]) == ("aé", 1, None)
    rows = spark.sql("SELECT * FROM tokenize_markup('<p a=\"1\">x</p>')").collect()
    assert [(x["kind"], x["name"], x["value"]) for x in rows] == [("start", "p", None), ("start", "@a", "1"), ("end", "@a", None), ("text", "", "x"), ("end", "p", None)]


def test_tree_query(spark, small):
    register(spark)
    s = store_of(spark, small, "geo")
    s.nodes.where("doc_id >= 0").select("doc_id", "nid", "pnid", "eid", "name", "value").createOrReplaceTempView("geo_nodes")
    got = spark.sql("SELECT nid FROM tree_query(TABLE(geo_nodes) PARTITION BY (doc_id), '/region/nation[supplier[acctbal > 5000]]/name')").collect()
    assert sorted(r["nid"] for r in got) == sorted(r["nid"] for r in s.query("/world/region/nation[supplier[acctbal > 5000]]/name").collect())


def test_data_source(spark, small, tmp_path):
    s = store_of(spark, small, "passages")
    s.save(str(tmp_path / "p"))
    register_source(spark)
    df = spark.read.format("treestore").option("path", str(tmp_path / "p")).load()
    eid = s.names.index("text") + 1
    some = spark.read.format("treestore").option("path", str(tmp_path / "p")).option("eids", str(eid)).option("min_nid", 31).option("max_nid", 90).load()
    assert some.where("nid > 30 and nid <= 90").count() == df.where((F.col("eid") == eid) & (F.col("nid") > 30) & (F.col("nid") <= 90)).count()
    want = s.values([eid], structure=False).where("nid > 30 and nid <= 90").select("nid", "value")
    got = df.where((F.col("eid") == eid) & (F.col("nid") > 30) & (F.col("nid") <= 90)).select("nid", "value")
    assert sorted(got.collect()) == sorted(want.collect()) and got.count() > 0
    assert df.count() == s.values(list(range(1, len(s.names) + 1)), structure=False).count()


@pytest.mark.parametrize("text", ["//b//b", "//b.\\\\p", "//p[b/b]", "//p\\\\*", "//article[h1 and not(p/b)]", "/web/page/html/@lang", "//p[not(b)]//a", "//*[a | img]/.", "//a\\p"])
def test_distributed_selection(spark, small, text):
    s = store_of(spark, small, "web")
    assert sorted(r["idx"] for r in distributed(s.msi, parse(text)).collect()) == on_index(s.tree, parse(text)).found


def test_recursive_closure(spark, small):
    s = store_of(spark, small, "geo")
    top = s.msi.where("name = 'region'")
    got = {(r["ctx"], r["idx"]) for r in closure(s.msi, top).collect()}
    assert got == {(t["idx"], d) for t in top.collect() for d in s.tree.descendants(t["idx"])}


def test_bitmaps(spark, small):
    s = store_of(spark, small, "geo")
    found = s.query("//supplier/acctbal[. > 5000]")
    assert matched_bitmaps(found).agg(F.sum("n")).first()[0] == found.count() > 0
