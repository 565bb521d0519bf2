"""Every registered query: those with an SQL twin equal it, the others the reference evaluator, closed forms or the relations that must hold."""

import pytest
from conftest import same
from pyspark.sql import functions as F

from treestore.measures import small_tree
from treestore.operators.fold import Folder
from treestore.plans.language import parse
from treestore.plans.reference import run
from treestore.queries import ORACLES, QUERIES
from treestore.store import store_of

WEB = {f"q{k}_web": t for k, t in enumerate(("//a/@href", '//html/@lang[. = "en"]', '//p[. ≥ "T"]', "//article[h1 and not(p/b)]", "count(//li/a)"), 1)}


def reference(spark, small, name, rows):
    """Path queries on the pages by the reference evaluator on the whole tree."""
    s, query = store_of(spark, small, "web"), parse(WEB[name])
    tree = small_tree(s)
    want = run(tree, query)
    if query.form == "aggregate":
        assert float(rows[0][0]) == float(want) > 0
    else:
        assert sorted((r["nid"], r["name"], r["value"]) for r in rows) == sorted((n, tree.name[n], tree.value[n]) for n in want)


def folded(spark, small, name, rows):
    """Index sizes from folding the whole tree in one piece."""
    corpus, _, equiv = name.removeprefix("msi_size_").partition("_sparse_")
    s = store_of(spark, small, corpus + "_sparse" * bool(equiv), equiv or "ordered") if "prose" not in name else store_of(spark, small, "prose")
    nodes = s.nodes.select("depth", "nid", "name").orderBy("nid").collect()
    folder = Folder(equiv or "ordered")
    classes = folder.classes([r["depth"] - 1 for r in nodes], [r["name"] for r in nodes], "")
    assert (rows[0]["nodes"], rows[0]["index_nodes"]) == (len(nodes), len(set(classes)))


def lossless(spark, small, name, rows):
    assert rows[0]["mismatches"] == 0 and rows[0]["nodes"] > 1


def ratios(spark, small, name, rows):
    got = {r["method"]: r["comp_bytes"] for r in rows}
    assert got["msi"] < got["msi_with_index"] and got["whole_file"] < got["text"] and got["item"] < got["text"]
    if got["text"] > 400_000:  # beyond that the files' own frames do not matter
        assert got["msi_with_index"] < got["text"]


def block_sizes(spark, small, name, rows):
    for unit in ("records", "bytes"):
        held = sorted((r["size"], r["blocks"], r["comp_bytes"]) for r in rows if r["unit"] == unit)
        assert [b for _, b, _ in held] == sorted((b for _, b, _ in held), reverse=True) and held[0][2] >= held[-1][2]


def visits(spark, small, name, rows):
    assert all(r["visits_pruned"] <= r["visits_unpruned"] for r in rows) and rows[3]["visits_pruned"] * 5 < rows[3]["visits_unpruned"]


def seconds(spark, small, name, rows):
    for r in rows:
        assert all(v is None or v >= 0 for k, v in r.asDict().items() if k.endswith("_s") or k == "seconds")


def partitions(spark, small, name, rows):
    """Bisimulation partitions by plain refinement on the driver."""
    kind, corpus = name.rsplit("_", 1)
    nodes = store_of(spark, small, corpus).nodes.select("nid", "pnid", "name").collect()
    kids = {}
    for r in nodes:
        kids.setdefault(r["pnid"], []).append(r["nid"])
    if kind == "shared_dag":
        name_of, sig = {r["nid"]: r["name"] for r in nodes}, {}
        for n in sorted(name_of, reverse=True):
            sig[n] = (name_of[n], tuple(sorted(map(hash, (sig[k] for k in kids.get(n, ()))))))
        assert rows[0]["blocks"] == len(set(sig.values()))
        return
    block = {r["nid"]: r["name"] for r in nodes} | {0: ""}
    count = 0
    while count != (count := len(set(block.values()))):
        key = {r["nid"]: (block[r["nid"]], block[r["pnid"]], frozenset(block[k] for k in kids.get(r["nid"], ())) if kind == "fb_index" else None) for r in nodes}
        ids = {k: i for i, k in enumerate(dict.fromkeys(key.values()), 1)}
        block = {n: ids[k] for n, k in key.items()} | {0: 0}
    assert rows[0]["blocks"] == len(set(block.values())) - 1


CHECKS = dict.fromkeys(WEB, reference) | {n: f for n in QUERIES for head, f in (("msi_size_", folded), ("expand_roundtrip_", lossless), ("ratio_", ratios), ("block_size_", block_sizes), ("block_size_times", seconds), ("phase_times", seconds), ("query_table", seconds), ("one_index_", partitions), ("fb_index_", partitions), ("shared_dag_", partitions), ("query_growth", visits)) if n.startswith(head)}
#: Compared elsewhere: tests/test_whole.py (prose), tests/test_store.py, tests/test_blocks.py (pool).
SLOW = ("ratio_prose", "expand_roundtrip_prose_tree")


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SLOW)))
def test_query(spark, small, duck, name):
    df = QUERIES[name](spark, small)
    if name in ORACLES:
        same(df, duck.sql(ORACLES[name]))
        return
    rows = df.collect()
    assert df.columns and (rows or name.startswith("q"))
    if name in CHECKS:
        CHECKS[name](spark, small, name, rows)


def test_streams_kept_between_queries(spark, small):
    """Kept streams answer as blocks do; the least recently used goes first."""
    s = store_of(spark, small, "feed")
    texts = ["//purchase[value > 100]/user", "//purchase/value", "max(//error[k < 10]/value)"]
    want = [sorted(s.query(t).collect()) for t in texts]
    made = s.query_many(texts)
    assert [sorted(made[t].collect()) for t in texts] == want and s.pool.stats["hits"] > 0
    s.pool.close()
    sizes = {r["eid"]: r["n"] for r in s.blocks.groupBy("eid").agg(F.sum("raw_bytes").alias("n")).collect()}
    value, user = s.names.index("value") + 1, s.names.index("user") + 1
    pool = s.keep_decoded(max(sizes[value], sizes[user]) + 1)
    s.values([value]), s.values([user])
    assert list(pool.held) == [user] and pool.stats["evictions"] == 1
    pool.close()


def test_twins_have_queries():
    assert set(ORACLES) <= set(QUERIES)
