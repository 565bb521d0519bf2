"""Related structure indexes: bisimulation partitions, label paths, shared subtrees; and joins on the plain node table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treestore.io import BROADCAST_ROWS, collected, materialize
from treestore.plans.language import Both, Compare, Exists, Literal, Path, Query, UnsupportedQuery
from treestore.plans.evaluate import value_test


def refined(nodes: DataFrame, step: Callable[[DataFrame], DataFrame], tag: str, max_rounds: int | None) -> DataFrame:
    """nid, block after steps until the number of blocks stays, which it does at the number of nodes at last; an error where max_rounds end before."""
    now = nodes.select("nid", "pnid", F.md5(F.col("name").cast("binary")).alias("block"))
    count, rounds = now.select("block").distinct().count(), 0
    while max_rounds is None or rounds < max_rounds:
        now = materialize(step(now), tag)
        new, rounds = now.select("block").distinct().count(), rounds + 1
        if new == count:
            return now.select("nid", "block")
        count = new
    raise RuntimeError(f"{tag}: not stable after {max_rounds} rounds")


def one_index(nodes: DataFrame, max_rounds: int | None = None) -> DataFrame:
    """nid, block: backward bisimulation. Round k separates nodes by their label paths of length k; on trees the end is the label path."""
    return refined(nodes, by_parent, "one-index", max_rounds)


def by_parent(now: DataFrame) -> DataFrame:
    up = now.select(F.col("nid").alias("pnid"), F.col("block").alias("pblock"))
    return now.join(up, "pnid", "left").select("nid", "pnid", F.md5(F.concat_ws("|", "block", F.coalesce("pblock", F.lit(""))).cast("binary")).alias("block"))


def by_children(now: DataFrame) -> DataFrame:
    kids = now.groupBy(F.col("pnid").alias("nid")).agg(F.array_join(F.sort_array(F.collect_set("block")), ",").alias("kids"))
    return now.join(kids, "nid", "left").select("nid", "pnid", F.md5(F.concat_ws("|", "block", F.coalesce("kids", F.lit(""))).cast("binary")).alias("block"))


def fb_index(nodes: DataFrame, max_rounds: int | None = None) -> DataFrame:
    """nid, block: forward and backward bisimulation, refined in turns by parent block and by the set of child blocks until the number of blocks stays."""
    return refined(nodes, lambda now: by_children(by_parent(now)), "fb-index", max_rounds)


def index_rows(msi: DataFrame) -> DataFrame:
    """nid, pnid, name of the nodes of our index, for refining in the nodes' place.

    All nodes of an index node have the same parent index node and the same set of child index nodes, so blocks of the
    forward and backward bisimulation are unions of extents, and refining the index gives them: each of its rows stands for its extent.
    """
    return msi.select(F.col("idx").alias("nid"), F.col("parent_idx").alias("pnid"), "name", "n_ext")


def fb_of_index(msi: DataFrame) -> DataFrame:
    """nid, block of the rows of an index as `fb_index` has them: an index that fits the driver is split there, by shapes from below, then by parents from above.

    On a tree that is where refining ends, however deep it is. An id is larger than its parent's.
    """
    rows = index_rows(msi)
    if msi.count() > BROADCAST_ROWS:
        return fb_index(rows)
    held = sorted(tuple(r) for r in collected(rows.select("nid", "pnid", "name")))
    kids, shapes, blocks, shape, block = {}, {}, {}, {}, {0: -1}
    for nid, pnid, name in reversed(held):
        shape[nid] = shapes.setdefault((name, frozenset(kids.pop(nid, ()))), len(shapes))
        kids.setdefault(pnid, set()).add(shape[nid])
    for nid, pnid, _ in held:
        block[nid] = blocks.setdefault((block[pnid], shape[nid]), len(blocks))
    return msi.sparkSession.createDataFrame([(n, str(block[n])) for n, _, _ in held], "nid long, block string")


def block_tree(nodes: DataFrame, blocks: DataFrame) -> DataFrame:
    """Blocks as index rows (idx = smallest id, parent_idx, name, n): what a selection on this index walks. Rows of nodes stand for n_ext nodes, where they have it."""
    held = F.col("n_ext") if "n_ext" in nodes.columns else F.lit(1)
    rows = nodes.select("nid", "pnid", "name", held.alias("n_ext")).join(blocks, "nid")
    parts = rows.groupBy("block", "name").agg(F.min("nid").alias("idx"), F.sum("n_ext").alias("n"), F.min(F.struct("nid", "pnid"))["pnid"].alias("pnid"))
    up = rows.select(F.col("nid").alias("pnid"), F.col("block").alias("pblock"))
    parts = parts.join(up, "pnid", "left")
    firsts = parts.select(F.col("block").alias("pblock"), F.col("idx").alias("parent_idx"))
    return parts.join(firsts, "pblock", "left").select("idx", F.coalesce("parent_idx", F.lit(0)).alias("parent_idx"), "name", "n")


def shared_dag(nodes: DataFrame) -> DataFrame:
    """sig, name, n: equal subtrees anywhere in the tree share one vertex (child order does not count); values stay uncompressed."""
    base = nodes.select("nid", "pnid", "depth", "name")
    top = base.agg(F.max("depth")).first()[0] or 0
    below = out = None
    for d in range(top, 0, -1):
        level = base.where(F.col("depth") == d)
        kids = F.lit("")
        if below is not None:
            held = below.groupBy(F.col("pnid").alias("nid")).agg(F.array_join(F.sort_array(F.collect_list("sig")), ",").alias("kids"))
            level, kids = level.join(held, "nid", "left"), F.coalesce("kids", F.lit(""))
        below = level.select("nid", "pnid", "depth", "name", F.md5(F.concat("name", F.lit("("), kids, F.lit(")")).cast("binary")).alias("sig"))
        if (top - d) % 4 == 3:
            below = materialize(below, "dag")
        out = below if out is None else out.unionByName(below)
    return out.groupBy("sig", "name").agg(F.count(F.lit(1)).alias("n"))


#: Reads some columns of the nodes with a name, or of all nodes.
Reader = Callable[[str | None, tuple[str, ...]], DataFrame]


def read_from(nodes: DataFrame) -> Reader:
    return lambda name, columns: (nodes if name is None else nodes.where(F.col("name") == name)).select(*columns)


def read_of(store) -> Reader:
    """The plain node table of a store: a scan takes the wanted columns of the wanted names."""
    return lambda name, columns: store.node_rows(columns, None if name is None else [k for k, n in enumerate(store.names, 1) if n == name])


def edge_table(nodes: DataFrame | Reader, query: Query) -> DataFrame:
    """nid, name, value by joins on the node table, step by step, without an index.

    Conditions: existence of child paths, comparisons of values with literals, and and/or of these.
    """
    path = query.path
    if query.form not in ("elements", "text") or path is None or path.arms:
        raise UnsupportedQuery("only paths")
    read = read_from(nodes) if isinstance(nodes, DataFrame) else nodes
    return walk(read, path, None).join(read(named(path), ("nid", "name", "value")), "nid")


def named(path: Path) -> str | None:
    """The name of all that a path reaches, if its last step gives one."""
    return None if not path.steps or path.steps[-1].test in ("*", "@*") else path.steps[-1].test


def walk(read: Reader, path: Path, contexts: DataFrame | None) -> DataFrame:
    """nid (and ctx, where contexts with ctx and nid are given) reached by a path. What conditions are put to is written once, however many read it."""
    at = contexts
    for s in path.steps:
        def test(*columns: str, s=s) -> DataFrame:
            if s.test != "*":
                return read(s.test, columns)
            return read(None, (*columns, "name")).where(~F.col("name").startswith("@")).select(*columns) if s.axis != "self" else read(None, columns)

        keep = [] if contexts is None else ["ctx"]
        if at is None:
            at = test("nid", "pnid").where("pnid = 0").select("nid") if s.axis in ("child", "attribute") else test("nid")
        elif s.axis in ("child", "attribute"):
            at = test("nid", "pnid").join(at.withColumnRenamed("nid", "pnid"), "pnid").select(*keep, "nid")
        elif s.axis == "descendant":
            at = test("nid", "anc").select("nid", F.explode("anc").alias("a")).join(at.withColumnRenamed("nid", "a"), "a").select(*keep, "nid").distinct()
        elif s.axis == "parent":
            up = read(None, ("nid", "pnid")).join(at, "nid").select(*keep, F.col("pnid").alias("nid")).distinct()
            at = test("nid").join(up, "nid").select(*keep, "nid")
        elif s.axis == "ancestor":
            up = read(None, ("nid", "anc")).select("nid", F.explode("anc").alias("a")).join(at, "nid").select(*keep, F.col("a").alias("nid")).distinct()
            at = test("nid").join(up, "nid").select(*keep, "nid")
        elif s.axis == "self":
            at = test("nid").join(at, "nid").select(*keep, "nid")
        else:
            raise UnsupportedQuery(s.axis)
        for p in s.preds:
            at = materialize(at, "edges")
            at = at.join(satisfying(read, p, at.select("nid").distinct()), "nid", "left_semi")
    return at


def satisfying(read: Reader, c, contexts: DataFrame) -> DataFrame:
    """nid of the contexts where a condition holds; of several that must hold, each is put to the contexts that are left."""
    if isinstance(c, Both):
        out = satisfying(read, c.parts[0], contexts)
        for p in c.parts[1:]:
            out = satisfying(read, p, materialize(out, "edges")) if c.op == "and" else out.union(satisfying(read, p, contexts)).distinct()
        return out
    if isinstance(c, Exists):
        return walk(read, c.path, contexts.withColumn("ctx", F.col("nid"))).select(F.col("ctx").alias("nid")).distinct()
    if isinstance(c, Compare) and isinstance(c.left, Path) and isinstance(c.right, Literal):
        *before, last = c.left.steps
        keeps, above = value_test(c.op, c.right.value, False), contexts.withColumn("ctx", F.col("nid"))
        if last.axis in ("child", "attribute") and last.test not in ("*", "@*") and not last.preds:
            held = read(last.test, ("pnid", "value")).where(keeps(F.col("value"))).select("pnid")
            at = walk(read, Path(False, tuple(before)), above) if before else above
            return held.join(at.withColumnRenamed("nid", "pnid"), "pnid").select(F.col("ctx").alias("nid")).distinct()
        found = walk(read, c.left, above).join(read(named(c.left), ("nid", "value")), "nid")
        return found.where(keeps(F.col("value"))).select(F.col("ctx").alias("nid")).distinct()
    raise UnsupportedQuery(type(c).__name__)


def raw_xpath(docs: DataFrame, path: str, text_col: str = "xml") -> DataFrame:
    """doc_id, value by Spark's own XPath functions on markup text (one value for each match)."""
    return docs.select("doc_id", F.explode(F.expr(f"xpath({text_col}, '{path}')")).alias("value"))
