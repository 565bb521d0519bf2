"""Index tables: classes to index nodes with pointers and extents, level-wise building, merging of partial indexes, expansion, appending."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treestore.io import BROADCAST_ROWS, materialize, small

MSI = "idx bigint, eid int, name string, rep_nid bigint, parent_idx bigint, first_child_idx bigint, prev_sib_idx bigint, next_sib_idx bigint, depth int, n_ext bigint, cls string, pcls string"


def partials(nodes: DataFrame, *by: str) -> DataFrame:
    """Partial index rows of each group of `by`: cls, pcls, eid, name, depth, rep_nid, n_ext."""
    return nodes.groupBy(*by, "cls", "pcls", "eid", "name", "depth").agg(F.min("nid").alias("rep_nid"), F.count(F.lit(1)).alias("n_ext"))


def merge_partials(parts: DataFrame) -> DataFrame:
    """Indexes of disjoint sets of records to one: equal classes meet, the smallest id represents them."""
    return parts.groupBy("cls", "pcls", "eid", "name", "depth").agg(F.min("rep_nid").alias("rep_nid"), F.sum("n_ext").alias("n_ext"))


def pointers(rows: DataFrame) -> DataFrame:
    """Index rows with idx (the representative's id) and the four navigation pointers."""
    rows = rows.withColumn("idx", F.col("rep_nid"))
    parents = rows.select(F.col("cls").alias("pcls"), F.col("idx").alias("parent_idx"))
    rows = rows.join(parents, "pcls", "left").withColumn("parent_idx", F.coalesce("parent_idx", F.lit(0)))
    order = Window.partitionBy("parent_idx").orderBy("eid", "rep_nid")
    rows = rows.withColumn("prev_sib_idx", F.lag("idx").over(order)).withColumn("next_sib_idx", F.lead("idx").over(order))
    first = rows.where("prev_sib_idx is null").select(F.col("parent_idx").alias("idx"), F.col("idx").alias("first_child_idx"))
    return rows.join(first, "idx", "left").select(*[c.split()[0] for c in MSI.split(", ")])


def index_of(nodes: DataFrame) -> DataFrame:
    """The index of a node table that has classes."""
    return pointers(merge_partials(partials(nodes)))


def extents(nodes: DataFrame, msi: DataFrame, rows: int = BROADCAST_ROWS + 1) -> DataFrame:
    """nodes with idx; rows: counted rows of msi, which is broadcast where they are few."""
    return nodes.join(small(msi.select("cls", "idx"), rows), "cls")


def levelwise(nodes: DataFrame, equiv: str = "ordered", every: int = 4) -> DataFrame:
    """Classes by rounds over the levels: signatures bottom-up, then classes top-down. nodes needs nid, pnid, depth, eid, name.

    Reference builder, and the one for trees without records. Lineage is cut every few levels.
    """
    if equiv not in ("ordered", "set", "branch"):
        raise ValueError(equiv)
    base = nodes.select("nid", "pnid", "depth", "eid", "name")
    top = base.agg(F.max("depth")).first()[0] or 0
    done: DataFrame | None = None
    below: DataFrame | None = None
    for d in range(top, 0, -1):
        level = base.where(F.col("depth") == d)
        if below is None:
            level = level.withColumn("kids", F.array().cast("array<string>"))
        else:
            distinct = below.groupBy("pnid", "eid", "sig").agg(F.min("nid").alias("nid"))
            entry = F.struct("eid", "sig") if equiv == "set" else F.struct("eid", "nid", "sig")
            kids = distinct.groupBy("pnid").agg(F.transform(F.sort_array(F.collect_list(entry)), lambda x: x["sig"]).alias("kids"))
            kids = kids.withColumnRenamed("pnid", "nid")
            level = level.join(kids, "nid", "left").withColumn("kids", F.coalesce("kids", F.array().cast("array<string>")))
        sig = branch_signature() if equiv == "branch" else F.md5(F.concat(F.col("name"), F.lit("("), F.array_join("kids", ","), F.lit(")")).cast("binary"))
        level = level.select("nid", "pnid", "depth", "eid", "name", sig.alias("sig"))
        below = materialize(level, "level") if (top - d) % every == every - 1 or d == 1 else level
        done = below if done is None else done.unionByName(below)
    if done is None:
        return base.withColumn("sig", F.lit("")).withColumn("cls", F.lit("")).withColumn("pcls", F.lit(""))
    signed = materialize(done, "signatures")
    out = above = None
    for d in range(1, top + 1):
        level = signed.where(F.col("depth") == d)
        if above is None:
            level = level.withColumn("pcls", F.lit(""))
        else:
            level = level.join(above.select(F.col("nid").alias("pnid"), F.col("cls").alias("pcls")), "pnid")
        level = level.withColumn("cls", F.md5(F.concat_ws("/", "pcls", "sig").cast("binary")))
        above = materialize(level, "classes") if d % every == 0 or d == top else level
        out = above if out is None else out.unionByName(above)
    return out


def branch_signature() -> Column:
    """Ordered list of root-to-leaf names of a subtree, as text: one line for each branch."""
    inner = F.flatten(F.transform("kids", lambda k: F.split(k, "\n")))
    return F.when(F.size("kids") == 0, F.col("name")).otherwise(F.array_join(F.transform(inner, lambda b: F.concat(F.col("name"), F.lit("/"), b)), "\n"))


def branches(nodes: DataFrame, root_nid: int | None = None) -> DataFrame:
    """nid of each leaf with its branch, an array of (eid, nid) from the root (or the given node) down; arrays compare in branch order."""
    inner = nodes.select(F.col("pnid").alias("nid")).distinct()
    leaves = nodes.join(inner, "nid", "left_anti")
    steps = leaves.select(F.col("nid").alias("leaf"), F.posexplode(F.concat("anc", F.array("nid"))).alias("pos", "at"))
    if root_nid is not None:
        first = leaves.where(F.array_contains(F.concat("anc", F.array("nid")), root_nid)).select(F.col("nid").alias("leaf"), (F.array_position(F.concat("anc", F.array("nid")), root_nid) - 1).alias("from"))
        steps = steps.join(first, "leaf").where(F.col("pos") >= F.col("from")).drop("from")
    named = steps.join(nodes.select(F.col("nid").alias("at"), "eid"), "at")
    return named.groupBy("leaf").agg(F.transform(F.sort_array(F.collect_list(F.struct("pos", "eid", "at"))), lambda x: F.struct(x["eid"].alias("eid"), x["at"].alias("nid"))).alias("branch"))


def branch_key(branch: Column) -> Column:
    """What equivalent branches share: the eids."""
    return F.transform(branch, lambda x: x["eid"])


def subtree_equiv(nodes: DataFrame, a: int, b: int) -> bool:
    """Whether the subtrees of two siblings are equivalent branch by branch."""
    parents = {r["nid"]: r["pnid"] for r in nodes.where(F.col("nid").isin(a, b)).select("nid", "pnid").collect()}
    if len(set(parents.values())) != 1 or len(parents) != 2:
        return False
    keys = []
    for root in (a, b):
        ordered = branches(nodes, root).select(F.sort_array(F.collect_list("branch").over(Window.partitionBy(F.lit(0)))).alias("all")).limit(1)
        row = ordered.select(F.transform("all", branch_key).alias("k")).first()
        keys.append(row["k"] if row else [])
    return keys[0] == keys[1]


#: Ids of nodes are expanded in ranges of so many.
EXPAND_RANGE = 1 << 20


def expand(msi: DataFrame, ext: DataFrame) -> DataFrame:
    """nid, idx, pnid, eid, name from index and extents (nid, idx): a node's parent is the largest smaller id in its parent's extent.

    An as-of join: parents and children of an index edge are put in one order, and the last parent id is carried on. An edge is
    taken in ranges of ids; what a range inherits is the largest parent before it, from a table with a row for each edge and range.
    """
    edges = msi.select("idx", "parent_idx", "eid", "name")
    child = ext.select("nid", "idx").join(edges, "idx").select(F.col("idx").alias("edge"), "nid", F.lit(1).alias("is_child"), "eid", "name")
    up = msi.select(F.col("parent_idx").alias("idx"), F.col("idx").alias("edge")).where("idx <> 0")
    parent = ext.select("nid", "idx").join(up, "idx").select("edge", "nid", F.lit(0).alias("is_child"), F.lit(None).cast("int").alias("eid"), F.lit(None).cast("string").alias("name"))
    both = child.unionByName(parent).withColumn("range", F.expr(f"nid div {EXPAND_RANGE}"))
    own = F.when(F.col("is_child") == 0, F.col("nid"))
    order = Window.partitionBy("edge", "range").orderBy("nid", "is_child").rowsBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("pnid", F.last(own, ignorenulls=True).over(order)).where("is_child = 1")
    line = Window.partitionBy("edge").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    before = both.groupBy("edge", "range").agg(F.max(own).alias("top")).select("edge", "range", F.max("top").over(line).alias("before"))
    return found.join(before, ["edge", "range"]).select("nid", F.col("edge").alias("idx"), F.coalesce("pnid", "before", F.lit(0)).alias("pnid"), "eid", "name")


def append(msi: DataFrame, batch: DataFrame) -> DataFrame:
    """The index after folding a batch of classed nodes in: known classes grow, new ones enter."""
    old = msi.select("cls", "pcls", "eid", "name", "depth", "rep_nid", "n_ext")
    new = partials(batch).select("cls", "pcls", "eid", "name", "depth", "rep_nid", "n_ext")
    return pointers(merge_partials(old.unionByName(new)))
