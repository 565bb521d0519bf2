"""Node selection on an index too large for the driver: one join a step, distinct contexts, covered contexts dropped first.

Descendants come from a recursive query over the parent pointers, or from joins on the depth where recursion is not wanted.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treestore.io import materialize
from treestore.plans.language import Aggregate, Both, Compare, Exists, Literal, Not, Path, Query, Step, UnsupportedQuery


def with_paths(msi: DataFrame, max_depth: int | None = None) -> DataFrame:
    """idx, parent_idx, name, depth, up (ids of the ancestors, outermost first), one join for each level."""
    base = msi.select("idx", "parent_idx", "name", "depth")
    top = max_depth or base.agg(F.max("depth")).first()[0] or 0
    level = base.where("depth = 1").withColumn("up", F.array().cast("array<bigint>"))
    out = level
    for d in range(2, top + 1):
        above = level.select(F.col("idx").alias("parent_idx"), F.concat("up", F.array("idx")).alias("up"))
        level = base.where(F.col("depth") == d).join(above, "parent_idx").select("idx", "parent_idx", "name", "depth", "up")
        if d % 8 == 0:
            level = materialize(level, "msi-level")
        out = out.unionByName(level)
    return materialize(out, "msi-paths")


def closure(msi: DataFrame, contexts: DataFrame) -> DataFrame:
    """ctx, idx of all descendants of some contexts (column idx), by a recursive query on the pointers."""
    spark = msi.sparkSession
    msi.select("idx", "parent_idx").createOrReplaceTempView("closure_edges")
    contexts.select("idx").distinct().createOrReplaceTempView("closure_contexts")
    return spark.sql(
        """
        WITH RECURSIVE down(ctx, idx) AS (
          SELECT idx, idx FROM closure_contexts
          UNION ALL SELECT down.ctx, e.idx FROM down JOIN closure_edges e ON e.parent_idx = down.idx)
        SELECT ctx, idx FROM down WHERE ctx <> idx
        """
    )


def outermost(paths: DataFrame, contexts: DataFrame) -> DataFrame:
    """Contexts (idx) without another context above them: what lies below the others is covered."""
    held = contexts.select("idx").distinct().join(paths, "idx")
    inner = held.select("idx", F.explode("up").alias("a")).join(held.select(F.col("idx").alias("a")), "a", "left_semi")
    return held.join(inner.select("idx"), "idx", "left_anti").select("idx")


class Selector:
    """Selection by joins over the index table."""

    def __init__(self, msi: DataFrame, paths: DataFrame | None = None):
        self.paths = with_paths(msi) if paths is None else paths

    def tested(self, step: Step) -> DataFrame:
        if step.test == "*":
            return self.paths if step.axis == "self" else self.paths.where("name not like '@%'")
        return self.paths.where("name like '@%'") if step.test == "@*" else self.paths.where(F.col("name") == step.test)

    def moved(self, at: DataFrame | None, step: Step, keep: tuple[str, ...] = ()) -> DataFrame:
        """at (idx and the columns to keep) moved along an axis; None is the root."""
        rows, axis = self.tested(step), step.axis
        if at is None:
            if axis in ("child", "attribute"):
                return rows.where("parent_idx = 0").select("idx")
            return rows.select("idx") if axis.startswith("descendant") else rows.limit(0).select("idx")
        own = axis.endswith("or-self")
        if axis in ("child", "attribute"):
            return rows.select("idx", "parent_idx").join(at.withColumnRenamed("idx", "parent_idx"), "parent_idx").select(*keep, "idx").distinct()
        if axis.startswith("descendant"):
            start = at if keep else outermost(self.paths, at)
            line = F.concat("up", F.array("idx")) if own else F.col("up")
            return rows.select("idx", F.explode(line).alias("a")).join(start.withColumnRenamed("idx", "a"), "a").select(*keep, "idx").distinct()
        if axis == "self":
            return rows.select("idx").join(at, "idx").select(*keep, "idx").distinct()
        line = F.array("parent_idx") if axis == "parent" else F.concat("up", F.array("idx")) if own else F.col("up")
        ups = self.paths.join(at, "idx").select(*keep, F.explode(line).alias("idx")).distinct()
        return rows.select("idx").join(ups, "idx").select(*keep, "idx")

    def kept(self, at: DataFrame, condition) -> DataFrame:
        """Structural conditions: existence of paths, and, or, not; values keep their candidates."""
        if isinstance(condition, Both):
            parts = [self.kept(at, p).select("idx") for p in condition.parts]
            out = parts[0]
            for p in parts[1:]:
                out = out.join(p, "idx", "left_semi") if condition.op == "and" else out.union(p).distinct()
            return at.join(out, "idx", "left_semi")
        if isinstance(condition, Not):
            if not structural(condition.inner):
                return at
            return at.join(self.kept(at, condition.inner).select("idx"), "idx", "left_anti")
        if isinstance(condition, Exists) and not condition.path.absolute:
            pairs = at.select(F.col("idx").alias("ctx"), "idx").distinct()
            for s in condition.path.steps:
                pairs = self.moved(pairs, s, ("ctx",))
                for p in s.preds:
                    pairs = self.kept(pairs, p)
            return at.join(pairs.select(F.col("ctx").alias("idx")), "idx", "left_semi")
        return at

    def select(self, path: Path) -> DataFrame:
        at = None
        for s in path.steps:
            at = self.moved(at, s)
            for p in s.preds:
                at = self.kept(at, p)
        return at.select("idx").distinct()


class NodeSelector(Selector):
    """Selection by joins over the node table itself: exact for structural conditions and counts, without an index on the driver."""

    def __init__(self, nodes: DataFrame):
        super().__init__(nodes, nodes.select(F.col("nid").alias("idx"), F.col("pnid").alias("parent_idx"), "name", "depth", F.col("anc").alias("up")))

    def kept(self, at: DataFrame, condition) -> DataFrame:
        if isinstance(condition, Not):
            return at.join(self.kept(at, condition.inner).select("idx"), "idx", "left_anti")
        if isinstance(condition, Compare):
            if not counted(condition):
                raise UnsupportedQuery("only counts are compared")
            pairs = at.select(F.col("idx").alias("ctx"), "idx").distinct()
            for s in condition.left.path.steps:
                pairs = self.moved(pairs, s, ("ctx",))
                for p in s.preds:
                    pairs = self.kept(pairs, p)
            counts = pairs.groupBy(F.col("ctx").alias("idx")).agg(F.count(F.lit(1)).alias("n"))
            n, x = F.coalesce("n", F.lit(0)), F.lit(condition.right.value)
            test = {"=": n == x, "!=": n != x, "<": n < x, "<=": n <= x, ">": n > x, ">=": n >= x}[condition.op]
            return at.join(at.select("idx").distinct().join(counts, "idx", "left").where(test), "idx", "left_semi")
        if isinstance(condition, Both) or isinstance(condition, Exists) and not condition.path.absolute:
            return super().kept(at, condition)
        raise UnsupportedQuery(type(condition).__name__)


def counted(c) -> bool:
    return isinstance(c, Compare) and isinstance(c.left, Aggregate) and c.left.op == "count" and not c.left.path.absolute and isinstance(c.right, Literal) and not isinstance(c.right.value, str)


def structural(c) -> bool:
    if isinstance(c, Both):
        return all(structural(p) for p in c.parts)
    if isinstance(c, Not):
        return structural(c.inner)
    return isinstance(c, Exists) and all(structural(p) for s in c.path.steps for p in s.preds)


def distributed(msi: DataFrame, query: Query) -> DataFrame:
    """idx of the index nodes that a query can select."""
    if query.path is None or query.path.arms:
        raise UnsupportedQuery("one path")
    return Selector(msi).select(query.path)
