"""Queries as DataFrames over a store.

Structure first: every step is a set of index nodes, found on the driver; predicates are settled there as far as structure
decides them. Only what depends on values becomes joins: a predicate is evaluated once for all nodes of its index nodes,
matching nodes are lifted to their context by a projection of the ancestor array, and contexts are restricted by semi-joins.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treestore.functions.values import numeric_value
from treestore.plans.distributed import structural
from treestore.plans.language import Aggregate, Both, Compare, Exists, Literal, Not, Path, Query, Step, Test
from treestore.plans.select import Selector

DOWNWARD = frozenset({"child", "attribute", "descendant", "descendant-or-self", "self"})
#: Sets of index nodes up to this size become IN lists, larger ones a small joined table.
IN_LIST = 200


@dataclass
class NodeSet:
    """Nodes of the index nodes `idxs`: all of them, or those of df (nid, idx, anc[, value])."""

    idxs: frozenset[int]
    df: DataFrame | None = None


@dataclass
class Truth:
    """For a set of index nodes: those where a condition always holds, those where it depends, and the nodes (nid) for the latter.

    own: a test of the node's own value that says the same as df, where there is one; its zone lets blocks be skipped.
    """

    true: frozenset[int]
    maybe: frozenset[int]
    df: DataFrame | None = None
    own: object = None


class Evaluator:
    def __init__(self, store, engine: str = "blocks", nested: str = "all"):
        self.store, self.tree, self.engine, self.nested = store, store.tree, engine, nested
        self.spark = store.spark
        self.touched: list[tuple[int, str | None, object]] = []
        self.visits = 0

    # rows of the store

    def rows(self, idxs: frozenset[int], value: bool = False, zone: tuple[str, object] | None = None) -> DataFrame:
        """nid, idx, anc (and value) of the nodes of some index nodes."""
        eids = sorted({self.tree.eid[i] for i in idxs})
        if value and self.engine == "blocks":
            df = self.store.values(eids, zone).select("nid", "idx", "anc", "eid", "value")
        else:
            df = self.store.structure(eids, value=value, engine=self.engine)
        everything = {i for i, e in self.tree.eid.items() if e in set(eids) and i}
        if idxs != everything:
            df = self.among(df, idxs)
        if value:
            self.touched += [(e, *(zone or (None, None))) for e in eids]
        return df

    def among(self, df: DataFrame, idxs: frozenset[int]) -> DataFrame:
        if len(idxs) <= IN_LIST:
            return df.where(F.col("idx").isin(*sorted(idxs)))
        few = self.spark.createDataFrame([(i,) for i in sorted(idxs)], "idx long")
        return df.join(F.broadcast(few) if len(idxs) <= 200_000 else few, "idx", "left_semi")

    # structure

    def reach(self, idxs, step: Step) -> frozenset[int]:
        tree = self.tree
        out: set[int] = set()
        if step.axis in ("descendant", "descendant-or-self"):
            stack, seen = [], set()
            for i in idxs:
                stack.extend([i] if step.axis == "descendant-or-self" and i else tree.children[i])
            while stack:
                k = stack.pop()
                if k not in seen:
                    seen.add(k)
                    stack.extend(tree.children[k])
            out = seen
        else:
            for i in idxs:
                out.update(tree.axis(step.axis, i))
        return frozenset(k for k in out if tree.passes(k, step.axis, step.test))

    # node sets

    def step(self, at: NodeSet, step: Step) -> NodeSet:
        targets = self.reach(at.idxs, step)
        out = NodeSet(targets, None if at.df is None or not targets else self.moved(at, step, targets))
        for p in step.preds:
            out = self.restricted(out, p)
        return out

    def moved(self, at: NodeSet, step: Step, targets: frozenset[int]) -> DataFrame:
        axis = step.axis
        if axis == "self":
            return self.among(at.df, targets)
        parent = F.element_at("anc", -1)
        if axis in DOWNWARD:
            rows = self.rows(targets, self.engine == "nodes")
            if axis in ("child", "attribute"):
                up = parent
            else:
                depths = {self.tree.depth[a] for t in targets for a in self.tree.ancestors(t) if a in at.idxs}
                own = axis == "descendant-or-self" and bool(targets & at.idxs)
                if len(depths) == 1 and not own:
                    up = F.get("anc", F.lit(depths.pop() - 1))
                else:
                    line = F.concat("anc", F.array("nid")) if axis == "descendant-or-self" else F.col("anc")
                    hit = rows.select("nid", F.explode(line).alias("ctx")).join(at.df.select(F.col("nid").alias("ctx")), "ctx", "left_semi")
                    return rows.join(hit.select("nid"), "nid", "left_semi")
            return rows.withColumn("ctx", up).join(at.df.select(F.col("nid").alias("ctx")), "ctx", "left_semi").drop("ctx")
        if axis == "parent":
            ups = at.df.select(parent.alias("nid"))
        else:
            line = F.concat("anc", F.array("nid")) if axis == "ancestor-or-self" else F.col("anc")
            ups = at.df.select(F.explode(line).alias("nid"))
        return self.rows(targets, self.engine == "nodes").join(ups, "nid", "left_semi")

    def restricted(self, at: NodeSet, condition) -> NodeSet:
        if not at.idxs:
            return at
        truth = self.truth(condition, at.idxs)
        idxs = truth.true | truth.maybe
        if not truth.maybe:
            return NodeSet(idxs, None if at.df is None else (at.df if idxs == at.idxs else self.among(at.df, idxs)))
        if truth.own is not None and not truth.true:
            if at.df is None:
                return NodeSet(idxs, self.rows(idxs, True, getattr(truth.own, "zone", None)).where(truth.own(F.col("value"))))
            if "value" in at.df.columns:
                return NodeSet(idxs, at.df.where(truth.own(F.col("value"))))
        base = at.df if at.df is not None else self.rows(idxs, self.engine == "nodes")
        if not truth.true:
            return NodeSet(idxs, base.join(truth.df.select("nid"), "nid", "left_semi"))
        sure = self.among(base, truth.true)
        return NodeSet(idxs, sure.unionByName(self.among(base, truth.maybe).join(truth.df.select("nid"), "nid", "left_semi")))

    def nodes(self, path: Path, at: NodeSet | None = None) -> NodeSet:
        """From the root, the leading steps that structure alone decides are one selection with visited flags; the rest goes step by step."""
        steps = path.steps
        if at is None or path.absolute:
            n = next((k for k, s in enumerate(steps) if not all(structural(p) for p in s.preds)), len(steps))
            at, steps = NodeSet(self.selected(steps[:n])), steps[n:]
        for s in steps:
            at = self.step(at, s)
        return at

    def selected(self, steps: tuple) -> frozenset[int]:
        if not steps:
            return frozenset([0])
        picked, out = Selector(self.tree), set()
        picked.select(tuple(steps), 0, out)
        self.visits += picked.visits
        return frozenset(out)

    # pairs of context and result

    def structural(self, idxs: frozenset[int], steps: tuple) -> tuple[dict[int, frozenset[int]], bool]:
        """Index nodes that each context can reach, and whether that is sure (no predicate on the way depends on values)."""
        sure, reached = True, {i: frozenset([i]) for i in idxs}
        for s in steps:
            made: dict[frozenset[int], frozenset[int]] = {}
            for key in set(reached.values()):
                made[key] = self.reach(key, s)
            everything = frozenset().union(*made.values()) if made else frozenset()
            for p in s.preds:
                if everything:
                    t = self.truth(p, everything)
                    sure &= not t.maybe
                    everything = t.true | t.maybe
            reached = {i: made[k] & everything for i, k in reached.items()}
        return reached, sure

    def pairs(self, idxs: frozenset[int], path: Path, value: bool, test=None) -> DataFrame | None:
        """ctx, nid (and value) for all contexts of some index nodes; None if structure allows no pair. test filters on the value column."""
        reached, _ = self.structural(idxs, path.steps)
        live = frozenset(i for i, r in reached.items() if r)
        if not live:
            return None
        final = frozenset().union(*reached.values())
        chosen = (lambda df: df) if test is None else (lambda df: df.where(test(F.col("value"))))
        if all(s.axis == "self" and not s.preds for s in path.steps):
            rows = chosen(self.rows(final, value, getattr(test, "zone", None)))
            return rows.select(F.col("nid").alias("ctx"), *rows.columns)
        downward = all(s.axis in DOWNWARD for s in path.steps)
        depths = {t: {self.tree.depth[a] for a in (*self.tree.ancestors(t), t) if a in live and t in reached[a]} for t in final}
        if downward and all(len(d) == 1 for d in depths.values()):
            found = self.nodes(Path(False, path.steps), NodeSet(live))
            rows = chosen(self.valued(found, getattr(test, "zone", None)) if value else self.plain(found))
            return self.lifted(rows, depths)
        rel = self.rows(live).select(F.col("nid").alias("ctx"), "nid", "idx", "anc")
        at = live
        for s in path.steps:
            at = self.reach(at, s)
            rel = self.carried(rel, s, at)
            for p in s.preds:
                t = self.truth(p, at)
                at = t.true | t.maybe
                kept = self.among(rel, t.true) if t.true or not t.maybe else None
                if t.maybe:
                    part = self.among(rel, t.maybe).join(t.df.select("nid"), "nid", "left_semi")
                    kept = part if kept is None else kept.unionByName(part)
                rel = kept
        if value:
            rel = chosen(rel.join(self.rows(at, True).select("nid", "value"), "nid"))
        return rel

    def lifted(self, rows: DataFrame, depths: dict[int, set[int]]) -> DataFrame:
        """Contexts from the ancestor arrays; the depth of an index node's context is known."""
        by_depth: dict[int, set[int]] = {}
        for t, d in depths.items():
            level = next(iter(d))
            by_depth.setdefault(0 if level == self.tree.depth[t] else level, set()).add(t)
        at = lambda d: F.col("nid") if d == 0 else F.get("anc", F.lit(d - 1))
        if len(by_depth) == 1:
            ctx = at(next(iter(by_depth)))
            return rows.select(ctx.alias("ctx"), *rows.columns)
        parts = [self.among(rows, frozenset(ts)).select(at(d).alias("ctx"), *rows.columns) for d, ts in sorted(by_depth.items())]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out

    def carried(self, rel: DataFrame, step: Step, targets: frozenset[int]) -> DataFrame:
        """One step of explicit pairs."""
        axis = step.axis
        if axis == "self":
            return self.among(rel, targets)
        rows = self.rows(targets).select("nid", "idx", "anc")
        if axis in DOWNWARD:
            line = F.array(F.element_at("anc", -1)) if axis in ("child", "attribute") else F.concat("anc", F.array("nid")) if axis == "descendant-or-self" else F.col("anc")
            up = rows.withColumn("up", F.explode(line))
            return up.join(rel.select("ctx", F.col("nid").alias("up")), "up").drop("up").dropDuplicates(["ctx", "nid"])
        line = F.array(F.element_at("anc", -1)) if axis == "parent" else F.concat("anc", F.array("nid")) if axis == "ancestor-or-self" else F.col("anc")
        ups = rel.select("ctx", F.explode(line).alias("nid")).distinct()
        return ups.join(rows, "nid").select("ctx", "nid", "idx", "anc")

    # conditions

    def truth(self, c, idxs: frozenset[int]) -> Truth:
        none = frozenset()
        if isinstance(c, Both):
            return self.both(c.op, [self.truth(p, idxs) for p in c.parts], idxs)
        if isinstance(c, Not):
            t = self.truth(c.inner, idxs)
            df = self.rows(t.maybe).select("nid", "idx").join(t.df.select("nid"), "nid", "left_anti") if t.maybe else None
            return Truth(idxs - t.true - t.maybe, t.maybe, df)
        if isinstance(c, Exists):
            if c.path.absolute:
                return Truth(idxs, none) if self.any(self.nodes(c.path)) else Truth(none, none)
            reached, sure = self.structural(idxs, c.path.steps)
            live = frozenset(i for i, r in reached.items() if r)
            if sure or not live:
                return Truth(live, none)
            return self.held(live, self.pairs(live, c.path, False))
        if isinstance(c, Test):
            match = lambda v: v.contains(c.text) if c.kind == "contains" else v.startswith(c.text)
            return self.filtered(c.operand, match, idxs)
        return self.compared(c, idxs)

    def held(self, live: frozenset[int], pairs: DataFrame | None) -> Truth:
        if pairs is None:
            return Truth(frozenset(), frozenset())
        return Truth(frozenset(), live, pairs.select(F.col("ctx").alias("nid")))

    def both(self, op: str, parts: list[Truth], idxs: frozenset[int]) -> Truth:
        out, own = parts[0], joint(op, parts)
        for t in parts[1:]:
            if op == "and":
                true = out.true & t.true
                maybe = ((out.true | out.maybe) & (t.true | t.maybe)) - true
                a, b = self.spread(out, maybe), self.spread(t, maybe)
                df = b if a is None else a if b is None else a.join(b, "nid", "left_semi")
            else:
                true = out.true | t.true
                maybe = (out.maybe | t.maybe) - true
                dfs = [x.df for x in (out, t) if x.df is not None]
                df = (dfs[0] if len(dfs) == 1 else dfs[0].select("nid").union(dfs[1].select("nid"))) if dfs and maybe else None
            out = Truth(true, maybe, df if maybe else None)
        out.own = own
        return out

    def spread(self, t: Truth, idxs: frozenset[int]) -> DataFrame | None:
        """Nodes of some index nodes where a condition holds; None if it holds for all of them."""
        sure = t.true & idxs
        if sure == idxs:
            return None
        df = t.df.select("nid")
        return df.union(self.rows(sure).select("nid")) if sure else df

    def filtered(self, operand, test, idxs: frozenset[int]) -> Truth:
        """Contexts with a value that passes."""
        if isinstance(operand, Literal):
            raise ValueError("a literal has no context")
        if isinstance(operand, Aggregate):
            return self.aggregated(operand, test, idxs)
        if operand.absolute:
            rows = self.valued(self.nodes(operand))
            return Truth(idxs if rows.where(test(F.col("value"))).limit(1).count() else frozenset(), frozenset())
        reached, _ = self.structural(idxs, operand.steps)
        live = frozenset(i for i, r in reached.items() if r)
        out = self.held(live, self.pairs(live, operand, True, test) if live else None)
        if all(s.axis == "self" and not s.preds for s in operand.steps):
            out.own = test
        return out

    def aggregated(self, x: Aggregate, test, idxs: frozenset[int]) -> Truth:
        """Contexts whose aggregate passes; contexts without nodes count as empty."""
        if x.path.absolute:
            got = self.aggregate(x.op, self.nodes(x.path)).where(test(F.col(x.op))).limit(1).count()
            return Truth(idxs if got else frozenset(), frozenset())
        empty = F.lit(0).cast("decimal(38,6)") if x.op in ("count", "sum") else F.lit(None).cast("decimal(38,6)")
        pairs = self.pairs(idxs, x.path, x.op != "count")
        contexts = self.rows(idxs).select("nid")
        if pairs is None:
            sums = contexts.withColumn("agg", empty)
        else:
            kept = pairs.select(F.col("ctx").alias("nid"), *([numeric_value(F.col("value")).alias("v")] if x.op != "count" else []))
            made = F.count(F.lit(1)).cast("decimal(38,6)") if x.op == "count" else {"sum": F.sum, "avg": F.avg, "min": F.min, "max": F.max}[x.op]("v").cast("decimal(38,6)")
            sums = contexts.join(kept.groupBy("nid").agg(made.alias("agg")), "nid", "left")
            sums = sums.withColumn("agg", F.coalesce("agg", empty))
        return Truth(frozenset(), idxs, sums.where(test(F.col("agg"))).select("nid"))

    def compared(self, c: Compare, idxs: frozenset[int]) -> Truth:
        left, op, right = c.left, c.op, c.right
        if isinstance(left, Literal) and isinstance(right, Literal):
            from treestore.plans.reference import Evaluator as Small

            return Truth(idxs if Small(self.tree).true(c, 0) else frozenset(), frozenset())
        if isinstance(left, Literal):
            left, right, op = right, left, {"<": ">", "<=": ">=", ">": "<", ">=": "<="}.get(op, op)
        if isinstance(right, Literal):
            return self.filtered(left, value_test(op, right.value, isinstance(left, Aggregate)), idxs)
        a, b = self.side(left, idxs), self.side(right, idxs)
        if a is None or b is None:
            return Truth(frozenset(), frozenset())
        a = a.select("ctx", F.col("text").alias("ta"), F.col("num").alias("na"))
        b = b.select("ctx", F.col("text").alias("tb"), F.col("num").alias("nb"))
        numeric = F.col("na").isNotNull() & F.col("nb").isNotNull()
        typed = isinstance(left, Aggregate) or isinstance(right, Aggregate)
        strings = F.lit(False) if typed else operator(op, F.col("ta"), F.col("tb"))
        hit = a.join(b, "ctx").where(F.when(numeric, operator(op, F.col("na"), F.col("nb"))).otherwise(F.coalesce(strings, F.lit(False))))
        return Truth(frozenset(), idxs, hit.select(F.col("ctx").alias("nid")))

    def side(self, x, idxs: frozenset[int]) -> DataFrame | None:
        """ctx, text, num of an operand."""
        if isinstance(x, Aggregate) and x.path.absolute:
            alone = self.aggregate(x.op, self.nodes(x.path)).select(F.col(x.op).alias("num"), F.lit(None).cast("string").alias("text"))
            return self.rows(idxs).select(F.col("nid").alias("ctx")).join(F.broadcast(alone), F.lit(True)).where("num is not null")
        if isinstance(x, Aggregate):
            pairs = self.pairs(idxs, x.path, x.op != "count")
            if pairs is None:
                return None
            made = F.count(F.lit(1)).cast("decimal(38,6)") if x.op == "count" else {"sum": F.sum, "avg": F.avg, "min": F.min, "max": F.max}[x.op](numeric_value(F.col("value"))).cast("decimal(38,6)")
            return pairs.groupBy("ctx").agg(made.alias("num")).withColumn("text", F.lit(None).cast("string"))
        if x.absolute:
            alone = self.valued(self.nodes(x)).select("value").distinct()
            rows = self.rows(idxs).select(F.col("nid").alias("ctx")).join(F.broadcast(alone), F.lit(True))
        else:
            rows = self.pairs(idxs, x, True)
        return None if rows is None else rows.where("value is not null").select("ctx", F.col("value").alias("text"), numeric_value(F.col("value")).alias("num"))

    # output

    def plain(self, at: NodeSet) -> DataFrame:
        return at.df if at.df is not None else self.rows(at.idxs)

    def valued(self, at: NodeSet, zone=None) -> DataFrame:
        """nid, idx, anc, value; nodes without a value have null, except under a zone (where they cannot match)."""
        if at.df is None and (self.engine == "nodes" or zone is not None or self.store.all_valued(at.idxs)):
            return self.rows(at.idxs, True, zone)
        if at.df is not None and "value" in at.df.columns:
            return at.df
        rows = self.plain(at)
        eids = sorted({self.tree.eid[i] for i in at.idxs})
        self.touched += [(e, *(zone or (None, None))) for e in eids]
        return rows.join(self.store.values(eids, zone, structure=False).select("nid", "value"), "nid", "left" if zone is None else "inner")

    def any(self, at: NodeSet) -> bool:
        if not at.idxs:
            return False
        return at.df is None or at.df.limit(1).count() > 0

    def aggregate(self, op: str, at: NodeSet) -> DataFrame:
        if not at.idxs:
            empty = {"count": 0, "sum": 0}.get(op)
            return self.spark.createDataFrame([(empty,)], f"{op} int").select(F.col(op).cast("decimal(38,6)"))
        if op == "count":
            if at.df is None:  # extents' sizes are in the index
                n = sum(self.tree.extent[i] for i in at.idxs)
                return self.spark.createDataFrame([(n,)], "count long").select(F.col("count").cast("decimal(38,6)"))
            return at.df.agg(F.count(F.lit(1)).cast("decimal(38,6)").alias("count"))
        number = numeric_value(F.col("value"))
        made = {"sum": F.coalesce(F.sum(number), F.lit(0)), "avg": F.avg(number), "min": F.min(number), "max": F.max(number)}[op]
        return self.valued(at).agg(made.cast("decimal(38,6)").alias(op))

    def arms(self, path: Path, at: NodeSet | None = None) -> list[NodeSet]:
        found = self.nodes(path, at)
        if not path.arms:
            return [found]
        if found.df is not None:
            found = NodeSet(found.idxs, self.store.kept(found.df))
        return [x for arm in path.arms for x in self.arms(arm, found)]

    def result(self, query: Query) -> DataFrame:
        """arm, nid, idx, name, value; an aggregate or a boolean is one row with its column."""
        if query.form == "boolean":
            return self.spark.createDataFrame([(self.holds(query.condition),)], "result boolean")
        if query.form == "aggregate":
            return self.aggregate(query.op, self.nodes(query.path))
        names = F.create_map(*[F.lit(x) for k, n in enumerate(self.store.names, 1) for x in (k, n)])
        out = None
        for k, at in enumerate(self.arms(query.path)):
            if not at.idxs:
                continue
            rows = self.valued(at)
            if self.nested == "absorb":
                inner = rows.select("nid", F.explode("anc").alias("up")).join(rows.select(F.col("nid").alias("up")), "up", "left_semi")
                rows = rows.join(inner.select("nid"), "nid", "left_anti")
            eid_of = {i: self.tree.eid[i] for i in at.idxs}
            if len(set(eid_of.values())) == 1:
                name = F.lit(self.store.names[next(iter(eid_of.values())) - 1])
            else:
                rows = rows.join(self.store.structure(sorted(set(eid_of.values())), engine=self.engine).select("nid", "eid"), "nid") if "eid" not in rows.columns else rows
                name = names[F.col("eid")]
            part = rows.select(F.lit(k).alias("arm"), "nid", "idx", name.alias("name"), "value")
            out = part if out is None else out.unionByName(part)
        if out is None:
            return self.spark.createDataFrame([], "arm int, nid long, idx long, name string, value string")
        return out.where("value is not null") if query.form == "text" else out

    def holds(self, c) -> bool:
        """A condition in the context of the root."""
        if isinstance(c, Both):
            return (all if c.op == "and" else any)(self.holds(p) for p in c.parts)
        if isinstance(c, Not):
            return not self.holds(c.inner)
        if isinstance(c, Exists):
            return self.any(self.nodes(c.path))
        if isinstance(c, Test):
            c = Test(c.kind, rooted(c.operand), c.text)
        else:
            c = Compare(rooted(c.left), c.op, rooted(c.right))
        top = frozenset(self.tree.children[0])
        t = self.truth(c, top)
        return bool(t.true) or (t.df is not None and t.df.limit(1).count() > 0)


def joint(op: str, parts: list[Truth]):
    """One test of the own value for several over the same index nodes; under `and` the first zone holds for all."""
    if any(t.own is None or t.true or t.maybe != parts[0].maybe for t in parts):
        return None
    tests = [t.own for t in parts]

    def test(value: Column) -> Column:
        out = tests[0](value)
        for t in tests[1:]:
            out = out & t(value) if op == "and" else out | t(value)
        return out

    if op == "and" and (zones := [t.zone for t in tests if hasattr(t, "zone")]):
        test.zone = zones[0]
    return test


def rooted(x):
    if isinstance(x, Aggregate):
        return Aggregate(x.op, rooted(x.path))
    return Path(True, x.steps, x.arms, x.text) if isinstance(x, Path) else x


def operator(op: str, a: Column, b: Column) -> Column:
    return {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[op]


def value_test(op: str, operand, is_number: bool):
    """A column test for a literal; its zone lets blocks be skipped."""
    if isinstance(operand, str):
        number = numeric_value(F.lit(operand))
        test = (lambda v: operator(op, v, number)) if is_number else (lambda v: operator(op, v, F.lit(operand)))
    else:
        exact = F.lit(str(operand)).try_cast("decimal(38,6)")
        test = (lambda v: operator(op, v, exact)) if is_number else (lambda v: operator(op, numeric_value(v), exact))
    if not is_number:
        test.zone = (op, operand)
    return test
