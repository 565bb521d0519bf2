"""Evaluation of the whole language on a small tree, node by node: the yardstick of the tests, and the unmemoised and memoised baselines."""

from __future__ import annotations

from decimal import Decimal

from treestore.functions.values import python_number
from treestore.plans.language import Aggregate, Both, Compare, Exists, Literal, Not, Path, Query, Test
from treestore.plans.tree import Tree


class Evaluator:
    """memo: results of (step suffix, node) are kept and shared, so each is computed once; visits counts node tests."""

    def __init__(self, tree: Tree, memo: bool = True):
        self.tree, self.memo, self.visits, self.held = tree, memo, 0, {}

    def steps(self, steps: tuple, n: int) -> frozenset[int]:
        if not steps:
            return frozenset([n])
        key = (steps, n)
        if self.memo and key in self.held:
            return self.held[key]
        step, out = steps[0], set()
        for v in self.tree.axis(step.axis, n):
            self.visits += 1
            if self.tree.passes(v, step.axis, step.test) and all(self.true(p, v) for p in step.preds):
                out |= self.steps(steps[1:], v)
        out = frozenset(out)
        if self.memo:
            self.held[key] = out
        return out

    def nodes(self, path: Path, n: int) -> list[int]:
        return sorted(self.steps(path.steps, 0 if path.absolute else n))

    def values(self, x, n: int) -> list:
        """Strings, or numbers where the operand is a number or an aggregate."""
        if isinstance(x, Literal):
            return [x.value if isinstance(x.value, str) else Decimal(str(x.value))]
        if isinstance(x, Aggregate):
            v = self.aggregate(x, n)
            return [] if v is None else [v]
        return [v for k in self.nodes(x, n) if (v := self.tree.value[k]) is not None]

    def aggregate(self, x: Aggregate, n: int):
        found = self.nodes(x.path, n)
        if x.op == "count":
            return Decimal(len(found))
        numbers = [v for k in found if (v := python_number(self.tree.value[k])) is not None]
        if x.op == "sum":
            return sum(numbers, Decimal(0))
        if not numbers:
            return None
        return {"min": min, "max": max, "avg": lambda z: sum(z) / len(z)}[x.op](numbers)

    def true(self, c, n: int) -> bool:
        if isinstance(c, Both):
            return (all if c.op == "and" else any)(self.true(p, n) for p in c.parts)
        if isinstance(c, Not):
            return not self.true(c.inner, n)
        if isinstance(c, Exists):
            return bool(self.nodes(c.path, n))
        if isinstance(c, Test):
            values = [str(v) for v in self.values(c.operand, n)]
            return any(c.text in v if c.kind == "contains" else v.startswith(c.text) for v in values)
        assert isinstance(c, Compare)
        return any(compare(a, c.op, b) for a in self.values(c.left, n) for b in self.values(c.right, n))


def compare(a, op: str, b) -> bool:
    """As numbers where either side is one by type or both look like one, else as strings."""
    typed = isinstance(a, Decimal) or isinstance(b, Decimal)
    x, y = (v if isinstance(v, Decimal) else python_number(v) for v in (a, b))
    if typed:
        if x is None or y is None:
            return False
        a, b = x, y
    elif x is not None and y is not None and not getattr(a, "literal", False) and not getattr(b, "literal", False):
        a, b = x, y
    else:
        a, b = (v.encode("utf-8", "surrogatepass") for v in (a, b))
    return {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[op]


class Text(str):
    """A string literal: compared as a string even if it looks like a number."""

    literal = True


def run(tree: Tree, query: Query, nested: str = "all", memo: bool = True):
    """Node ids (a list for each arm of a group), values, one aggregate or a truth value."""
    e = Evaluator(tree, memo)
    if query.form == "boolean":
        return e.true(query.condition, 0)
    if query.form == "aggregate":
        return e.aggregate(Aggregate(query.op, query.path), 0)
    if query.path.arms:
        return [sorted(arm) for arm in arms(e, query.path, frozenset([0]))]
    found = e.nodes(query.path, 0)
    if nested == "absorb":
        held = set(found)
        found = [n for n in found if not held.intersection(tree.ancestors(n))]
    return [tree.value[n] for n in found] if query.form == "text" else found


def arms(e: Evaluator, path: Path, context: frozenset[int]) -> list[set[int]]:
    """Leaf arms in order; the prefix is evaluated once."""
    at = {k for n in context for k in e.steps(path.steps, n)}
    if not path.arms:
        return [at]
    return [found for arm in path.arms for found in arms(e, arm, frozenset(at))]
