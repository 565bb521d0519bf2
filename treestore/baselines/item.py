"""Queriable item codec: every value is encoded alone, structure stays in document order, a query scans everything.

Names become codes; a value is encoded by its name's static order-0 Huffman code, which is deterministic, so equality can be
tested on codes. A query reads all elements in document order and matches the path of each as it goes; no index is used. Variants add a path summary with item lists, or give every path an interval in [0, 1).
"""

from __future__ import annotations

import heapq
import re
from fractions import Fraction

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treestore.io import collected
from treestore.plans.evaluate import value_test
from treestore.plans.language import Compare, Literal, Path, Query, UnsupportedQuery


def huffman(counts: dict[str, int]) -> dict[str, str]:
    """Bits of each character; ties go by character, so equal counts give equal codes."""
    if len(counts) == 1:
        return {next(iter(counts)): "0"}
    heap = [(n, c, (c,)) for c, n in sorted(counts.items())]
    heapq.heapify(heap)
    bits = dict.fromkeys(counts, "")
    while len(heap) > 1:
        a, b = heapq.heappop(heap), heapq.heappop(heap)
        for side, sign in ((a, "0"), (b, "1")):
            for c in side[2]:
                bits[c] = sign + bits[c]
        heapq.heappush(heap, (a[0] + b[0], min(a[1], b[1]), a[2] + b[2]))
    return bits


def code_tables(nodes: DataFrame) -> dict[str, dict[str, str]]:
    """Code of every name, from character counts (one row for each name and character)."""
    chars = nodes.where("value is not null").select("name", F.explode(F.split("value", "")).alias("c")).where("c != ''")
    tables: dict[str, dict[str, int]] = {}
    for r in collected(chars.groupBy("name", "c").agg(F.count(F.lit(1)).alias("n"))):
        tables.setdefault(r["name"], {})[r["c"]] = r["n"]
    return {name: huffman(counts) for name, counts in tables.items()}


def encode_value(value: str, bits: dict[str, str]) -> bytes:
    """Padded by a one and zeros, so that the end is known."""
    text = "".join(bits[c] for c in value) + "1"
    text += "0" * (-len(text) % 8)
    return int(text, 2).to_bytes(len(text) // 8, "big")


def decode_value(code: bytes, bits: dict[str, str]) -> str:
    return decode_by(code, {b: c for c, b in bits.items()})


def decode_by(code: bytes, back: dict[str, str]) -> str:
    text = bin(int.from_bytes(b"\x01" + code, "big"))[3:]
    text = text[: text.rindex("1")]
    out, at = [], ""
    for b in text:
        at += b
        if at in back:
            out.append(back[at])
            at = ""
    return "".join(out)


ITEMS = "part_id int, nid bigint, depth int, name string, code binary"


def item_encode(nodes: DataFrame, tables: dict[str, dict[str, str]]) -> DataFrame:
    """ITEMS: every element with its coded value, parts in document order."""
    shared = nodes.sparkSession.sparkContext.broadcast(tables)

    def run(batches):
        for batch in batches:
            names, values = batch.column(3).to_pylist(), batch.column(4).to_pylist()
            codes = [None if v is None else encode_value(v, shared.value[n]) for n, v in zip(names, values, strict=True)]
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(4)), pa.array(codes, pa.binary())], [c.split()[0] for c in ITEMS.split(", ")])

    rows = nodes.select("part_id", "nid", "depth", "name", "value").repartition("part_id").sortWithinPartitions("part_id", "nid")
    return rows.mapInArrow(run, ITEMS)


def item_decode(items: DataFrame, tables: dict[str, dict[str, str]]) -> DataFrame:
    """nid, name, value; equal codes of a batch are decoded once."""
    shared = items.sparkSession.sparkContext.broadcast(tables)

    def run(batches):
        back = {name: {b: c for c, b in bits.items()} for name, bits in shared.value.items()}
        for batch in batches:
            names, codes, known = batch.column(1).to_pylist(), batch.column(2).to_pylist(), {}
            for key in {*zip(names, codes, strict=True)}:
                known[key] = None if key[1] is None else decode_by(key[1], back[key[0]])
            values = [known[key] for key in zip(names, codes, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(values, pa.string())], ["nid", "name", "value"])

    return items.select("nid", "name", "code").mapInArrow(run, "nid bigint, name string, value string")


def records_path(nodes: DataFrame) -> list[str]:
    """Names from the root to the records' parent, which lie above all parts."""
    above = [r for r in collected(nodes.where("part_id < 0").select("nid", "anc", "name")) if not r["name"].startswith("@")]
    if not above:
        return []
    name, last = {r["nid"]: r["name"] for r in above}, max(above, key=lambda r: len(r["anc"]))
    return [name[n] for n in (*last["anc"], last["nid"])]


def matching(items: DataFrame, pattern: str, prefix: list[str]) -> DataFrame:
    """The items whose root path matches a pattern: each element's path is followed from that of its parent, in document order.

    A partition must begin with a whole record, as item_encode lays parts out; one that does not is an error.
    """

    def run(batches):
        found: dict[tuple, tuple] = {}
        top = [("", False)]

        def below(parent: tuple, name: str) -> tuple:
            key = (parent[0], name)
            if key not in found:
                path = f"{parent[0]}/{name}"
                found[key] = (path, re.fullmatch(pattern, path) is not None)
            return found[key]

        for name in prefix:
            top.append(below(top[-1], name))
        stack = []
        for batch in batches:
            keep = []
            for part, depth, name in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                if part < 0 or depth == len(top):
                    stack = top[:depth]
                elif len(stack) < depth:
                    raise RuntimeError("a part of the items was split; read them in whole parts")
                del stack[depth:]
                stack.append(below(stack[depth - 1], name))
                keep.append(stack[-1][1])
            yield batch.filter(pa.array(keep, pa.bool_()))

    return items.mapInArrow(run, ITEMS)


def item_bytes(items: DataFrame) -> DataFrame:
    """One row: a byte for each name code and each end, and the value codes."""
    return items.agg(F.sum(F.lit(2) + F.coalesce(F.octet_length("code"), F.lit(0))).cast("long").alias("comp_bytes"))


def index_paths(tree) -> dict[int, str]:
    """Root path of every index node."""
    out, stack = {0: ""}, [0]
    while stack:
        n = stack.pop()
        for k in tree.children[n]:
            out[k] = f"{out[n]}/{tree.name[k]}"
            stack.append(k)
    del out[0]
    return out


def simple_path(query: Query) -> tuple[Path, list]:
    """What the codec can answer: child and descendant steps with conditions on the last value only."""
    path = query.path
    if query.form not in ("elements", "text") or path is None or path.arms:
        raise UnsupportedQuery("only plain paths")
    conditions = []
    for k, s in enumerate(path.steps):
        if s.axis not in ("child", "attribute", "descendant"):
            raise UnsupportedQuery(f"axis {s.axis}")
        for p in s.preds:
            if k < len(path.steps) - 1:
                raise UnsupportedQuery("conditions before the last step")
            conditions += p.parts if getattr(p, "op", "") == "and" and hasattr(p, "parts") else [p]
    for c in conditions:
        own = isinstance(c, Compare) and isinstance(c.left, Path) and [s.axis for s in c.left.steps] == ["self"] and isinstance(c.right, Literal)
        if not own:
            raise UnsupportedQuery("only comparisons of the element's own value")
    return path, conditions


def path_pattern(path: Path) -> str:
    """Regular expression over root paths."""
    out = "^"
    for s in path.steps:
        name = {"*": "[^/@][^/]*", "@*": "@[^/]*"}.get(s.test, s.test)
        out += ("(/[^/]+)*/" if s.axis == "descendant" else "/") + name
    return out + "$"


def item_query(store, items: DataFrame, tables: dict, query: Query, output: str = "rows") -> DataFrame:
    """Full scan: every element's path is matched as it is read; equality compares codes, everything else decodes. output `found` is one boolean."""
    path, conditions = simple_path(query)
    rows = matching(items, path_pattern(path), records_path(store.nodes))
    rest = []
    for c in conditions:
        if c.op == "=" and isinstance(c.right.value, str):
            codes = [(n, encode_value(c.right.value, tables[n])) for n in tables if set(c.right.value) <= set(tables[n])]
            wanted = store.spark.createDataFrame(codes, "name string, code binary")
            rows = rows.join(F.broadcast(wanted), ["name", "code"], "left_semi")
        else:
            rest.append(c)
    rows = item_decode(rows, tables)
    for c in rest:
        rows = rows.where(value_test(c.op, c.right.value, False)(F.col("value")))
    if output == "found":
        return rows.limit(1).agg((F.count(F.lit(1)) > 0).alias("found"))
    return rows.select("nid", "name", "value")


def path_summary(store) -> DataFrame:
    """path, idxs, n: the distinct label paths with their index nodes and element counts."""
    rows: dict[str, list] = {}
    for idx, path in index_paths(store.tree).items():
        held = rows.setdefault(path, [[], 0])
        held[0].append(idx)
        held[1] += store.tree.extent[idx]
    return store.spark.createDataFrame([(p, sorted(i), n) for p, (i, n) in sorted(rows.items())], "path string, idxs array<long>, n long")


def item_with_paths(store) -> DataFrame:
    """path, items: number of items and bytes of the list of their ids (delta-coded, 7 bits a byte)."""
    paths = store.spark.createDataFrame(list(index_paths(store.tree).items()), "idx long, path string")
    order = Window.partitionBy("path", "part").orderBy("nid")
    rows = store.nodes.select("nid", "idx").join(F.broadcast(paths), "idx").withColumn("part", F.expr("nid div 65536"))
    gap = F.col("nid") - F.coalesce(F.lag("nid").over(order), F.col("part") * 65536)
    return rows.withColumn("bytes", F.ceil((F.floor(F.log2(gap + 1)) + 1) / 7)).groupBy("path").agg(F.count(F.lit(1)).alias("items"), F.sum("bytes").cast("long").alias("list_bytes"))


class IntervalPaths:
    """Every distinct path as an interval: the last name's share of [0, 1), narrowed by the names before it.

    Paths that end in the same names lie in those names' interval, so a suffix query is a containment test.
    Exact fractions: long paths do not underflow.
    """

    def __init__(self, counts: dict[str, int], paths: list[str]):
        total, at = sum(counts.values()), 0
        self.share: dict[str, tuple[Fraction, Fraction]] = {}
        for name in sorted(counts):
            self.share[name] = (Fraction(at, total), Fraction(at + counts[name], total))
            at += counts[name]
        self.intervals = {p: self.interval(p) for p in sorted(set(paths))}

    def interval(self, path: str) -> tuple[Fraction, Fraction]:
        low, high = Fraction(0), Fraction(1)
        for name in reversed(path.strip("/").split("/")):
            a, b = self.share[name]
            low, high = low + (high - low) * a, low + (high - low) * b
        return low, high

    def match(self, suffix: str) -> list[str]:
        if any(n not in self.share for n in suffix.strip("/").split("/")):
            return []
        low, high = self.interval(suffix)
        return [p for p, (a, b) in self.intervals.items() if low <= a and b <= high]


def interval_paths(store) -> IntervalPaths:
    counts: dict[str, int] = {}
    for n, name in store.tree.name.items():
        if n:
            counts[name] = counts.get(name, 0) + store.tree.extent[n]
    return IntervalPaths(counts, list(index_paths(store.tree).values()))


def interval_query(store, suffix: str) -> DataFrame:
    """Elements of the paths that end in the given names."""
    wanted = set(interval_paths(store).match(suffix))
    idxs = [(i,) for i, p in index_paths(store.tree).items() if p in wanted]
    few = store.spark.createDataFrame(idxs, "idx long")
    return store.nodes.join(F.broadcast(few), "idx", "left_semi").select("nid", "name", "value")
