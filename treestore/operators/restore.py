"""Nodes back to markup text, record by record."""

from __future__ import annotations

from xml.sax.saxutils import escape

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treestore.io import materialize


def quoted(value: str) -> str:
    return escape(value, {'"': "&quot;"})


def serialize(rows) -> str:
    """Markup of nodes (depth, name, value) in document order, attributes right after their element."""
    out, stack, open_tag = [], [], None

    def finish() -> None:
        nonlocal open_tag
        if open_tag is not None:
            out.append(f">{escape(open_tag or '')}")
            open_tag = None

    for depth, name, value in rows:
        if name.startswith("@"):
            out.append(f' {name[1:]}="{quoted(value or "")}"')
            continue
        finish()
        while stack and stack[-1][0] >= depth:
            out.append(f"</{stack.pop()[1]}>")
        out.append(f"<{name}")
        stack.append((depth, name))
        open_tag = value or ""
    finish()
    while stack:
        out.append(f"</{stack.pop()[1]}>")
    return "".join(out)


def restore(nodes: DataFrame) -> DataFrame:
    """doc_id, xml of every record; nodes needs part_id, doc_id, nid, depth, name, value. A part is streamed in document order."""
    rows = nodes.where("doc_id >= 0").select("part_id", "doc_id", "nid", "depth", "name", "value")
    rows = rows.repartition("part_id").sortWithinPartitions("part_id", "nid")

    def run(batches):
        doc, held = None, []
        ids, texts, size = [], [], 0
        schema = pa.schema([("doc_id", pa.int64()), ("xml", pa.string())])
        for batch in batches:
            for d, depth, name, value in zip(*(batch.column(k).to_pylist() for k in (1, 3, 4, 5)), strict=True):
                if d != doc:
                    if held:
                        ids.append(doc), texts.append(serialize(held))
                        size += len(texts[-1])
                    doc, held = d, []
                held.append((depth, name, value))
                if size > 4 << 20:
                    yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(texts, pa.string())], schema=schema)
                    ids, texts, size = [], [], 0
        if held:
            ids.append(doc), texts.append(serialize(held))
        if ids:
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(texts, pa.string())], schema=schema)

    return rows.mapInArrow(run, "doc_id bigint, xml string")


def restore_store(store) -> DataFrame:
    """Full decompression: structure and values of all nodes come from the blocks."""
    names = F.create_map(*[F.lit(x) for k, n in enumerate(store.names, 1) for x in (k, n)])
    rows = store.decoded(("doc_id", "anc", "value"))
    return restore(rows.select("part_id", "doc_id", "nid", (F.size("anc") + 1).alias("depth"), names[F.col("eid")].alias("name"), "value"))


def subtrees(store, result: DataFrame) -> DataFrame:
    """nid, xml: the whole elements of a query's result."""
    top = result.select(F.col("nid").alias("top")).distinct()
    line = store.nodes.select("nid", "depth", "name", "value", F.explode(F.concat("anc", F.array("nid"))).alias("top"))
    rows = materialize(line.join(top, "top"), "subtrees")
    held = rows.groupBy("top").agg(F.sort_array(F.collect_list(F.struct("nid", "depth", "name", "value"))).alias("rows"))

    def run(batches):
        for batch in batches:
            texts = [serialize([(r["depth"], r["name"], r["value"]) for r in rows]) for rows in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["nid", "xml"])

    return held.select(F.col("top").alias("nid"), "rows").mapInArrow(run, "nid bigint, xml string")
