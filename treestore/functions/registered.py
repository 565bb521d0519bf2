"""Functions for SQL: block compression, markup tokens and record-local path queries as table functions, location in id lists."""

from __future__ import annotations

import gzip
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import arrow_udf, udtf
from pyspark.sql.types import BinaryType, IntegerType, LongType, StringType, StructField, StructType

from treestore.plans.language import parse
from treestore.plans.reference import run
from treestore.plans.tree import Tree
from treestore.sources.markup import events_of


@arrow_udf(BinaryType())
def gzip_block(values: pa.Array) -> pa.Array:
    """Each list of texts as one gzip member, byte for byte the same every time."""
    return pa.array([None if v is None else gzip.compress("".join(x or "" for x in v).encode(), 6, mtime=0) for v in values.to_pylist()], pa.binary())


@arrow_udf(StringType())
def gunzip_block(blocks: pa.Array) -> pa.Array:
    return pa.array([None if b is None else gzip.decompress(b).decode() for b in blocks.to_pylist()], pa.string())


@udtf(returnType=StructType([StructField("seq", IntegerType()), *[StructField(c, StringType()) for c in ("kind", "name", "value")]]))
class TokenizeMarkup:
    """Events of one text."""

    def eval(self, text: str, mode: str = "lenient") -> Iterator[tuple]:
        for k, (kind, name, value) in enumerate(events_of(text, mode)):
            yield k, kind, name, value


@udtf(returnType=StructType([StructField("nid", LongType()), StructField("name", StringType()), StructField("value", StringType())]))
class TreeQuery:
    """A path query on the nodes of one partition (nid, pnid, eid, name, value, text of the query); the partition's topmost nodes hang under the root."""

    def __init__(self):
        self.rows, self.text = [], None

    def eval(self, row: Row, text: str) -> None:
        self.rows.append((row["nid"], row["pnid"], row["eid"], row["name"], row["value"]))
        self.text = text

    def terminate(self) -> Iterator[tuple]:
        if not self.rows:
            return
        held = {r[0] for r in self.rows}
        tree = Tree((n, p if p in held else 0, e, name, v) for n, p, e, name, v in self.rows)
        query = parse(self.text)
        for n in run(tree, query):
            yield n, tree.name[n], tree.value[n]


def register(spark: SparkSession) -> None:
    spark.udf.register("gzip_block", gzip_block)
    spark.udf.register("gunzip_block", gunzip_block)
    spark.udtf.register("tokenize_markup", TokenizeMarkup)
    spark.udtf.register("tree_query", TreeQuery)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION locate_nid(nid BIGINT, ids ARRAY<BIGINT>) RETURNS INT RETURN array_position(filter(ids, x -> x >= nid), nid) + size(filter(ids, x -> x < nid)) - CASE WHEN array_contains(ids, nid) THEN 1 ELSE NULL END")
