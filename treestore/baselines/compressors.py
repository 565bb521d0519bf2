"""Unqueriable compression: whole documents, and containers of related values."""

from __future__ import annotations

import gzip
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SIZES = "part_id int, container string, raw_bytes bigint, comp_bytes bigint"


def packed(body: bytes, level: int = 6) -> int:
    return len(gzip.compress(body, level, mtime=0))


def whole_file(docs: DataFrame, text_col: str = "xml", level: int = 6, split_bytes: int = 64 << 20) -> DataFrame:
    """doc_id, raw_bytes, comp_bytes of each document; longer ones are compressed in splits."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, comp = [], []
            for text in batch.column(1).to_pylist():
                body = (text or "").encode()
                raw.append(len(body))
                comp.append(sum(packed(body[at : at + split_bytes], level) for at in range(0, max(1, len(body)), split_bytes)))
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(raw, pa.int64()), pa.array(comp, pa.int64())], ["doc_id", "raw_bytes", "comp_bytes"])

    return docs.select("doc_id", text_col).mapInArrow(run, "doc_id bigint, raw_bytes bigint, comp_bytes bigint")


def whole_pack(docs: DataFrame, text_col: str = "xml", level: int = 6) -> DataFrame:
    """doc_id, payload: each document compressed whole."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [gzip.compress((t or "").encode(), level, mtime=0) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), pa.array(made, pa.binary())], ["doc_id", "payload"])

    return docs.select("doc_id", text_col).mapInArrow(run, "doc_id bigint, payload binary")


def whole_unpack(packed: DataFrame) -> DataFrame:
    """doc_id, xml."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([gzip.decompress(b).decode() for b in batch.column(1).to_pylist()], pa.string())], ["doc_id", "xml"])

    return packed.select("doc_id", "payload").mapInArrow(run, "doc_id bigint, xml string")


def container(nodes: DataFrame, group: str = "name", level: int = 6) -> DataFrame:
    """Containers of each part: the values of one name (or of one path, a column of nodes) together, and the structure as name ids and depths."""
    values = nodes.where("value is not null").select("part_id", F.col(group).alias("container"), "nid", F.col("value"))
    tokens = F.concat(F.col("eid").cast("string"), F.lit(":"), F.col("depth").cast("string"))
    structure = nodes.select("part_id", F.lit("(structure)").alias("container"), "nid", tokens.alias("value"))
    rows = values.unionByName(structure).repartition("part_id", "container").sortWithinPartitions("part_id", "container", "nid")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import zlib

        key, state, raw, comp = None, None, 0, 0

        def close() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([key[0]], pa.int32()), pa.array([key[1]]), pa.array([raw], pa.int64()), pa.array([comp + len(state.flush())], pa.int64())], ["part_id", "container", "raw_bytes", "comp_bytes"])

        for batch in batches:
            for part, name, value in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(3).to_pylist(), strict=True):
                if (part, name) != key:
                    if key is not None:
                        yield close()
                    key, state, raw, comp = (part, name), zlib.compressobj(level, zlib.DEFLATED, 31), 0, 0
                body = value.encode() + b"\n"
                raw += len(body)
                comp += len(state.compress(body))
        if key is not None:
            yield close()

    return rows.mapInArrow(run, SIZES)


def serialized_bytes(nodes: DataFrame) -> DataFrame:
    """One row: bytes of the markup text that the nodes stand for."""
    text = F.coalesce(F.octet_length("value"), F.lit(0))
    width = F.when(F.col("name").startswith("@"), F.length("name") + 3 + text).otherwise(2 * F.length("name") + 5 + text)
    return nodes.agg(F.sum(width).cast("long").alias("raw_bytes"))


def parquet_bytes(df: DataFrame, path: str, codec: str = "zstd") -> int:
    """Bytes of df as Parquet with a codec."""
    df.write.mode("overwrite").option("compression", codec).parquet(path)
    spark = df.sparkSession
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    fs = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
    return fs.getContentSummary(at).getLength()
