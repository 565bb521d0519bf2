"""The block store of a saved store as a Spark data source: format("treestore").

The options eids, min_nid and max_nid choose blocks before they are decompressed; each partition is one Parquet file of blocks.
"""

from __future__ import annotations

import glob
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.dataset as ds
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from treestore.operators.blocks import decompress
from treestore.operators.pack import unpack_ints

SCHEMA = "part_id int, eid int, nid bigint, value string"


class TreestoreSource(DataSource):
    """Option path: the folder of Store.save, on a file system that the executors mount."""

    @classmethod
    def name(cls) -> str:
        return "treestore"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return BlockReader(self.options)


def register_source(spark: SparkSession) -> None:
    spark.dataSource.register(TreestoreSource)


class BlockReader(DataSourceReader):
    """Blocks are chosen by options, not by pushed filters: Spark 4.1 keeps one pushed-down reader for all uses of a DataFrame, so a later use without the filter would miss rows."""

    def __init__(self, options: dict):
        self.path, self.codec = options["path"].removeprefix("file://"), options.get("codec", "gzip")
        self.eids = {int(x) for x in options["eids"].split(",")} if options.get("eids") else None
        self.low, self.high = int(options.get("min_nid", -(1 << 62))), int(options.get("max_nid", 1 << 62))

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(p) for p in sorted(glob.glob(f"{self.path}/blocks/*.parquet"))]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        keep = (ds.field("max_nid") >= self.low) & (ds.field("min_nid") <= self.high)
        if self.eids is not None:
            keep = keep & ds.field("eid").isin(sorted(self.eids))
        columns = ["part_id", "eid", "ids", "lens", "payload"]
        for batch in ds.dataset(partition.value).to_batches(columns=columns, filter=keep, batch_size=256):
            for row in batch.to_pylist():
                nids, body = unpack_ints(row["ids"]), decompress(row["payload"], self.codec)
                n, offsets = len(nids), np.concatenate([[0], np.cumsum(unpack_ints(row["lens"]))]).astype(np.int32)
                values = pa.StringArray.from_buffers(n, pa.py_buffer(offsets), pa.py_buffer(body))
                yield pa.RecordBatch.from_arrays([pa.array([row["part_id"]] * n, pa.int32()), pa.array([row["eid"]] * n, pa.int32()), pa.array(nids), values], ["part_id", "eid", "nid", "value"])
