"""Streams of events into a store, and counts over them; every query runs to the end of what is there (availableNow)."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from treestore.functions.values import money, plain, stamp
from treestore.io import collected, materialize, shared_dir
from treestore.operators.fold import Folder
from treestore.operators.index import append, index_of


def event_stream(spark: SparkSession, sf_dir: str, files: int = 1) -> DataFrame:
    """The events table as a file stream."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files).option("pathGlobFilter", "events.parquet").load(sf_dir, format="parquet")


def batched_stream(spark: SparkSession, sf_dir: str, batches: int = 4) -> DataFrame:
    """The events as a stream of so many files, which come one after another."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    path = f"{shared_dir(spark).rstrip('/')}/stream-in-{uuid.uuid4().hex}"
    events.repartition(batches, "event_id").write.parquet(path)
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(path)


def finished(stream: DataFrame, sink: Callable[[DataFrame, int], None], mode: str = "append") -> None:
    """Run a stream over all that is there, batch by batch."""
    at = f"{shared_dir(stream.sparkSession).rstrip('/')}/stream-{uuid.uuid4().hex}"
    q = stream.writeStream.outputMode(mode).foreachBatch(sink).option("checkpointLocation", at).trigger(availableNow=True).start()
    q.awaitTermination()


class Ingest:
    """Record batches folded into one index; node ids go on from a high-water mark, a batch id is taken once."""

    def __init__(self, spark: SparkSession):
        self.spark, self.msi, self.mark, self.seen, self.names = spark, None, 1, set(), []

    def take(self, events: DataFrame, batch_id: int) -> None:
        if batch_id in self.seen:
            return
        classed = feed_nodes(events, self.mark, self.names)
        classed = materialize(classed, "stream-nodes")
        last = classed.agg(F.max("nid")).first()[0]
        if last is None:
            return
        self.msi = materialize(index_of(classed) if self.msi is None else append(self.msi, classed), "stream-msi")
        self.mark = last
        self.seen.add(batch_id)


FIELDS = ("@id", "k", "ts", "user", "value")


def kinds_of(events: DataFrame) -> list[str | None]:
    """Event types found, a null one first."""
    return sorted((r["event_type"] for r in collected(events.select("event_type").distinct())), key=lambda k: (k is not None, k or ""))


def feed_nodes(events: DataFrame, mark: int, names: list[str | None]) -> DataFrame:
    """Classed nodes of event records, numbered after mark: nid, cls, pcls, eid, name, depth. All records have one size, so a rank is enough.

    names holds the names so far, in eid order, and grows by new ones.
    """
    laid = materialize(events.repartitionByRange("ts", "event_id").withColumn("part", F.spark_partition_id()), "stream-laid")
    sums = sorted((r["part"], r["count"]) for r in laid.groupBy("part").count().collect())
    starts, at = [], 0
    for part, n in sums:
        starts.append((part, at))
        at += n
    offsets = events.sparkSession.createDataFrame(starts or [(0, 0)], "part int, start long")
    order = Window.partitionBy("part").orderBy("ts", "event_id")
    rows = laid.withColumn("rn", F.row_number().over(order)).join(F.broadcast(offsets), "part")
    base = (F.col("start") + F.col("rn") - 1) * (1 + len(FIELDS)) + mark + 1
    values = {"@id": plain(F.col("event_id")), "k": F.get_json_object("props", "$.k"), "ts": stamp(F.col("ts")), "user": plain(F.col("user_id")), "value": money(F.col("value"))}
    folder = Folder()
    shape = folder.classes
    kinds = kinds_of(events)
    table = []
    for kind in kinds:
        cls = shape([0] + [1] * len(FIELDS), ["\0" if kind is None else kind, *FIELDS], "/feed")
        for k, name in enumerate([kind, *FIELDS]):
            table.append((kind, k, cls[k], "/feed" if k == 0 else cls[0], name))
    names += sorted({r[4] for r in table} - set(names), key=lambda n: (n is not None, n or ""))
    classes = events.sparkSession.createDataFrame([(*r, names.index(r[4]) + 1) for r in table], "event_type string, k int, cls string, pcls string, name string, eid int")
    cells = F.array(F.lit(None).cast("string"), *[values[f] for f in FIELDS])
    long = rows.select("event_type", base.alias("base"), F.posexplode(cells).alias("k", "value"))
    classes = classes.withColumnsRenamed({"event_type": "kind", "k": "place"})
    return long.join(F.broadcast(classes), F.col("event_type").eqNullSafe(F.col("kind")) & (F.col("k") == F.col("place"))).select((F.col("base") + F.col("k")).alias("nid"), "cls", "pcls", "eid", "name", F.when(F.col("k") == 0, 2).otherwise(3).alias("depth"), "value")


def append_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Index of the feed after streaming ingest: name, depth, n_ext."""
    ingest = Ingest(spark)
    finished(batched_stream(spark, sf_dir), ingest.take)
    return ingest.msi.select("name", "depth", "n_ext")


def last_result(stream: DataFrame) -> DataFrame:
    """The final complete result of a streaming aggregation."""
    held: list[DataFrame] = []
    finished(stream, lambda df, _: held.append(materialize(df, "stream-result")), "complete")
    return held[-1]


def tumbling(spark: SparkSession, sf_dir: str, width: str = "1 day", slide: str | None = None) -> DataFrame:
    """start, event_type, n, total over tumbling or sliding windows."""
    events = event_stream(spark, sf_dir).withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", "1 day")
    w = F.window("at", width, slide) if slide else F.window("at", width)
    out = events.groupBy(w.alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).alias("total"))
    return last_result(out.select(F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "event_type", "n", F.col("total").cast("double").alias("total")))


def sessions(spark: SparkSession, sf_dir: str, gap: str = "6 hours") -> DataFrame:
    """user_id, n of each session."""
    events = event_stream(spark, sf_dir).withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", "1 day")
    out = events.groupBy(F.session_window("at", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return last_result(out.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n"))


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_type, n after each event came twice and was taken once."""
    events = event_stream(spark, sf_dir).withColumn("at", F.col("ts").cast("timestamp"))
    twice = events.union(event_stream(spark, sf_dir).withColumn("at", F.col("ts").cast("timestamp"))).withWatermark("at", "10 minutes")
    held: list[DataFrame] = []
    finished(twice.dropDuplicatesWithinWatermark(["event_id"]), lambda df, _: held.append(materialize(df.groupBy("event_type").count(), "stream-dedup")))
    out = held[0]
    for df in held[1:]:
        out = out.unionByName(df)
    return out.groupBy("event_type").agg(F.sum("count").alias("n"))


def joined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_type, depth, n: stream joined with the static index of its record types."""
    ingest = Ingest(spark)
    finished(batched_stream(spark, sf_dir), ingest.take)
    static = ingest.msi.where("depth = 2").select(F.col("name").alias("kind"), "depth")
    both = event_stream(spark, sf_dir).join(F.broadcast(static), F.col("event_type").eqNullSafe(F.col("kind")))
    return last_result(both.groupBy("event_type", "depth").agg(F.count(F.lit(1)).alias("n")))


def keyed_blocks(spark: SparkSession, sf_dir: str, max_records: int = 100) -> DataFrame:
    """event_type, block_no, n_rec of all blocks; each name's open block is keyed state, and its last standing is its short last block."""

    def cut(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        number, waiting = state.get if state.exists else (0, 0)
        out = []
        for frame in frames:
            waiting += len(frame)
            while waiting >= max_records:
                out.append((key[0], number, max_records))
                number, waiting = number + 1, waiting - max_records
        state.update((number, waiting))
        if waiting:
            out.append((key[0], number, waiting))
        yield pd.DataFrame(out, columns=["event_type", "block_no", "n_rec"]).astype({"event_type": "object", "block_no": "int64", "n_rec": "int64"})

    stream = event_stream(spark, sf_dir).select("event_type", "event_id")
    blocks = stream.groupBy("event_type").applyInPandasWithState(cut, "event_type string, block_no long, n_rec long", "number long, waiting long", "append", GroupStateTimeout.NoTimeout)
    held: list[DataFrame] = []
    finished(blocks, lambda df, _: held.append(materialize(df, "stream-blocks")))
    out = held[0]
    for df in held[1:]:
        out = out.unionByName(df)
    return out.groupBy("event_type", "block_no").agg(F.max("n_rec").alias("n_rec"))
