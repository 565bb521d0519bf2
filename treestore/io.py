"""Tables in and out: the given tables, shared-folder tables that cut lineage, result sinks, markup and JSON sources."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Driver-side dictionaries (names, index rows) are refused beyond this many entries.
DRIVER_ROWS = 2_000_000
#: A side with at most this many rows is broadcast.
BROADCAST_ROWS = 200_000


def table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table, with the named columns only."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir; a temporary one where that is unset, in local mode only: elsewhere executors would not share it."""
    if conf := spark.conf.get("spark.checkpoint.dir", None):
        return conf
    if not spark.sparkContext.getCheckpointDir():
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="treestore-"))
    return spark.sparkContext.getCheckpointDir()


def hadoop_path(spark: SparkSession, path: str) -> tuple:
    """File system and path of Hadoop."""
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), at


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Write df once as Parquet in the shared folder and read it back; removed when the session's file systems close."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{tag}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    fs, at = hadoop_path(spark, path)
    fs.deleteOnExit(at)
    return spark.read.schema(df.schema).parquet(path)


def drop_tables(spark: SparkSession, files: list[str]) -> None:
    """Remove the tables in the shared folder that some files belong to; other files stay."""
    root = shared_dir(spark).rstrip("/").rsplit("/", 1)[-1]
    for path in {f.rsplit("/", 1)[0] for f in files}:
        if path.rsplit("/", 2)[-2] == root:
            fs, at = hadoop_path(spark, path)
            fs.delete(at, True)


#: Bytes of an Arrow batch that goes to a Python worker.
ARROW_BYTES = 8 << 20


def bound_batches(spark: SparkSession) -> None:
    """Batches to Python workers end at ARROW_BYTES: ten thousand long records would be more than a worker should hold."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    held = spark.conf.get(key, None)
    size = spark.sparkContext._jvm.org.apache.spark.network.util.JavaUtils.byteStringAsBytes(held) if held and held[0] != "-" else 0
    if not 0 < size <= ARROW_BYTES:
        spark.conf.set(key, str(ARROW_BYTES))


def stored_bytes(spark: SparkSession, path: str) -> int:
    """Length of all files below a path."""
    fs, at = hadoop_path(spark, path)
    return int(fs.getContentSummary(at).getLength())


def collected(df: DataFrame, most: int = DRIVER_ROWS) -> list:
    """Rows of a dictionary-like table; refuses one that is too large for the driver."""
    rows = df.limit(most + 1).collect()
    if len(rows) > most:
        raise ValueError(f"more than {most} rows for the driver")
    return rows


def small(df: DataFrame, rows: int) -> DataFrame:
    """df with a broadcast hint where its counted rows allow it."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def read_markup(spark: SparkSession, path: str, row_tag: str | None = None) -> DataFrame:
    """doc_id, xml: one row for each file, or one for each element row_tag of large files."""
    if row_tag is None:
        df = spark.read.text(path, wholetext=True).withColumnRenamed("value", "xml")
        return df.select(F.xxhash64(F.input_file_name()).alias("doc_id"), "xml")
    parts = spark.read.option("lineSep", f"</{row_tag}>").text(path)
    body = F.concat(F.regexp_extract("value", rf"(?s)(<{row_tag}[\s>/].*)$", 1), F.lit(f"</{row_tag}>"))
    rows = parts.where(F.col("value").rlike(rf"<{row_tag}[\s>/]")).select(body.alias("xml"))
    return rows.select(F.xxhash64("xml").alias("doc_id"), "xml")


def write_result(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    """A result set as parquet, orc, json, csv or text (one column of values)."""
    if fmt == "text":
        df = df.select(F.coalesce(F.col("value"), F.lit("")).alias("value"))
    df.write.mode("overwrite").format(fmt).save(path)


def write_query_output(result: DataFrame, path: str) -> None:
    """Result text and result index apart."""
    write_result(result.select("value"), f"{path}/text", "text")
    write_result(result.select("nid", "idx"), f"{path}/index", "parquet")


def read_result(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None) -> DataFrame:
    reader = spark.read.format(fmt)
    return (reader.schema(schema) if schema else reader).load(path)
