"""Line de-duplication over levelled sorted runs of line keys, in DataFrame functions only.

A run is a table of (128-bit key hash, number of documents), bucketed and sorted by hash; no two runs share a key. Documents
come in batches. A batch's keys are counted and merge-joined with every run: those that no run has (anti-join) become the
batch's own run, the others are noted as met again. Two runs of a level are merged into one of the next level, so there are
logarithmically many. At the end a merge join adds what was met again to what each run counted, keys of at least `min_docs`
documents are frequent, and every document loses the lines with such a key.

Each batch reads all runs, so a table is taken in `BATCHES` batches whatever its size: Spark, not the batch, bounds a task's memory.

Defined results: a null or empty text is one empty line; rows with equal ids count as documents of their own, so repeated
rows make their lines frequent; keys of fewer than `min_chars` code points are never dropped; lines of any length are compared whole, by 128
bits of hash; an empty table gives an empty result; other columns, whatever their names, are carried in `row`.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegralType

from treestore.llm.common import ascii_lower, bind, drop_path, drop_table, materialize, shared_dir, trimmed

MIN_CHARS, MIN_DOCS = 1, 10
BATCHES = 4
#: Frequent keys up to this many go into a broadcast table (some 60 bytes each).
MOST_BROADCAST = 100_000
#: Settings under which a bucket's file counts as sorted and buckets are not put together.
SORTED_BUCKETS = {"spark.sql.legacy.bucketedTableScan.outputOrdering": "true", "spark.sql.sources.bucketing.autoBucketedScan.enabled": "false"}


def line_keys(text: Column, min_chars: int) -> Column:
    """Per line the two halves of its key's hash, null for keys that are too short."""

    def hashed(k: Column) -> Column:
        return F.when(F.char_length(k) >= min_chars, F.struct(F.xxhash64(k).alias("h1"), F.xxhash64(F.lit(7), k).alias("h2")))

    lines = F.split(F.coalesce(text, F.lit("")), "\n", -1)
    return F.transform(lines, lambda line: bind(bind(trimmed(line), ascii_lower), hashed))


def counted(texts: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """h1, h2, n of the line keys of texts (one string column)."""
    keys = texts.select(F.explode(F.array_distinct(line_keys(texts[texts.columns[0]], min_chars))).alias("k")).where("k is not null")
    return keys.groupBy(F.col("k.h1").alias("h1"), F.col("k.h2").alias("h2")).agg(F.count(F.lit(1)).alias("n"))


class Run:
    """A sorted run: a table (h1, h2, n) bucketed and sorted by hash, so that merge joins of runs need no shuffle and no sort."""

    def __init__(self, rows: DataFrame, buckets: int):
        self.spark, self.name = rows.sparkSession, f"line_run_{uuid.uuid4().hex}"
        self.path = f"{shared_dir(self.spark).rstrip('/')}/{self.name}"
        with sorted_buckets(self.spark):
            rows.select("h1", "h2", "n").write.option("path", self.path).bucketBy(buckets, "h1", "h2").sortBy("h1", "h2").saveAsTable(self.name)

    def rows(self) -> DataFrame:
        return self.spark.table(self.name)

    def merged(self) -> DataFrame:
        """Its keys as the other side of a merge join."""
        return self.rows().select("h1", "h2").hint("merge")

    def drop(self) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")
        drop_path(self.spark, self.path)


@contextmanager
def sorted_buckets(spark: SparkSession) -> Iterator[None]:
    """Plans made inside take bucketed tables as they are laid out: each bucket is one sorted file."""
    held = {k: spark.conf.get(k, None) for k in SORTED_BUCKETS}
    for k, v in SORTED_BUCKETS.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in held.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


class LineRuns:
    """The runs of one corpus; add() takes a batch, frequent() returns the keys of at least min_docs documents."""

    def __init__(self, spark: SparkSession, min_docs: int = MIN_DOCS, buckets: int | None = None):
        self.spark, self.min_docs = spark, min_docs
        self.buckets = buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.levels: list[Run | None] = []
        self.again: list[DataFrame] = []

    @property
    def runs(self) -> list[Run]:
        return [run for run in self.levels if run is not None]

    def fresh(self, batch: Run) -> DataFrame:
        """The batch's rows whose key is in no run, by merge anti-joins."""
        out = batch.rows()
        for run in self.runs:
            out = out.join(run.merged(), ["h1", "h2"], "left_anti")
        return out

    def add(self, texts: DataFrame, min_chars: int = MIN_CHARS) -> None:
        """texts: one string column; each row is a document."""
        batch = Run(counted(texts, min_chars), self.buckets)
        if not self.runs:
            self.levels = [batch]
            return
        with sorted_buckets(self.spark):
            for run in self.runs:  # runs share no key, so each known key is met once
                self.again.append(materialize(batch.rows().join(run.merged(), ["h1", "h2"], "left_semi"), "line-again"))
            own = Run(self.fresh(batch), self.buckets)
        batch.drop()
        self._push(own)

    def _push(self, run: Run) -> None:
        """Runs of one level are merged in pairs into one of the next."""
        for level, held in enumerate(self.levels):
            if held is None:
                self.levels[level] = run
                return
            run, self.levels[level] = self._compacted(held, run), None
        self.levels.append(run)

    def _compacted(self, a: Run, b: Run) -> Run:
        other = b.rows().withColumnRenamed("n", "m").hint("merge")
        with sorted_buckets(self.spark):
            out = Run(a.rows().join(other, ["h1", "h2"], "full").withColumn("n", F.coalesce("n", "m")), self.buckets)
        a.drop(), b.drop()
        return out

    def frequent(self) -> DataFrame:
        """Distinct (h1, h2): what a run counted in the batch that brought the key, and what later batches met again."""
        again = Run(summed(self.again), self.buckets) if self.again else None
        out = None
        with sorted_buckets(self.spark):
            for run in self.runs:
                part = run.rows()
                if again is not None:
                    part = part.join(again.rows().withColumnRenamed("n", "m").hint("merge"), ["h1", "h2"], "left")
                    part = part.withColumn("n", F.col("n") + F.coalesce("m", F.lit(0)))
                part = part.where(F.col("n") >= self.min_docs).select("h1", "h2")
                out = part if out is None else out.union(part)
            done = materialize(out, "line-frequent")
        for run in [*self.runs, *([again] if again else [])]:
            run.drop()
        for table in self.again:
            drop_table(table)
        self.levels, self.again = [], []
        return done


def summed(parts: list[DataFrame]) -> DataFrame:
    both = parts[0]
    for part in parts[1:]:
        both = both.unionByName(part)
    return both.groupBy("h1", "h2").agg(F.sum("n").alias("n"))


def slices(docs: DataFrame, id_col: str, n: int) -> list[DataFrame]:
    """n batches: slices of an integer id's range, of which a scan with statistics reads its own part only; of other ids by hash."""
    if not isinstance(docs.schema[id_col].dataType, IntegralType):
        return [docs.where(F.pmod(F.xxhash64(docs[id_col]), F.lit(n)) == k) for k in range(n)]
    return by_range(docs, id_col, n)


def by_range(docs: DataFrame, id_col: str, n: int) -> list[DataFrame]:
    low, high = docs.agg(F.min(id_col), F.max(id_col)).first()
    if low is None or high == low or n < 2:
        return [docs]
    edges = [low + (high - low) * k // n for k in range(1, n)]
    col, out = F.col(id_col), []
    for k in range(n):
        part = (col < edges[0]) | col.isNull() if k == 0 else col >= edges[-1] if k == n - 1 else (col >= edges[k - 1]) & (col < edges[k])
        out.append(docs.where(part))
    return out


def bucket_table(frequent: DataFrame, count: int) -> DataFrame:
    """One row: `buckets`, an array of arrays of keys; a key is in the bucket of its first half modulo their number."""
    n = 1 << max(0, count - 1).bit_length()
    held = frequent.groupBy(F.pmod("h1", F.lit(n)).alias("b")).agg(F.collect_list(F.struct("h1", "h2")).alias("keys"))
    dense = frequent.sparkSession.range(n).withColumnRenamed("id", "b").join(held, "b", "left")
    entry = F.struct("b", F.coalesce("keys", F.array().cast("array<struct<h1:bigint,h2:bigint>>")).alias("keys"))
    return dense.agg(F.transform(F.sort_array(F.collect_list(entry)), lambda x: x["keys"]).alias("buckets"))


def kept_by_table(docs: DataFrame, row: Column, text_col: str, min_chars: int, frequent: DataFrame, count: int) -> DataFrame:
    """row, lines, kept: every line is looked up in the broadcast table."""
    table = F.broadcast(bucket_table(frequent, count).withColumn("one", F.lit(1)))
    text = F.coalesce(docs[text_col], F.lit(""))
    rows = docs.select(row, text.alias("whole"), F.lit(1).alias("one")).join(table, "one")
    rows = rows.select("row", "whole", "buckets", F.split("whole", "\n", -1).alias("lines"))

    def hit(key: Column) -> Column:
        bucket = F.get(F.col("buckets"), F.pmod(key["h1"], F.size("buckets")).cast("int"))
        return F.coalesce(F.exists(bucket, lambda x: (x["h1"] == key["h1"]) & (x["h2"] == key["h2"])), F.lit(False))

    # the keys are bound once for each row: named as a column they would be worked out anew for every line
    kept = bind(line_keys(F.col("whole"), min_chars), lambda keys: F.filter(F.col("lines"), lambda _, i: ~bind(F.get(keys, i), hit)))
    return rows.select("row", "lines", kept.alias("kept"))


def kept_by_join(docs: DataFrame, row: Column, id_col: str, text_col: str, min_chars: int, frequent: DataFrame) -> DataFrame:
    """row, lines, kept: positions of frequent lines are found by a join and brought back to their rows by id and text hash."""
    text = F.coalesce(docs[text_col], F.lit(""))
    ident = [docs[id_col].alias("rid"), F.xxhash64(text).alias("rhash")]
    lines = docs.select(*ident, F.posexplode(line_keys(docs[text_col], min_chars)).alias("pos", "k")).where("k is not null")
    hit = lines.select("rid", "rhash", "pos", F.col("k.h1").alias("h1"), F.col("k.h2").alias("h2")).join(frequent, ["h1", "h2"], "left_semi")
    hits = materialize(hit.groupBy("rid", "rhash").agg(F.collect_set("pos").alias("gone")), "line-hits")
    hits = hits.select(F.col("rid").alias("hit_rid"), F.col("rhash").alias("hit_rhash"), "gone")
    rows = docs.select(row, *ident, text.alias("whole"))
    rows = rows.join(hits, F.col("rid").eqNullSafe(F.col("hit_rid")) & (F.col("rhash") == F.col("hit_rhash")), "left")
    rows = rows.select("row", "gone", F.split("whole", "\n", -1).alias("lines"))
    left = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), F.col("gone"))
    kept = F.transform(left, lambda i: F.get(F.col("lines"), i))
    return rows.select("row", "lines", F.when(F.col("gone").isNull(), F.col("lines")).otherwise(kept).alias("kept"))


def drop_frequent_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, batches: int = BATCHES, keep=None, most_broadcast: int = MOST_BROADCAST) -> DataFrame:
    """row (struct of the columns in keep, default all), kept_text, n_lines, n_dropped."""
    runs = LineRuns(docs.sparkSession, min_docs)
    for part in slices(docs, id_col, batches):
        runs.add(part.select(text_col), min_chars)
    frequent = runs.frequent()
    count = frequent.count()
    row = F.struct(*[docs[c] for c in (keep or docs.columns)]).alias("row")
    if count <= most_broadcast:
        out = kept_by_table(docs, row, text_col, min_chars, frequent, count)
    else:
        out = kept_by_join(docs, row, id_col, text_col, min_chars, frequent)
    n_lines, n_kept = F.size("lines").cast("long"), F.size("kept").cast("long")
    return out.select("row", F.array_join("kept", "\n").alias("kept_text"), n_lines.alias("n_lines"), (n_lines - n_kept).alias("n_dropped"))


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = drop_frequent_lines(docs, keep=["doc_id"])
    return out.select("row.doc_id", "n_lines", "n_dropped", F.sha2(F.col("kept_text").cast("binary"), 256).alias("kept_sha256"))


ORACLE = r"""
WITH l AS (
  SELECT doc_id, i, line, translate(regexp_replace(regexp_replace(line, '^[\x20\x09-\x0D]+', ''), '[\x20\x09-\x0D]+$', ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k
  FROM (SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, unnest(range(len(string_split(coalesce(text, ''), chr(10))))) AS i FROM documents)
), f AS (SELECT k FROM l WHERE length(k) >= 1 GROUP BY k HAVING count(DISTINCT doc_id) >= 10)
SELECT l.doc_id, CAST(count(*) AS BIGINT) AS n_lines, CAST(count(f.k) AS BIGINT) AS n_dropped,
  sha256(coalesce(string_agg(CASE WHEN f.k IS NULL THEN line END, chr(10) ORDER BY i), '')) AS kept_sha256
FROM l LEFT JOIN f ON l.k = f.k GROUP BY l.doc_id
"""
