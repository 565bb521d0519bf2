"""Helpers that the training-data operators share: shared-folder tables, text batches, word rules."""

from __future__ import annotations

import contextlib
import ctypes
import gc
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from treestore.io import ARROW_BYTES, bound_batches, hadoop_path, materialize, shared_dir

#: The white space that separates words, as a character class and as characters.
SPACE_CLASS = r"[\x20\x09-\x0D]"
SPACE_CHARS = " \t\n\x0b\x0c\r"
#: Texts are handed to numpy or to a tokenizer in runs of about this many bytes.
RUN_BYTES = 2_000_000


def drop_table(df: DataFrame) -> None:
    """Remove the files of a materialized table that nothing reads any more."""
    for name in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        drop_path(df.sparkSession, name)


def drop_path(spark: SparkSession, path: str) -> None:
    fs, at = hadoop_path(spark, path)
    fs.delete(at, True)


def runs_of(column: pa.Array, most: int = RUN_BYTES) -> Iterator[tuple[int, int]]:
    """Ranges of positions of a text, binary or list column, each of about `most` units (one entry may be longer)."""
    size = pc.list_value_length if pa.types.is_list(column.type) else pc.binary_length
    ends = np.cumsum(size(column).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64))
    at = 0
    while at < len(ends):
        limit = (ends[at - 1] if at else 0) + most
        to = max(at + 1, int(np.searchsorted(ends, limit, side="right")))
        yield at, to
        at = to


def give_back() -> None:
    """Hand memory that a task has freed back to the system; idle workers stay alive between tasks."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL("libc.so.6").malloc_trim(0)


def by_text(df: DataFrame, schema: str, work: Callable[[list], dict], most: int = RUN_BYTES, done: Callable[[], None] | None = None) -> DataFrame:
    """df is (key..., text); work turns a list of texts into equally long output columns; the keys are passed on.

    schema names the keys and then the outputs. A whole text is always within one call. done is called at a task's end.
    """
    from pyspark.sql.types import StructType

    target = StructType.fromDDL(schema)
    names = [f.name for f in target]
    keys = df.columns[:-1]
    bound_batches(df.sparkSession)

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark.sql.pandas.types import to_arrow_schema

        out = to_arrow_schema(target)
        for batch in batches:
            texts = batch.column(len(keys))
            for a, b in runs_of(texts, most):
                made = work(texts.slice(a, b - a).to_pylist())
                columns = [batch.column(k).slice(a, b - a) for k in range(len(keys))]
                columns += [pa.array(made[n], out.field(n).type) for n in names[len(keys):]]
                yield pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip(columns, out, strict=True)], schema=out)
        if done is not None:
            done()
        give_back()

    return df.mapInArrow(run, target)


def bind(value: Column, body: Callable[[Column], Column]) -> Column:
    """Evaluate value once and hand it to body as a lambda variable."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def trimmed(text: Column) -> Column:
    return F.trim(text, F.lit(SPACE_CHARS))


def words_of(text: Column) -> Column:
    """Maximal runs of characters other than the six white spaces; null has none."""
    inner = trimmed(F.coalesce(text, F.lit("")))
    return F.when(inner == "", F.array().cast("array<string>")).otherwise(F.split(inner, SPACE_CLASS + "+"))


def ascii_lower(text: Column) -> Column:
    """A-Z to a-z and nothing else; texts without other letters take the fast way."""
    plain = F.octet_length(text) == F.char_length(text)
    return F.when(plain, F.lower(text)).otherwise(
        F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    )


def crc_mod(doc_id: Column, n: int) -> Column:
    """crc32 of the id as text, modulo n; null where the id is null."""
    return F.crc32(doc_id.cast("string").cast("binary")) % n
