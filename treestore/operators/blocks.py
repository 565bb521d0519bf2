"""Values in individually compressed blocks: cutting, encoding, directory, location, decoding, a least-recently-used pool.

A block holds consecutive values of one name inside one part: it is closed after `max_records` values or once its
bytes reach `max_bytes`. Its id is the largest node id in it. Beside the compressed texts it has, each packed as differences, the
nodes' ids, lengths, index nodes, documents and ancestors, as columns of their own, so that a scan reads those asked for only.
Nodes without a value lie in blocks of the same form without texts.
"""

from __future__ import annotations

import gzip
import zlib
from bisect import bisect_left
from collections import OrderedDict
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treestore.functions.values import numeric_value, python_number
from treestore.operators.pack import pack_ints, pack_lists, unpack_ints, unpack_lists

MAX_RECORDS, MAX_BYTES, POOL_BYTES = 1000, 2 << 20, 16 << 20
#: Rows that decoding hands on together.
DECODED_ROWS = 20_000
BLOCKS = "part_id int, eid int, block_no int, block_id bigint, min_nid bigint, max_nid bigint, n_rec int, raw_bytes bigint, comp_bytes bigint, ids binary, lens binary, idxs binary, docs binary, ancs binary, payload binary, vmin string, vmax string, nmin decimal(38,6), nmax decimal(38,6)"
#: Columns that hold contents rather than directory entries.
CONTENT = ("ids", "lens", "idxs", "docs", "ancs", "payload")
#: Code points of a text that a zone keeps.
ZONE_CHARS = 64
MODES = ("greedy", "count", "bytes")


def streams(nodes: DataFrame, key: str = "name") -> DataFrame:
    """part_id, eid, nid, value, idx, anc, doc_id of every node with a value; key index_node makes a stream of each index node (its id stands as eid)."""
    rows = nodes.where("value is not null").select("part_id", "eid", "nid", "value", "idx", "anc", "doc_id")
    return rows if key == "name" else rows.withColumn("eid", F.hash("idx"))


def closes(records: int, size: int, mode: str, max_records: int, max_bytes: int) -> bool:
    """Whether a block with so many records and bytes is full."""
    by_count, by_bytes = records >= max_records, size >= max_bytes
    return by_count if mode == "count" else by_bytes if mode == "bytes" else by_count or by_bytes


def compress(data: bytes, codec: str, level: int) -> bytes:
    if codec == "gzip":
        return gzip.compress(data, level, mtime=0)
    if codec == "zlib":
        return zlib.compress(data, level)
    if codec == "zstd":
        import zstandard

        return zstandard.ZstdCompressor(level=level).compress(data)
    if codec == "none":
        return data
    raise ValueError(f"unknown codec {codec}")


def decompress(data: bytes, codec: str = "gzip") -> bytes:
    if codec == "gzip":
        return gzip.decompress(data)
    if codec == "zlib":
        return zlib.decompress(data)
    if codec == "zstd":
        import zstandard

        return zstandard.ZstdDecompressor().decompress(data)
    if codec == "none":
        return data
    raise ValueError(f"unknown codec {codec}")


def encode_block(part: int, eid: int, number: int, nids: list[int], values: list[str], codec: str = "gzip", level: int = 6) -> tuple:
    """A block of plain lists: part, eid, number, id, first and last node, records, bytes, compressed bytes, ids, offsets, payload, zones."""
    raw = [v.encode("utf-8", "surrogatepass") for v in values]
    offsets = [0]
    for r in raw:
        offsets.append(offsets[-1] + len(r))
    body = b"".join(raw)
    packed = compress(body, codec, level)
    numbers = [x for x in map(python_number, values) if x is not None]
    low, high = (x.decode("utf-8", "replace") for x in (min(raw), max(raw)))
    return (part, eid, number, nids[-1], nids[0], nids[-1], len(nids), len(body), len(packed), nids, offsets, packed, low[:ZONE_CHARS], upper(high), min(numbers, default=None), max(numbers, default=None))


def upper(text: str, most: int = ZONE_CHARS) -> str | None:
    """A short text that is at least as large in code point order; None where there is none."""
    if len(text) <= most:
        return text
    for k in range(most - 1, -1, -1):
        if (c := ord(text[k])) < 0x10FFFF:
            return text[:k] + chr(0xE000 if 0xD7FF <= c < 0xE000 else c + 1)
    return None


def cut(rows: Iterable[tuple], mode: str = "greedy", max_records: int = MAX_RECORDS, max_bytes: int = MAX_BYTES, codec: str = "gzip", level: int = 6) -> Iterator[tuple]:
    """Blocks of rows (part, eid, nid, value) that come sorted; never holds more than the open block."""
    open_key, number, nids, values, size = None, 0, [], [], 0
    for part, eid, nid, value in rows:
        if (part, eid) != open_key:
            if nids:
                yield encode_block(*open_key, number, nids, values, codec, level)
            open_key, number, nids, values, size = (part, eid), 0, [], [], 0
        nids.append(nid)
        values.append(value)
        size += len(value.encode("utf-8", "surrogatepass")) if not value.isascii() else len(value)
        if closes(len(nids), size, mode, max_records, max_bytes):
            yield encode_block(*open_key, number, nids, values, codec, level)
            number, nids, values, size = number + 1, [], [], 0
    if nids:
        yield encode_block(*open_key, number, nids, values, codec, level)


ARROW_BLOCKS = pa.schema(
    [("part_id", pa.int32()), ("eid", pa.int32()), ("block_no", pa.int32()), ("block_id", pa.int64()), ("min_nid", pa.int64()), ("max_nid", pa.int64()), ("n_rec", pa.int32()), ("raw_bytes", pa.int64()), ("comp_bytes", pa.int64())]
    + [(c, pa.binary()) for c in CONTENT]
    + [("vmin", pa.string()), ("vmax", pa.string()), ("nmin", pa.decimal128(38, 6)), ("nmax", pa.decimal128(38, 6))]
)
PLAIN_NUMBER = r"^-?[0-9]{1,20}(\.[0-9]{1,6})?$"
#: A character that no finite number has; dates have colons or slashes.
NO_NUMBER = r"[A-DF-Za-df-z:/]"


def numeric_zone(values: pa.Array) -> tuple:
    """Smallest and largest number among texts, each different one looked at once."""
    values = pc.unique(values)
    simple = pc.match_substring_regex(values, PLAIN_NUMBER)
    found = []
    plain = values.filter(simple)
    if len(plain):
        ends = pc.min_max(plain.cast(pa.decimal128(38, 6)))
        found += [ends["min"].as_py(), ends["max"].as_py()]
    rest = values.filter(pc.and_(pc.and_(pc.invert(simple), pc.match_substring_regex(values, r"\p{Nd}")), pc.invert(pc.match_substring_regex(values, NO_NUMBER))))
    found += [x for x in map(python_number, rest.to_pylist()) if x is not None]
    return min(found, default=None), max(found, default=None)


def pack(part: int, eid: int, number: int, run: pa.RecordBatch, codec: str, level: int) -> dict:
    """A block of consecutive rows (part_id, eid, nid, value, idx, anc, doc_id), whose texts lie next to each other in one buffer."""
    values, nids, lines = run.column(3), run.column(2).to_numpy(), run.column(5)
    edges = lines.offsets.to_numpy()
    out = {
        "part_id": part, "eid": eid, "block_no": number, "block_id": int(nids[-1]), "min_nid": int(nids[0]), "max_nid": int(nids[-1]), "n_rec": len(nids), "raw_bytes": 0, "comp_bytes": 0,
        "ids": pack_ints(nids), "idxs": pack_ints(run.column(4).to_numpy()), "docs": pack_ints(run.column(6).to_numpy()), "ancs": pack_lists(edges - edges[0], lines.flatten().to_numpy()),
    }
    if values.null_count == len(values):
        return out
    at = np.frombuffer(values.buffers()[1], np.int32)[values.offset : values.offset + len(values) + 1]
    body = values.buffers()[2][int(at[0]) : int(at[-1])].to_pybytes() if values.buffers()[2] is not None else b""
    packed = compress(body, codec, level)
    ends, (nmin, nmax) = pc.min_max(values), numeric_zone(values)
    zones = {"vmin": ends["min"].as_py()[:ZONE_CHARS], "vmax": upper(ends["max"].as_py()), "nmin": nmin, "nmax": nmax}
    return out | {"raw_bytes": len(body), "comp_bytes": len(packed), "lens": pack_ints(np.diff(at)), "payload": packed} | zones


def as_batch(held: list[dict]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([h.get(f.name) for h in held], f.type) for f in ARROW_BLOCKS], schema=ARROW_BLOCKS)


def joined(a: pa.RecordBatch, b: pa.RecordBatch) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.concat_arrays([x, y]) for x, y in zip(a.columns, b.columns, strict=True)], schema=a.schema)


def end_of(at: np.ndarray, a: int, b: int, mode: str, max_records: int, max_bytes: int) -> int:
    """Where a block that begins with the a-th text ends; beyond b where the texts up to the b-th, which lie at some offsets, do not fill it."""
    by_count = a + max_records if mode != "bytes" else b + 1
    by_bytes = int(np.searchsorted(at[a + 1 : b + 1], at[a] + max_bytes)) + a + 1 if mode != "count" else b + 1
    return min(by_count, by_bytes)


CUT_SIZES = "cut int, blocks bigint, comp_bytes bigint, raw bigint"


def cut_sizes(streams: np.ndarray, values: pa.Array, cuts: list[tuple[str, int]], codec: str = "gzip", level: int = 6) -> np.ndarray:
    """Blocks, compressed and plain bytes for each cut (records or bytes, and a block's size); streams: a number for the stream of each value, nulls have none."""
    out = np.zeros((len(cuts), 3), np.int64)
    order = np.flatnonzero(values.is_valid().to_numpy(zero_copy_only=False))
    if not len(order):
        return out
    order = order[np.argsort(streams[order], kind="stable")]
    texts, keys = values.take(pa.array(order)), streams[order]
    at = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset :][: len(texts) + 1].astype(np.int64)
    body = memoryview(texts.buffers()[2]) if texts.buffers()[2] is not None else memoryview(b"")
    edges = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), len(keys)]
    for k, (unit, size) in enumerate(cuts):
        mode = "count" if unit == "records" else "bytes"
        for a, b in zip(edges, edges[1:], strict=False):
            while a < b:
                end = min(b, end_of(at, a, b, mode, size, size))
                out[k, 0] += 1
                out[k, 1] += len(compress(body[at[a] : at[end]], codec, level))
                a = end
        out[k, 2] = at[-1] - at[0]
    return out


def cut_batches(batches: Iterable[pa.RecordBatch], mode: str, max_records: int, max_bytes: int, codec: str, level: int) -> Iterator[pa.RecordBatch]:
    """Blocks of sorted batches; what is left of a batch's last stream waits for the next batch."""
    waiting, number, last = None, 0, None
    held, size = [], 0
    for batch in batches:
        if not batch.num_rows:
            continue
        rows = batch if waiting is None else joined(waiting, batch)
        waiting = None
        part, eid = rows.column(0).to_numpy(), rows.column(1).to_numpy()
        edges = [0, *(np.flatnonzero((part[1:] != part[:-1]) | (eid[1:] != eid[:-1])) + 1).tolist(), len(part)]
        at = np.frombuffer(rows.column(3).buffers()[1], np.int32)[rows.column(3).offset :][: len(part) + 1].astype(np.int64)
        for a, b in zip(edges, edges[1:], strict=False):
            if a == b:
                continue
            key = (int(part[a]), int(eid[a]))
            number, last = (number if key == last else 0), key
            while a < b:
                end = end_of(at, a, b, mode, max_records, max_bytes)
                if end > b:
                    if b == len(part):
                        waiting = rows.slice(a, b - a)
                        break
                    end = b
                held.append(pack(*key, number, rows.slice(a, end - a), codec, level))
                size += held[-1]["raw_bytes"]
                number, a = number + 1, end
                if size > 8 << 20 or len(held) >= 256:
                    yield as_batch(held)
                    held, size = [], 0
    if waiting is not None:
        held.append(pack(*last, number, waiting, codec, level))
    if held:
        yield as_batch(held)


def cut_blocks(values: DataFrame, mode: str = "greedy", max_records: int = MAX_RECORDS, max_bytes: int = MAX_BYTES, whole_streams: bool = False, codec: str = "gzip", level: int = 6) -> DataFrame:
    """Blocks of values (part_id, eid, nid, value and, if there, idx, anc and doc_id).

    Streams are cut inside each part, so no stream is one task; whole_streams cuts each name's stream as a whole
    instead (exact for small data: a stream then is one task).
    """
    if mode not in MODES:
        raise ValueError(mode)
    none = {"idx": F.lit(0).cast("bigint"), "anc": F.array().cast("array<bigint>"), "doc_id": F.lit(0).cast("bigint")}
    extra = [F.col(c) if c in values.columns else none[c].alias(c) for c in none]
    rows = values.select(F.lit(0).alias("part_id") if whole_streams else "part_id", "eid", "nid", "value", *extra)
    rows = rows.repartition("part_id", "eid").sortWithinPartitions("part_id", "eid", "nid")
    return rows.mapInArrow(lambda it: cut_batches(it, mode, max_records, max_bytes, codec, level), BLOCKS)


def count_cuts(values: DataFrame, max_records: int = MAX_RECORDS, whole_streams: bool = True) -> DataFrame:
    """values with block_no by record count alone, as an expression.

    whole_streams cuts a name's stream through all parts: ranks are counted inside parts, and what lies before a part in its stream is added
    from a table with a row for each part and name.
    """
    rank = F.row_number().over(Window.partitionBy("part_id", "eid").orderBy("nid")) - 1
    rows = values.withColumn("rank", rank)
    if whole_streams:
        sums = values.groupBy(F.col("part_id").alias("p"), F.col("eid").alias("e")).agg(F.count(F.lit(1)).alias("n"))
        before = F.coalesce(F.sum("n").over(Window.partitionBy("e").orderBy("p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
        rows = rows.join(sums.select("p", "e", before.alias("before")), (F.col("part_id") == F.col("p")) & (F.col("eid") == F.col("e")))
        rows = rows.withColumn("rank", F.col("rank") + F.col("before")).drop("p", "e", "before")
    return rows.withColumn("block_no", F.floor(F.col("rank") / max_records).cast("int")).drop("rank")


def directory(blocks: DataFrame) -> DataFrame:
    """Block ids and zone maps, without payloads."""
    return blocks.drop(*CONTENT)


def locate(block_ids: list[int], nid: int) -> int | None:
    """Position of the block that holds a node: the smallest block id at or after it."""
    k = bisect_left(block_ids, nid)
    return k if k < len(block_ids) else None


#: Ids of nodes are located in ranges of so many.
LOCATE_RANGE = 1 << 20


def locate_all(blocks_dir: DataFrame, wanted: DataFrame) -> DataFrame:
    """wanted (part_id, eid, nid) with block_no, as-of: block ends and nodes in one order, the next end is carried back.

    A stream is taken in ranges of ids; a range that no end closes takes the first end after it, from a table with a row for each range that has one.
    """
    key = ["part_id", "eid", "range"]
    ranged = lambda df: df.withColumn("range", F.expr(f"nid div {LOCATE_RANGE}"))
    ends = ranged(blocks_dir.select("part_id", "eid", F.col("block_id").alias("nid"), "block_no", F.lit(1).alias("is_end")))
    asked = ranged(wanted.select("part_id", "eid", "nid", F.lit(None).cast("int").alias("block_no"), F.lit(0).alias("is_end")))
    order = Window.partitionBy(*key).orderBy("nid", "is_end").rowsBetween(0, Window.unboundedFollowing)
    found = asked.unionByName(ends).withColumn("block_no", F.first("block_no", ignorenulls=True).over(order)).where("is_end = 0")
    firsts = ends.groupBy(*key).agg(F.min_by("block_no", "nid").alias("next"))
    asked_ranges = asked.select(*key).distinct().withColumn("next", F.lit(None).cast("int")).withColumn("asks", F.lit(True))
    line = Window.partitionBy("part_id", "eid").orderBy("range").rowsBetween(1, Window.unboundedFollowing)
    both = asked_ranges.unionByName(firsts.withColumn("asks", F.lit(False))).groupBy(*key).agg(F.max("next").alias("next"), F.max("asks").alias("asks"))
    after = both.withColumn("later", F.first("next", ignorenulls=True).over(line)).where("asks").select(*key, "later")
    return found.join(after, key).select("part_id", "eid", "nid", F.coalesce("block_no", "later").alias("block_no"))


def fetch_one(nids: list[int], offsets: list[int], body: bytes, nid: int) -> str | None:
    """Value of a node in a decoded block, by binary search; its length is the difference of two offsets."""
    k = bisect_left(nids, nid)
    if k == len(nids) or nids[k] != nid:
        return None
    return body[offsets[k] : offsets[k + 1]].decode("utf-8", "surrogatepass")


def decode_prefix(payload: bytes, upto: int, codec: str = "gzip") -> bytes:
    """The first bytes of a block without decompressing the rest."""
    if codec not in ("gzip", "zlib"):
        return decompress(payload, codec)[:upto]
    return zlib.decompressobj(31 if codec == "gzip" else 15).decompress(payload, max(1, upto))[:upto]


class Pool:
    """Decoded blocks by id; touched ones move to the tail, the head is evicted until a new one fits."""

    def __init__(self, limit: int = POOL_BYTES):
        self.limit, self.held, self.size = limit, OrderedDict(), 0
        self.stats = {"hits": 0, "misses": 0, "evictions": 0}

    def get(self, key, load, size=len):
        if key in self.held:
            self.stats["hits"] += 1
            self.held.move_to_end(key)
            return self.held[key][0]
        self.stats["misses"] += 1
        value = load()
        need = size(value)
        while self.held and self.size + need > self.limit:
            _, (_, gone) = self.held.popitem(last=False)
            self.size -= gone
            self.stats["evictions"] += 1
        self.held[key] = (value, need)
        self.size += need
        return value


def simulate(trace: Iterable[tuple], limit: int = POOL_BYTES) -> dict:
    """Hits, misses and evictions of (block, bytes) touches in order."""
    pool = Pool(limit)
    for block, size in trace:
        pool.get(block, lambda: None, lambda _, n=size: n)
    return dict(pool.stats)


_pools: dict[int, Pool] = {}


def worker_pool(limit: int) -> Pool:
    return _pools.setdefault(limit, Pool(limit))


def together(held: list[list[pa.Array]], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.concat_arrays(list(c)) for c in zip(*held, strict=True)], schema=schema)


#: What decoding gives, and the columns of a block that it takes.
PARTS = {"value": (("lens", "payload"), pa.string(), "string"), "idx": (("idxs",), pa.int64(), "bigint"), "anc": (("ancs",), pa.list_(pa.int64()), "array<bigint>"), "doc_id": (("docs",), pa.int64(), "bigint")}


def decode(blocks: DataFrame, codec: str = "gzip", store: str = "", pool_bytes: int = POOL_BYTES, want: tuple[str, ...] = ("value", "idx", "anc")) -> DataFrame:
    """part_id, eid, nid and the wanted PARTS of the given blocks; each Python worker keeps a pool of decoded ones of named stores, whose blocks' numbers mean one thing."""
    schema = pa.schema([("part_id", pa.int32()), ("eid", pa.int32()), ("nid", pa.int64()), *((w, PARTS[w][1]) for w in want)])
    names = ["part_id", "eid", "block_no", "ids", *(c for w in want for c in PARTS[w][0])]

    def texts(block: dict, n: int) -> pa.Array:
        if block["payload"] is None:
            return pa.nulls(n, pa.string())
        load = lambda: decompress(block["payload"], codec)
        body = worker_pool(pool_bytes).get((store, block["part_id"], block["eid"], block["block_no"]), load) if store else load()
        offsets = np.concatenate([[0], np.cumsum(unpack_ints(block["lens"]))]).astype(np.int32)
        return pa.StringArray.from_buffers(n, pa.py_buffer(offsets), pa.py_buffer(body))

    def lists(data: bytes) -> pa.Array:
        offsets, flat = unpack_lists(data)
        return pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))

    def run(batches):
        held, rows = [], 0
        for batch in batches:
            for block in batch.to_pylist():
                nids = unpack_ints(block["ids"])
                n = len(nids)
                made = {"value": lambda: texts(block, n), "idx": lambda: pa.array(unpack_ints(block["idxs"])), "anc": lambda: lists(block["ancs"]), "doc_id": lambda: pa.array(unpack_ints(block["docs"]))}  # noqa: B023
                columns = [pa.array(np.full(n, block["part_id"], np.int32)), pa.array(np.full(n, block["eid"], np.int32)), pa.array(nids), *(made[w]() for w in want)]
                held.append([c.cast(f.type) for c, f in zip(columns, schema, strict=True)])
                rows += n
                if rows >= DECODED_ROWS:
                    yield together(held, schema)
                    held, rows = [], 0
        if held:
            yield together(held, schema)

    return blocks.select(*names).mapInArrow(run, "part_id int, eid int, nid bigint" + "".join(f", {w} {PARTS[w][2]}" for w in want))


def prune(blocks: DataFrame, op: str, operand) -> DataFrame:
    """Blocks whose zone maps allow `value op operand` (numbers by the numeric zone, strings by bytes)."""
    if isinstance(operand, str):
        low, high, x = F.col("vmin"), F.col("vmax"), F.lit(operand)
    else:
        low, high, x = F.col("nmin"), F.col("nmax"), F.lit(str(operand)).try_cast("decimal(38,6)")
    tests = {"=": (low <= x) & (high >= x), "<": low < x, "<=": low <= x, ">": high > x, ">=": high >= x, "!=": (low != x) | (high != x)}
    if op not in tests:
        return blocks
    return blocks.where(F.coalesce(tests[op], F.lit(True)) if isinstance(operand, str) else tests[op])


def zone_rows(values: DataFrame, max_records: int) -> DataFrame:
    """Zone maps of blocks cut by count, by expressions only: eid, block_no, n_rec, nmin, nmax."""
    cuts = count_cuts(values, max_records).withColumn("number", numeric_value(F.col("value")))
    return cuts.groupBy("eid", "block_no").agg(F.count(F.lit(1)).alias("n_rec"), F.min("number").alias("nmin"), F.max("number").alias("nmax"), F.max("nid").alias("block_id"))


def matched_bitmaps(matched: DataFrame) -> DataFrame:
    """Matched nodes (nid, idx) as bitmaps: idx, bucket, bits, n."""
    rows = matched.groupBy("idx", F.bitmap_bucket_number("nid").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("nid")).alias("bits"))
    return rows.withColumn("n", F.bitmap_count("bits"))
