"""Document-order numbering of record trees, and the node table.

Records are laid out by range of their keys; per-part sums of sizes become offsets on the driver (one row for
each part), running sums inside a part do the rest, so no window spans the whole table.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from treestore.io import bound_batches, collected, drop_tables, materialize
from treestore.operators.blocks import BLOCKS, CUT_SIZES, MAX_BYTES, MAX_RECORDS, cut_batches, cut_blocks, cut_sizes
from treestore.operators.fold import Folder
from treestore.sources.corpora import Records

#: A task forgets its interned shapes beyond this many classes.
FOLDER_CLASSES = 100_000
#: Nodes that a task numbers at once, and that blocks are cut from.
RUN_NODES = 200_000
#: Nodes that a task numbers at once where blocks are not cut from them.
PLAIN_NODES = 50_000
#: Classes of records that are only sized: a task begins anew beyond so many.
SIZED_CLASSES = 100_000
PARTIALS = "cls string, pcls string, eid int, name string, depth int, rep_nid bigint, n_ext bigint"
NODES = "part_id int, doc_id bigint, nid bigint, pnid bigint, depth int, eid int, name string, last_nid bigint, anc array<bigint>, value string, cls string, pcls string"

STREAM = "part_id int, eid int, nid bigint, value string"
PLAIN = "nid bigint, pnid bigint, depth int, name string, anc array<bigint>"


def placed(df: DataFrame, keys: list[str], made: Column) -> DataFrame:
    """part_id, before, docs, tree (as made from df's columns), size: rows in order of their keys; nodes and records before each one in its part.

    size is a column of df or that of the tree. Rows are dealt out as they came.
    """
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    size = [F.col("size")] if "size" in df.columns else []
    df = df.repartitionByRange(n, *keys).withColumn("part_id", F.spark_partition_id())
    df = df.repartition(n, "part_id").sortWithinPartitions("part_id", *keys)
    df = df.select("part_id", *keys, made.alias("tree"), *size)
    df = df if size else df.withColumn("size", F.size("tree"))
    run = Window.partitionBy("part_id").orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
    before = F.coalesce(F.sum("size").over(run), F.lit(0))
    return df.select("part_id", before.alias("before"), F.count(F.lit(1)).over(run).alias("docs"), "tree", "size")


def laid_out(records: Records) -> DataFrame:
    """Records in document order (`placed`), written once: trees, many times as long as rows, are made where they are written and never shuffled."""
    return materialize(placed(records.df, records.keys, F.col("tree") if records.tree is None else records.tree), f"{records.name}-records")


def with_offsets(laid: DataFrame, first: int) -> tuple[DataFrame, int, int]:
    """laid with `base` (id of each record's root) and `doc_id` (its number); the last id; the number of records."""
    sums = sorted(tuple(r) for r in laid.groupBy("part_id").agg(F.sum("size"), F.count(F.lit(1))).collect())
    at, doc, rows = first, 0, []
    for part, size, n in sums:
        rows.append((part, at, doc))
        at, doc = at + size, doc + n
    starts = laid.sparkSession.createDataFrame(rows, "part_id int, part_base long, part_doc long")
    df = laid.join(F.broadcast(starts), "part_id")
    df = df.select("part_id", (F.col("part_doc") + F.col("docs")).alias("doc_id"), (F.col("part_base") + F.col("before")).alias("base"), "tree")
    return df, at - 1, doc


def names_of(records: Records, laid: DataFrame, eid_order: str = "name") -> list[str]:
    """Distinct names in eid order (eids from 1): lexicographic, or by first appearance."""
    spine = [n for n, _, _ in records.spine]
    if eid_order == "name":
        found = laid.select(F.sort_array(F.array_distinct("tree.name")).alias("names")).distinct().select(F.explode("names").alias("name")).distinct()
        return sorted({*spine, *(r["name"] for r in collected(found))})
    if eid_order != "first_seen":
        raise ValueError("eid_order must be name or first_seen")
    numbered, _, _ = with_offsets(laid, len(spine) + 1)
    seen = numbered.select("base", F.posexplode("tree").alias("i", "x")).groupBy(F.col("x.name").alias("name")).agg(F.min(F.col("base") + F.col("i")).alias("at"))
    ranked = [r["name"] for r in sorted(collected(seen), key=lambda r: r["at"])]
    return list(dict.fromkeys([*spine, *ranked]))


def ancestors(depths: np.ndarray, top: int) -> list[np.ndarray]:
    """For each depth below `top` the position of every node's ancestor-or-self there (valid where the node is that deep)."""
    place = np.arange(len(depths))
    return [np.maximum.accumulate(np.where(depths == d, place, -1)) for d in range(top)]


def last_in(depths: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Position of the last node in every node's subtree; starts: first positions of the records."""
    n = len(depths)
    ends = np.empty(n, np.int64)
    limit = np.append(starts[1:], n)
    close = np.repeat(limit, np.diff(np.append(starts, n)))
    place = np.arange(n)
    for d in range(int(depths.max(initial=0)) + 1):
        stops = np.where(depths <= d, place, n)
        nxt = np.append(np.minimum.accumulate(stops[::-1])[::-1][1:], n)
        mine = depths == d
        ends[mine] = np.minimum(nxt, close)[mine] - 1
    return ends


def spine_rows(records: Records, last_nid: int, eid: dict[str, int]) -> list[tuple]:
    rows, depth, anc, cls = [], [], [], []
    for k, (name, parent, value) in enumerate(records.spine):
        depth.append(1 if parent is None else depth[parent] + 1)
        anc.append([] if parent is None else [*anc[parent], parent + 1])
        cls.append(f"{'' if parent is None else cls[parent]}/{name}")
        end = last_nid if not name.startswith("@") else k + 1
        rows.append((-1, -1, k + 1, 0 if parent is None else parent + 1, depth[k], eid[name], name, end, anc[k], value, cls[k], "" if parent is None else cls[parent]))
    return rows


def runs(batches: Iterable[pa.RecordBatch], most: int = RUN_NODES) -> Iterator[pa.RecordBatch]:
    """Records of one part and in order, each run of about `most` nodes (one record may have more)."""
    for batch in batches:
        part, doc = batch.column(0).to_numpy(), batch.column(1).to_numpy()
        cuts = np.flatnonzero((part[1:] != part[:-1]) | (doc[1:] != doc[:-1] + 1)) + 1
        ends = np.cumsum(pc.list_value_length(batch.column(3)).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64))
        for a, b in zip([0, *cuts.tolist()], [*cuts.tolist(), batch.num_rows], strict=True):
            while a < b:
                to = min(b, max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + most, side="right"))))
                yield batch.slice(a, to - a)
                a = to


class Numbering:
    """Numbers the records (part_id, doc_id, base, tree) of a run: names in eid order, and the node above all records."""

    def __init__(self, names: list[str], above: tuple, equiv: str, eid_order: str):
        self.names, self.equiv = names, equiv
        self.order = {n: k for k, n in enumerate(names, 1)}.get if eid_order != "name" else None
        self.up_nids, self.up_depth, self.up_class = [*above[8], above[2]], above[4], above[10]

    def folder(self, held: Folder | None = None) -> Folder:
        """A task's folder. Classes are hashes of content, so a new one gives the same ones as one that is full."""
        return Folder(self.equiv, self.order) if held is None or max(len(held.pairs), len(held.lists)) > FOLDER_CLASSES else held

    def classed(self, batch: pa.RecordBatch, folder: Folder | None) -> dict | None:
        """name, eid, depth, nid and, with a folder, classes of the nodes, and what `lines` needs; None where there is no node."""
        tree = batch.column(3)
        flat = tree.flatten()
        if not len(flat):
            return None
        depths = flat.field("d").to_numpy().astype(np.int64)
        label = flat.field("name")
        sizes = pc.list_value_length(tree).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        filled = sizes > 0
        starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])[filled]
        nid = np.repeat(batch.column(2).to_numpy(), sizes) + np.arange(len(depths)) - np.repeat(starts, sizes[filled])
        top = int(depths.max()) + 1
        places = ancestors(depths, top)
        parents = np.full(len(depths), -1)
        for d in range(1, top):
            mine = depths == d
            parents[mine] = places[d - 1][mine]
        place = pc.index_in(label, value_set=pa.array(self.names))
        codes = None if folder is None else self.codes(depths, place.to_numpy(), parents, folder)
        eid = pc.add(place, 1).cast(pa.int32())
        return {"flat": flat, "depths": depths, "label": label, "sizes": sizes, "starts": starts, "nid": nid, "top": top, "places": places, "parents": parents, "codes": codes, "texts": None if folder is None else folder.texts, "eid": eid}

    def codes(self, depths: np.ndarray, place: np.ndarray, parents: np.ndarray, folder: Folder) -> np.ndarray:
        """Classes of all nodes, as positions in the folder's texts, level by level: shapes from below, a leaf's by its name, others by lists of
        their children's shapes, each different list worked out once; then classes from above, each pair of parent's class and shape once."""
        shapes, codes, top = np.empty(len(depths), np.int64), np.empty(len(depths), np.int64), int(depths.max())
        inner = np.append(depths[1:] > depths[:-1], False)
        leaf = np.zeros(len(self.names), np.int64)
        for k in np.unique(place[~inner]).tolist():
            leaf[k] = folder.listed(self.names[k], b"")
        shapes[~inner] = leaf[place[~inner]]
        levels = [np.flatnonzero(depths == d) for d in range(top + 1)]
        for d in range(top - 1, -1, -1):
            kids = levels[d + 1]
            ups = parents[kids]
            cuts = np.append(0, np.flatnonzero(ups[1:] != ups[:-1]) + 1)
            at, data = ups[cuts], shapes[kids].astype(np.int32).tobytes()
            ends = [*(4 * cuts[1:]).tolist(), len(data)]
            shapes[at] = [folder.listed(self.names[k], data[a:b]) for k, a, b in zip(place[at].tolist(), (4 * cuts).tolist(), ends, strict=True)]
        n = len(folder.shape_text)
        for d, mine in enumerate(levels):
            pairs, back = np.unique((codes[parents[mine]] + 1 if d else 0) * n + shapes[mine], return_inverse=True)
            codes[mine] = np.array([folder.code(x // n - 1, x % n, self.up_class) for x in pairs.tolist()], np.int64)[back]
        return codes

    def parent_classes(self, made: dict, at: Iterable[int] | None = None) -> list[str]:
        """Classes of the parents of all nodes, or of those at some positions."""
        parents, codes, texts = made["parents"] if at is None else made["parents"][at], made["codes"], made["texts"]
        return [self.up_class if p < 0 else texts[k] for p, k in zip(parents.tolist(), codes[parents].tolist(), strict=True)]

    def lines(self, made: dict) -> pa.ListArray:
        """Ancestors of every node."""
        depths, nid = made["depths"], made["nid"]
        offsets = np.concatenate([[0], np.cumsum(self.up_depth + depths)])
        anc = np.empty(offsets[-1], np.int64)
        for k, up in enumerate(self.up_nids):
            anc[offsets[:-1] + k] = up
        for d in range(made["top"] - 1):
            deeper = depths > d
            anc[offsets[:-1][deeper] + self.up_depth + d] = nid[made["places"][d][deeper]]
        return pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(anc))

    def nodes(self, batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows of NODES."""
        folder = None
        for batch in runs(batches, PLAIN_NODES):
            folder = self.folder(folder)
            if (made := self.classed(batch, folder)) is None:
                continue
            rep = lambda k: np.repeat(batch.column(k).to_numpy(), made["sizes"])  # noqa: B023, E731
            anc, depths = self.lines(made), made["depths"]
            pnid = anc.flatten().to_numpy()[anc.offsets.to_numpy()[1:] - 1]
            columns = [
                pa.array(rep(0), pa.int32()),
                pa.array(rep(1), pa.int64()),
                pa.array(made["nid"], pa.int64()),
                pa.array(pnid, pa.int64()),
                pa.array(self.up_depth + 1 + depths, pa.int32()),
                made["eid"],
                made["label"].cast(pa.string()),
                pa.array(made["nid"] + last_in(depths, made["starts"]) - np.arange(len(depths)), pa.int64()),
                anc,
                made["flat"].field("v").cast(pa.string()),
                pa.array([made["texts"][k] for k in made["codes"].tolist()], pa.string()),
                pa.array(self.parent_classes(made), pa.string()),
            ]
            yield pa.RecordBatch.from_arrays(columns, [f.split()[0] for f in NODES.split(", ")])

    def plain(self, batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows of PLAIN: nothing is folded, and short runs bound what a task holds."""
        for batch in runs(batches, PLAIN_NODES):
            if (made := self.classed(batch, None)) is not None:
                anc = self.lines(made)
                pnid = anc.flatten().to_numpy()[anc.offsets.to_numpy()[1:] - 1]
                columns = [pa.array(made["nid"], pa.int64()), pa.array(pnid, pa.int64()), pa.array(self.up_depth + 1 + made["depths"], pa.int32()), made["label"].cast(pa.string()), anc]
                yield pa.RecordBatch.from_arrays(columns, [f.split()[0] for f in PLAIN.split(", ")])

    def partials(self, batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Partial index rows (PARTIALS) of each run."""
        folder = None
        for batch in runs(batches, PLAIN_NODES):
            folder = self.folder(folder)
            if (made := self.classed(batch, folder)) is None:
                continue
            found, first, count = np.unique(made["codes"], return_index=True, return_counts=True)
            at = pa.array(first)
            columns = [
                pa.array([made["texts"][k] for k in found.tolist()], pa.string()),
                pa.array(self.parent_classes(made, first), pa.string()),
                made["eid"].take(at),
                made["label"].cast(pa.string()).take(at),
                pa.array(self.up_depth + 1 + made["depths"][first], pa.int32()),
                pa.array(made["nid"][first], pa.int64()),
                pa.array(count, pa.int64()),
            ]
            yield pa.RecordBatch.from_arrays(columns, [f.split()[0] for f in PARTIALS.split(", ")])

    def blocks(self, batches: Iterable[pa.RecordBatch], idx_of: dict[str, int], codec: str) -> Iterator[pa.RecordBatch]:
        """Blocks of the nodes with a value, and of those without. What is cut together is a part, named by its first record."""
        folder = None
        for batch in runs(batches):
            folder = self.folder(folder)
            if (made := self.classed(batch, folder)) is None:
                continue
            eid = made["eid"].to_numpy()
            found, at = np.unique(made["codes"], return_inverse=True)
            rows = pa.RecordBatch.from_arrays(
                [
                    pa.array(np.full(len(eid), batch.column(1)[0].as_py()), pa.int32()),
                    made["eid"],
                    pa.array(made["nid"], pa.int64()),
                    made["flat"].field("v").cast(pa.string()),
                    pa.array(np.array([idx_of[made["texts"][k]] for k in found.tolist()], np.int64)[at]),
                    self.lines(made),
                    pa.array(np.repeat(batch.column(1).to_numpy(), made["sizes"]), pa.int64()),
                ],
                ["part_id", "eid", "nid", "value", "idx", "anc", "doc_id"],
            )
            order, bare = np.argsort(eid, kind="stable"), made["flat"].field("v").is_null().to_numpy(zero_copy_only=False)
            for mine in (order[~bare[order]], order[bare[order]]):
                if len(mine):
                    yield from cut_batches([rows.take(pa.array(mine))], "greedy", MAX_RECORDS, MAX_BYTES, codec, 6)


    def sizes(self, batches: Iterable[pa.RecordBatch], key: str, cuts: list[tuple[str, int]], codec: str = "gzip") -> Iterator[pa.RecordBatch]:
        """For each cut (unit and size) of the streams of names or index nodes in each run: its position, blocks, compressed and plain bytes (CUT_SIZES)."""
        folder, out = None, np.zeros((len(cuts), 3), np.int64)
        for batch in runs(batches):
            folder = self.folder(folder)
            if (made := self.classed(batch, folder)) is not None:
                out += cut_sizes(made["eid"].to_numpy() if key == "name" else made["codes"], made["flat"].field("v").cast(pa.string()), cuts, codec)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(cuts)), pa.int32()), *[pa.array(out[:, k]) for k in range(3)]], [f.split()[0] for f in CUT_SIZES.split(", ")])


SIZES = "cls string, nodes bigint, index_nodes bigint, depth int"


def sized(records: Records, equiv: str = "ordered") -> DataFrame:
    """Rows of SIZES: nodes, index nodes and depth of each record, and the class of its root; the spine's rows have a class each.

    Records of different classes share no index node, those of one class have all in common, so the index of all records has
    the spine and one record's index nodes for each class. Nothing is laid out, numbered or shuffled. Not for `branch`, where
    a class does not decide what lies below it.
    """
    if equiv == "branch":
        raise ValueError("branch folding is lossy")
    top = spine_rows(records, 0, {n: 0 for n, _, _ in records.spine})
    above, up_depth = top[records.above][10], top[records.above][4]

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        folder = Folder(equiv)
        for batch in batches:
            tree = batch.column(0)
            flat, lens = tree.flatten(), pc.list_value_length(tree).fill_null(0).to_numpy(zero_copy_only=False).tolist()
            depths, labels, out, at = flat.field("d"), flat.field("name").dictionary_encode(), [], 0
            texts = labels.dictionary.to_pylist()
            for n in lens:
                if not n:
                    continue
                folder = folder if len(folder.known) <= SIZED_CLASSES else Folder(equiv)
                deep = depths[at : at + n].to_numpy()
                root, count = folder.size(deep.tolist(), [texts[k] for k in labels.indices[at : at + n].to_numpy().tolist()], above)
                out.append((root, n, count, up_depth + 1 + int(deep.max())))
                at += n
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*out, strict=True)) or [[]] * 4, (pa.string(), pa.int64(), pa.int64(), pa.int32()), strict=True)], [f.split()[0] for f in SIZES.split(", ")])

    spark = records.df.sparkSession
    bound_batches(spark)
    return spark.createDataFrame([(r[10], 1, 1, r[4]) for r in top], SIZES).union(records.with_trees().select("tree").mapInArrow(run, SIZES))


def index_size(records: Records, equiv: str = "ordered") -> DataFrame:
    """nodes, index_nodes, depth of all records: one row for each record's class is shuffled."""
    kinds = sized(records, equiv).groupBy("cls").agg(F.sum("nodes").alias("nodes"), F.first("index_nodes").alias("index_nodes"), F.max("depth").alias("depth"))
    return kinds.agg(F.sum("nodes").alias("nodes"), F.sum("index_nodes").alias("index_nodes"), F.max("depth").alias("depth"))


def name_counts(records: Records) -> DataFrame:
    """name, n of all nodes, counted where trees are made."""
    found = records.with_trees().select(F.explode(F.col("tree.name")).alias("name")).groupBy("name").agg(F.count(F.lit(1)).alias("n"))
    spine = records.df.sparkSession.createDataFrame([(n, 1) for n, _, _ in records.spine], "name string, n long")
    return found.union(spine).groupBy("name").agg(F.sum("n").alias("n"))


class Numbered:
    """Records laid out and named; their nodes, partial index and blocks, each made by one scan of the records. What is asked for first lays them out."""

    def __init__(self, spark: SparkSession, records: Records, equiv: str = "ordered", eid_order: str = "name"):
        self.spark, self.records, self.equiv, self.eid_order = spark, records, equiv, eid_order
        bound_batches(spark)

    @cached_property
    def laid(self) -> DataFrame:
        return laid_out(self.records)

    @cached_property
    def names(self) -> list[str]:
        return names_of(self.records, self.laid, self.eid_order)

    @cached_property
    def offsets(self) -> tuple[DataFrame, int, int]:
        return with_offsets(self.laid, len(self.records.spine) + 1)

    @property
    def rows(self) -> DataFrame:
        return self.offsets[0]

    @property
    def count(self) -> int:
        return self.offsets[2]

    @cached_property
    def spine(self) -> list[tuple]:
        return spine_rows(self.records, self.offsets[1], {n: k for k, n in enumerate(self.names, 1)})

    @cached_property
    def work(self) -> Numbering:
        return Numbering(self.names, self.spine[self.records.above], self.equiv, self.eid_order)

    def nodes(self) -> DataFrame:
        """The node table (schema NODES, with index classes)."""
        return self.spark.createDataFrame(self.spine, NODES).union(self.rows.mapInArrow(self.work.nodes, NODES))

    def plain(self) -> DataFrame:
        """What selection by joins reads of all nodes (schema PLAIN)."""
        top = [(r[2], r[3], r[4], r[6], r[8]) for r in self.spine]
        return self.spark.createDataFrame(top, PLAIN).union(self.rows.mapInArrow(self.work.plain, PLAIN))

    def stream(self, name: str) -> DataFrame:
        """Values of one name (schema STREAM). Of the records only sizes, names and this name's values with their places are kept where trees are made; these are laid out."""
        records = self.records
        hit = F.transform("tree", lambda x, i: F.when((x["name"] == name) & x["v"].isNotNull(), F.struct(i.alias("i"), x["v"].alias("v"))))
        made = records.with_trees().select(*records.keys, F.size("tree").alias("size"), F.sort_array(F.array_distinct("tree.name")).alias("names"), F.array_compact(hit).alias("hits"))
        found = materialize(made, f"{records.name}-found")
        if self.eid_order == "name":
            kinds = found.select("names").distinct().select(F.explode("names").alias("name")).distinct()
            names = sorted({*(n for n, _, _ in records.spine), *(r["name"] for r in collected(kinds))})
        else:
            names = self.names
        laid = materialize(placed(found.drop("names"), records.keys, F.col("hits")), f"{records.name}-hits")
        drop_tables(self.spark, found.inputFiles())
        rows, _, _ = with_offsets(laid, len(records.spine) + 1)
        eid = names.index(name) + 1
        top = [(-1, eid, k, v) for k, (n, _, v) in enumerate(records.spine, 1) if n == name and v is not None]
        return self.spark.createDataFrame(top, STREAM).union(rows.select("part_id", "base", F.explode("tree").alias("hit")).select("part_id", F.lit(eid), F.col("base") + F.col("hit.i"), "hit.v"))

    def partials(self) -> DataFrame:
        """Partial index rows of all nodes."""
        top = [(r[10], r[11], r[5], r[6], r[4], r[2], 1) for r in self.spine]
        return self.spark.createDataFrame(top, PARTIALS).union(self.rows.mapInArrow(self.work.partials, PARTIALS))

    def cut_sizes(self, cuts: list[tuple[str, int]], key: str = "name") -> DataFrame:
        """Rows of CUT_SIZES that add up to the blocks of all values: each run's streams are cut in all ways where they are numbered, none is shuffled."""
        work, above = self.work, [r for r in self.spine if r[9] is not None]
        top = cut_sizes(np.array([r[5] if key == "name" else r[2] for r in above], np.int64), pa.array([r[9] for r in above], pa.string()), cuts)
        spine = self.spark.createDataFrame([(k, *map(int, row)) for k, row in enumerate(top)], CUT_SIZES)
        return spine.union(self.rows.mapInArrow(lambda it: work.sizes(it, key, cuts), CUT_SIZES))

    def blocks(self, idx_of: dict[str, int], codec: str) -> DataFrame:
        """Blocks of all nodes, cut where records are numbered: no node is shuffled."""
        rows = [(-1, r[5], r[2], r[9], idx_of[r[10]], r[8], -1) for r in self.spine]
        spine = self.spark.createDataFrame(rows, "part_id int, eid int, nid long, value string, idx long, anc array<bigint>, doc_id long")
        work, held = self.work, self.spark.sparkContext.broadcast(idx_of)
        out = self.rows.mapInArrow(lambda it: work.blocks(it, held.value, codec), BLOCKS)
        for part in (spine.where("value is not null"), spine.where("value is null")):
            out = out.unionByName(cut_blocks(part.coalesce(1), codec=codec))
        return out


def number(spark: SparkSession, records: Records, equiv: str = "ordered", eid_order: str = "name") -> tuple[DataFrame, list[str]]:
    """The node table (schema NODES, with index classes) and the names in eid order."""
    made = Numbered(spark, records, equiv, eid_order)
    return made.nodes(), made.names
