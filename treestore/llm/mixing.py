"""Mixing sources to target weights over packed blocks.

Each source's documents form a stream of words, ordered by a hash of the id, that is packed into blocks of `block` words.
Targets follow from the sources' weights by water-filling under a limit of repeats. The mix is a list of output
shards; each shard draws how many slots every source gets from a multinomial over what the sources still owe, so that
the draws of all shards together meet the targets. The j-th slot of a source is in epoch j / blocks, and a
pseudorandom permutation of that source and epoch (swap-or-not rounds, exact on any number of
blocks) turns it into a block index. Slots and blocks meet in a join on (source, index). A source's last slot takes
only the words that its target still lacks.

Word positions inside a source come from three levels of bounded prefix sums over the bits of the hash, so that no task
holds a whole source. Per-source totals, one row for each source name, are the only thing the driver sees.

Defined results: a null or blank text has no words and none are taken; null sources form one source, ranked last; repeated rows
are mixed each for itself, and lie next to each other in the stream; texts of any length are cut into blocks; equal hashes (ties) go by
id; an empty table gives an empty result; other columns, whatever their names, go with their row.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from treestore.llm.common import materialize, words_of

WEIGHTS = (3, 1, 2)
SHARE, LIMIT = Fraction(3, 2), 2
BLOCK, SEED, ROUNDS = 128, 20240229, 24
#: Output shards of a mix, each an equal share of its slots; the driver draws for them, a row each shard and source.
SHARDS = 256
#: Slots that a task makes in all, of very large mixes more.
TASK_SLOTS, MOST_TASKS = 1 << 16, 20_000
#: Slots that a task makes from one draw at a time.
STEP = 4096
#: Rows that a prefix-sum group holds on average.
GROUP_ROWS = 512


def targets(sizes: list[int], weights: list[int], share: Fraction = SHARE, limit: int = LIMIT) -> list[Fraction]:
    """Water-filling: the budget by weight, no source above limit times its size, the excess reshared."""
    budget = share * sum(sizes)
    out = [Fraction(0)] * len(sizes)
    free = {k for k, s in enumerate(sizes) if s}
    while free:
        total = sum(weights[k] for k in free)
        over = {k for k in free if budget * weights[k] > limit * sizes[k] * total}
        if not over:
            for k in free:
                out[k] = budget * weights[k] / total
            break
        for k in over:
            out[k] = Fraction(limit * sizes[k])
            budget -= out[k]
        free -= over
    return out


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: xor-shifts and odd multiplications."""
    x = x.astype(np.uint64)
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return x ^ (x >> np.uint64(31))


def permute(x: np.ndarray, n: np.ndarray, key: np.ndarray, rounds: int = ROUNDS) -> np.ndarray:
    """Swap-or-not: x in [0, n) to its place in a permutation of [0, n) chosen by key; all are arrays of one length."""
    x, n, key = (np.asarray(a).astype(np.uint64) for a in (x, n, key))
    with np.errstate(over="ignore"):
        for r in range(rounds):
            k = mixed(key + np.uint64((r + 1) * 0x9E3779B97F4A7C15 % (1 << 64)))
            partner = (k % n + n - x) % n
            swap = mixed(np.maximum(x, partner) ^ k) & np.uint64(1)
            x = np.where(swap == 1, partner, x)
    return x.astype(np.int64)


def plan(sizes: list[int], goals: list[int], block: int = BLOCK, shards: int = SHARDS, seed: int = SEED) -> list[tuple[int, int, int, int]]:
    """Rows (shard, source, first slot, slots) of all shards; their slots add up to what each goal needs."""
    owed = np.array([slots_for(s, g, block, k, seed)[0] for k, (s, g) in enumerate(zip(sizes, goals, strict=True))], np.int64)
    shard_slots = -(-int(owed.sum()) // shards)
    rng, done, out, shard = np.random.default_rng(seed), np.zeros(len(owed), np.int64), [], 0
    while (left := owed - done).sum():
        need, drawn = min(shard_slots, int(left.sum())), np.zeros(len(owed), np.int64)
        while (short := need - int(drawn.sum())) > 0:
            rest = left - drawn
            drawn = np.minimum(drawn + rng.multinomial(short, rest / rest.sum()), left)
        out += [(shard, k, int(done[k]), int(c)) for k, c in enumerate(drawn) if c]
        done += drawn
        shard += 1
    return out


def slots_for(size: int, goal: int, block: int, source: int, seed: int) -> tuple[int, int]:
    """Number of slots that reach the goal, and the words to cut from the last one."""
    if not size or not goal:
        return 0, 0
    blocks = -(-size // block)
    epochs, rest = divmod(goal, size)
    if not rest:
        return epochs * blocks, 0
    short = block * blocks - size
    one = lambda v: np.array([v])
    slots = rest // block
    while True:  # the last, short block may be among these slots: at most two more slots
        slots += 1
        took = slots * block - (short if short_in(blocks, slots, epochs, source, seed, one) else 0)
        if took >= rest:
            return epochs * blocks + slots, took - rest


def short_in(blocks: int, slots: int, epoch: int, source: int, seed: int, one) -> bool:
    """Whether the last block is among an epoch's first slots: its slot is found by undoing the permutation."""
    x, n, key = one(blocks - 1), one(blocks), one(epoch_key(source, epoch, seed))
    return int(unpermute(x, n, key)[0]) < slots


def unpermute(x: np.ndarray, n: np.ndarray, key: np.ndarray, rounds: int = ROUNDS) -> np.ndarray:
    """Each round is its own inverse, so the rounds run backwards."""
    x, n, key = (np.asarray(a).astype(np.uint64) for a in (x, n, key))
    with np.errstate(over="ignore"):
        for r in reversed(range(rounds)):
            k = mixed(key + np.uint64((r + 1) * 0x9E3779B97F4A7C15 % (1 << 64)))
            partner = (k % n + n - x) % n
            swap = mixed(np.maximum(x, partner) ^ k) & np.uint64(1)
            x = np.where(swap == 1, partner, x)
    return x.astype(np.int64)


def epoch_key(source, epoch, seed: int):
    return (source * 1_000_003 + epoch * 7_919 + seed) % (1 << 62)


def offsets(rows: DataFrame, total_rows: int) -> DataFrame:
    """rows (sid, h, size, ...) with `start`, the words before each row in its source, by hash order.

    The top bits of the hash form two levels of groups of bounded size; sums go up and prefixes come down.
    """
    bits = max(0, math.ceil(math.log2(max(1, total_rows / GROUP_ROWS))))
    low = bits // 2
    lead = F.shiftrightunsigned("h", 64 - bits) if bits else F.lit(0).cast("long")
    rows = rows.withColumn("g2", lead).withColumn("g1", F.shiftrightunsigned(F.col("g2"), low))
    fine = materialize(rows.groupBy("sid", "g1", "g2").agg(F.sum("size").alias("s")), "mix-groups")
    run = lambda part, order: Window.partitionBy(*part).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    coarse = fine.groupBy("sid", "g1").agg(F.sum("s").alias("s"))
    coarse = coarse.select("sid", "g1", F.coalesce(F.sum("s").over(run(["sid"], ["g1"])), F.lit(0)).alias("o1"))
    fine = fine.select("sid", "g1", "g2", F.coalesce(F.sum("s").over(run(["sid", "g1"], ["g2"])), F.lit(0)).alias("o2"))
    base = materialize(fine.join(coarse, ["sid", "g1"]).select("sid", "g2", (F.col("o1") + F.col("o2")).alias("o")), "mix-offsets")
    own = F.coalesce(F.sum("size").over(run(["sid", "g2"], ["h", "rid", "th"])), F.lit(0))
    rows = rows.withColumn("own", own).drop("g1")
    return rows.join(base, ["sid", "g2"]).withColumn("start", F.col("o") + F.col("own")).drop("g2", "o", "own")


def identity(docs: DataFrame, id_col: str, text_col: str, source_col: str) -> list:
    """Columns rid and th, never null, that tell rows apart unless they are alike in id, text and source."""
    rid = F.coalesce(docs[id_col].cast("string"), F.lit("-"))
    return [rid.alias("rid"), F.xxhash64(F.coalesce(docs[text_col], F.lit("")), docs[source_col]).alias("th")]


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=WEIGHTS, block: int = BLOCK, seed: int = SEED) -> tuple[DataFrame, DataFrame]:
    """(rows, pieces).

    rows: doc_id, rid, th, sid, size, source_size, target, start (word position in the source's stream).
    pieces, one for each part of a block that a slot takes from a row: rid, th, start, epoch, shard, slot, first (word in the document), n.
    """
    spark = docs.sparkSession
    base = docs.select(docs[id_col].alias("doc_id"), *identity(docs, id_col, text_col, source_col), docs[source_col].alias("src"), F.size(words_of(docs[text_col])).cast("long").alias("one"))
    # rows alike in id, text and source become one row with a count, so that none of the groups below is one of repeats
    base = materialize(base.groupBy("doc_id", "rid", "th", "src", "one").agg(F.count(F.lit(1)).alias("copies")).withColumn("size", F.col("one") * F.col("copies")), "mix-sizes")
    found = base.groupBy("src").agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("n")).collect()
    names = sorted(found, key=lambda r: (r["src"] is None, (r["src"] or "").encode("utf-32-be", "surrogatepass")))
    sizes = [r["size"] for r in names]
    exact = targets(sizes, [weights[k % len(weights)] for k in range(len(names))])
    goals = [min(round(t), LIMIT * s) for t, s in zip(exact, sizes, strict=True)]
    kind = StructType([StructField("src2", docs.schema[source_col].dataType), *StructType.fromDDL("sid long, source_size long, target double").fields])
    catalog = spark.createDataFrame([(r["src"], k, r["size"], float(exact[k])) for k, r in enumerate(names)], kind)
    rows = base.join(catalog, F.col("src").eqNullSafe(F.col("src2"))).drop("src", "src2")
    rows = materialize(offsets(rows.withColumn("h", F.xxhash64("rid", "th")), sum(r["n"] for r in names)), "mix-rows")
    rows = rows.withColumn("copy", F.explode(F.sequence(F.lit(0).cast("long"), F.col("copies") - 1)))
    rows = rows.withColumn("start", F.col("start") + F.col("copy") * F.col("one")).withColumn("size", F.col("one")).drop("one", "copies", "copy")
    shards = [(shard, k, first, n, sizes[k], goals[k]) for shard, k, first, n in plan(sizes, goals, block, seed=seed)]
    draws = spark.createDataFrame(shards, "shard long, sid long, first long, n long, size long, goal long")
    draws = draws.withColumn("part", F.explode(F.sequence(F.lit(0), F.expr(f"(n - 1) div {STEP}"))))
    draws = draws.select("shard", "sid", "size", "goal", (F.col("first") + F.col("part") * STEP).alias("first"), F.least(F.lit(STEP), F.col("n") - F.col("part") * STEP).alias("n"))

    def fill(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            for at in range(0, len(frame), 32):
                yield slot_rows(frame.iloc[at : at + 32], block, seed)

    tasks = min(MOST_TASKS, 1 + sum(n for _, _, _, n, _, _ in shards) // TASK_SLOTS)
    slots = draws.repartition(tasks, "sid", "first").mapInPandas(fill, "shard long, sid long, slot long, epoch long, idx long, take long")
    blocks = F.sequence(F.expr(f"start div {block}"), F.expr(f"(start + size - 1) div {block}"))
    spans = rows.where("size > 0").withColumn("idx", F.explode(blocks))
    begin = F.greatest(F.col("start"), F.col("idx") * block)
    end = F.least(F.col("start") + F.col("size"), (F.col("idx") + 1) * block)
    spans = spans.select("rid", "th", "start", "sid", "idx", (begin - F.col("start")).alias("first"), (begin - F.col("idx") * block).alias("at"), (end - begin).alias("n"))
    # slots come from a few rows of draws, whose size says nothing of theirs: never broadcast
    pieces = spans.join(slots.hint("merge"), ["sid", "idx"]).withColumn("n", F.least(F.col("n"), F.col("take") - F.col("at"))).where("n > 0")
    return rows, pieces.select("rid", "th", "start", "epoch", "shard", "slot", "first", "n")


def slot_rows(draws: pd.DataFrame, block: int, seed: int) -> pd.DataFrame:
    """Slots of some draws: their block index and how many of the block's words they take."""
    reps = draws["n"].to_numpy()
    each = {c: np.repeat(draws[c].to_numpy(), reps) for c in ("shard", "sid", "size", "goal", "first")}
    slot = each["first"] + np.arange(reps.sum()) - np.repeat(np.cumsum(reps) - reps, reps)
    blocks = -(-each["size"] // block)
    epoch = slot // blocks
    idx = permute(slot - epoch * blocks, blocks, epoch_key(each["sid"], epoch, seed))
    take = np.minimum(block, each["size"] - idx * block)
    for sid, size, goal in {*zip(draws["sid"], draws["size"], draws["goal"], strict=True)}:
        count, cut = slots_for(int(size), int(goal), block, int(sid), seed)
        take = take - np.where((each["sid"] == sid) & (slot == count - 1), cut, 0)
    return pd.DataFrame({"shard": each["shard"], "sid": each["sid"], "slot": slot, "epoch": epoch, "idx": idx, "take": take})


def taken(docs: DataFrame, **names) -> DataFrame:
    """doc_id, size, source_size, target, taken."""
    rows, pieces = mix(docs, **names)
    sums = pieces.groupBy("rid", "th", "start").agg(F.sum("n").alias("taken"))
    full = rows.where("size > 0").join(sums, ["rid", "th", "start"], "left")
    columns = ["doc_id", "size", "source_size", "target"]
    empty = rows.where("size = 0").select(*columns, F.lit(0).cast("long").alias("taken"))
    return full.select(*columns, F.coalesce("taken", F.lit(0)).alias("taken")).union(empty)


def mixed_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mix as documents: for every epoch in which words of a row are taken, the row with these words as its text.

    A text taken whole stays as it is; one taken in part has its words in their order, joined by spaces.
    """
    rows, pieces = mix(docs, id_col, text_col, source_col)
    parts = pieces.groupBy("rid", "th", "start", "epoch").agg(F.sum("n").alias("n"), F.sort_array(F.collect_list(F.struct("first", "n"))).alias("spans"))
    parts = materialize(parts.groupBy("rid", "th", "start").agg(F.collect_list(F.struct("n", "spans")).alias("epochs")), "mix-parts")
    # texts of rows that nothing else is alike to are shuffled once, for the join; only the others are numbered among their like before
    often = materialize(rows.groupBy("rid", "th").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("rid", "th"), "mix-often")
    nth = F.row_number().over(Window.partitionBy("rid", "th").orderBy("th"))
    whole = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), *identity(docs, id_col, text_col, source_col))
    alone, alike = (tuple(df.join(often, ["rid", "th"], kind) for df in (whole, parts.drop("start"))) for kind in ("left_anti", "left_semi"))
    once = alone[0].join(alone[1], ["rid", "th"])
    many = alike[0].withColumn("nth", nth).join(alike[1].withColumn("nth", nth), ["rid", "th", "nth"]).drop("nth")
    out = once.unionByName(many).select("row", F.explode("epochs").alias("e"))
    out = out.withColumn("words", words_of(F.col(f"row.{text_col}")))
    cut = F.array_join(F.flatten(F.transform("e.spans", lambda s: F.slice(F.col("words"), s["first"].cast("int") + 1, s["n"].cast("int")))), " ")
    text = F.when(F.col("e.n") == F.size("words"), F.col(f"row.{text_col}")).otherwise(cut)
    return out.select(*[text.alias(c) if c == text_col else F.col(f"row.{c}") for c in docs.columns])


def query(spark, sf_dir: str) -> DataFrame:
    return taken(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "source"))
