"""SimHash near-duplicates by meeting in the middle.

Every text gets a 64-bit fingerprint (majority of the bits of its 3-word shingles' XXH64). Fingerprints at most
`radius` bits apart are linked: each distinct fingerprint emits all variants within radius / 2 flipped bits,
variants are brought together by a shuffle, and fingerprints that share one are linked in a chain, each to the
next, after a check of their distance. All fingerprints around one variant are within the radius of each other, at most
1 + 64 of them are distinct for radius 2, so the chain loses no link and no group grows with the
data. Components follow by alternating large-star and small-star rounds over Parquet tables.

`keep_first`, the pipeline's stage, takes five-word shingles and adds links between texts of Jaccard similarity 0.8 or more, whose
fingerprints may be far apart: MinHash bands propose pairs, the whole sets of shingles decide.

Defined results: a text without words (null, empty, blank) has fingerprint zero and is linked like any other; fewer than
three words form one shingle; a bit set in exactly half of the shingles (a tie) is 0; texts of any length are read whole, a megabyte at
a time; rows with equal texts share a component; an empty table gives an empty result. A null id is no component's name.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from functools import reduce
from itertools import combinations

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from treestore.llm.common import by_text, drop_table, materialize

SHINGLE, SEED, RADIUS = 3, 42, 2
#: What `keep_first` takes: words of a shingle, and the Jaccard similarity of sets of shingles as a fraction.
STAGE_SHINGLE, ALIKE = 5, (4, 5)
#: MinHash values are joined to bands of ROWS each; texts as alike as ALIKE share none with a chance of (1 - 0.8 ** 5) ** 24, 0.00007.
BANDS, ROWS = 24, 5
MIN_XOR, MIN_TIMES = np.random.default_rng(SEED).integers(0, 1 << 64, (2, BANDS * ROWS), np.uint64)
MIN_TIMES = MIN_TIMES | np.uint64(1)
#: Shingles whose MinHash values are worked out at once.
MIN_BLOCK = 1 << 11
#: Orders by which bands choose leaders after the first one, and tasks that the rows of one band are split over.
ORDERS, SPLITS = 8, 8
#: Shingles whose bits are unpacked at once.
BLOCK = 1 << 15
#: Bytes of a text whose words are held at once.
PIECE = 1 << 20
SPACE = re.compile(rb"[ \t-\r]")
#: Fingerprints whose variants a task emits.
TASK_PRINTS = 1 << 14


def word_runs(data: bytes) -> Iterator[list[bytes]]:
    """The words of a text, some PIECE bytes at a time."""
    at = 0
    while at < len(data):
        cut = SPACE.search(data, at + PIECE)
        to = cut.start() if cut else len(data)
        yield data[at:to].split()
        at = to


def shingle_hashes(words: list[bytes], size: int) -> np.ndarray:
    """Hashes of all runs of `size` words."""
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    spans = zip(starts[: len(words) - size + 1].tolist(), ends[size - 1 :].tolist(), strict=True)
    digest = xxhash.xxh64_intdigest
    return np.array([digest(joined[a:b], SEED) for a, b in spans], "<u8")


def shingles(text: str | None, size: int) -> Iterator[np.ndarray]:
    """Hashes of a text's shingles, repeats included, piece by piece; fewer words make one shingle."""
    short, tail = True, []
    for words in word_runs((text or "").encode("utf-8", "surrogatepass").lower()):
        words = tail + words
        if len(words) < size:
            tail = words
            continue
        yield shingle_hashes(words, size)
        short, tail = False, words[len(words) - size + 1 :]
    if short and tail:
        yield shingle_hashes(tail, len(tail))


def signature(text: str | None, size: int, banded: bool = True) -> tuple[int, list[int] | None]:
    """The unsigned fingerprint of one text and its band keys (null for a text without words, or if not asked for)."""
    ones, total, least = np.zeros(64, np.int64), 0, None
    for hashes in shingles(text, size):
        total += len(hashes)
        for at in range(0, len(hashes), BLOCK):
            part = hashes[at : at + BLOCK]
            ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
        for at in range(0, len(hashes) if banded else 0, MIN_BLOCK):
            part = hashes[at : at + MIN_BLOCK]
            low = ((part[None, :] ^ MIN_XOR[:, None]) * MIN_TIMES[:, None]).min(axis=1)
            least = low if least is None else np.minimum(least, low)
    fp = int.from_bytes(np.packbits(2 * ones > total, bitorder="little").tobytes(), "little")
    if least is None:
        return fp, None
    return fp, [signed(xxhash.xxh64_intdigest(row.tobytes(), k)) for k, row in enumerate(least.reshape(BANDS, ROWS))]


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """The unsigned fingerprint of one text; a long one is taken piece by piece."""
    return signature(text, shingle, banded=False)[0]


def signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, fp (the fingerprint's bits as a signed long)."""
    kind = docs.schema[id_col].dataType.simpleString()
    work = lambda texts: {"fp": [signed(fingerprint(t)) for t in texts]}
    return by_text(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col)), f"doc_id {kind}, fp bigint", work)


def signatures(docs: DataFrame, id_col: str, text_col: str, shingle: int) -> DataFrame:
    """doc_id, fp, bands (MinHash band keys) of every row."""
    kind = docs.schema[id_col].dataType.simpleString()

    def work(texts: list) -> dict:
        made = [signature(t, shingle) for t in texts]
        return {"fp": [signed(fp) for fp, _ in made], "bands": [b for _, b in made]}

    return by_text(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col)), f"doc_id {kind}, fp bigint, bands array<bigint>", work)


def shingle_sets(docs: DataFrame, id_col: str, text_col: str, shingle: int) -> DataFrame:
    """doc_id, fp, hashes (the distinct hashes of all shingles) of every row."""
    kind = docs.schema[id_col].dataType.simpleString()

    def work(texts: list) -> dict:
        made = [[*shingles(t, shingle)] for t in texts]
        return {
            "fp": [signed(fingerprint(t, shingle)) for t in texts],
            "hashes": [np.unique(np.concatenate(m)).view(np.int64) if m else np.zeros(0, np.int64) for m in made],
        }

    return by_text(docs.select(F.col(id_col).alias("doc_id"), F.col(text_col)), f"doc_id {kind}, fp bigint, hashes array<bigint>", work)


def shared_bands(firsts: DataFrame) -> DataFrame:
    """fp, band, key of the bands that stand at several fingerprints.

    Most stand at one: counting keys alone sheds them before fingerprints are shuffled. Up to the broadcast threshold the shared keys
    are looked up without a shuffle; above it they are joined, where the adaptive planner splits a key that holds many rows.
    """
    near = firsts.select("fp", F.posexplode("bands").alias("band", "key"))
    often = materialize(near.groupBy("key").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("key"), "often")
    return materialize(near.join(often, "key", "left_semi").select("fp", "band", "key"), "shared")


def led(near: DataFrame, orders: list[Column], radius: int) -> DataFrame:
    """Pairs u, v of fingerprints beyond the radius that share a band, u being the band's first by one of the orders (seeds by band)."""
    first = [F.min_by("fp", F.xxhash64("fp", seed)) for seed in orders]
    leaders = near.groupBy("key").agg(F.array_distinct(F.array(*first)).alias("us"))
    leaders = leaders.select("key", F.explode("us").alias("u"), F.sequence(F.lit(0), F.lit(SPLITS - 1)).alias("splits"))
    leaders = leaders.select("key", "u", F.explode("splits").alias("split"))
    found = near.withColumn("split", F.pmod(F.xxhash64("fp"), F.lit(SPLITS)).cast("int")).join(leaders, ["key", "split"])
    return found.where(F.bit_count(F.col("u").bitwiseXOR(F.col("fp"))) > radius).select("u", F.col("fp").alias("v")).distinct()


def sets_of(pairs: list[DataFrame], firsts: DataFrame, docs: DataFrame, shingle: int) -> DataFrame:
    """fp, hashes: the whole sets of shingles of all texts in the pairs. Their ids are a table, so that a small one needs no shuffle of texts."""
    wanted = reduce(DataFrame.unionAll, [p.select(F.explode(F.array("u", "v")).alias("fp")) for p in pairs]).distinct()
    ids = materialize(firsts.join(wanted, "fp", "left_semi").select("first"), "wanted")
    rows = docs.join(ids, F.col("doc_id") == F.col("first"), "left_semi")
    return materialize(shingle_sets(rows, "doc_id", "text", shingle).groupBy("fp").agg(F.first("hashes").alias("hashes")), "sets")


def compared(pairs: DataFrame, sets: DataFrame, least: tuple[int, int] = ALIKE) -> DataFrame:
    """Those pairs whose sets have a Jaccard similarity of `least` or more."""
    both = pairs.join(sets.select(F.col("fp").alias("u"), F.col("hashes").alias("hu")), "u")
    both = both.join(sets.select(F.col("fp").alias("v"), F.col("hashes").alias("hv")), "v")
    common = F.size(F.array_intersect("hu", "hv")).cast("long")
    union = F.size("hu").cast("long") + F.size("hv") - common
    return materialize(both.where(common * least[1] >= union * least[0]).select("u", "v"), "alike")


def alike(near: DataFrame, docs: DataFrame, prints: DataFrame, shingle: int, radius: int) -> DataFrame:
    """Edges `near` between fingerprints, with those of texts as alike as ALIKE; prints is (doc_id, fp, bands), docs (doc_id, text).

    One text stands for each fingerprint. Texts that share a band are compared with a leader of it, by whole sets, so that comparisons
    grow with the rows and not with pairs. What is then still apart is compared with leaders by other orders.
    """
    firsts = materialize(
        prints.where("doc_id is not null and bands is not null").groupBy("fp").agg(F.min("doc_id").alias("first"), F.min_by("bands", "doc_id").alias("bands")),
        "banded",
    )
    near_bands = shared_bands(firsts)
    one = materialize(led(near_bands, [F.lit(0)], radius), "pairs")
    more = materialize(led(near_bands, [1 + F.col("band") % ORDERS, 1 + (F.col("band") + ORDERS // 2) % ORDERS], radius), "pairs")
    sets = sets_of([one, more], firsts, docs, shingle)
    joined = materialize(components(near.union(compared(one, sets))), "joined")
    apart = more
    for end in ("u", "v"):
        apart = apart.join(joined.select(F.col("node").alias(end), F.col("root").alias(f"{end}_root")), end, "left")
    apart = apart.where(F.coalesce("u_root", "u") != F.coalesce("v_root", "v")).select("u", "v")
    return joined.select(F.col("node").alias("u"), F.col("root").alias("v")).union(compared(apart, sets))


def ball(radius: int) -> list[int]:
    """XOR masks of at most radius bits, as signed longs, the empty one first."""
    return [signed(sum(1 << b for b in bits)) for r in range(radius + 1) for bits in combinations(range(64), r)]


def links(fps: DataFrame, radius: int = RADIUS) -> DataFrame:
    """Distinct fingerprints (column fp) to edges u < v that connect all within an even radius."""
    variants = F.array(*[F.col("fp").bitwiseXOR(F.lit(m).cast("long")) for m in ball(radius // 2)])
    near = fps.select("fp", F.explode(variants).alias("variant"))
    before = F.lag("fp").over(Window.partitionBy("variant").orderBy("fp"))
    pairs = near.select("fp", before.alias("other")).where("other is not null").distinct()
    return pairs.where(F.bit_count(F.col("fp").bitwiseXOR(F.col("other"))) <= radius).select(F.col("other").alias("u"), F.col("fp").alias("v"))


def components(edges: DataFrame) -> DataFrame:
    """Edges (u, v) of longs to (node, root): the smallest node of each one's component, for nodes with edges."""
    mark = lambda df: df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    now = materialize(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u != v").distinct(), "cc")
    seen = mark(now)
    while seen[0]:
        both = now.union(now.select("v", "u"))
        low = materialize(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m")), "cc-low")
        large = materialize(both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), "cc-large")
        under = materialize(large.groupBy("u").agg(F.min("v").alias("m")), "cc-under")
        down = large.join(under, "u").where("v != m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        old, now = now, materialize(down.union(under.select("u", F.col("m").alias("v"))).distinct(), "cc")
        for table in (old, low, large, under):
            drop_table(table)
        was, seen = seen, mark(now)
        if was == seen:
            break
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).union(now.select("v", "v").distinct())


def near_links(prints: DataFrame, radius: int) -> DataFrame:
    """Edges u, v between the fingerprints of prints, as a table."""
    firsts = materialize(prints.select("fp").distinct(), "fps")
    tasks = min(20_000, 1 + firsts.count() // TASK_PRINTS)  # 65 variants each: the few rows would be too few tasks
    return materialize(links(firsts.repartition(tasks, "fp"), radius), "links")


def classes(prints: DataFrame, radius: int = RADIUS, edges: DataFrame | None = None) -> DataFrame:
    """(doc_id, fp) to one row per fingerprint: cfp, component_id (the smallest id reachable, by the edges or those within the radius)."""
    firsts = materialize(prints.groupBy("fp").agg(F.min("doc_id").alias("first")), "classes")
    roots = components(near_links(firsts, radius) if edges is None else edges)
    rooted = materialize(firsts.join(roots.withColumnRenamed("node", "fp"), "fp"), "rooted")
    least = rooted.groupBy("root").agg(F.min("first").alias("component_id"))
    linked = rooted.join(least, "root").select("fp", "component_id")
    single = firsts.join(rooted.select("fp"), "fp", "left_anti").select("fp", F.col("first").alias("component_id"))
    return materialize(linked.union(single).withColumnRenamed("fp", "cfp"), "components")


def hexed(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS) -> DataFrame:
    """doc_id, fingerprint, component_id for every row."""
    prints = materialize(fingerprints(docs, id_col, text_col), "prints")
    out = prints.join(classes(prints, radius), F.col("fp") == F.col("cfp"))
    return out.select("doc_id", hexed(F.col("fp")).alias("fingerprint"), "component_id")


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = STAGE_SHINGLE, radius: int = RADIUS) -> DataFrame:
    """One row of each group: that with the smallest id, of repeated rows any one; null ids all stay.

    Groups are the components of two kinds of links: fingerprints of five-word shingles within the radius, and texts whose sets of
    shingles have a Jaccard similarity of 0.8 or more (`alike`), which SimHash alone cannot reach at that similarity.
    """
    prints = materialize(signatures(docs, id_col, text_col, shingle), "prints")
    texts = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    edges = alike(near_links(prints, radius), texts, prints, shingle, radius)
    kept = classes(prints, radius, edges).select(F.col("component_id").alias("keep_id")).where("keep_id is not null").distinct()
    times = prints.groupBy("doc_id").agg(F.count(F.lit(1)).alias("times"))
    keep = materialize(kept.join(times, F.col("keep_id") == F.col("doc_id")).select("keep_id", "times"), "keep")
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), F.col(id_col).alias("rid"))
    once = rows.join(keep.where("times = 1"), F.col("rid") == F.col("keep_id"), "left_semi")
    many = rows.join(keep.where("times > 1"), F.col("rid") == F.col("keep_id"), "left_semi")  # only these are shuffled to be counted
    many = many.withColumn("nth", F.row_number().over(Window.partitionBy("rid").orderBy("rid"))).where("nth = 1")
    return once.select("row.*").union(many.select("row.*")).union(rows.where("rid is null").select("row.*"))


def query(spark, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
