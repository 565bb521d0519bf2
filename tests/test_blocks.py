"""Blocks, location, the pool, zone maps, Huffman codes and path intervals."""

import random
from decimal import Decimal

import numpy as np
import pytest
from pyspark.sql import functions as F

from treestore.baselines.item import IntervalPaths, decode_value, encode_value, huffman
from treestore.functions.values import numeric_value, python_number
from treestore.measures import compression_ratio, gain, mean_of_ratios, speedup_ratio_of_sums
from treestore.operators.blocks import Pool, cut, cut_blocks, decode, decode_prefix, decompress, fetch_one, locate, prune, simulate, upper
from treestore.operators.pack import pack_ints, pack_lists, unpack_ints, unpack_lists
from treestore.plans.evaluate import value_test


def rows(values, eid=1):
    return [(0, eid, 10 + 2 * k, v) for k, v in enumerate(values)]


@pytest.mark.parametrize(("n", "blocks"), [(999, 1), (1000, 1), (1001, 2)])
def test_record_edges(n, blocks):
    assert len(list(cut(rows(["x"] * n)))) == blocks


def test_byte_edges():
    made = list(cut(rows(["a", "b" * 3_000_000, "c"])))
    assert [b[6] for b in made] == [2, 1]
    made = list(cut(rows(["y" * 300_000] * 8), max_bytes=2 << 20))
    assert [b[6] for b in made] == [7, 1]


@pytest.mark.parametrize("codec", ["gzip", "zlib", "zstd", "none"])
def test_laws(codec):
    rng = random.Random(3)
    values = ["é" * rng.randint(0, 9) + str(k) for k in range(2500)]
    source = rows(values)
    made = list(cut(source, codec=codec, level=3))
    assert [b[3] for b in made] == sorted(b[3] for b in made) and all(b[3] == b[9][-1] for b in made)
    ends = [b[3] for b in made]
    for _, _, nid, value in rng.sample(source, 50):
        b = made[locate(ends, nid)]
        assert fetch_one(b[9], b[10], decompress(b[11], codec), nid) == value
        k = b[9].index(nid)
        assert decode_prefix(b[11], b[10][k + 1], codec)[b[10][k] :].decode() == value
    assert fetch_one(made[0][9], made[0][10], decompress(made[0][11], codec), 11) is None
    assert locate(ends, ends[-1] + 1) is None


def test_pool_trace():
    size = {"a": 6, "b": 5, "c": 4, "d": 3}
    stats = simulate([(k, size[k]) for k in "abcadab"], 15)
    assert stats == {"hits": 2, "misses": 5, "evictions": 2}


def test_pool_oversize():
    pool = Pool(10)
    pool.get("a", lambda: b"x" * 4)
    pool.get("big", lambda: b"x" * 20)
    assert list(pool.held) == ["big"] and pool.stats["evictions"] == 1


@pytest.mark.parametrize(("text", "number"), [("$12.00", 12), ("20%", 20), ("abc", None), ("", None), (None, None), ("-3.5", -3.5)])
def test_numbers(text, number):
    assert python_number(text) == number


def test_huffman():
    bits = huffman({"a": 5, "b": 2, "c": 1, "d": 1})
    for value in ("", "a", "abcd", "ddda"):
        assert decode_value(encode_value(value, bits), bits) == value
    assert decode_value(encode_value("zz", huffman({"z": 2})), huffman({"z": 2})) == "zz"


def test_intervals():
    paths = ["/a", "/a/b", "/a/b/c", "/a/c", "/a/c/b", "/a/b/b"]
    held = IntervalPaths({"a": 3, "b": 4, "c": 2}, paths)
    for suffix in ("b", "a/b", "b/c", "c", "b/b", "x"):
        assert held.match(suffix) == sorted(p for p in paths if p.endswith("/" + suffix))


def test_published_arithmetic():
    """Relations between the published numbers: relative gain, ratio of sums against mean of ratios."""
    relative, points = gain(66.94, 57.39)
    assert round(relative, 1) == 16.6 and round(points, 2) == 9.55
    assert compression_ratio(25, 100) == 75
    assert speedup_ratio_of_sums([1, 1], [10, 2]) == 6 and mean_of_ratios([1, 2], [10, 2]) == 5.5


@pytest.mark.parametrize("batch", [1, 7, 100, 5000])
@pytest.mark.parametrize("mode", ["greedy", "count", "bytes"])
def test_batched_cutting_equals_plain(batch, mode):
    """Blocks cut from Arrow slices are those of the row-by-row form, wherever batches end."""
    import pyarrow as pa

    from treestore.operators.blocks import cut_batches

    rng = random.Random(8)
    source = [(0, eid, 10 * k + eid, rng.choice(["é", "12.50", "$3", "20%", "", "x" * 40])) for eid in (1, 2, 5) for k in range(rng.randint(90, 130))]
    plain = list(cut(source, mode, 25, 300))
    schema = pa.schema([("part_id", pa.int32()), ("eid", pa.int32()), ("nid", pa.int64()), ("value", pa.string()), ("idx", pa.int64()), ("anc", pa.list_(pa.int64())), ("doc_id", pa.int64())])
    batches = []
    for a in range(0, len(source), batch):
        part = [(*r, r[2], [1, r[2] - 1], r[2] // 50) for r in source[a : a + batch]]
        batches.append(pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*part), schema)], schema=schema))
    made = [r for b in cut_batches(batches, mode, 25, 300, "gzip", 6) for r in b.to_pylist()]
    assert len(made) == len(plain) > 3
    for r, b in zip(made, plain):
        nids, offsets = unpack_ints(r["ids"]).tolist(), [0, *np.cumsum(unpack_ints(r["lens"])).tolist()]
        ours = (r["part_id"], r["eid"], r["block_no"], r["block_id"], r["min_nid"], r["max_nid"], r["n_rec"], r["raw_bytes"], r["comp_bytes"], nids, offsets, r["payload"])
        assert ours == b[:12] and (r["vmin"], r["vmax"], r["nmin"], r["nmax"]) == b[12:] and unpack_ints(r["idxs"]).tolist() == nids
        at, flat = unpack_lists(r["ancs"])
        assert flat[at[0] : at[1]].tolist() == [1, nids[0] - 1] and at[-1] == 2 * len(nids) and unpack_ints(r["docs"]).tolist() == [n // 50 for n in nids]


def test_packing():
    rng = random.Random(6)
    for n in (0, 1, 2, 300):
        for most in (1, 100, 40_000, 1 << 40, 1 << 61):
            x = np.array([rng.randint(-most, most) for _ in range(n)], np.int64)
            assert (unpack_ints(pack_ints(x)) == x).all()
        lists = [[rng.randint(0, 1 << 40) for _ in range(rng.randint(0, 7))] for _ in range(n)]
        at, flat = unpack_lists(pack_lists(np.array([0, *np.cumsum([len(x) for x in lists])], np.int64), np.array([y for x in lists for y in x], np.int64)))
        assert [flat[a:b].tolist() for a, b in zip(at, at[1:])] == lists


@pytest.mark.parametrize("text", ["x", "é" * 64, "z" * 65, "\U0010ffff" * 70, "a" * 63 + "\ud7ff" * 9, "a" * 63 + "\U0010ffff" * 3])
def test_zone_ends_are_short_and_high_enough(text):
    high = upper(text)
    assert high is None and set(text) == {"\U0010ffff"} or len(high) <= 64 and high.encode() >= text.encode()


ODD = ["1e30", "9" * 23, "9" * 32, "1" + "0" * 32, "-1e31", "0.0000005", "-0.0000005", "0.0000015", "2.5%", "$3", "$4%", " 7 ", "5%\n", "1_000", "Infinity", "nan", "1e-9", "+8", ".5", "6.", "٣", "\t9", "1e400", "--1", "", "abc"]


def test_python_number_is_the_casts(spark):
    rows = spark.createDataFrame([(v,) for v in ODD], "value string").select("value", numeric_value(F.col("value")).alias("x")).collect()
    assert [(r["value"], r["x"]) for r in rows] == [(v, python_number(v)) for v in ODD]


def test_zones_lose_no_row(spark):
    """Blocks that zones leave out hold no match, for random values and conditions, odd numbers and long texts among them."""
    rng = random.Random(21)
    pool = [*ODD, *(str(rng.randint(-50, 50)) for _ in range(30)), *(f"{rng.uniform(-3, 3):.7f}" for _ in range(30)), "y" * 70, "y" * 64 + "z", "é" * 80]
    source = [(0, 1, k, rng.choice(pool)) for k in range(600)]
    values = spark.createDataFrame(source, "part_id int, eid int, nid long, value string")
    blocks = cut_blocks(values, "count", max_records=5).cache()
    for op in ("=", "!=", "<", "<=", ">", ">="):
        for operand in (0, 1e-06, -3, 2.5, Decimal("0.000001"), 10**30, "abc", "y" * 66, "y" * 64 + "z", "5", "é" * 79):
            test = value_test(op, operand, False)(F.col("value"))
            want = sorted(r["nid"] for r in values.where(test).collect())
            got = sorted(r["nid"] for r in decode(prune(blocks, op, operand), want=("value",)).where(test).collect())
            assert got == want, (op, operand)
    blocks.unpersist()
