"""Streams take every event in, whatever its type."""

from datetime import datetime, timedelta

import pytest

from treestore.queries import QUERIES


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    """250 clicks, 7 events of an unlisted type, 3 of none."""
    import pyarrow as pa
    import pyarrow.parquet as pq

    at = tmp_path_factory.mktemp("odd")
    kinds = ["click"] * 250 + ["rare"] * 7 + [None] * 3
    n = len(kinds)
    ts = pa.array([datetime(2024, 1, 1) + timedelta(minutes=k) for k in range(n)], pa.timestamp("us"))
    columns = {"event_id": pa.array(range(n), pa.int64()), "ts": ts, "user_id": pa.array([1] * n, pa.int64()), "event_type": pa.array(kinds, pa.string()), "value": pa.array([1.5] * n, pa.float64()), "props": pa.array(['{"k": 1}'] * n, pa.string())}
    pq.write_table(pa.table(columns), at / "events.parquet")
    return str(at)


def test_open_blocks_are_flushed(spark, odd):
    got = {(r["event_type"], r["block_no"]): r["n_rec"] for r in QUERIES["stream_keyed_blocks"](spark, odd).collect()}
    assert got == {("click", 0): 100, ("click", 1): 100, ("click", 2): 50, ("rare", 0): 7, (None, 0): 3}


def test_types_come_from_the_data(spark, odd):
    want = {"click": 250, "rare": 7, None: 3}
    assert {r["event_type"]: r["n"] for r in QUERIES["stream_static_join"](spark, odd).collect()} == want
    rows = QUERIES["stream_append"](spark, odd).collect()
    assert {r["name"]: r["n_ext"] for r in rows if r["depth"] == 2} == want
    assert sum(r["n_ext"] for r in rows if r["depth"] == 3) == 5 * 260


def test_batches_append_to_one_index(spark, odd):
    """Four micro-batches, folded in one after another, give the index of one batch; a batch id is taken once."""
    from treestore.operators.index import index_of
    from treestore.streaming import ingest

    events = spark.read.parquet(f"{odd}/events.parquet")
    taken = ingest.Ingest(spark)
    for k in range(4):
        for _ in range(2):
            taken.take(events.where(f"event_id % 4 = {k}"), k)
    once = ingest.Ingest(spark)
    once.take(events, 0)
    rows = lambda msi: sorted((r["name"] or "", r["depth"], r["n_ext"]) for r in msi.collect())
    assert rows(taken.msi) == rows(once.msi) and taken.mark == once.mark and len(taken.seen) == 4
    assert rows(index_of(ingest.feed_nodes(events, 1, []))) == rows(once.msi)
