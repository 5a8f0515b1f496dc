"""The query-to-page join at crowded ids and on odd rows."""

import os
from collections import Counter
from datetime import datetime, timedelta

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.parquet as pq
import pytest

from echotrace import queries as registered
from echotrace.sources.tables import EVENTS
from echotrace.streaming import streams

registered.load()
START = datetime(2024, 1, 1)


def write_events(spark, path, rows, files=1):
    """rows: event_id, ts, props."""
    full = [(e, t, 1, "view", 0.0, p) for e, t, p in rows]
    spark.createDataFrame(full, EVENTS).repartition(files).write.parquet(f"{path}/events.parquet")


def from_sql(duck, path):
    return Counter(duck.execute(registered.SQL["stream_query_to_page"].replace("FROM events", f"FROM '{path}/events.parquet/*.parquet'")).fetchall())


def pairs(df):
    return Counter(tuple(r) for r in df.select("event_id", "page_id", "query_id").collect())


def test_odd_events(spark, duck, tmp_path, monkeypatch):
    """Nulls, equal times, repeated ids, the last microsecond of the lag and the next, times before 1970, cut blocks."""
    lag, tick = timedelta(days=140), timedelta(microseconds=1)
    ts = [START, START, START + lag, START + lag + tick, START - tick, datetime(1969, 12, 31, 23), datetime(1970, 1, 1), None, START + timedelta(days=5)]
    rng = np.random.default_rng(4)
    rows = [(i, t, '{"k": 7}') for i, t in enumerate(ts)] + [(0, START, '{"k": 7}'), (None, START, '{"k": 7}'), (50, START, None), (51, START, "{}"), (52, START, '{"k": 8}')]
    rows += [(100 + i, START + timedelta(minutes=int(m)), f'{{"k": {i % 3}}}') for i, m in enumerate(rng.integers(0, 300 * 1_440, 400))]
    write_events(spark, tmp_path, rows, 3)
    want = from_sql(duck, tmp_path)
    assert want[(None, None, 7)] == 1 and want[(0, 0, 7)] == 4 and want[(52, 52, 8)] == 1
    for most, held in ((4_096, 500_000), (5, 60)):
        monkeypatch.setattr(streams, "BLOCK_ROWS", most)
        monkeypatch.setattr(streams, "PACK_ROWS", held)
        assert pairs(registered.QUERIES["stream_query_to_page"](spark, str(tmp_path))) == want


def test_crowded_id_is_stored_by_blocks(spark, duck, tmp_path):
    """12.5 million pairs of one id: as many as the SQL counts, in files as small as the events."""
    write_events(spark, tmp_path, [(i, START + timedelta(seconds=i), '{"k": 1}') for i in range(5_000)])
    found = registered.QUERIES["stream_query_to_page"](spark, str(tmp_path))
    assert sum(os.path.getsize(f.removeprefix("file://")) for f in found.inputFiles()) < 1_000_000
    got = found.selectExpr("count(*)", "sum(event_id)", "sum(page_id)", "sum(page_id - event_id)", "min(page_id - event_id)").first()
    sql = registered.SQL["stream_query_to_page"].replace("FROM events", f"FROM '{tmp_path}/events.parquet/*.parquet'")
    assert tuple(got) == duck.execute(f"SELECT count(*), sum(event_id), sum(page_id), sum(page_id - event_id), min(page_id - event_id) FROM ({sql})").fetchone()


def test_queries_of_a_row_come_one_by_one(spark, tmp_path):
    """The explode of the queries is not compiled with that of their pages, which would hold all pairs of two blocks."""
    write_events(spark, tmp_path, [(1, START, '{"k": 1}')])
    found = registered.QUERIES["stream_query_to_page"](spark, str(tmp_path))
    assert [tuple(r) for r in found.collect()] == [(1, 1, 1)]
    text = found._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    first = [line for line in text.splitlines() if "Generate explode(transform" in line]
    assert len(first) == 1 and "*(" not in first[0] and "*(" in text


@pytest.mark.parametrize("order", [(0, 1, 2), (2, 1, 0)])
def test_pairs_across_batches(spark, order, tmp_path):
    """A file a micro-batch: pairs of different batches, pages that come before their query, text keys."""
    days = [(0, 3, 9), (20, 31), (30, 38, 39)]
    rows = {n: [(10 * n + i, START + timedelta(days=d), f"key{i % 2}") for i, d in enumerate(ds)] for n, ds in enumerate(days)}
    for at, n in enumerate(order):
        path = tmp_path / f"b{at}"
        spark.createDataFrame(rows[n], "event_id long, ts timestamp, query_id string").coalesce(1).write.parquet(str(path))
        for f in path.glob("*.parquet"):
            os.utime(f, (1_700_000_000 + at, 1_700_000_000 + at))
    source = lambda: spark.readStream.schema("event_id long, ts timestamp, query_id string").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/b*")
    found = streams.query_to_page(source(), source().selectExpr("ts as page_ts", "event_id as page_id", "query_id"), "25 days", "40 days")
    every = [r for rs in rows.values() for r in rs]
    want = Counter((a, b, k) for a, t, k in every for b, u, j in every if k == j and timedelta(0) <= u - t <= timedelta(days=25))
    assert pairs(streams.run_once(found, "append")) == want


def test_every_event_is_stored_once(spark, duck, tmp_path, monkeypatch):
    """F1 of r03: blocks were stored, and dealt out again, once for each block that they meet."""
    monkeypatch.setattr(streams, "BLOCK_ROWS", 5)
    monkeypatch.setattr(streams, "TILE", 3)
    rng = np.random.default_rng(7)
    write_events(spark, tmp_path, [(i, START + timedelta(minutes=int(m)), f'{{"k": {int(i % 10 == 0)}}}') for i, m in enumerate(rng.integers(0, 200 * 1_440, 600))], 2)
    found = registered.QUERIES["stream_query_to_page"](spark, str(tmp_path))
    assert pairs(found) == from_sql(duck, tmp_path)
    held = 0
    for f in found.inputFiles():
        table = pq.read_table(f.removeprefix("file://"))
        held += sum(pc.sum(pc.list_value_length(c)).as_py() or 0 for c in table.columns if pa.types.is_list(c.type))
    assert held == 600
    above = found._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0].split("Join")[0]
    assert "Generate" in above and "Exchange" not in above
