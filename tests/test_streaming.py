"""The counter of disorder in micro-batches: block borders, and its query against the SQL twin."""

import datetime
import os
from collections import Counter

import duckdb
import numpy as np
import pytest

from nearorder import workloads
from nearorder.streaming import reorder


def counted(spark, keys, start=0):
    df = spark.createDataFrame([(start + p, k) for p, k in enumerate(keys)], "pos long, key long")
    seen = []
    reorder.order_counter(seen, "key", "pos")(df, 3)
    return seen


def test_descents_at_block_borders(spark):
    block, blocks = 1 << 16, 3
    sorted_blocks = np.concatenate([np.arange(block) + (blocks - k) * block for k in range(blocks)]).tolist()
    assert counted(spark, sorted_blocks) == [(3, block * blocks, blocks - 1)]
    keys = [5, None, 3, 4, 4, 2, 9, 1]
    assert counted(spark, keys, block - 6) == counted(spark, keys) == [(3, 8, 2)]
    assert counted(spark, []) == [(3, 0, 0)]


@pytest.mark.parametrize("name", ["stream_order_counter", "stream_order_descents", "stream_reorder", "stream_reorder_late"])
def test_counter_and_twin(spark, sf, name):
    con = duckdb.connect()
    for t in workloads.TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df, twin = workloads.QUERIES[name](spark, sf), con.sql(workloads.ORACLES[name])
    assert df.columns == twin.columns
    assert Counter(map(tuple, df.collect())) == Counter(twin.fetchall())


def test_reorder_lets_rows_out_by_time_and_remembers(spark, tmp_path):
    """Rows older than a group's newest by the delay come out at once; rows below those are late; nothing is lost."""
    at = lambda m: datetime.datetime(2024, 1, 1) + datetime.timedelta(minutes=m)
    files = [[(1, at(1), "a"), (0, at(0), "a")], [(2, at(500), "b")], [(3, at(501), "b")], [(4, at(502), "a"), (5, at(0), "a")], [(6, at(503), "b"), (7, at(1), "a"), (8, at(0), "a"), (9, at(503), None)]]
    schema = spark.createDataFrame(files[0], "id long, ts timestamp, g string").schema
    (tmp_path / "in").mkdir()
    for k, rows in enumerate(files):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"file://{tmp_path}/part{k}")
        file = next((tmp_path / f"part{k}").glob("*.parquet")).rename(tmp_path / "in" / f"b{k}.parquet")
        os.utime(file, (1_700_000_000 + k,) * 2)  # read in the order of their times
    stream = reorder.stream_reorder(reorder.event_stream(spark, f"file://{tmp_path}/in", schema), ["g"], ["ts", "id"], "ts", 100, "10 minutes")
    query = stream.writeStream.format("parquet").option("path", f"file://{tmp_path}/out").option("checkpointLocation", f"file://{tmp_path}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    out = spark.read.parquet(f"file://{tmp_path}/out")
    assert out.count() == 5
    got = {r.id: (r.seq, r.late) for r in out.unionByName(reorder.held_rows(spark, f"file://{tmp_path}/state", schema, ["ts", "id"])).collect()}
    assert got == {0: (0, False), 5: (1, False), 1: (2, False), 8: (-1, True), 7: (3, False), 4: (4, False), 2: (0, False), 3: (1, False), 6: (2, False), 9: (0, False)}
