"""Streams fed in two batches: late rows, repeated ids and the running skyline."""

import datetime as dt

from pyspark.sql import functions as F

from critroute.functions.sql import skyline_rows
from critroute.streaming import events as streams

SHAPE = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def _row(i, day, hour, user=1, kind="view"):
    return (i, dt.datetime(2024, 1, day, hour), user, kind, 1.0, "{}")


def _fed(spark, path, *batches):
    """A folder whose files arrive in this order."""
    for batch in batches:
        spark.createDataFrame(batch, SHAPE).coalesce(1).write.mode("append").parquet(path)
    return streams.arriving(spark, path)


def test_late_rows_change_no_closed_slot(spark, tmp_path):
    first = [_row(1, 1, 1), _row(2, 1, 2), _row(3, 3, 0), _row(4, 4, 0)]
    got = streams.drained(streams.in_time(_fed(spark, f"{tmp_path}/e", first, [_row(6, 6, 0)], [_row(5, 1, 3)])), "append")
    days = sorted((r.day, r.n) for r in got.collect())
    base = (dt.date(2024, 1, 1) - dt.date(1970, 1, 1)).days
    assert days == [(base, 2), (base + 2, 1), (base + 3, 1)]


def test_repeated_ids_count_once(spark, tmp_path):
    got = streams.drained(streams.once(_fed(spark, f"{tmp_path}/e", [_row(1, 1, 1), _row(1, 1, 1)], [_row(1, 1, 1), _row(2, 1, 1)])), "append")
    assert sorted(r.event_id for r in got.collect()) == [1, 2]


def test_running_skyline_keeps_its_state(spark, tmp_path):
    stream = _fed(spark, f"{tmp_path}/e", [_row(5, 1, 9), _row(9, 1, 5)], [_row(4, 1, 6)])
    vectors = stream.select(F.lit(1).cast("long").alias("src"), F.col("user_id").alias("dst"), F.col("event_id").alias("w"), F.hour("ts").cast("long").alias("c1"))
    got = {(r.w, r.c1) for r in streams.drained(streams.running_skyline(vectors), "update").collect()}
    assert got == {(5, 9), (9, 5), (4, 6)}


def test_skyline_rows_drop_copies_and_dominated():
    import numpy as np

    assert skyline_rows(np.array([[2, 2], [1, 3], [2, 2], [3, 3]])).tolist() == [[1, 3], [2, 2]]
