"""Streams of events: windowed costs of a slot, journeys, late updates, repeated events, pairs of streams and running skylines.

Every stream reads the event files as they come and ends when none is left; its state and its results lie in the shared scratch
folder. Windows are counted in whole epoch units, so no session zone shifts them.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..session import scratch_root

DAY_US = 86_400_000_000
LATE = "1 hour"


def arriving(spark: SparkSession, path: str, files_a_batch: int = 1) -> DataFrame:
    """The events below ``path`` as a stream; ``at`` is the wall clock of ``ts`` taken as UTC."""
    shape = spark.read.parquet(path).schema
    exactly = f"{path[:-1]}[{path[-1]}]"  # as a pattern the path may be one file or a folder
    events = spark.readStream.schema(shape).option("maxFilesPerTrigger", files_a_batch).parquet(exactly)
    return events.withColumn("at", wall_clock(F.col("ts")))


def wall_clock(ts: Column) -> Column:
    return F.from_utc_timestamp(ts.cast("timestamp"), F.current_timezone())


def drained(stream: DataFrame, mode: str) -> DataFrame:
    """Runs ``stream`` over all that has come and reads its results; ``complete`` keeps the last state, else rows are appended."""
    spark = stream.sparkSession
    root = f"{scratch_root(spark)}/stream-{uuid.uuid4().hex}"
    shape = stream.schema
    # A batch that is written again after a lost driver replaces its own folder, so appended rows stay single.
    place = (lambda n: f"{root}/rows/batch=0") if mode == "complete" else (lambda n: f"{root}/rows/batch={n}")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(place(number))

    run = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{root}/state").trigger(availableNow=True).foreachBatch(keep).start()
    run.awaitTermination()
    return spark.read.schema(shape).option("basePath", f"{root}/rows").parquet(f"{root}/rows/batch=*").select(*shape.names)


def epoch(at: Column, unit_us: int) -> Column:
    return F.floor(F.unix_micros(at) / F.lit(unit_us)).cast("long")


def tumbling(events: DataFrame) -> DataFrame:
    """Events and cents of a type a day."""
    slots = events.withWatermark("at", LATE).groupBy(F.window("at", "1 day").alias("slot"), "event_type")
    return slots.agg(F.count("*").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("cents")).select(epoch(F.col("slot.start"), DAY_US).alias("day"), "event_type", "n", "cents")


def sliding(events: DataFrame) -> DataFrame:
    """Events of each day that starts at a quarter."""
    slots = events.withWatermark("at", LATE).groupBy(F.window("at", "1 day", "6 hours").alias("slot"))
    return slots.agg(F.count("*").alias("n")).select(epoch(F.col("slot.start"), DAY_US // 4).alias("quarter"), "n")


def journeys(events: DataFrame) -> DataFrame:
    """Runs of a user's events less than 30 minutes apart."""
    runs = events.withWatermark("at", LATE).groupBy("user_id", F.session_window("at", "30 minutes").alias("run"))
    return runs.agg(F.count("*").alias("n")).select("user_id", F.unix_micros("run.start").alias("began_us"), "n")


def in_time(events: DataFrame) -> DataFrame:
    """Closed daily slots alone. A slot closes in the batch after the one that moved the watermark past it; later rows no longer change it."""
    slots = events.withWatermark("at", LATE).groupBy(F.window("at", "1 day").alias("slot"))
    return slots.agg(F.count("*").alias("n")).select(epoch(F.col("slot.start"), DAY_US).alias("day"), "n")


def once(events: DataFrame) -> DataFrame:
    """Each event id once within the watermark."""
    return events.withWatermark("at", LATE).dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "user_id")


def after_view(events: DataFrame, again: DataFrame) -> DataFrame:
    """Purchases with the same user's views of the hour before: two streams within an interval."""
    views = events.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), F.col("user_id").alias("viewer"), F.col("at").alias("seen")).withWatermark("seen", LATE)
    bought = again.where("event_type = 'purchase'").select("event_id", "user_id", "at").withWatermark("at", LATE)
    return bought.join(views, F.expr("user_id = viewer and at >= seen and at <= seen + interval 1 hour")).select("event_id", "view_id")


def running_skyline(vectors: DataFrame) -> DataFrame:
    """(src, dst, w, c1) as a stream: after each batch the skyline of every pair that changed; insert-only, the state is the skyline."""

    def add(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held = [tuple(v) for v in zip(*state.get, strict=True)] if state.exists else []
        fresh = {(int(w), int(c)) for part in parts for w, c in zip(part["w"], part["c1"], strict=True)}
        front, least = [], None
        for w, c in sorted(fresh.union(held)):
            if least is None or c < least:
                front.append((w, c))
                least = c
        state.update(([w for w, _ in front], [c for _, c in front]))
        yield pd.DataFrame({"src": key[0], "dst": key[1], "w": [w for w, _ in front], "c1": [c for _, c in front]})

    return vectors.groupBy("src", "dst").applyInPandasWithState(add, "src long, dst long, w long, c1 long", "ws array<long>, cs array<long>", "update", GroupStateTimeout.NoTimeout)


def slot_costs(events: DataFrame, queries: DataFrame) -> DataFrame:
    """Arriving queries (a stream) with the stored costs of the slot before theirs (a static table)."""
    days = events.select("event_id", (epoch(F.col("at"), DAY_US) - 1).alias("day"), "event_type")
    return days.join(queries, ["day", "event_type"]).select("event_id", "n", "cents")


_MS = "epoch_us(ts)"
_DAY = f"({_MS} // {DAY_US})"
_DAILY = f"select {_DAY} as day, event_type, count(*) n, sum(round(value * 100)::bigint)::bigint cents from events group by 1, 2"
SQL = {
    "stream_tumbling": _DAILY,
    "stream_sliding": f"select {_MS} // {DAY_US // 4} - k as quarter, count(*) n from events, (select unnest(range(0, 4)) k) group by 1",
    "stream_session": f"with g as (select user_id, {_MS} us, case when {_MS} - lag({_MS}) over (partition by user_id order by ts) < 1800000000 then 0 else 1 end fresh from events), s as (select *, sum(fresh) over (partition by user_id order by us) k from g) select user_id, min(us) began_us, count(*) n from s group by user_id, k",
    "stream_late": f"select {_DAY} as day, count(*) n from events where {_DAY} < (select (max({_MS}) - 3600000000) // {DAY_US} from events) group by 1",
    "stream_dedupe": "select distinct event_id, user_id from events",
    "stream_join_view": f"select p.event_id, v.event_id view_id from events p join events v using (user_id) where p.event_type = 'purchase' and v.event_type = 'view' and epoch_us(p.ts) - epoch_us(v.ts) between 0 and 3600000000",
    "stream_slot_join": f"with c as ({_DAILY}) select e.event_id, c.n, c.cents from events e join c on c.event_type = e.event_type and c.day = epoch_us(e.ts) // {DAY_US} - 1",
}


def _stored_costs(s: SparkSession, path: str) -> DataFrame:
    return tumbling(s.read.parquet(path).withColumn("at", wall_clock(F.col("ts"))))


def _of(step: Callable[[DataFrame], DataFrame], mode: str) -> Callable[[SparkSession, str], DataFrame]:
    return lambda s, d: drained(step(arriving(s, f"{d}/events.parquet")), mode)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "stream_tumbling": _of(tumbling, "complete"),
    "stream_sliding": _of(sliding, "complete"),
    "stream_session": _of(journeys, "complete"),
    "stream_late": _of(in_time, "append"),
    "stream_dedupe": _of(once, "append"),
    "stream_join_view": lambda s, d: drained(after_view(arriving(s, f"{d}/events.parquet"), arriving(s, f"{d}/events.parquet")), "append"),
    "stream_slot_join": lambda s, d: drained(slot_costs(arriving(s, f"{d}/events.parquet"), _stored_costs(s, f"{d}/events.parquet")), "append"),
}
