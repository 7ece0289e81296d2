"""Streaming queries over events, each against the same result in batch."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from cubeforge.plans.spec import CubeSpec
from cubeforge.sources.store import shared_dir
from cubeforge.sources.tables import cents
from cubeforge.streaming.cubes import chain_cascade, complete_cube, drained, events_stream, maintained_cube, windowed_cube

_M = "cast(round(value * 100) as bigint)"
_CLOSED = "(select max(ts) - interval 1 hour from events)"


def _stream(s, d):
    return events_stream(s, d).select("ts", "event_type", "user_id", "event_id", cents("value").alias("m"))


def _starts(rows):
    return rows.select(F.col("window.start").cast("timestamp_ntz").alias("start"), *[c for c in rows.columns if c != "window"])


def register(r) -> None:
    win = lambda size: f"time_bucket(interval '{size}', ts)"
    daily = f"select {win('1 day')} as start, event_type, user_id, cast(grouping_id(event_type, user_id) as bigint) as gid, count(*) as n, cast(sum({_M}) as bigint) as total from events group by 1, cube (event_type, user_id)"
    r.add(
        "sm_complete_cube",
        lambda s, d: drained(complete_cube(_stream(s, d), ("event_type",), "m"), "complete"),
        f"select event_type, cast(grouping_id(event_type) as bigint) as gid, count(*) as n, cast(sum({_M}) as bigint) as total from events group by cube (event_type)",
    )
    r.add(
        "sm_tumbling_cube",
        lambda s, d: _starts(drained(windowed_cube(_stream(s, d), ("event_type", "user_id"), "m", "1 day", "1 hour"))),
        f"select * from ({daily}) where start + interval 1 day <= {_CLOSED}",
    )
    r.add(
        "sm_sliding",
        lambda s, d: _starts(drained(windowed_cube(_stream(s, d), ("event_type",), "m", "2 hours", "1 hour", "1 hour"))),
        f"select start, event_type, gid, n, total from (select s.start, event_type, cast(grouping_id(event_type) as bigint) as gid, count(*) as n, cast(sum({_M}) as bigint) as total from events, lateral (select {win('1 hour')} - i * interval 1 hour as start from range(2) t(i)) s group by s.start, cube (event_type)) where start + interval 2 hours <= {_CLOSED}",
    )
    r.add("sm_late_data", _late, f"select * from ({daily}) where start + interval 1 day <= {_CLOSED}")
    r.add("sm_session", _session, _SESSION_SQL)
    r.add(
        "sm_chain_cascade",
        lambda s, d: _starts(drained(chain_cascade(_stream(s, d), ["event_type", "user_id"], "m", "1 day", "1 hour"))),
        f"select {win('1 day')} as start, event_type, count(*) as n, cast(sum({_M}) as bigint) as total from events group by 1, 2 having start + interval 1 day <= {_CLOSED}",
    )
    r.add(
        "sm_incremental_merge",
        lambda s, d: maintained_cube(_stream(s, d), CubeSpec(("event_type", "user_id"), [("sum", "m", "total"), ("count", "*", "n")])),
        f"select event_type, user_id, cast(grouping_id(event_type, user_id) as bigint) as gid, cast(sum({_M}) as bigint) as total, count(*) as n from events group by cube (event_type, user_id)",
    )
    r.add(
        "sm_dedup",
        lambda s, d: drained(
            _stream(s, d).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["user_id", "event_type"]).select("user_id", "event_type")
        ),
        "select distinct user_id, event_type from events",
    )
    r.add(
        "sm_static_join",
        _static_join,
        "select e.user_id, e.event_id, e.event_type, k.n_of_type from events e join (select event_type, count(*) as n_of_type from events group by 1) k using (event_type)",
    )


#: Gaps and islands: a session ends two hours after its last event and is out once the watermark has passed that.
_SESSION_SQL = f"""
with e as (
  select user_id, ts, case when ts > lag(ts) over (partition by user_id order by ts) + interval 2 hours then 1 else 0 end as gap from events
), s as (
  select user_id, ts, sum(gap) over (partition by user_id order by ts rows unbounded preceding) as g from e
)
select min(ts) as start, user_id, count(*) as n from s group by user_id, g having max(ts) + interval 2 hours <= {_CLOSED}
"""


def _late(s, d):
    """Daily cube of the events, then the first day's events once more: they lie behind the watermark and count for nothing."""
    base = f"{shared_dir(s)}/cubeforge/late-{uuid.uuid4().hex}"
    events = s.read.parquet(f"{d}/events.parquet")
    first = events.where(F.col("ts") < F.lit(events.agg(F.min("ts")).first()[0]) + F.expr("interval 1 day"))
    for rows in (events, first):
        rows.write.mode("append").parquet(f"{base}/in")
        stream = s.readStream.schema(events.schema).parquet(f"{base}/in")
        stream = stream.select(F.col("ts").cast("timestamp").alias("ts"), "event_type", "user_id", cents("value").alias("m"))
        out = windowed_cube(stream, ("event_type", "user_id"), "m", "1 day", "1 hour").writeStream.option("checkpointLocation", f"{base}/checkpoint")
        out.trigger(availableNow=True).outputMode("append").format("parquet").option("path", f"{base}/out").start().awaitTermination()
    return _starts(s.read.parquet(f"{base}/out"))


def _session(s, d):
    rows = _stream(s, d).withWatermark("ts", "1 hour").groupBy(
        F.session_window("ts", "2 hours").alias("window"),
        "user_id",
    ).agg(F.count("*").alias("n"))
    return _starts(drained(rows))


def _static_join(s, d):
    """Every event with a fact about its type from a static table."""
    kinds = s.read.parquet(f"{d}/events.parquet").groupBy("event_type").agg(F.count("*").alias("n_of_type"))
    return drained(_stream(s, d).join(kinds, "event_type").select("user_id", "event_id", "event_type", "n_of_type"))
