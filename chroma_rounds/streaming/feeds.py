"""Streams over the events: windows, watermarks, state by vertex, and active sets that a stream feeds."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from chroma_rounds.plans.store import shared_dir

SCHEMA = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def event_stream(s: SparkSession, d: str, files: int = 3) -> DataFrame:
    """The events by time as a stream of a few files, one a batch, written in their order."""
    path = f"{shared_dir(s)}/events-{uuid.uuid4().hex}"
    rows = s.read.parquet(f"{d}/events.parquet")
    first, last = rows.agg(F.min("ts").cast("timestamp").cast("double"), F.max("ts").cast("timestamp").cast("double")).head()
    part = F.least(F.lit(files - 1), F.floor((F.col("ts").cast("timestamp").cast("double") - first) * files / max(1.0, last - first)))
    for k in range(files):
        rows.filter(part == k).coalesce(1).write.mode("append").parquet(path)
    return s.readStream.schema(SCHEMA).option("maxFilesPerTrigger", 1).parquet(path)


def run_to_end(stream: DataFrame, mode: str) -> DataFrame:
    """All that a stream puts out until its input ends, as a stored table (``append``) or the last full result (``complete``)."""
    s = stream.sparkSession
    name = f"out_{uuid.uuid4().hex}"
    where = f"{shared_dir(s)}/{name}"
    if mode == "append":
        stream.writeStream.format("parquet").outputMode("append").option("path", where).option("checkpointLocation", f"{where}-log").trigger(availableNow=True).start().awaitTermination()
        return s.read.schema(stream.schema).parquet(where)
    done: list[str] = []

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{where}-{number}")
        done.append(f"{where}-{number}")

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{where}-log").trigger(availableNow=True).start().awaitTermination()
    if mode == "complete":
        return s.read.schema(stream.schema).parquet(done[-1]) if done else s.createDataFrame([], stream.schema)
    return s.read.schema(stream.schema).parquet(*done) if done else s.createDataFrame([], stream.schema)


def latest_state(key: tuple, batches: Iterator, state: GroupState) -> Iterator:
    """Per user: events so far and the largest id, put out at each change."""
    import pandas as pd

    n, top = state.get if state.exists else (0, -1)
    for pdf in batches:
        n, top = n + len(pdf), max(top, int(pdf["event_id"].max()))
    state.update((n, top))
    yield pd.DataFrame({"user_id": [key[0]], "n": [n], "top": [top]})


def vertex_state(s: SparkSession, d: str) -> DataFrame:
    out = event_stream(s, d).groupBy("user_id").applyInPandasWithState(latest_state, "user_id bigint, n bigint, top bigint", "n bigint, top bigint", "update", GroupStateTimeout.NoTimeout)
    return run_to_end(out, "update").groupBy("user_id").agg(F.max("n").alias("n"), F.max("top").alias("top"))


def reactivated(s: SparkSession, d: str) -> DataFrame:
    """Edges arrive by a stream; after each batch, the new edges' ends are seeds and labels run to their fixed point."""
    from chroma_rounds.graph import DataGraph, from_pairs
    from chroma_rounds.plans.store import stored
    from chroma_rounds.schedulers.kinds import run_chromatic
    from chroma_rounds.updates.applications import min_label
    from chroma_rounds.updates.spec import Update

    pairs = event_stream(s, d, 2).select((F.col("user_id") * 2).alias("src"), (F.ascii(F.substring("event_type", 1, 1)).cast("long") * 2 + 1).alias("dst"))
    held: dict[str, DataFrame] = {}
    base = min_label()
    update = Update("label", lambda q: {"x": "y"}, base.gather, base.apply, base.changed)

    def take(batch: DataFrame, number: int) -> None:
        fresh = stored(batch.distinct().withColumn("w", F.lit(1).cast("long")), "stream-edges")
        edges = fresh if "edges" not in held else stored(held["edges"].unionByName(fresh).distinct(), "stream-edges")
        g = from_pairs(edges)
        old = held.get("state")
        start = g.vertices.select("v", F.col("v").alias("y")) if old is None else g.vertices.join(old, "v", "left").select("v", F.coalesce("x", "v").alias("y"))
        seeds = fresh.select(F.col("src").alias("v")).union(fresh.select("dst")).distinct()
        run = run_chromatic(DataGraph(start, g.edges), update, seeds, g.vertices.select("v", F.pmod("v", F.lit(2)).cast("int").alias("color")))
        held.update(edges=edges, state=run.state)

    where = f"{shared_dir(s)}/reactivate-{uuid.uuid4().hex}"
    pairs.writeStream.foreachBatch(take).option("checkpointLocation", where).trigger(availableNow=True).start().awaitTermination()
    return held["state"]


def register(put: Callable) -> None:
    late = lambda s, d: event_stream(s, d).withWatermark("ts", "1 day")
    at = lambda c: F.date_format(c, "yyyy-MM-dd HH:mm").alias("at")
    put("stream_tumbling", lambda s, d: run_to_end(late(s, d).groupBy(F.window("ts", "6 hours")).agg(F.count("*").alias("n")).select(at(F.col("window.start")), "n"), "complete"), "select strftime(time_bucket(interval 6 hours, ts, timestamp '2000-01-01'), '%Y-%m-%d %H:%M') as at, count(*) as n from events group by 1")
    put("stream_sliding", lambda s, d: run_to_end(late(s, d).groupBy(F.window("ts", "12 hours", "6 hours")).agg(F.count("*").alias("n")).select(at(F.col("window.start")), "n"), "complete"), "select strftime(b - o, '%Y-%m-%d %H:%M') as at, count(*) as n from (select time_bucket(interval 6 hours, ts, timestamp '2000-01-01') as b from events) e, (values (interval 0 hours), (interval 6 hours)) w(o) group by 1")
    put(
        "stream_session",
        lambda s, d: run_to_end(late(s, d).groupBy("user_id", F.session_window("ts", "6 hours")).agg(F.count("*").alias("n")).select("user_id", at(F.col("session_window.start")), "n"), "complete"),
        "select user_id, strftime(min(ts), '%Y-%m-%d %H:%M') as at, count(*) as n from (select *, sum(new) over (partition by user_id order by ts rows unbounded preceding) as k from (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) < interval 6 hours then 0 else 1 end as new from events) a) b group by user_id, k",
    )
    put("stream_watermark", lambda s, d: run_to_end(late(s, d).filter("event_type = 'click'").select("event_id", "user_id"), "append"), "select event_id, user_id from events where event_type = 'click'")
    put("stream_dedupe", lambda s, d: run_to_end(late(s, d).dropDuplicatesWithinWatermark(["event_id"]).select("event_id"), "append"), "select distinct event_id from events")
    put("stream_join_static", lambda s, d: run_to_end(late(s, d).join(s.read.parquet(f"{d}/customer.parquet"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_nationkey"), "append"), "select event_id, c_nationkey from events join customer on user_id = c_custkey")

    def interval(s: SparkSession, d: str) -> DataFrame:
        a = late(s, d).filter("event_type = 'click'").select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), "ts")
        b = late(s, d).filter("event_type = 'purchase'").select(F.col("event_id").alias("b"), F.col("user_id").alias("v"), F.col("ts").alias("tb"))
        return run_to_end(a.join(b, (F.col("u") == F.col("v")) & (F.col("tb") >= F.col("ts")) & (F.col("tb") <= F.col("ts") + F.expr("interval 1 hour"))).select("a", "b"), "append")

    put("stream_join_interval", interval, "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 1 hour")
    put("stream_vertex_state", vertex_state, "select user_id, count(*) as n, max(event_id) as top from events group by 1")
    put(
        "stream_reactivate",
        reactivated,
        "with recursive p as (select distinct 2 * user_id as a, cast(2 * ascii(event_type) + 1 as bigint) as b from events), e as (select a, b from p union all select b, a from p), r(v, x) as (select a, a from e union select e.b, r.x from r join e on e.a = r.v where r.x < e.b or true) select v, min(x) as x from r group by 1",
    )
