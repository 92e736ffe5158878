"""Streaming: observations become hops, hops become bucket means, bucket means become a versioned function store."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.frames import fifo_repair, nest_points
from ..sources.graphs import observations

EVENTS = "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING"
HOPS = "who bigint, u int, v int, ts timestamp, te timestamp, toll bigint"
PENDING = "last_ts timestamp, place int, toll bigint, wait array<struct<ts: timestamp, event_id: bigint, place: int, toll: bigint>>"


def read_events(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """File stream of event tables; ts is an instant in UTC, as watermarks need."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)


def watermarked(events: DataFrame, places: int = 20, late: str = "2 hours") -> DataFrame:
    """Observations without repeats inside the watermark; later ones are dropped and counted by the engine."""
    return observations(events, places).withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def stream_hops(obs: DataFrame, late: str = "2 hours") -> DataFrame:
    """Stateful: each user's observations wait until the watermark has passed them, then leave in order as hops."""

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        last_ts, place, toll, wait = state.get if state.exists else (None, None, None, [])
        rows = [(r["ts"], r["event_id"], r["place"], r["toll"]) if isinstance(r, dict) else tuple(r) for r in (wait if wait is not None else [])]
        for f in frames:
            rows += [(r.ts, r.event_id, r.place, r.toll) for r in f.itertuples(index=False)]
        rows.sort(key=lambda r: (r[0], r[1]))
        mark = pd.Timestamp(state.getCurrentWatermarkMs(), unit="ms")
        out = []
        while rows and pd.Timestamp(rows[0][0]).tz_localize(None) <= mark:
            ts, _, at, w = rows.pop(0)
            if place is not None and at != place:
                out.append((key[0], place, at, last_ts, ts, toll))
            last_ts, place, toll = ts, at, w
        state.update((last_ts, place, toll, rows))
        state.setTimeoutTimestamp(max(int(mark.timestamp() * 1000) + 1, int((pd.Timestamp(rows[0][0]) if rows else mark + pd.Timedelta(days=1)).timestamp() * 1000) + 1))
        yield pd.DataFrame(out, columns=["who", "u", "v", "ts", "te", "toll"])

    return obs.groupBy("who").applyInPandasWithState(step, HOPS, PENDING, "append", GroupStateTimeout.EventTimeTimeout)


def hourly(obs: DataFrame) -> DataFrame:
    """Tumbling windows per place: count and toll sum; the batch twin takes the same frame."""
    return obs.groupBy(F.window("ts", "1 hour").alias("w"), "place").agg(F.count("*").alias("n"), F.sum("toll").alias("toll")).select(F.col("w.start").alias("hour"), "place", "n", "toll")


def smoothed(obs: DataFrame) -> DataFrame:
    """Sliding three-hour windows every hour."""
    return obs.groupBy(F.window("ts", "3 hours", "1 hour").alias("w"), "place").agg(F.count("*").alias("n"), F.avg("toll").alias("toll")).select(F.col("w.start").alias("start"), "place", "n", "toll")


def sessions(obs: DataFrame, gap: str = "6 hours") -> DataFrame:
    """Trips: runs of a user's observations without a gap of that length."""
    return obs.groupBy(F.session_window("ts", gap).alias("s"), "who").agg(F.count("*").alias("n")).select("who", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def enriched(obs: DataFrame, zones: DataFrame) -> DataFrame:
    """Observations with what a static table zones(place, ...) says of their place; streams and tables alike."""
    return obs.join(zones, "place", "left")


def matched(departures: DataFrame, arrivals: DataFrame, within: str = "6 hours") -> DataFrame:
    """(who, dep_id, arr_id, dep, arr): each departure with the same one's arrivals in the time that follows; both may be streams.

    The watermarks let either side's state go once no partner can come.
    """
    a = departures.select(F.col("who"), F.col("event_id").alias("dep_id"), F.col("ts").alias("dep")).withWatermark("dep", within)
    b = arrivals.select(F.col("who").alias("who_b"), F.col("event_id").alias("arr_id"), F.col("ts").alias("arr")).withWatermark("arr", within)
    return a.join(b, (F.col("who") == F.col("who_b")) & (F.col("arr") > F.col("dep")) & (F.col("arr") <= F.col("dep") + F.expr(f"INTERVAL {within}"))).select("who", "dep_id", "arr_id", "dep", "arr")


def run_all(df: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Drive a stream over what is there now into a memory table (tests and replays)."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def store_writer(folder: str):
    """foreachBatch: per arc and hour, sums and counts of each batch, one directory per version; a repeated batch replaces its own."""

    def write(batch: DataFrame, version: int) -> None:
        b = batch.withColumn("arc", F.col("u") * 1000 + F.col("v")).withColumn("bucket", F.hour("ts"))
        minutes = F.ceil((F.unix_timestamp("te") - F.unix_timestamp("ts")) / 60)
        b.groupBy("arc", "bucket").agg(F.sum(minutes).alias("minutes"), F.count("*").alias("n"), F.sum("toll").alias("toll")).write.mode("overwrite").parquet(f"{folder}/version={version}")

    return write


def store_functions(spark: SparkSession, folder: str, upto: int | None = None, cap: int = 240) -> DataFrame:
    """(arc, tf) of the store as of a version; queries pin one."""
    s = spark.read.parquet(folder)
    s = s if upto is None else s.filter(F.col("version") <= upto)
    mean = s.groupBy("arc", "bucket").agg(F.floor(F.sum("minutes") / F.sum("n")).alias("f"))
    all_ = s.groupBy("arc").agg(F.floor(F.sum("minutes") / F.sum("n")).alias("m"))
    slots = all_.select("arc", "m", F.explode(F.sequence(F.lit(0), F.lit(23))).alias("bucket")).join(mean, ["arc", "bucket"], "left")
    return nest_points(fifo_repair(slots.select("arc", (F.col("bucket") * 60).cast("double").alias("t"), F.least(F.coalesce("f", "m"), F.lit(cap)).cast("double").alias("f")), 1440), 1440)


def affected(queries_paths: DataFrame, changed: DataFrame) -> DataFrame:
    """Registered queries(query, path) whose current path uses a changed arc(arc): only these are answered again."""
    return queries_paths.select("query", F.explode("path").alias("arc")).join(changed.select("arc"), "arc", "left_semi").select("query").distinct()
