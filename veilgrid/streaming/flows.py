"""Streams of check-ins: priors by window, sessions, deduplication, release, and a cool-down that needs state."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import hexgrid
from ..operators import release
from ..sources import tables


def events(spark: SparkSession, folder: str) -> DataFrame:
    """A stream of check-ins from the Parquet files of a folder (or glob)."""
    schema = spark.read.parquet(folder).schema
    return tables.placed(spark.readStream.schema(schema).parquet(folder))


def tumbling_prior(checkins: DataFrame, window: str = "7 days", late: str = "1 day") -> DataFrame:
    """window_start, leaf, n: counts by window; an event that comes later than `late` changes no published prior."""
    return checkins.withWatermark("ts", late).groupBy(F.window("ts", window).alias("w"), "leaf").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("window_start"), "leaf", "n")


def sliding_prior(checkins: DataFrame, window: str = "7 days", slide: str = "1 day", late: str = "1 day") -> DataFrame:
    return checkins.withWatermark("ts", late).groupBy(F.window("ts", window, slide).alias("w"), "leaf").agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("window_start"), "leaf", "n")


def sessions(checkins: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """user_id, session_start, session_end, n: visits without a longer break."""
    return checkins.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("session_start"), F.col("w.end").alias("session_end"), "n")


def deduplicated(checkins: DataFrame, late: str = "1 day") -> DataFrame:
    return checkins.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def followed(requests: DataFrame, checkins: DataFrame, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """request_id, event_id: each request with the user's earlier check-ins within a time span; state is dropped as both watermarks pass it."""
    a = requests.withWatermark("ts", late).select(F.col("event_id").alias("request_id"), F.col("user_id").alias("asker"), F.col("ts").alias("asked"))
    b = checkins.withWatermark("ts", late).select("event_id", "user_id", "ts")
    near = (F.col("ts") <= F.col("asked")) & (F.col("ts") >= F.col("asked") - F.expr(f"INTERVAL {within}"))
    return a.join(b, (F.col("asker") == F.col("user_id")) & near & (F.col("event_id") < F.col("request_id"))).select("request_id", "event_id")


def released(checkins: DataFrame, packed: DataFrame, level: int, u: Column) -> DataFrame:
    """A stream-static join with stored matrices: event_id, user_id, ts, reported. u is drawn by (user, cell), see once_an_epoch(), so that repeated reports of one
    place say the same and do not add up to more budget."""
    rows = packed.select(F.col("root_id").alias("_root"), F.col("i").alias("_i"), "cols", "cdf")
    c = checkins.withColumn("_root", hexgrid.ancestor(F.col("leaf"), level)).withColumn("_u", u)
    return c.join(rows, (c["_root"] == rows["_root"]) & (c["leaf"] == rows["_i"])).select("event_id", "user_id", "ts", release.pick(F.col("cols"), F.col("cdf"), F.col("_u")).alias("reported"))


def once_an_epoch(secret: str, epoch: str = "7 days") -> Column:
    """The number of a user, a cell and an epoch: without the secret nobody can tell it, and with it every worker finds the same one, without a state to keep."""
    return release.secret_number(secret, F.col("user_id"), F.col("leaf"), F.window("ts", epoch)["start"])


def released_to(checkins: DataFrame, path: str, state: str, version: Callable[[], tuple[str, DataFrame]], level: int, u: Column) -> None:
    """Run a stream of releases to its present end, a folder for each batch. version() is asked at every batch, so a forest that is published meanwhile serves
    from the next batch on. A batch that is repeated after a failure overwrites its own folder, so nothing is released twice."""

    def keep(batch: DataFrame, number: int) -> None:
        name, packed = version()
        released(batch, packed, level, u).withColumn("forest", F.lit(name)).write.mode("overwrite").parquet(f"{path}/batch={number}")

    checkins.writeStream.foreachBatch(keep).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()


def cooled_down(checkins: DataFrame, seconds: int = 3600) -> DataFrame:
    """At most one release for each user in so many seconds: user_id, ts, leaf of those that go through. State: the time of the last one, dropped on timeout.
    Of check-ins at the same time the one with the lowest leaf goes first."""

    def step(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(batches)).sort_values(["ts", "leaf"])
        times = rows["ts"].astype("int64").to_numpy() if rows["ts"].dtype == "datetime64[ns]" else rows["ts"].astype("datetime64[ns]").astype("int64").to_numpy()
        gap, last = seconds * 10**9, state.get[0] if state.exists else None
        goes, at = [], 0 if last is None else int(np.searchsorted(times, last + gap))
        while at < len(times):  # from one release to the next
            goes.append(at)
            last = int(times[at])
            at = int(np.searchsorted(times, last + gap))
        state.update((last,))
        state.setTimeoutTimestamp(int(max(last // 10**9 + seconds, state.getCurrentWatermarkMs() / 1000 + 1) * 1000))
        if goes:
            yield rows.iloc[goes].assign(user_id=key[0])[["user_id", "ts", "leaf"]]

    return checkins.withWatermark("ts", "1 day").select("user_id", "ts", "leaf").groupBy("user_id").applyInPandasWithState(step, "user_id long, ts timestamp, leaf long", "last long", "append", "EventTimeTimeout")


def run_to_end(stream: DataFrame, spark: SparkSession, folder: str, mode: str = "append") -> DataFrame:
    """Run a stream over all that its source has now, and read what it wrote. complete and update results go through a table in memory."""
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", f"{folder}/out").option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{folder}/out")

    def keep(batch: DataFrame, number: int) -> None:
        # complete mode gives the whole result each time: the last one stands.
        batch.write.mode("overwrite").parquet(f"{folder}/complete")

    query = stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", f"{folder}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{folder}/complete")
