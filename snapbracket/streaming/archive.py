"""Growth of the archive as streams: event-time windows, change logs, and segments that follow each batch."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from snapbracket.intervals import from_events
from snapbracket.model import Grid
from snapbracket.segment import append_snapshots, segment_series

EVENTS = "event_id long, ts timestamp, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, path: str, per_trigger: int = 1, lateness: str = "1 day") -> DataFrame:
    """Events of a folder of parquet files; rows later than the watermark are dropped."""
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(path).withWatermark("ts", lateness)


def tumbling(events: DataFrame, width: str = "4 hours") -> DataFrame:
    """(start, event_type, n): snapshot slots."""
    return events.groupBy(F.window("ts", width).alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, width: str = "7 days", slide: str = "4 hours") -> DataFrame:
    """(start, n): trailing windows, one for each snapshot instant."""
    return events.groupBy(F.window("ts", width, slide).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, n): runs of a user's events without a longer gap."""
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def deduplicated(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"])


def clicks_before_purchases(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """Each purchase with the user's clicks of the time before it; state is bounded by the watermark and the interval."""
    c = events.where("event_type = 'click'").select(F.col("user_id").alias("cu"), F.col("ts").alias("ct"), F.col("event_id").alias("click_id"))
    p = events.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("purchase_id"))
    return p.join(c, F.expr(f"user_id = cu and ct <= ts and ct >= ts - interval {within}")).select("user_id", "click_id", "purchase_id")


def closed_runs(dated: DataFrame, window_seconds: int) -> DataFrame:
    """(src, dst, start, end) of each maximal run in which an edge stays alive, once the watermark has passed its end.

    dated has src, dst and a watermarked ts; an edge is alive for the window after each of its times. The state of an
    edge is one open run, and event-time timers close runs that get no more times.
    """
    width = pd.Timedelta(seconds=window_seconds)

    def step(key, frames, state):
        out, open_ = [], tuple(pd.Timestamp(x, unit="us") for x in state.get) if state.exists else None
        if state.hasTimedOut:
            out.append((*key, open_[0], open_[1] + width))
            state.remove()
        else:
            for t in sorted(t for f in frames for t in f["ts"]):
                if open_ is None:
                    open_ = (t, t)
                elif t > open_[1] + width:
                    out.append((*key, open_[0], open_[1] + width))
                    open_ = (t, t)
                else:
                    open_ = (min(open_[0], t), max(open_[1], t))
            state.update(tuple(int(x.value // 1000) for x in open_))
            due = int((open_[1] + width).value // 1_000_000)
            state.setTimeoutTimestamp(max(due, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["src", "dst", "start", "end"])

    schema = "src long, dst long, start timestamp, end timestamp"
    return dated.groupBy("src", "dst").applyInPandasWithState(step, schema, "start long, last long", "append", GroupStateTimeout.EventTimeTimeout)


class Archive:
    """Dated edges that arrive in batches, the grid so far, and the segments, of which a batch touches only the last ones.

    Each batch's edges are written under its number, so a batch that is run again replaces its own rows.
    """

    def __init__(self, spark: SparkSession, folder: str, grid: Grid, alpha: float) -> None:
        self.spark, self.folder, self.grid, self.alpha, self.segments = spark, folder, grid, alpha, None

    def _series(self, n: int):
        dated = self.spark.read.parquet(f"{self.folder}/batch=*")
        return from_events("archive", dated, Grid(self.grid.t0, self.grid.step, n, self.grid.window))

    def add(self, dated: DataFrame, batch: int, n: int) -> DataFrame:
        """Takes a batch of (src, dst, t), after which n snapshots are complete; returns the segments."""
        dated.select("src", "dst", "t").write.mode("overwrite").parquet(f"{self.folder}/batch={batch}")
        longer = self._series(n)
        self.segments = segment_series(longer, self.alpha) if self.segments is None else append_snapshots(longer, self.segments, longer, self.alpha)
        return self.segments

    def follow(self, stream: DataFrame, upto, checkpoint: str):
        """Runs a stream of (src, dst, t) to its present end; upto(batch) tells how many snapshots are complete then."""
        return stream.writeStream.foreachBatch(lambda df, k: self.add(df, k, upto(k)) and None).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
