"""Online forward filtering on event streams: the upward sweep of a chain with one small state per key."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.io import cut


def filter_stream(emissions: DataFrame, transition: list[list[float]], states: int = 2, late: str = "1 hour", keep: str = "30 days") -> DataFrame:
    """Streaming rows user_id, ts, event_id, emission -> event_id, p1: the filtered probability of state 1.

    Per key the state is one vector and the time of the last row in it. Rows of a micro-batch are taken in (ts, event_id)
    order. A row older than the last one filtered can't be put in its place any more: it comes out with a null p1 and
    changes nothing; rows behind the watermark (`late` behind the newest time seen) are dropped by Spark. A key without
    rows for `keep` of event time is forgotten and begins anew."""
    t = np.array(transition, float)
    ttl = int(pd.Timedelta(keep).total_seconds() * 1000)

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        *held, last = state.get if state.exists else (None, -(2**62))
        now = None if not state.exists else np.array(held, float)
        at = ((rows["ts"] - pd.Timestamp(0)) // pd.Timedelta("1us")).to_numpy()
        out = []
        for when, e in zip(at.tolist(), rows["emission"], strict=True):
            if when < last:
                out.append(None)
                continue
            now = (np.ones(states) if now is None else now @ t) * np.asarray(e, float)
            now, last = now / now.sum(), when
            out.append(float(now[1]))
        state.update((*now.tolist(), last))
        state.setTimeoutTimestamp(max(last // 1000 + ttl, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"event_id": rows["event_id"], "p1": pd.Series(out, index=rows.index, dtype="float64")})

    fields = ", ".join(f"s{k} double" for k in range(states)) + ", last long"
    watched = emissions.withWatermark("ts", late)
    return watched.groupBy("user_id").applyInPandasWithState(step, "event_id long, p1 double", fields, "append", GroupStateTimeout.EventTimeTimeout)


def read_events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))


def run_available(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Everything the source holds now, through the stream, as rows in the shared folder."""
    spark = stream.sparkSession
    cut(spark.range(0), "stream-folder")  # makes sure that a shared folder is named
    base = f"{spark.conf.get('spark.checkpoint.dir').rstrip('/')}/streams/{uuid.uuid4().hex}"

    def keep(batch: DataFrame, _: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{base}/rows")

    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{base}/progress").trigger(availableNow=True).foreachBatch(keep).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/rows")


def evidence_windows(events: DataFrame, width: str = "1 hour", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Counts of event types per tumbling or sliding window; rows later than the watermark are left out."""
    window = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.withWatermark("ts", late).groupBy(window, "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def evidence_sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), "n")
