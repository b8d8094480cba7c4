"""The streaming workloads, checked against the batch ones."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..streaming.filter import evidence_windows, filter_stream, read_events_stream, run_available
from .tables import EVENT_TRANSITION, event_emissions
from .tables import ORACLES as BATCH


def stream_filter(spark, sf_dir):
    rows = run_available(filter_stream(event_emissions(read_events_stream(spark, sf_dir)), EVENT_TRANSITION))
    return rows.select("event_id", F.round("p1", 6).alias("p1"))


def stream_windows(spark, sf_dir):
    rows = run_available(evidence_windows(read_events_stream(spark, sf_dir)), "complete")
    return rows.select(F.date_format("start", "yyyy-MM-dd HH").alias("hour"), "event_type", "n")


QUERIES = {"stream_filter": stream_filter, "stream_windows": stream_windows}
ORACLES = {
    "stream_filter": BATCH["events_filter"],
    "stream_windows": "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H') AS hour, event_type, count(*)::BIGINT AS n FROM events GROUP BY ALL",
}
