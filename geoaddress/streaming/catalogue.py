"""Streaming queries: each replays the derived inputs through a stream and returns what its sink has."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.schemas import TRACKS
from . import online


def _reports(w) -> DataFrame:
    return online.preprocess(w.spark, online.replay_folder(w.spark, w.view("reports_dense")))


def _stays(w) -> DataFrame:
    folder = online.replay_folder(w.spark, w.view("tracks_dense"), 2, "t_us")
    raw = w.spark.readStream.schema(TRACKS).option("maxFilesPerTrigger", 1).parquet(folder)
    return online.run_to_table(online.stays(raw.withColumn("ts", F.timestamp_micros("t_us")).withWatermark("ts", "10 minutes")))


def _same(w) -> DataFrame:
    """Batch and stream trips side by side; equal but for the sessions that the watermark has not passed."""
    from ..operators.visit_graph import trips_session

    stream = online.run_to_table(online.trips(_reports(w)))
    batch = trips_session(w.view("reports_dense"))
    last = w.view("reports_dense").agg((F.max("rep_us") - 5 * 3_600_000_000).alias("until"))
    closed = batch.crossJoin(F.broadcast(last)).filter("last_us < until").drop("until")
    gone = closed.exceptAll(stream).agg(F.count(F.lit(1)).alias("missing"))
    more = stream.exceptAll(batch).agg(F.count(F.lit(1)).alias("extra"))
    return gone.crossJoin(more)


def _points(w):
    folder = online.replay_folder(w.spark, w.view("tracks_dense"), 4, "t_us")
    raw = w.spark.readStream.schema(TRACKS).option("maxFilesPerTrigger", 1).parquet(folder)
    return raw.withColumn("ts", F.timestamp_micros("t_us")).withWatermark("ts", "2 hours")


def _all_reports(w):
    return online.preprocess(w.spark, online.replay_folder(w.spark, w.view("reports_dense")))


def _regions(w):
    return w.regional(w.addresses().select("addr_id")).select("addr_id", "region")


def register(add) -> None:
    near = "SELECT r.event_id, t.t_us, t.lat_e6, t.lng_e6 FROM reports_dense r JOIN tracks_dense t ON t.courier_id = r.courier_id AND t.t_us BETWEEN r.rep_us - 120000000 AND r.rep_us + 120000000"
    add("stream_beside", lambda w: online.run_to_table(online.beside(_all_reports(w), _points(w))), near)
    add("stream_infer", lambda w: online.infer(w.spark, online.replay_folder(w.spark, w.view("reports_dense"), 3), w.view("tracks_dense"), w.addresses()), "SELECT addr_id, lat_e6, lng_e6, source FROM pipe")
    add("stream_deviation_sliding", lambda w: online.run_to_table(online.deviation_sliding(_all_reports(w), w.book())))
    add("stream_trips", lambda w: online.run_to_table(online.trips(_reports(w))))
    add("stream_abnormal_tumbling", lambda w: online.run_to_table(online.abnormal_tumbling(_all_reports(w), w.book(), _regions(w))))
    add("stream_late_events", lambda w: online.late_events(w.spark, online.replay_folder(w.spark, w.view("reports_dense"), 3)))
    add("stream_stays", _stays)
    add("stream_equals_batch", _same, "SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra")
