"""The online mode: preprocessing, sessions, rates and the inference of coordinates as streams, checked by replaying the batch inputs.

``infer`` is the second module: each batch of reports is stored, the places it touches are clustered anew, and the coordinates of all addresses that
this can change are written as a new version. Batches write folders of their own number, so a batch that runs again writes
the same rows again, and the newest version of an address is its coordinate.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..functions.geo import EARTH_M, haversine_m
from ..operators import place_book, ranking, visit_graph
from ..operators import stays as stays_of
from ..operators.components import reliable
from ..operators.dbscan import dbscan
from ..plans.params import DEFAULT, Params
from ..sources.schemas import REPORTS


def replay_folder(spark: SparkSession, rows: DataFrame, parts: int = 4, time: str = "rep_us") -> str:
    """Writes rows as time-ordered files into the shared folder, oldest first, to be read as a stream."""
    reliable(spark.range(1))  # makes sure that a shared folder is set
    folder = f"{spark.sparkContext.getCheckpointDir()}/replay-{uuid.uuid4().hex}"
    edges = rows.agg(F.min(time).alias("a"), F.max(time).alias("z")).first()
    if edges.a is None:
        rows.write.parquet(folder)
        return folder
    width = (edges.z - edges.a) // parts + 1
    for part in range(parts):
        # The file source reads by modification time, so each span of time is written after the one before it.
        span = rows.filter(F.col(time).between(edges.a + part * width, edges.a + (part + 1) * width - 1))
        span.coalesce(1).sortWithinPartitions(time).write.mode("append").parquet(folder)
    return folder


def preprocess(spark: SparkSession, folder: str, files: int = 1, watermark: str = "2 hours") -> DataFrame:
    """Module one: explicit schema, event time, watermark, and one row per event."""
    raw = spark.readStream.schema(REPORTS).option("maxFilesPerTrigger", files).parquet(folder)
    stamped = raw.filter("rep_lat_e6 IS NOT NULL AND rep_lng_e6 IS NOT NULL").withColumn("ts", F.timestamp_micros("rep_us"))
    return stamped.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def _opened(spark: SparkSession, path: str, schema) -> None:
    """Makes sure that a sink's folder can be read even if no batch is ever written."""
    spark.createDataFrame([], schema).write.mode("overwrite").parquet(f"{path}/batch=-1")


def run_to_table(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs all that is there and returns what the sink has. The sink writes each batch once, in a folder of its own number."""
    spark = stream.sparkSession
    base = f"{spark.sparkContext.getCheckpointDir()}/stream-{uuid.uuid4().hex}"
    _opened(spark, f"{base}/out", stream.schema)

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    query = stream.writeStream.outputMode(mode).foreachBatch(write).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{base}/out/*")


def trips(stream: DataFrame, gap_min: int = 180) -> DataFrame:
    """Trips as gap sessions per courier, given out once the watermark has passed them."""
    return stream.groupBy("courier_id", F.session_window("ts", f"{gap_min * 60_000_000 - 1} microseconds")).agg(F.min("rep_us").alias("first_us"), F.max("rep_us").alias("last_us"), F.count(F.lit(1)).alias("n_visits")).drop("session_window")


def abnormal_tumbling(stream: DataFrame, book: DataFrame, regions: DataFrame, delta_m: float = 300) -> DataFrame:
    """Daily counts of abnormal reports per region ``(addr_id, region)``, by a stream-static join with the coordinate book; couriers are never shown."""
    known = stream.join(book.select("addr_id", "lat_e6", "lng_e6").join(regions, "addr_id"), "addr_id")
    far = haversine_m("rep_lat_e6", "rep_lng_e6", "lat_e6", "lng_e6") > delta_m
    counted = known.groupBy(F.window("ts", "1 day"), "region").agg(F.count(F.lit(1)).alias("n_reports"), F.count_if(far).alias("n_abnormal"))
    return counted.select(F.col("window.start").alias("day"), "region", "n_reports", "n_abnormal")


def deviation_sliding(stream: DataFrame, book: DataFrame, width: str = "6 hours", step: str = "2 hours") -> DataFrame:
    """Mean deviation of reports from the book, in sliding windows."""
    known = stream.join(book.select("addr_id", "lat_e6", "lng_e6"), "addr_id")
    d = haversine_m("rep_lat_e6", "rep_lng_e6", "lat_e6", "lng_e6")
    counted = known.groupBy(F.window("ts", width, step)).agg(F.count(F.lit(1)).alias("n_reports"), F.round(F.avg(d), 1).alias("mean_m"))
    return counted.select(F.col("window.start").alias("start"), "n_reports", "mean_m")


def beside(reports: DataFrame, points: DataFrame, seconds: int = 120) -> DataFrame:
    """Track points within ``seconds`` of each report of their courier: an interval join of two watermarked streams.

    Both are keyed by courier and a bin of time, reports by every bin that their interval meets, so a report isn't compared with all buffered
    points of its courier. A point is in one bin, so each pair is met once.
    """

    def bins(us):
        return F.floor(us / (10 * seconds * 1_000_000)).cast("bigint")

    at = F.unix_micros("ts")
    reach = F.sequence(bins(at - seconds * 1_000_000), bins(at + seconds * 1_000_000))
    r = reports.select("event_id", F.col("courier_id").alias("r_courier"), F.col("ts").alias("r_ts"), F.explode(reach).alias("r_bin"))
    p = points.select("courier_id", "t_us", "lat_e6", "lng_e6", F.col("ts").alias("p_ts"), bins(at).alias("p_bin"))
    span = F.expr(f"INTERVAL {seconds} SECONDS")
    met = r.join(p, (F.col("r_courier") == F.col("courier_id")) & (F.col("r_bin") == F.col("p_bin")) & (F.col("p_ts") >= F.col("r_ts") - span) & (F.col("p_ts") <= F.col("r_ts") + span))
    return met.select("event_id", "t_us", "lat_e6", "lng_e6")


def late_events(spark: SparkSession, folder: str, delay: str = "2 hours", base: str | None = None) -> DataFrame:
    """Reports that arrive more than ``delay`` after the latest one seen, for the nightly batch: a side table by ``foreachBatch``.

    What was seen last is written beside the batches, so a run that starts again on the same ``base`` goes on from there.
    """
    raw = spark.readStream.schema(REPORTS).option("maxFilesPerTrigger", 1).parquet(folder)
    base = base or f"{spark.sparkContext.getCheckpointDir()}/late-{uuid.uuid4().hex}"
    limit = pd.Timedelta(delay).value // 1000
    if not _exists(spark, f"{base}/seen"):
        _opened(spark, f"{base}/out", "event_id long, rep_us long")
        spark.createDataFrame([(None,)], "top long").write.mode("overwrite").parquet(f"{base}/seen/batch=-1")

    def split(batch: DataFrame, number: int) -> None:
        # Only batches before this one count, so a batch that runs again decides as it did.
        seen = spark.read.schema("top long, batch long").parquet(f"{base}/seen").filter(F.col("batch") < number).agg(F.max("top")).first()[0] or 0
        batch.filter(F.col("rep_us") < seen - limit).select("event_id", "rep_us").write.mode("overwrite").parquet(f"{base}/out/batch={number}")
        batch.agg(F.max("rep_us").alias("top")).write.mode("overwrite").parquet(f"{base}/seen/batch={number}")

    query = raw.writeStream.foreachBatch(split).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema("event_id long, rep_us long").parquet(f"{base}/out/*")


def _exists(spark: SparkSession, path: str) -> bool:
    try:
        spark.read.parquet(path)
    except AnalysisException:
        return False
    return True


COORDS = "addr_id long, lat_e6 long, lng_e6 long, source string"


def current(spark: SparkSession, base: str) -> DataFrame:
    """The newest version of each address's coordinate; what was withdrawn is left out."""
    versions = spark.read.schema(f"{COORDS}, batch long").parquet(f"{base}/coords")
    newest = versions.groupBy("addr_id").agg(F.max_by(F.struct("lat_e6", "lng_e6", "source"), "batch").alias("c"))
    return newest.filter("c.lat_e6 IS NOT NULL").select("addr_id", "c.lat_e6", "c.lng_e6", "c.source")


def infer_batch(spark: SparkSession, base: str, number: int, batch: DataFrame, tracks: DataFrame, addresses: DataFrame, p: Params = DEFAULT, key: str = "full") -> None:
    """Stores a batch of reports and writes the coordinates that it can change as version ``number``.

    These are the addresses of all couriers who ever reported at a touched place: their places are clustered from all reports stored so far,
    and their unknown addresses ranked anew. Other places keep their coordinates, and serve as known addresses near stays.
    """
    columns = [f.name for f in REPORTS.fields]
    batch.select(columns).write.mode("overwrite").parquet(f"{base}/reports/batch={number}")
    stored = spark.read.schema(T.StructType([*REPORTS.fields, T.StructField("batch", T.LongType())])).parquet(f"{base}/reports")
    reports = stored.filter(F.col("batch") <= number).drop("batch").dropDuplicates(["event_id"])
    fresh = spark.read.schema(REPORTS).parquet(f"{base}/reports/batch={number}").select("addr_id").distinct()
    places = addresses.select("addr_id", place_book.place_key(key).alias("place"))
    touched = places.join(places.join(fresh, "addr_id").select("place").distinct(), "place", "left_semi").select("addr_id")
    couriers = reports.join(touched.unionByName(fresh).distinct(), "addr_id", "left_semi").select("courier_id").distinct()
    own = reliable(reports.join(couriers, "courier_id", "left_semi"))
    scope = reliable(places.join(places.join(own.select("addr_id").distinct(), "addr_id", "left_semi").select("place").distinct(), "place", "left_semi").select("addr_id").unionByName(own.select("addr_id").distinct()).distinct())
    here = addresses.join(scope, "addr_id", "left_semi")
    clusters = dbscan(place_book.positions(reports.join(scope, "addr_id", "left_semi"), here, "poi", key), p.eps, p.min_pts, p.metric, p.plan)
    book = reliable(place_book.assign(here, place_book.centres(clusters), "poi", key).select("addr_id", "lat_e6", "lng_e6", "source"))
    before = spark.read.schema(f"{COORDS}, batch long").parquet(f"{base}/coords").filter(F.col("batch") < number)
    before = before.groupBy("addr_id").agg(F.max_by(F.struct("lat_e6", "lng_e6", "source"), "batch").alias("c")).select("addr_id", "c.*")
    known = reliable(book.unionByName(before.filter("source = 'cluster' AND lat_e6 IS NOT NULL").join(scope, "addr_id", "left_anti")))
    sequences = reliable(visit_graph.sequences(visit_graph.annotate(visit_graph.trips(own, p.trip_gap_min), known, p.delta_m), p.seq_gap_min, p.reach, p.classes))
    found = stays_of.detect(stays_of.clip(tracks, stays_of.spans(sequences)), p.stay_m, p.stay_s)
    shared = stays_of.shared(stays_of.of_sequences(sequences, found), p.share_m, p.min_support)
    picked = ranking.pick(ranking.rank(ranking.describe(shared, known, addresses, p.near_m), addresses, p.mode))
    results = book.unionByName(picked.select("addr_id", "lat_e6", "lng_e6", F.lit("rank").alias("source")))
    scope.join(results, "addr_id", "left").select("addr_id", "lat_e6", "lng_e6", "source").write.mode("overwrite").parquet(f"{base}/coords/batch={number}")


def infer(spark: SparkSession, folder: str, tracks: DataFrame, addresses: DataFrame, params: Params = DEFAULT, base: str | None = None, files: int = 1, key: str = "full") -> DataFrame:
    """Module two: follows the reports in ``folder`` and returns the coordinates after all that is there, ``addr_id, lat_e6, lng_e6, source``.

    Late reports count, as all stored ones are used. A run on the same ``base`` goes on after the last batch that was written.
    """
    reliable(spark.range(1))
    base = base or f"{spark.sparkContext.getCheckpointDir()}/online-{uuid.uuid4().hex}"
    if not _exists(spark, f"{base}/coords"):
        _opened(spark, f"{base}/coords", COORDS)
        _opened(spark, f"{base}/reports", REPORTS)
    raw = spark.readStream.schema(REPORTS).option("maxFilesPerTrigger", files).parquet(folder).filter("rep_lat_e6 IS NOT NULL AND rep_lng_e6 IS NOT NULL")

    def step(batch: DataFrame, number: int) -> None:
        infer_batch(spark, base, number, batch, tracks, addresses, params, key)

    query = raw.writeStream.foreachBatch(step).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return current(spark, base)


STAY = "courier_id long, t_in long, t_out long, lat_e6 long, lng_e6 long, n_points long"
OPEN = "t array<long>, lat array<long>, lng array<long>"


def open_walk(max_dist_m: float = 100, min_dwell_s: int = 120, idle_ms: int = 3_600_000):
    """The anchor walk with an open run as its state: only the points since the current anchor are kept."""

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        t, lat, lng = (list(x) for x in state.get) if state.exists else ([], [], [])
        closing = state.hasTimedOut
        if not closing:
            fresh = pd.concat(list(batches)).sort_values(["t_us", "lat_e6", "lng_e6"])
            t, lat, lng = t + fresh.t_us.tolist(), lat + fresh.lat_e6.tolist(), lng + fresh.lng_e6.tolist()
        found, i, n = [], 0, len(t)
        a, b = np.radians(np.array(lat) / 1e6), np.radians(np.array(lng) / 1e6)
        while i < n:
            h = np.sin((a[i + 1 :] - a[i]) / 2) ** 2 + np.cos(a[i]) * np.cos(a[i + 1 :]) * np.sin((b[i + 1 :] - b[i]) / 2) ** 2
            far = np.flatnonzero(np.round(2 * EARTH_M * np.arcsin(np.sqrt(np.minimum(h, 1))), 1) > max_dist_m)
            if not len(far) and not closing:
                break  # the run is still open
            j = i + int(far[0]) if len(far) else n - 1
            if t[j] - t[i] >= min_dwell_s * 1_000_000:
                m = j + 1 - i
                found.append((key[0], t[i], t[j], (2 * sum(lat[i : j + 1]) + m) // (2 * m), (2 * sum(lng[i : j + 1]) + m) // (2 * m), m))
                i = j + 1
            else:
                i += 1
        if closing or i >= n:
            state.remove()
        else:
            state.update((t[i:], lat[i:], lng[i:]))
            state.setTimeoutTimestamp(max(t[-1] // 1000 + idle_ms, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(found, columns=["courier_id", "t_in", "t_out", "lat_e6", "lng_e6", "n_points"])

    return step


def stays(points: DataFrame, **options) -> DataFrame:
    """Stay points of a watermarked stream of track points, per courier."""
    return points.groupBy("courier_id").applyInPandasWithState(open_walk(**options), STAY, OPEN, "append", GroupStateTimeout.EventTimeTimeout)
