"""Stay points of track segments, and those that several sequences of one address share."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geo import EARTH_M, haversine_m, mean_of, near_join

BIN_US = 3_600_000_000


def spans(sequences: DataFrame) -> DataFrame:
    """The distinct track segments between A and C: several unknown addresses share one."""
    return sequences.select("courier_id", "a_us", "c_us").distinct()


def clip(track: DataFrame, segments: DataFrame) -> DataFrame:
    """Track points inside segments: an equi-join on courier and hour with the exact bounds as its residual."""
    s = segments.withColumn("_bin", F.explode(F.expr(f"sequence(a_us div {BIN_US}, c_us div {BIN_US})")))
    t = track.select("courier_id", "t_us", "lat_e6", "lng_e6", F.expr(f"t_us div {BIN_US}").alias("_bin"))
    return t.join(s, ["courier_id", "_bin"]).filter("t_us BETWEEN a_us AND c_us").drop("_bin")


def _walk(max_dist_m: float, dwell_us: int):
    def run(table: pa.Table) -> pa.Table:
        t, lat, lng = (np.array(table.column(c), np.int64) for c in ("t_us", "lat_e6", "lng_e6"))
        order = np.lexsort((lng, lat, t))
        t, lat, lng = t[order], lat[order], lng[order]
        a, b = np.radians(lat / 1e6), np.radians(lng / 1e6)
        found, i, n = [], 0, len(t)
        while i < n:
            # A growing look-ahead: most anchors end within a few points.
            ahead, j = 8, n - 1
            while True:
                stop = min(n, i + 1 + ahead)
                h = np.sin((a[i + 1 : stop] - a[i]) / 2) ** 2 + np.cos(a[i]) * np.cos(a[i + 1 : stop]) * np.sin((b[i + 1 : stop] - b[i]) / 2) ** 2
                far = np.flatnonzero(np.round(2 * EARTH_M * np.arcsin(np.sqrt(np.minimum(h, 1))), 1) > max_dist_m)
                if len(far) or stop == n:
                    j = i + int(far[0]) if len(far) else n - 1
                    break
                ahead *= 4
            if t[j] - t[i] >= dwell_us:
                m = j + 1 - i
                found.append((int(t[i]), int(t[j]), int((2 * lat[i : j + 1].sum() + m) // (2 * m)), int((2 * lng[i : j + 1].sum() + m) // (2 * m)), m))
                i = j + 1
            else:
                i += 1
        columns = [pa.array([row[k] for row in found], pa.int64()) for k in range(5)]
        head = [pa.array([table.column(c)[0].as_py()] * len(found), pa.int64()) for c in ("courier_id", "a_us", "c_us")]
        return pa.table([*head, pa.array(range(1, len(found) + 1), pa.int64()), *columns], names=["courier_id", "a_us", "c_us", "stay_no", "t_in", "t_out", "lat_e6", "lng_e6", "n_points"])

    return run


KINDS = "courier_id long, a_us long, c_us long, stay_no long, t_in long, t_out long, lat_e6 long, lng_e6 long, n_points long"


def detect(points: DataFrame, max_dist_m: float = 100, min_dwell_s: int = 120, algo: str = "anchor") -> DataFrame:
    """Stays of each segment ``(courier_id, a_us, c_us)`` of ``points``.

    ``anchor``: the run of points near its first point; it stays if it lasts ``min_dwell_s``. Groups are one segment's points, minutes to hours of
    one courier. ``islands``: runs whose neighbours are near each other, by windows only.
    """
    if algo == "anchor":
        return points.select("courier_id", "a_us", "c_us", "t_us", "lat_e6", "lng_e6").groupBy("courier_id", "a_us", "c_us").applyInArrow(_walk(max_dist_m, min_dwell_s * 1_000_000), KINDS)
    order = Window.partitionBy("courier_id", "a_us", "c_us").orderBy("t_us", "lat_e6", "lng_e6")
    d = haversine_m(F.lag("lat_e6").over(order), F.lag("lng_e6").over(order), "lat_e6", "lng_e6")
    marked = points.withColumn("_new", F.coalesce((d > max_dist_m).cast("int"), F.lit(1))).withColumn("_run", F.sum("_new").over(order))
    runs = marked.groupBy("courier_id", "a_us", "c_us", "_run").agg(F.min("t_us").alias("t_in"), F.max("t_us").alias("t_out"), F.sum("lat_e6").alias("sa"), F.sum("lng_e6").alias("so"), F.count(F.lit(1)).alias("n_points"))
    runs = runs.filter(F.col("t_out") - F.col("t_in") >= min_dwell_s * 1_000_000)
    number = F.row_number().over(Window.partitionBy("courier_id", "a_us", "c_us").orderBy("t_in")).cast("bigint")
    return runs.select("courier_id", "a_us", "c_us", number.alias("stay_no"), "t_in", "t_out", mean_of("sa", "n_points").alias("lat_e6"), mean_of("so", "n_points").alias("lng_e6"), "n_points")


def whole_days(track: DataFrame) -> DataFrame:
    """Track points with their courier's day as the segment, for stays of whole days."""
    day = 86_400_000_000
    return track.withColumn("a_us", F.expr(f"(t_us div {day}) * {day}")).withColumn("c_us", F.expr(f"(t_us div {day}) * {day} + {day - 1}"))


def of_sequences(sequences: DataFrame, stays: DataFrame) -> DataFrame:
    """Each sequence with its segment's stays; a stay is named by B's visit and its number."""
    keep = sequences.select("courier_id", "a_us", "c_us", "b_event", "b_addr")
    return keep.join(stays, ["courier_id", "a_us", "c_us"]).select("b_addr", "b_event", "stay_no", "lat_e6", "lng_e6", (F.col("t_out") - F.col("t_in")).alias("dwell_us"))


def shared(own: DataFrame, radius_m: float = 100, min_support: int | str = 2) -> DataFrame:
    """Candidate stays per B: those near stays of ``min_support`` of its sequences, own included, or of ``'every'`` one; else all."""
    other = own.select("b_addr", F.col("b_event").alias("o_event"), F.col("lat_e6").alias("o_lat"), F.col("lng_e6").alias("o_lng")).distinct()
    met = near_join(own, other, radius_m, ("lat_e6", "lng_e6"), ("o_lat", "o_lng"), ("b_addr",))
    support = met.groupBy("b_addr", "b_event", "stay_no", "lat_e6", "lng_e6", "dwell_us").agg(F.countDistinct("o_event").alias("support"))
    per_b = own.groupBy("b_addr").agg(F.countDistinct("b_event").alias("n_seq"))
    wanted = F.col("n_seq") if min_support == "every" else F.lit(min_support)
    marked = support.join(per_b, "b_addr").withColumn("ok", F.col("support") >= wanted)
    some = marked.groupBy("b_addr").agg(F.max("ok").alias("some"))
    return marked.join(some, "b_addr").filter("ok OR NOT some").select("b_addr", "b_event", "stay_no", "lat_e6", "lng_e6", "dwell_us", "support")
