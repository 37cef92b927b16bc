"""Applications: parcel re-routing, abnormal deliveries, process traces; privacy; and the data investigation."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geo import EARTH_M, haversine_m

DAY_US = 86_400_000_000
#: Addresses and stations of a city that meet in one task, and numbers of a matrix of their distances.
PLACES, STATIONS, MATRIX = 40_000, 20_000, 4 << 20
#: How much farther than the nearest station a candidate may be, in radians: 0.2 m, twice the step to which distances are rounded.
NEAR = 0.2 / EARTH_M


def _sphere(table: pa.Table) -> np.ndarray:
    """Points of the unit sphere from the columns ``lat`` and ``lng``; a missing coordinate gives NaN."""
    lat, lng = (np.radians(table.column(c).cast(pa.float64()).to_numpy() / 1e6) for c in ("lat", "lng"))
    return np.stack([np.cos(lat) * np.cos(lng), np.cos(lat) * np.sin(lng), np.sin(lat)], 1)


def _nearest(left: pa.Table, right: pa.Table) -> pa.Table:
    """``addr_id, station_id, ...``: for each address the few stations that may be its nearest; a chord grows with its arc."""
    left, right = left.drop_columns("left_key"), right.drop_columns("right_key").sort_by("station_id")
    at, by = [], []
    if left.num_rows and right.num_rows:
        a, b = _sphere(left), _sphere(right)
        rows = max(1, MATRIX // len(b))
        for start in range(0, len(a), rows):
            # The squares are exact to about 1e-15, which the last term allows for.
            square = np.maximum(2 - 2 * (a[start : start + rows] @ b.T), 0)
            square[np.isnan(square)] = np.inf
            least = square.min(1)
            square[np.isinf(least), 0] = 0
            limit = (np.sqrt(np.where(np.isinf(least), 0, least)) + NEAR) ** 2 + 4e-15
            i, j = np.nonzero(square <= limit[:, None])
            at.append(i + start)
            by.append(j)
    at, by = (np.concatenate(x) if x else np.empty(0, np.int64) for x in (at, by))
    left, right = left.take(pa.array(at)), right.take(pa.array(by)).rename_columns(["station_id", "s_lat", "s_lng"])
    return pa.table(left.columns + right.columns, names=left.column_names + right.column_names)


def dispatch(coords: DataFrame, addresses: DataFrame, stations: DataFrame) -> DataFrame:
    """``addr_id, station_id``: the nearest station of the address's city, then the smaller id; coordinates outside have none.

    All pairs of a city meet as matrices in tasks of bounded size; only pairs that rounding could make the nearest become rows.
    """
    placed = coords.join(addresses.select("addr_id", "city"), "addr_id").select("addr_id", F.col("lat_e6").alias("lat"), F.col("lng_e6").alias("lng"), "city")
    s = stations.select("station_id", F.col("lat_e6").alias("lat"), F.col("lng_e6").alias("lng"), "city")
    na = placed.groupBy("city").agg(F.ceil(F.count(F.lit(1)) / PLACES).cast("int").alias("left"))
    nb = s.groupBy("city").agg(F.ceil(F.count(F.lit(1)) / STATIONS).cast("int").alias("right"))
    parts = na.join(nb, "city")

    def dealt(df: DataFrame, own: str, other: str) -> DataFrame:
        mine, each = F.pmod(F.xxhash64(df.columns[0], "lat", "lng"), F.col(own)).cast("int"), F.explode(F.sequence(F.lit(0), F.col(other) - 1))
        both = df.join(parts, "city").withColumn("_mine", mine).withColumn("_each", each)
        i, j = ("_mine", "_each") if own == "left" else ("_each", "_mine")
        return both.select(F.concat_ws("\u001f", F.col(i).cast("string"), F.col(j).cast("string"), "city").alias(f"{own}_key"), df.columns[0], "lat", "lng")

    kind = {f.name: f.dataType.simpleString() for f in [*placed.schema, *s.schema]}
    fields = f"addr_id {kind['addr_id']}, lat {placed.schema['lat'].dataType.simpleString()}, lng {placed.schema['lng'].dataType.simpleString()}, station_id {kind['station_id']}, s_lat {kind['lat']}, s_lng {kind['lng']}"
    near = dealt(placed, "left", "right").groupBy("left_key").cogroup(dealt(s, "right", "left").groupBy("right_key")).applyInArrow(_nearest, fields)
    d = haversine_m("lat", "lng", "s_lat", "s_lng")
    return near.groupBy("addr_id").agg(F.min_by("station_id", F.struct(d.isNull(), d, F.col("station_id"))).alias("station_id"))


def reroutes(parcels: DataFrame, guessed: DataFrame, right: DataFrame) -> DataFrame:
    """Parcels ``(order_id, addr_id, day)`` whose guessed station differs from the right one."""
    g, r = guessed.withColumnRenamed("station_id", "guess"), right.withColumnRenamed("station_id", "station")
    return parcels.join(g, "addr_id").join(r, "addr_id").withColumn("rerouted", F.col("guess") != F.col("station"))


def daily(routed: DataFrame, *by: str) -> DataFrame:
    return routed.groupBy("day", *by).agg(F.count(F.lit(1)).alias("n_parcels"), F.count_if("rerouted").alias("n"))


def abnormal_rates(reports: DataFrame, coords: DataFrame, delta_m: float = 300, min_group: int = 5) -> DataFrame:
    """Share of abnormal reports per region and day; groups below ``min_group`` reports are withheld, and couriers never shown."""
    joined = reports.join(coords.select("addr_id", "lat_e6", "lng_e6"), "addr_id")
    far = haversine_m("rep_lat_e6", "rep_lng_e6", "lat_e6", "lng_e6") > delta_m
    out = joined.groupBy("region", F.expr(f"rep_us div {DAY_US}").alias("day")).agg(F.count(F.lit(1)).alias("n_reports"), F.count_if(far).alias("n_abnormal"))
    return out.filter(F.col("n_reports") >= min_group).withColumn("rate", F.round(F.col("n_abnormal") / F.col("n_reports"), 6))


def abnormal_totals(rates: DataFrame) -> DataFrame:
    """The mean rate over regions and days, and abnormal events a day and a year."""
    a_day = F.sum("n_abnormal").cast("double") / F.countDistinct("day")
    return rates.agg(F.round(F.avg("rate"), 6).alias("mean_rate"), F.round(a_day, 6).alias("events_a_day"), F.round(a_day * 365, 6).alias("events_a_year"))


def trace(waybills: DataFrame, reports: DataFrame, coords: DataFrame) -> DataFrame:
    """One row per delivered order: order time, station, courier, report, inferred coordinate and the time between."""
    r = reports.select("order_id", "event_id", "rep_us")
    return waybills.join(r, "order_id").join(coords.select("addr_id", "lat_e6", "lng_e6", "source"), "addr_id", "left").withColumn("took_us", F.col("rep_us") - F.col("order_us"))


def pseudonymised(df: DataFrame, columns: list[str], salt: str) -> DataFrame:
    """Identifiers replaced by salted digests."""
    for c in columns:
        df = df.withColumn(c, F.sha2(F.concat(F.lit(salt), F.lit(":"), F.col(c).cast("string")), 256))
    return df


def work_hours(track: DataFrame, first: int = 8, last: int = 20, time: str = "t_us") -> DataFrame:
    """Rows whose hour is within working hours."""
    hour = F.expr(f"({time} div 3600000000) % 24")
    return track.filter((hour >= first) & (hour < last))


def without_optout(track: DataFrame, optout: DataFrame) -> DataFrame:
    return track.join(optout.select("courier_id"), "courier_id", "left_anti")


def daily_distribution(routed: DataFrame) -> DataFrame:
    """Days in order of their re-routes, with the share of days that have no more; there is one row a day."""
    whole = Window.partitionBy()
    return daily(routed).withColumn("share", F.round(F.cume_dist().over(whole.orderBy("n")), 6))


def exceeded(routed: DataFrame, share: float = 0.8) -> DataFrame:
    """The number of re-routes that ``share`` of all days reach or exceed."""
    return daily(routed).agg(F.percentile("n", F.lit(1 - share)).alias("n_reached"), F.count(F.lit(1)).alias("days"))


def orders_per(visits: DataFrame, key: str) -> DataFrame:
    """Visits per address or place, and how many have each count."""
    return visits.groupBy(key).agg(F.count(F.lit(1)).alias("n")).groupBy("n").agg(F.count(F.lit(1)).alias("keys"))


def deviation_cdf(reports: DataFrame, truth: DataFrame, step_m: int = 100) -> DataFrame:
    """Cumulative share of reports by deviation from the truth, in steps; the last of 51 bins holds all from 50 steps on."""
    d = haversine_m("rep_lat_e6", "rep_lng_e6", "true_lat_e6", "true_lng_e6")
    binned = reports.join(truth, "addr_id").groupBy(F.least(F.floor(d / step_m), F.lit(50)).cast("bigint").alias("bin")).agg(F.count(F.lit(1)).alias("n"))
    # At most 51 rows reach this window.
    whole = Window.partitionBy()
    return binned.withColumn("share", F.round(F.sum("n").over(whole.orderBy("bin")) / F.sum("n").over(whole), 6))


def reporting_bias(reports: DataFrame, stays: DataFrame, coords: DataFrame, limit_m: float = 300, limit_s: int = 60) -> DataFrame:
    """Early, accurate and late reports per region: the report's time against the middle of the courier's nearest stay at the address that day."""
    s = stays.select("courier_id", F.expr(f"a_us div {DAY_US}").alias("day"), F.expr("(t_in + t_out) div 2").alias("mid"), F.col("lat_e6").alias("s_lat"), F.col("lng_e6").alias("s_lng"))
    r = reports.join(coords.select("addr_id", "lat_e6", "lng_e6"), "addr_id").withColumn("day", F.expr(f"rep_us div {DAY_US}"))
    met = r.join(s, ["courier_id", "day"]).filter(haversine_m("lat_e6", "lng_e6", "s_lat", "s_lng") <= limit_m)
    lag = met.groupBy("event_id", "region").agg(F.min_by(F.col("rep_us") - F.col("mid"), F.struct(F.abs(F.col("rep_us") - F.col("mid")), F.col("mid"))).alias("lag"))
    kind = F.when(F.col("lag") < -limit_s * 1_000_000, "early").when(F.col("lag") > limit_s * 1_000_000, "late").otherwise("accurate")
    return lag.groupBy("region", kind.alias("kind")).agg(F.count(F.lit(1)).alias("n"))
