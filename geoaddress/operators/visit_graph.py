"""Trips, the visit graph and candidate delivery sequences."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geo import haversine_m

MINUTE_US = 60_000_000
DAY_US = 86_400_000_000


def trips(visits: DataFrame, trip_gap_min: int = 180, bounded: bool = True) -> DataFrame:
    """``visits(courier_id, event_id, rep_us, ...)`` with ``trip_no`` and ``stop_no``, both from 1.

    A gap of ``trip_gap_min`` or more starts a trip. ``bounded`` keeps every window within a courier's day: only each day's first and last time
    and number of starts, a row per day, are put in order over days.
    """
    gap = trip_gap_min * MINUTE_US
    if not bounded:
        order = Window.partitionBy("courier_id").orderBy("rep_us", "event_id")
        start = F.coalesce((F.col("rep_us") - F.lag("rep_us").over(order) >= gap).cast("int"), F.lit(1))
        cut = visits.withColumn("_start", start).withColumn("trip_no", F.sum("_start").over(order).cast("bigint")).drop("_start")
    else:
        day = F.expr(f"rep_us div {DAY_US}")
        order = Window.partitionBy("courier_id", "_day").orderBy("rep_us", "event_id")
        inner = visits.withColumn("_day", day).withColumn("_before", F.lag("rep_us").over(order))
        inner = inner.withColumn("_start", F.coalesce((F.col("rep_us") - F.col("_before") >= gap).cast("int"), F.lit(0)))
        days = inner.groupBy("courier_id", "_day").agg(F.min("rep_us").alias("a"), F.max("rep_us").alias("z"), F.sum("_start").alias("s"))
        over = Window.partitionBy("courier_id").orderBy("_day")
        days = days.withColumn("first", F.coalesce((F.col("a") - F.lag("z").over(over) >= gap).cast("int"), F.lit(1)))
        days = days.withColumn("offset", F.sum(F.col("first") + F.col("s")).over(over) - F.col("s")).select("courier_id", "_day", "offset")
        cut = inner.withColumn("_run", F.sum("_start").over(order)).join(days, ["courier_id", "_day"]).withColumn("trip_no", (F.col("offset") + F.col("_run")).cast("bigint"))
        cut = cut.drop("_day", "_before", "_start", "_run", "offset")
    return cut.withColumn("stop_no", F.row_number().over(Window.partitionBy("courier_id", "trip_no").orderBy("rep_us", "event_id")).cast("bigint"))


def trips_session(visits: DataFrame, trip_gap_min: int = 180) -> DataFrame:
    """The same trips as gap sessions: per courier and trip its first and last time and its visits.

    Sessions that touch are merged, so the gap is a microsecond short of the bound, which cuts.
    """
    stamped = visits.withColumn("ts", F.timestamp_micros("rep_us"))
    out = stamped.groupBy("courier_id", F.session_window("ts", f"{trip_gap_min * MINUTE_US - 1} microseconds")).agg(F.min("rep_us").alias("first_us"), F.max("rep_us").alias("last_us"), F.count(F.lit(1)).alias("n_visits"))
    return out.drop("session_window")


def merged_stops(tripped: DataFrame) -> DataFrame:
    """Consecutive visits at one address of a trip as one stop with its first and last time."""
    order = Window.partitionBy("courier_id", "trip_no").orderBy("stop_no")
    fresh = F.coalesce((F.lag("addr_id").over(order) != F.col("addr_id")).cast("int"), F.lit(1))
    marked = tripped.withColumn("_f", fresh).withColumn("stop", F.sum("_f").over(order))
    return marked.groupBy("courier_id", "trip_no", "stop", "addr_id").agg(F.min("rep_us").alias("first_us"), F.max("rep_us").alias("last_us"), F.count(F.lit(1)).alias("n_parcels"))


def annotate(visits: DataFrame, book: DataFrame, delta_m: float = 300) -> DataFrame:
    """Known flag, inferred coordinate and class of each visit: abnormal only beyond ``delta_m`` of the coordinate."""
    known = book.select("addr_id", F.col("lat_e6").alias("known_lat_e6"), F.col("lng_e6").alias("known_lng_e6"))
    joined = visits.join(known, "addr_id", "left")
    d = haversine_m("rep_lat_e6", "rep_lng_e6", "known_lat_e6", "known_lng_e6")
    return joined.withColumn("known", F.col("known_lat_e6").isNotNull()).withColumn("normal", F.col("known") & (d <= delta_m))


def nodes(tripped: DataFrame) -> DataFrame:
    """One row per trip and address of annotated visits, with times, flag, inferred and reported positions."""
    return tripped.groupBy("courier_id", "trip_no", "addr_id").agg(
        F.count(F.lit(1)).alias("n_visits"), F.min("rep_us").alias("first_us"), F.max("rep_us").alias("last_us"), F.bool_or("known").alias("known"),
        F.max("known_lat_e6").alias("known_lat_e6"), F.max("known_lng_e6").alias("known_lng_e6"), F.min_by("rep_lat_e6", F.struct("rep_us", "event_id")).alias("rep_lat_e6"),
        F.min_by("rep_lng_e6", F.struct("rep_us", "event_id")).alias("rep_lng_e6"),
    )


def edges(tripped: DataFrame, waybills: DataFrame) -> DataFrame:
    """Moves of each trip, the first from the station (negative id), with counts and durations."""
    order = Window.partitionBy("courier_id", "trip_no").orderBy("stop_no")
    start = tripped.join(waybills.select("order_id", "station_id"), "order_id")
    moves = start.select(
        "courier_id", "trip_no", F.coalesce(F.lag("addr_id").over(order), -1 - F.col("station_id")).alias("src"), F.col("addr_id").alias("dst"), (F.col("rep_us") - F.lag("rep_us").over(order)).alias("took_us")
    )
    return moves.groupBy("courier_id", "trip_no", "src", "dst").agg(F.count(F.lit(1)).alias("n_moves"), F.min("took_us").alias("min_us"), F.max("took_us").alias("max_us"))


def shape(tripped: DataFrame) -> DataFrame:
    """Whether a trip is a path: no address visited twice."""
    return tripped.groupBy("courier_id", "trip_no").agg(F.count(F.lit(1)).alias("n_visits"), F.countDistinct("addr_id").alias("n_addresses")).withColumn("is_path", F.col("n_visits") == F.col("n_addresses"))


def sequences(annotated: DataFrame, seq_gap_min: int = 120, reach: str = "nearest", classes: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """Known A before and known C after each visit B of an unknown address, each less than ``seq_gap_min`` away.

    ``classes=(1,)`` looks for A and C among normal reports only. ``reach``: the nearest known stops, the neighbouring stops if known, or all pairs.
    """
    gap = seq_gap_min * MINUTE_US
    usable = F.col("known") & F.col("normal") if tuple(classes) == (1,) else F.col("known")
    anchor = F.when(usable, F.struct(F.col("event_id").alias("event"), F.col("rep_us").alias("us"), F.col("normal").alias("normal"), F.col("addr_id").alias("addr"), F.col("known_lat_e6").alias("lat"), F.col("known_lng_e6").alias("lng")))
    base = annotated.withColumn("anchor", anchor)
    if reach == "all":
        # A range join inside a trip: both sides are cut to the time bound by the residual condition.
        b = base.filter(~F.col("known")).select("courier_id", "trip_no", "event_id", "addr_id", "rep_us", "stop_no")
        sides = base.filter("anchor IS NOT NULL").select("courier_id", "trip_no", "anchor", F.col("stop_no").alias("at"))
        first, last = sides.withColumnsRenamed({"anchor": "a", "at": "a_at"}), sides.withColumnsRenamed({"anchor": "c", "at": "c_at"})
        found = b.join(first, ["courier_id", "trip_no"]).filter((F.col("a_at") < F.col("stop_no")) & (F.col("rep_us") - F.col("a.us") < gap))
        found = found.join(last, ["courier_id", "trip_no"]).filter((F.col("c_at") > F.col("stop_no")) & (F.col("c.us") - F.col("rep_us") < gap))
    else:
        order = Window.partitionBy("courier_id", "trip_no").orderBy("stop_no")
        if reach == "adjacent":
            a, c = F.lag("anchor").over(order), F.lead("anchor").over(order)
        else:
            a = F.last("anchor", True).over(order.rowsBetween(Window.unboundedPreceding, -1))
            c = F.first("anchor", True).over(order.rowsBetween(1, Window.unboundedFollowing))
        found = base.withColumn("a", a).withColumn("c", c).filter(~F.col("known") & F.col("a").isNotNull() & F.col("c").isNotNull())
        found = found.filter((F.col("rep_us") - F.col("a.us") < gap) & (F.col("c.us") - F.col("rep_us") < gap))
    kind = F.when(F.col("a.normal") & F.col("c.normal"), 1).when(F.col("a.normal") | F.col("c.normal"), 2).otherwise(3)
    out = found.select(
        "courier_id", "trip_no", F.col("event_id").alias("b_event"), F.col("addr_id").alias("b_addr"), F.col("rep_us").alias("b_us"),
        F.col("a.event").alias("a_event"), F.col("a.us").alias("a_us"), F.col("a.addr").alias("a_addr"), F.col("a.lat").alias("a_lat_e6"), F.col("a.lng").alias("a_lng_e6"),
        F.col("c.event").alias("c_event"), F.col("c.us").alias("c_us"), F.col("c.addr").alias("c_addr"), F.col("c.lat").alias("c_lat_e6"), F.col("c.lng").alias("c_lng_e6"), kind.alias("seq_class"),
    )
    return out.filter(F.col("seq_class").isin(*classes))
