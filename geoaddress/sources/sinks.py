"""Sinks and text formats of coordinates and tracks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.geo import cell


def write_by_city(coords: DataFrame, path: str, side: int = 10_000, mode: str = "overwrite") -> None:
    """``coords`` with a ``city`` as a table partitioned by city and sorted by cell inside, so that scans skip cities and row groups.

    Only the cities that are written are replaced.
    """
    placed = coords.withColumn("cell_lat", cell("lat_e6", side)).withColumn("cell_lng", cell("lng_e6", side))
    spread = placed.repartition("city", F.pmod(F.col("cell_lat"), F.lit(16))).sortWithinPartitions("city", "cell_lat", "cell_lng", "addr_id")
    spread.write.mode(mode).option("partitionOverwriteMode", "dynamic").partitionBy("city").parquet(path)


def write_bucketed(track: DataFrame, table: str, buckets: int = 64, mode: str = "overwrite") -> None:
    """Track points bucketed by courier and sorted by time: joins and groups by courier read them without an exchange."""
    track.write.mode(mode).bucketBy(buckets, "courier_id").sortBy("courier_id", "t_us").saveAsTable(table)


def _degrees(x: str) -> Column:
    return F.format_string("%.6f", F.col(x) / 1e6)


def wkt(lat: str = "lat_e6", lng: str = "lng_e6") -> Column:
    """A point as well-known text; null where a coordinate is."""
    return F.when(F.col(lat).isNotNull() & F.col(lng).isNotNull(), F.concat(F.lit("POINT ("), _degrees(lng), F.lit(" "), _degrees(lat), F.lit(")")))


def geojson(coords: DataFrame, *properties: str, lat: str = "lat_e6", lng: str = "lng_e6") -> DataFrame:
    """One ``feature`` a row, a GeoJSON Feature with a point geometry (null where there is no coordinate) and the named columns."""
    place = F.when(F.col(lat).isNotNull() & F.col(lng).isNotNull(), F.concat(F.lit('{"type":"Point","coordinates":['), _degrees(lng), F.lit(","), _degrees(lat), F.lit("]}")))
    values = F.to_json(F.struct(*properties), {"ignoreNullFields": "false"}) if properties else F.lit("{}")
    return coords.select(F.concat(F.lit('{"type":"Feature","geometry":'), F.coalesce(place, F.lit("null")), F.lit(',"properties":'), values, F.lit("}")).alias("feature"))


def read_nmea(spark: SparkSession, path: str) -> DataFrame:
    """``path, t_us, lat_e6, lng_e6, valid`` of the RMC sentences in GPS logs, a line each; other sentences are skipped.

    ``valid`` is whether the receiver had a fix and the check sum holds; lines that can't be parsed have nulls and are not valid.
    """
    lines = spark.read.text(path).select(F.col("_metadata.file_path").alias("path"), F.trim("value").alias("line")).filter(F.col("line").rlike(r"^\$..RMC,"))
    body, stated = F.regexp_extract("line", r"^\$([^*]*)", 1), F.upper(F.regexp_extract("line", r"\*([0-9A-Fa-f]{2})$", 1))
    sum_ = F.aggregate(F.split(body, ""), F.lit(0), lambda held, c: held.bitwiseXOR(F.ascii(c)))
    part = lambda i: F.get(F.split(body, ","), i)

    def micro(i: int, digits: int, negative: str) -> Column:
        value = part(i)
        degrees = F.expr("try_cast(NULL AS DOUBLE)") if digits == 0 else F.substring(value, 1, digits).try_cast("double") + F.substring(value, digits + 1, 20).try_cast("double") / 60
        return F.round(F.when(part(i + 1) == negative, -degrees).otherwise(degrees) * 1e6).cast("long")

    clock, date = part(1), part(9)
    text = F.concat(F.lit("20"), F.substring(date, 5, 2), F.substring(date, 3, 2), F.substring(date, 1, 2), F.substring(clock, 1, 6))
    stamp = F.try_to_timestamp(text, F.lit("yyyyMMddHHmmss"))
    more = F.coalesce(F.concat(F.lit("0"), F.regexp_extract(clock, r"(\.[0-9]+)$", 1)).try_cast("double"), F.lit(0.0))
    read = lines.select("path", (F.unix_micros(stamp) + F.round(more * 1e6).cast("long")).alias("t_us"), micro(3, 2, "S").alias("lat_e6"), micro(5, 3, "W").alias("lng_e6"), ((part(2) == "A") & (F.lpad(F.hex(sum_), 2, "0") == stated)).alias("ok"))
    return read.select("path", "t_us", "lat_e6", "lng_e6", F.coalesce(F.col("ok") & F.col("t_us").isNotNull() & F.col("lat_e6").isNotNull() & F.col("lng_e6").isNotNull(), F.lit(False)).alias("valid"))
