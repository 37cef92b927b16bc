"""The coordinate book: positions per place, the densest cluster's centre, and its assignment to addresses."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.geo import mean_of
from .dbscan import dbscan


def place_key(key: str = "full") -> Column:
    """Names repeat between cities, so the full key has the administrative parts; ``'city'`` leaves out the province, which texts often
    lack and the city implies; ``'name'`` is the literal reading."""
    parts = {"full": ("province", "city", "district", "poi_text"), "city": ("city", "district", "poi_text"), "name": ("poi_text",)}[key]
    return F.when(F.col("poi_text") != "", F.concat_ws("|", *parts))


def positions(reports: DataFrame, addresses: DataFrame, grain: str = "poi", key: str = "full") -> DataFrame:
    """Report positions per place (or per address) as ``key, id, lat, lng``."""
    where = place_key(key) if grain == "poi" else F.col("addr_id").cast("string")
    joined = reports.select("event_id", "addr_id", "rep_lat_e6", "rep_lng_e6").join(addresses, "addr_id")
    return joined.select(where.alias("key"), F.col("event_id").alias("id"), F.col("rep_lat_e6").alias("lat"), F.col("rep_lng_e6").alias("lng")).filter("key IS NOT NULL")


def centres(clusters: DataFrame) -> DataFrame:
    """Per key the mean of the most populous cluster, then of the smallest label; keys without a cluster are absent."""
    sums = clusters.filter("label IS NOT NULL").groupBy("key", "label").agg(F.count(F.lit(1)).alias("n"), F.sum("lat").alias("slat"), F.sum("lng").alias("slng"))
    best = sums.groupBy("key").agg(F.max_by(F.struct("n", "slat", "slng"), F.struct("n", -F.col("label"))).alias("b"))
    return best.select("key", mean_of("b.slat", "b.n").alias("lat_e6"), mean_of("b.slng", "b.n").alias("lng_e6"), F.col("b.n").alias("n_points"))


def assign(addresses: DataFrame, book: DataFrame, grain: str = "poi", key: str = "full", source: str = "cluster") -> DataFrame:
    """``addr_id, lat_e6, lng_e6, source, n_points`` of the addresses whose place has a centre."""
    where = place_key(key) if grain == "poi" else F.col("addr_id").cast("string")
    return addresses.select("addr_id", where.alias("key")).join(book, "key").select("addr_id", "lat_e6", "lng_e6", F.lit(source).alias("source"), "n_points")


def infer_by_clustering(reports: DataFrame, addresses: DataFrame, grain: str = "poi", **dbscan_options) -> DataFrame:
    """Stage 1 as a whole."""
    clusters = dbscan(positions(reports, addresses, grain), **dbscan_options)
    return assign(addresses, centres(clusters), grain, source="cluster" if grain == "poi" else "address_cluster")
