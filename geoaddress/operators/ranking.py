"""Stay points described by known addresses near them, and ranked by the longest common run of text."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.geo import near_join
from ..functions.text import lcs_contiguous, lcs_subsequence, normalised


def describe(stays: DataFrame, book: DataFrame, addresses: DataFrame, radius_m: float = 300) -> DataFrame:
    """Each candidate stay with the known addresses within ``radius_m``: an equi-join on cells, the stays being the side that is spread."""
    near = book.join(addresses.select("addr_id", "text"), "addr_id").select(
        F.col("addr_id").alias("near_addr"), F.col("text").alias("near_text"), F.col("lat_e6").alias("near_lat"), F.col("lng_e6").alias("near_lng")
    )
    return near_join(stays, near, radius_m, ("lat_e6", "lng_e6"), ("near_lat", "near_lng")).drop("near_lat", "near_lng")


def rank(described: DataFrame, addresses: DataFrame, mode: str = "contiguous") -> DataFrame:
    """The score of each stay: its best address's longest common run with B's text. Equal pairs of texts are compared once."""
    run = lcs_contiguous if mode == "contiguous" else lcs_subsequence
    b = addresses.select(F.col("addr_id").alias("b_addr"), normalised("text").alias("b_text"))
    pairs = described.select("b_addr", "near_addr", normalised("near_text").alias("near")).distinct().join(b, "b_addr")
    scored = pairs.select("b_addr", "near_addr", run("b_text", "near").alias("score"))
    return described.join(scored, ["b_addr", "near_addr"]).groupBy("b_addr", "b_event", "stay_no", "lat_e6", "lng_e6", "dwell_us", "support").agg(F.max("score").alias("score"), F.count(F.lit(1)).alias("n_near"))


def pick(ranked: DataFrame) -> DataFrame:
    """Per B the stay of the highest score, support and dwell, then the first by event and number."""
    order = F.struct("score", "support", "dwell_us", -F.col("b_event"), -F.col("stay_no"))
    best = ranked.groupBy("b_addr").agg(F.max_by(F.struct("lat_e6", "lng_e6", "score"), order).alias("b"))
    return best.select(F.col("b_addr").alias("addr_id"), "b.lat_e6", "b.lng_e6", "b.score")
