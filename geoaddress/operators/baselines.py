"""The comparison methods; each gives ``addr_id, lat_e6, lng_e6, source``."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.geo import EARTH_M, cell, haversine_m, mean_of
from . import place_book
from .dbscan import CAP, dbscan

#: Positions of a connected part of an address whose distances are kept together.
LINKAGE_CAP = 2000


def last_report(reports: DataFrame, pick: str = "latest") -> DataFrame:
    """A report's position as the address's: the latest, the first, the mean, or the medoid (least summed distance, then smallest event)."""
    lat, lng = F.col("rep_lat_e6"), F.col("rep_lng_e6")
    if pick == "mean":
        sums = reports.groupBy("addr_id").agg(F.sum(lat).alias("sa"), F.sum(lng).alias("so"), F.count(F.lit(1)).alias("n"))
        out = sums.select("addr_id", mean_of("sa", "n").alias("lat_e6"), mean_of("so", "n").alias("lng_e6"))
    elif pick == "medoid":
        # The summed distance along an axis to all values of an address follows from running sums over the sorted values.
        cost = reports.select("addr_id", "event_id", lat.alias("lat_e6"), lng.alias("lng_e6"))
        for axis in ("lat_e6", "lng_e6"):
            values = cost.groupBy("addr_id", axis).agg(F.count(F.lit(1)).alias("w"))
            upto = Window.partitionBy("addr_id").orderBy(axis)
            whole = Window.partitionBy("addr_id")
            values = values.select("addr_id", axis, *(f(x).over(o).alias(n) for n, x, o, f in (("m", F.col("w"), upto, F.sum), ("s", F.col("w") * F.col(axis), upto, F.sum), ("mm", F.col("w"), whole, F.sum), ("ss", F.col("w") * F.col(axis), whole, F.sum))))
            away = F.col(axis) * (2 * F.col("m") - F.col("mm")) - 2 * F.col("s") + F.col("ss")
            cost = cost.join(values.select("addr_id", axis, away.alias(f"away_{axis}")), ["addr_id", axis])
        cost = cost.withColumn("cost", F.col("away_lat_e6") + F.col("away_lng_e6"))
        out = cost.groupBy("addr_id").agg(F.min_by(F.struct("lat_e6", "lng_e6"), F.struct("cost", "event_id")).alias("m")).select("addr_id", "m.lat_e6", "m.lng_e6")
    else:
        best = (F.max_by if pick == "latest" else F.min_by)(F.struct(lat.alias("lat_e6"), lng.alias("lng_e6")), F.struct("rep_us", "event_id"))
        out = reports.groupBy("addr_id").agg(best.alias("m")).select("addr_id", "m.lat_e6", "m.lng_e6")
    return out.withColumn("source", F.lit("last_report"))


def delivery_cluster(reports: DataFrame, addresses: DataFrame, method: str = "dbscan", cut_m: float = 100) -> DataFrame:
    """Clusters of an address's own reports: DBSCAN's densest centre, the most frequent 100 m cell's mean, or complete linkage's largest cluster."""
    if method == "dbscan":
        return place_book.infer_by_clustering(reports, addresses, "address").select("addr_id", "lat_e6", "lng_e6", F.lit("delivery_cluster").alias("source"))
    points = reports.select("addr_id", F.col("event_id").alias("id"), F.col("rep_lat_e6").alias("lat"), F.col("rep_lng_e6").alias("lng"))
    if method == "grid_mode":
        cells = points.groupBy("addr_id", cell("lat", 1000).alias("ci"), cell("lng", 1000).alias("cj")).agg(F.count(F.lit(1)).alias("n"), F.sum("lat").alias("sa"), F.sum("lng").alias("so"))
        best = cells.groupBy("addr_id").agg(F.max_by(F.struct("n", "sa", "so"), F.struct("n", -F.col("ci"), -F.col("cj"))).alias("m"))
        return best.select("addr_id", mean_of("m.sa", "m.n").alias("lat_e6"), mean_of("m.so", "m.n").alias("lng_e6"), F.lit("delivery_cluster").alias("source"))
    return linkage(points, "complete", cut_m).withColumn("source", F.lit("delivery_cluster"))


def _metres(lat: np.ndarray, lng: np.ndarray, some) -> np.ndarray:
    """Distances of ``some`` points to all."""
    a, b = np.radians(lat / 1e6), np.radians(lng / 1e6)
    h = np.sin((a[some][:, None] - a) / 2) ** 2 + np.cos(a[some])[:, None] * np.cos(a) * np.sin((b[some][:, None] - b) / 2) ** 2
    return np.round(2 * EARTH_M * np.arcsin(np.sqrt(np.minimum(h, 1))), 1)


def _agglomerate(kind: str, cut_m: float, cap: int):
    """Clusters of one connected part of an address's positions, each with its number of points: ``addr_id, id, n, slat, slng``.

    Up to ``cap`` positions their distances are kept; beyond, each cluster keeps its nearest other one only and distances of a merged cluster
    are worked out from its members, a row of numbers at a time.
    """

    def nearest(row: np.ndarray) -> tuple[float, int]:
        j = int(row.argmin())
        return float(row[j]), j

    def kept(lat: np.ndarray, lng: np.ndarray, w: np.ndarray) -> dict[int, list[int]]:
        d = _metres(lat, lng, np.arange(len(lat)))
        np.fill_diagonal(d, np.inf)
        members = {i: [i] for i in range(len(lat))}
        while len(members) > 1:
            i, j = sorted(divmod(int(d.argmin()), len(lat)))
            if d[i, j] > cut_m:
                break
            n, m = (w[members[x]].sum() for x in (i, j))
            d[i] = np.maximum(d[i], d[j]) if kind == "complete" else np.round((n * d[i] + m * d[j]) / (n + m), 6)
            d[:, i] = d[i]
            d[j], d[:, j], d[i, i] = np.inf, np.inf, np.inf
            members[i] += members.pop(j)
        return members

    def worked_out(lat: np.ndarray, lng: np.ndarray, w: np.ndarray) -> dict[int, list[int]]:
        n = len(lat)
        members, rows = {i: [i] for i in range(n)}, {}

        def row_of(i: int) -> np.ndarray:
            """The cluster's distances to all others: of single positions as they are, of merged ones by the order in which they were merged."""
            out = _metres(lat, lng, np.array([i]))[0] if i not in rows else rows[i].copy()
            for gone in list(away):
                out[gone] = np.inf
            return out

        away: set[int] = set()
        near = {}
        for i in range(n):
            row = _metres(lat, lng, np.array([i]))[0]
            row[i] = np.inf
            near[i] = nearest(row)
        while len(members) > 1:
            i = min(members, key=lambda x: (near[x][0], x))
            best, j = near[i]
            if best > cut_m:
                break
            i, j = min(i, j), max(i, j)
            a, b = w[members[i]].sum(), w[members[j]].sum()
            x, y = row_of(i), row_of(j)
            for k, other in rows.items():
                # What a merged cluster measured to these two is the same as what they measure to it.
                if k in members and k not in (i, j):
                    x[k], y[k] = other[i], other[j]
            merged = np.maximum(x, y) if kind == "complete" else np.round((a * x + b * y) / (a + b), 6)
            merged[[i, j]] = np.inf
            away.add(j)
            members[i] += members.pop(j)
            rows.pop(j, None)
            rows[i] = merged
            for k, other in rows.items():
                if k != i:
                    other[j], other[i] = np.inf, merged[k]
            near[i] = nearest(merged)
            for k in members:
                if k != i:
                    if near[k][1] in (i, j):
                        row = row_of(k)
                        for r, other in rows.items():
                            row[r] = other[k]
                        row[k] = np.inf
                        near[k] = nearest(row)
                    elif (merged[k], i) < near[k]:
                        near[k] = (float(merged[k]), i)
        return members

    def run(table: pa.Table) -> pa.Table:
        ids, lat, lng, w = (np.array(table.column(c), np.int64) for c in ("id", "lat", "lng", "w"))
        order = np.argsort(ids, kind="stable")
        ids, lat, lng, w = ids[order], lat[order], lng[order], w[order]
        found = [sorted(x) for x in (kept if len(ids) <= cap else worked_out)(lat, lng, w).values()]
        sums = [(int(ids[x[0]]), int(w[x].sum()), int((lat[x] * w[x]).sum()), int((lng[x] * w[x]).sum())) for x in found]
        key = pa.array([table.column("addr_id")[0].as_py()] * len(sums), pa.int64())
        return pa.table([key, *(pa.array([s[i] for s in sums], pa.int64()) for i in range(4))], names=["addr_id", "id", "n", "slat", "slng"])

    return run


def linkage(points: DataFrame, kind: str = "single", cut_m: float = 100, cap: int = LINKAGE_CAP) -> DataFrame:
    """Mean of the largest cluster per address after agglomerating until the next distance exceeds ``cut_m``; then smallest member.

    Single linkage is connectivity within ``cut_m``, that is clusters of ``min_pts = 1``. Complete and average linkage never join what
    isn't connected within ``cut_m``, so each connected part is agglomerated on its own, equal positions as one of a weight; parts of more than
    ``cap`` positions take memory in proportion to their merged clusters only.
    """
    points = points.select("addr_id", "id", "lat", "lng")
    clusters = dbscan(points.withColumnRenamed("addr_id", "key"), eps=cut_m, min_pts=1, metric="metres", cap=CAP)
    if kind == "single":
        return place_book.centres(clusters).select(F.col("key").alias("addr_id"), "lat_e6", "lng_e6")
    positions = clusters.groupBy(F.col("key").alias("addr_id"), "label", "lat", "lng").agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("w"))
    found = positions.groupBy("addr_id", "label").applyInArrow(_agglomerate(kind, cut_m, cap), "addr_id long, id long, n long, slat long, slng long")
    best = found.groupBy("addr_id").agg(F.max_by(F.struct("n", "slat", "slng"), F.struct("n", -F.col("id"))).alias("b"))
    return best.select("addr_id", mean_of("b.slat", "b.n").alias("lat_e6"), mean_of("b.slng", "b.n").alias("lng_e6"))


def dwell_points(reports: DataFrame, stays: DataFrame, track: DataFrame) -> DataFrame:
    """Per report the stay of its courier's day that is nearest in time, the earlier of two, or else the nearest track point."""
    day = 86_400_000_000
    r = reports.select("addr_id", "event_id", "courier_id", "rep_us", F.expr(f"rep_us div {day}").alias("day"))
    s = stays.select("courier_id", F.expr(f"a_us div {day}").alias("day"), "t_in", "t_out", F.col("lat_e6").alias("lat"), F.col("lng_e6").alias("lng"))
    away = F.greatest(F.col("t_in") - F.col("rep_us"), F.col("rep_us") - F.col("t_out"), F.lit(0))
    by_stay = r.join(s, ["courier_id", "day"]).groupBy("addr_id", "event_id", "courier_id", "rep_us", "day").agg(F.min_by(F.struct("lat", "lng"), F.struct(away, F.col("t_in"))).alias("m"))
    rest = r.join(by_stay.select("event_id"), "event_id", "left_anti")
    t = track.select("courier_id", F.expr(f"t_us div {day}").alias("day"), "t_us", F.col("lat_e6").alias("lat"), F.col("lng_e6").alias("lng"))
    by_point = rest.join(t, ["courier_id", "day"]).groupBy("addr_id", "event_id").agg(F.min_by(F.struct("lat", "lng"), F.struct(F.abs(F.col("t_us") - F.col("rep_us")), F.col("t_us"), F.col("lat"), F.col("lng"))).alias("m"))
    return by_stay.select("addr_id", "event_id", "m").union(by_point).select("addr_id", F.col("event_id").alias("id"), "m.lat", "m.lng")


def dwell_hierarchy(reports: DataFrame, stays: DataFrame, track: DataFrame, kind: str = "single", cut_m: float = 100) -> DataFrame:
    """Stays caused by deliveries, refined by hierarchical clustering per address."""
    return linkage(dwell_points(reports, stays, track), kind, cut_m).withColumn("source", F.lit("dwell_hierarchy"))


def ac_midpoint(sequences: DataFrame, book: DataFrame | None = None) -> DataFrame:
    """The mean of A's and C's coordinates over an address's sequences; known addresses keep their value when a ``book`` is given."""
    sums = sequences.groupBy(F.col("b_addr").alias("addr_id")).agg(F.sum(F.col("a_lat_e6") + F.col("c_lat_e6")).alias("sa"), F.sum(F.col("a_lng_e6") + F.col("c_lng_e6")).alias("so"), (2 * F.count(F.lit(1))).alias("n"))
    mid = sums.select("addr_id", mean_of("sa", "n").alias("lat_e6"), mean_of("so", "n").alias("lng_e6"), F.lit("ac_midpoint").alias("source"))
    return mid if book is None else mid.unionByName(book.select("addr_id", "lat_e6", "lng_e6", "source"))


def provider_lookup(addresses: DataFrame, table: DataFrame, fee: float = 0.01) -> DataFrame:
    """A paid service's answers from a given table, with the fee of each request; never a network call."""
    found = addresses.select("addr_id").join(table.select("addr_id", "lat_e6", "lng_e6"), "addr_id", "left")
    return found.select("addr_id", "lat_e6", "lng_e6", F.lit("provider").alias("source"), F.lit(fee).alias("fee"))


def dictionary_merge(book: DataFrame, reports: DataFrame) -> DataFrame:
    """The dictionary grown by the first report of each address that it lacks."""
    fresh = last_report(reports, "first").join(book.select("addr_id"), "addr_id", "left_anti")
    return book.select("addr_id", "lat_e6", "lng_e6", "source").unionByName(fresh.select("addr_id", "lat_e6", "lng_e6", F.lit("dictionary").alias("source")))


def nearest_in_time(left: DataFrame, right: DataFrame) -> DataFrame:
    """As-of join: each ``left(key, at)`` row with the last ``right(key, at, value)`` at or before it, by one window over the union."""
    both = left.select("key", "at", F.lit(1).alias("side"), F.lit(None).cast("bigint").alias("value")).unionByName(right.select("key", "at", F.lit(0).alias("side"), "value"))
    order = Window.partitionBy("key").orderBy("at", "side", "value").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return both.withColumn("seen", F.last("value", True).over(order)).filter("side = 1").select("key", "at", F.col("seen").alias("value"))


def with_distance(coords: DataFrame, truth: DataFrame) -> DataFrame:
    return coords.join(truth, "addr_id").withColumn("error_m", haversine_m("lat_e6", "lng_e6", "true_lat_e6", "true_lng_e6"))
