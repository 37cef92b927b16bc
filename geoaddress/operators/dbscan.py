"""Density clustering per key, deterministic and independent of partitions and row order.

Inside a key a point's neighbourhood holds the points within ``eps``, itself and equal positions counted one by one. A point with ``min_pts``
neighbours is a core; cores within ``eps`` share a label, the smallest id among the cluster's cores. Another point takes the label of its
nearest core, then of the smaller label; what has no core near is noise, with a null label.

Plans, all with the same result:

* ``grid``: equal positions are one weighted node; nodes meet in a grid of side ``eps`` by an equi-join on (key, cell);
* ``cells``: as ``grid``, but a cell so small that it lies within ``eps`` and holds ``min_pts`` points needs no neighbour counts, and cores of a
  cell are one node of the component graph. Two cells link if two of their cores do, which the outermost cores of each cell's
  latitudes and longitudes decide: a dense cell costs its outline, not its points. Coordinates are whole micro-degrees, so a cell has a bounded
  number of positions, and no step pairs more than bounded numbers of them;
* ``grouped``: keys of at most ``cap`` points in one Arrow group each; larger keys take ``cells``. The default, as most keys are small.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.geo import EARTH_M, cell, haversine_m, near_join, small_cells
from .components import components, reliable

#: Points of a key in one group's memory, at most.
CAP = 3000


def _near(metric: str, eps: float, a: str, b: str) -> tuple[Column, Column]:
    """Whether two points are near, and a distance to order by."""
    if metric == "metres":
        d = haversine_m(f"{a}lat", f"{a}lng", f"{b}lat", f"{b}lng")
        return d <= eps, d
    x, y = F.col(f"{a}lat") - F.col(f"{b}lat"), F.col(f"{a}lng") - F.col(f"{b}lng")
    d = x * x + y * y
    return d <= int(eps) * int(eps), d


def _pairs(left: DataFrame, right: DataFrame, metric: str, eps: float) -> DataFrame:
    """Near pairs of nodes of one key; ``left`` columns get ``a_``, ``right`` ones ``b_``. The left side meets its 3 x 3 cells."""
    a = left.select(*[F.col(c).alias(f"a_{c}") for c in left.columns])
    b = right.select(*[F.col(c).alias(f"b_{c}") for c in right.columns])
    near, d = _near(metric, eps, "a_", "b_")
    if metric == "metres":
        met = near_join(a.withColumn("_key", F.col("a_key")), b.withColumn("_key", F.col("b_key")), eps, ("a_lat", "a_lng"), ("b_lat", "b_lng"), ("_key",)).drop("_key")
        return met.withColumn("d", d)
    side, shift = int(eps), F.sequence(F.lit(-1), F.lit(1))
    a = a.withColumn("di", F.explode(shift)).withColumn("dj", F.explode(shift)).withColumn("ci", cell("a_lat", side) + F.col("di")).withColumn("cj", cell("a_lng", side) + F.col("dj"))
    b = b.withColumn("bi", cell("b_lat", side)).withColumn("bj", cell("b_lng", side))
    met = a.join(b, (F.col("a_key") == F.col("b_key")) & (F.col("ci") == F.col("bi")) & (F.col("cj") == F.col("bj")))
    return met.filter(near).withColumn("d", d).drop("ci", "cj", "di", "dj", "bi", "bj")


def _outline(core: DataFrame) -> DataFrame:
    """The cores of each cell that are first or last on their latitude, or on their longitude, in it."""
    own = ("key", "ci", "cj", "top")
    by_lat = core.groupBy(*own, "lat").agg(F.array(F.min("lng"), F.max("lng")).alias("x")).select(*own, "lat", F.explode(F.array_distinct("x")).alias("lng"))
    by_lng = core.groupBy(*own, "lng").agg(F.array(F.min("lat"), F.max("lat")).alias("x")).select(*own, F.explode(F.array_distinct("x")).alias("lat"), "lng")
    return by_lat.union(by_lng.select(by_lat.columns)).distinct().drop("ci", "cj")


def _grid(points: DataFrame, eps: float, min_pts: int, metric: str, collapse: bool) -> DataFrame:
    nodes = reliable(points.groupBy("key", "lat", "lng").agg(F.count(F.lit(1)).alias("w"), F.min("id").alias("node")))
    if collapse:
        if metric == "metres":
            ci, cj = small_cells("lat", "lng", eps)
        else:
            # Points of one such cell are within eps of each other: the side's diagonal is at most eps.
            side = max(1, int(eps / 2**0.5))
            ci, cj = cell("lat", side), cell("lng", side)
        placed = nodes.withColumn("ci", ci).withColumn("cj", cj)
        cells = ["key", "ci", "cj"]
        dense = placed.groupBy(*cells).agg(F.sum("w").alias("here"))
        marked = placed.join(dense, cells).withColumn("sure", F.col("here") >= min_pts).drop("here")
        sparse = _pairs(marked.filter(~F.col("sure")).select("key", "lat", "lng", "node"), nodes, metric, eps).groupBy(F.col("a_node").alias("node")).agg(F.sum("b_w").alias("n"))
        counted = marked.join(sparse, "node", "left").withColumn("core", F.col("sure") | (F.coalesce("n", F.lit(0)) >= min_pts)).filter("core").select(*cells, "lat", "lng", "node")
        core = reliable(counted.join(counted.groupBy(*cells).agg(F.min("node").alias("top")), cells))
        outline = reliable(_outline(core))
        links = _pairs(outline, outline, metric, eps).filter("a_top > b_top").select(F.col("a_top").alias("src"), F.col("b_top").alias("dst")).distinct()
        tops = components(links.union(core.select(F.col("top").alias("src"), F.col("top").alias("dst")).distinct()))
        # A cell's top is its smallest core, so the smallest top of a component is its smallest core.
        label = core.join(tops.withColumnRenamed("node", "top"), "top").select("key", "lat", "lng", "node", F.col("component").alias("label"))
    else:
        near = _pairs(nodes, nodes, metric, eps)
        counts = near.groupBy(F.col("a_node").alias("node")).agg(F.sum("b_w").alias("n"))
        core = reliable(nodes.join(counts.filter(F.col("n") >= min_pts), "node").select("key", "lat", "lng", "w", "node"))
        links = _pairs(core, core, metric, eps).filter("a_node >= b_node").select(F.col("a_node").alias("src"), F.col("b_node").alias("dst"))
        label = core.join(components(links), "node").select("key", "lat", "lng", "node", F.col("component").alias("label"))
    label = reliable(label)
    rest = nodes.join(label.select("node"), "node", "left_anti")
    border = _pairs(rest, label.select("key", "lat", "lng", "label"), metric, eps)
    border = border.groupBy(F.col("a_key").alias("key"), F.col("a_lat").alias("lat"), F.col("a_lng").alias("lng")).agg(F.min(F.struct("d", "b_label")).alias("best"))
    known = label.select("key", "lat", "lng", "label", F.lit(True).alias("core")).union(border.select("key", "lat", "lng", "best.b_label", F.lit(False)))
    return points.join(known, ["key", "lat", "lng"], "left").select("key", "id", "lat", "lng", "label", F.coalesce("core", F.lit(False)).alias("core"))


def _in_memory(eps: float, min_pts: int, metric: str):
    def run(table: pa.Table) -> pa.Table:
        lat, lng, ids = (np.array(table.column(c), np.int64) for c in ("lat", "lng", "id"))
        n = len(ids)
        order = np.argsort(ids, kind="stable")
        lat, lng, ids = lat[order], lng[order], ids[order]
        if metric == "metres":
            a, b = np.radians(lat / 1e6), np.radians(lng / 1e6)
            h = np.sin((a[:, None] - a) / 2) ** 2 + np.cos(a)[:, None] * np.cos(a) * np.sin((b[:, None] - b) / 2) ** 2
            d = np.round(2 * EARTH_M * np.arcsin(np.sqrt(np.minimum(h, 1))), 1)
            near = d <= eps
        else:
            d = (lat[:, None] - lat) ** 2 + (lng[:, None] - lng) ** 2
            near = d <= int(eps) ** 2
        core = near.sum(1) >= min_pts
        label = np.full(n, -1, np.int64)
        for seed in np.flatnonzero(core).tolist():
            if label[seed] < 0:
                label[seed] = seed
                queue = [seed]
                while queue:
                    found = np.flatnonzero(near[queue.pop()] & core & (label < 0))
                    label[found] = seed
                    queue += found.tolist()
        cores = np.flatnonzero(core)
        for i in np.flatnonzero(~core).tolist():
            found = cores[near[i][cores]]
            if len(found):
                label[i] = label[found[np.lexsort((label[found], d[i][found]))[0]]]
        names = [int(ids[x]) if x >= 0 else None for x in label.tolist()]
        key = table.column("key").take(pa.array(order))
        return pa.table([key, pa.array(ids), pa.array(lat), pa.array(lng), pa.array(names, pa.int64()), pa.array(core)], names=["key", "id", "lat", "lng", "label", "core"])

    return run


def dbscan(points: DataFrame, eps: float = 300, min_pts: int = 5, metric: str = "degrees", plan: str = "grouped", cap: int = CAP) -> DataFrame:
    """``key, id, lat, lng, label, core`` for every row of ``points(key, id, lat, lng)``, ids being unique.

    ``eps`` is in micro-degrees for ``metric='degrees'``, where latitude and longitude count alike, and in metres for ``'metres'``.
    """
    points = points.select("key", "id", "lat", "lng")
    if plan in ("grid", "cells"):
        return _grid(points, eps, min_pts, metric, plan == "cells")
    schema = points.schema
    kinds = f"key {schema['key'].dataType.simpleString()}, id long, lat long, lng long, label long, core boolean"
    sizes = points.groupBy("key").agg(F.count(F.lit(1)).alias("n"))
    large = reliable(sizes.filter(F.col("n") > cap).select("key"))
    if large.isEmpty():
        return points.groupBy("key").applyInArrow(_in_memory(eps, min_pts, metric), kinds)
    small = points.join(large, "key", "left_anti").groupBy("key").applyInArrow(_in_memory(eps, min_pts, metric), kinds)
    return small.unionByName(_grid(points.join(large, "key", "left_semi"), eps, min_pts, metric, True))
