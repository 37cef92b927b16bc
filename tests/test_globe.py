"""Near joins anywhere on the globe, means below zero, and dense cells."""

import math
import random
import time

import pytest
from pyspark.sql import functions as F

from geoaddress.functions.geo import EARTH_M, mean_of, near_join
from geoaddress.operators import baselines
from geoaddress.operators.dbscan import dbscan


def _metres(a, b):
    x, y = (math.radians((q - p) / 1e6) for p, q in zip(a, b))
    h = math.sin(x / 2) ** 2 + math.cos(math.radians(a[0] / 1e6)) * math.cos(math.radians(b[0] / 1e6)) * math.sin(y / 2) ** 2
    return round(2 * EARTH_M * math.asin(math.sqrt(min(h, 1))), 1)


@pytest.mark.parametrize("centre", [(0, 0), (30_000_000, 179_999_900), (-61_000_000, -180_000_000), (78_500_000, 15_000_000), (89_999_000, 4_000_000), (-90_000_000, 0), (-33_000_000, -70_000_000)])
def test_near_join_anywhere(spark, centre):
    rnd = random.Random(centre[0])
    wide = min(180.0, 0.01 / max(math.cos(math.radians(centre[0] / 1e6)), 1e-6))

    def spot():
        lat = max(-90_000_000, min(90_000_000, centre[0] + rnd.randint(-6000, 6000)))
        return lat, (centre[1] + round(rnd.uniform(-wide, wide) * 1e6) + 180_000_000) % 360_000_000 - 180_000_000

    rows = [(i, *spot()) for i in range(160)]
    a = spark.createDataFrame(rows, "a long, la long, lo long")
    b = spark.createDataFrame(rows, "b long, lb long, lp long")
    got = near_join(a, b, 300, ("la", "lo"), ("lb", "lp")).select("a", "b").collect()
    want = {(x[0], y[0]) for x in rows for y in rows if _metres(x[1:], y[1:]) <= 300}
    assert len(got) == len(want) > len(rows) and {tuple(r) for r in got} == want


def test_mean_of_negative_values(spark):
    rows = [(-7, 2), (7, 2), (-6, 4), (-1, 3), (0, 1), (-5, 2), (5, 2)]
    got = spark.createDataFrame(rows, "t long, n long").select("t", "n", mean_of("t", "n").alias("m")).collect()
    assert [r.m for r in got] == [(2 * t + n) // (2 * n) for t, n in rows]


@pytest.mark.parametrize("metric,eps", [("degrees", 300), ("metres", 40)])
def test_plans_agree_far_from_the_equator(spark, metric, eps):
    rnd = random.Random(4)
    rows = []
    for k, (lat, lng) in enumerate([(-70_000_000, -180_000_000), (60_500_000, 20_000_000), (0, 0)]):
        for _ in range(250):
            spread = rnd.choice((150, 900, 4000))
            rows.append((f"k{k}", len(rows), lat + rnd.randint(-spread, spread), max(lng, -180_000_000 + 4000) + rnd.randint(-spread, spread)))
    points = spark.createDataFrame(rows, "key string, id long, lat long, lng long")
    by = {plan: {r.id: (r.label, r.core) for r in dbscan(points, eps, metric=metric, plan=plan).collect()} for plan in ("grouped", "grid", "cells")}
    assert by["grid"] == by["grouped"] == by["cells"]


def test_dense_cells_cost_their_outline(spark):
    """One key with a third of all rows in a few cells: work in proportion to its positions, not to their pairs."""
    points = spark.range(100_000).select(F.lit("k").alias("key"), "id", F.expr("(id * 7919) % 400").alias("lat"), F.expr("(id * 104729) div 400 % 400").alias("lng"))
    start = time.time()
    got = dbscan(points, plan="cells").agg(F.countDistinct("label").alias("n"), F.count_if("core").alias("cores")).first()
    assert (got.n, got.cores) == (1, 100_000) and time.time() - start < 90


def test_linkage_of_large_addresses(spark):
    """Beyond the cap the distances are worked out anew instead of kept, with the same result."""
    rnd = random.Random(2)
    rows = [(k, k * 1000 + i, rnd.randint(0, 6000), rnd.randint(0, 6000)) for k in (1, 2, 3) for i in range(70)]
    rows += [(1, 5000 + i, 3000, 3000) for i in range(6)]
    points = spark.createDataFrame(rows, "addr_id long, id long, lat long, lng long")
    for kind in ("complete", "average"):
        want = {tuple(r) for r in baselines.linkage(points, kind, 150).collect()}
        assert want == {tuple(r) for r in baselines.linkage(points, kind, 150, cap=5).collect()} and len(want) == 3
