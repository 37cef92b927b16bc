"""The nearest station without rows for all pairs of a city."""

import random

from pyspark.sql import functions as F

from geoaddress.functions.geo import haversine_m
from geoaddress.operators import apps


def _all_pairs(coords, addresses, stations):
    s = stations.select("station_id", "city", F.col("lat_e6").alias("s_lat"), F.col("lng_e6").alias("s_lng"))
    d = haversine_m("lat_e6", "lng_e6", "s_lat", "s_lng")
    return coords.join(addresses, "addr_id").join(s, "city").groupBy("addr_id").agg(F.min_by("station_id", F.struct(d.isNull(), d, F.col("station_id"))).alias("station_id"))


def _tables(spark):
    r = random.Random(4)
    # Some stations share a spot or are within a tenth of a metre, some are beyond the antimeridian or at a pole.
    spots = [(20_000_000 + r.randrange(30_000), 100_000_000 + r.randrange(30_000)) for _ in range(40)]
    stations = [(i, "near", a + r.randrange(2), b + r.randrange(2)) for i, (a, b) in enumerate(spots * 3)]
    stations += [(500 + i, "globe", r.randrange(-90_000_000, 90_000_001), r.randrange(-180_000_000, 180_000_001)) for i in range(60)] + [(600, "globe", 90_000_000, 0), (601, "globe", 0, -179_999_999)]
    addresses = [(i, ("near", "globe", "none")[i % 10 // 4]) for i in range(600)]
    coords = [(i, *((r.choice(spots) if i % 3 else (20_000_000 + r.randrange(30_000), 190_000_000 - r.randrange(90_000_000))) if c == "near" else (r.randrange(-90_000_000, 90_000_001), r.choice([179_999_999, r.randrange(-180_000_000, 180_000_001)])))) for i, c in addresses]
    coords[0] = (0, None, 5)
    return spark.createDataFrame(coords, "addr_id long, lat_e6 long, lng_e6 long"), spark.createDataFrame(addresses, "addr_id long, city string"), spark.createDataFrame(stations, "station_id long, city string, lat_e6 long, lng_e6 long")


def test_nearest_station(spark, monkeypatch):
    tables = _tables(spark)
    want = dict(map(tuple, _all_pairs(*tables).collect()))
    assert want[0] == 0 and len(want) == 480
    assert dict(map(tuple, apps.dispatch(*tables).collect())) == want
    monkeypatch.setattr(apps, "PLACES", 50)
    monkeypatch.setattr(apps, "STATIONS", 30)
    monkeypatch.setattr(apps, "MATRIX", 200)
    assert dict(map(tuple, apps.dispatch(*tables).collect())) == want


def test_few_pairs_become_rows(spark):
    """Rows between the cogroup and the aggregation: all pairs would be 240 times 120 in one city alone."""
    out = apps.dispatch(*_tables(spark))
    out.collect()
    nodes, most = [out._jdf.queryExecution().executedPlan()], 0
    while nodes:
        plan = nodes.pop()
        if plan.metrics().contains("numOutputRows"):
            most = max(most, plan.metrics().apply("numOutputRows").value())
        for part in ("executedPlan", "plan"):
            if plan.getClass().getSimpleName() in ("AdaptiveSparkPlanExec", "ShuffleQueryStageExec", "BroadcastQueryStageExec", "ResultQueryStageExec") and hasattr(plan, part):
                try:
                    nodes.append(getattr(plan, part)())
                except Exception:
                    continue
        children = plan.children()
        nodes += [children.apply(i) for i in range(children.size())]
    assert 0 < most < 5000
