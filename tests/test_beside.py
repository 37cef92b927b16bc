"""The interval join of two streams: each pair once, and keyed by bins of time besides the courier."""

import random

from pyspark.sql import functions as F

from geoaddress.streaming import online


def test_beside_is_keyed_by_time(spark, tmp_path):
    rnd = random.Random(3)
    edge, base = 1_200_000_000, 1_200_000_000 * 1000
    reports = [(i, i % 3, base + rnd.choice([0, edge, 2 * edge, -edge]) + rnd.randint(-200, 200) * 1_000_000) for i in range(40)]
    points = [(c, base + t * 15_000_000, t, c) for c in range(3) for t in range(-90, 170)] + [(0, base + edge - 1, 1, 1), (0, base + edge, 2, 2)]
    spark.createDataFrame(reports, "event_id long, courier_id long, us long").coalesce(1).write.parquet(f"{tmp_path}/r")
    spark.createDataFrame(points, "courier_id long, t_us long, lat_e6 long, lng_e6 long").coalesce(1).write.parquet(f"{tmp_path}/p")
    r = spark.readStream.schema("event_id long, courier_id long, us long").parquet(f"{tmp_path}/r").withColumn("ts", F.timestamp_micros("us")).withWatermark("ts", "2 hours")
    p = spark.readStream.schema("courier_id long, t_us long, lat_e6 long, lng_e6 long").parquet(f"{tmp_path}/p").withColumn("ts", F.timestamp_micros("t_us")).withWatermark("ts", "2 hours")
    met = online.beside(r, p)
    got = sorted(tuple(x) for x in online.run_to_table(met).collect())
    want = sorted((e, t, a, b) for e, c, us in reports for k, t, a, b in points if k == c and abs(t - us) <= 120_000_000)
    assert (len(got), set(got) - set(want), set(want) - set(got), len(want) > 100) == (len(want), set(), set(), True)
    plan = met._jdf.queryExecution().analyzed().toString()
    assert "(r_bin" in plan and "= p_bin" in plan
