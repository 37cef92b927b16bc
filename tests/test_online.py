"""The online mode, the entry for a user's own frames, sinks, and what must never be shown."""

import json
import os

import pytest

SF = "/root/testdata/sf0.001"
given = pytest.mark.skipif(not os.path.isdir(SF), reason="the given tables are not here")


@pytest.fixture(scope="module")
def world(spark):
    from geoaddress.plans.pipeline import World

    return World.of(spark, SF)


def _rows(df):
    return sorted(map(tuple, df.collect()))


@given
def test_replay_gives_the_batch_coordinates(spark, world):
    from geoaddress.streaming import online

    want = _rows(world.infer())
    folder, tracks = online.replay_folder(spark, world.view("reports_dense"), 3), world.view("tracks_dense")
    base = f"{spark.sparkContext.getCheckpointDir()}/twice"
    assert _rows(online.infer(spark, folder, tracks, world.addresses(), base=base)) == want
    # The last batch runs again: the same version is written again. A restart has nothing left to do.
    last = max(int(r[0]) for r in spark.read.parquet(f"{base}/reports").select("batch").distinct().collect())
    again = spark.read.parquet(f"{base}/reports/batch={last}")
    again = spark.createDataFrame(again.collect(), again.schema)
    online.infer_batch(spark, base, last, again, tracks, world.addresses())
    assert _rows(online.current(spark, base)) == want
    assert _rows(online.infer(spark, folder, tracks, world.addresses(), base=base)) == want


@given
def test_infer_on_own_frames(spark, world):
    from geoaddress.plans.pipeline import infer

    reports, tracks, addresses = world.reports(), world.view("tracks_dense"), world.addresses()
    assert _rows(infer(reports, tracks, addresses)) == _rows(world.infer())
    assert _rows(infer(reports, tracks, addresses, everywhere=True)) == _rows(world.infer_all())
    with pytest.raises(ValueError, match="reports lack"):
        infer(reports.drop("rep_us"), tracks, addresses)
    with pytest.raises(ValueError, match="tagger"):
        infer(reports, tracks, addresses.select("addr_id", "text")).count()
    by_text = infer(reports, tracks, world.view("noisy_addresses"), tagger=world.tagger())
    from dataclasses import replace

    from geoaddress.plans.params import DEFAULT

    assert {r.addr_id for r in by_text.collect()} == {r.addr_id for r in world.infer(replace(DEFAULT, names="tagged")).collect()}


@given
def test_taggers_on_unseen_irregular_texts(spark):
    from geoaddress.plans import catalogue

    for name in ("crf_noisy", "hmm_noisy"):
        row = catalogue.queries()[name](spark, SF).first()
        assert row.f1 > 0.95 and row.token_accuracy > 0.95, name


@given
def test_couriers_are_never_regions(spark, world):
    from geoaddress.plans import catalogue

    couriers = {str(r[0]) for r in world.reports().select("courier_id").distinct().collect()}
    for name in ("abnormal_rates", "reporting_bias", "w08", "stream_abnormal_tumbling"):
        rows = catalogue.queries()[name](spark, SF)
        assert "courier_id" not in rows.columns and not couriers & {r.region for r in rows.select("region").collect()}, name


def test_late_events_survive_a_restart(spark, tmp_path):
    from geoaddress.sources.schemas import REPORTS
    from geoaddress.streaming import online

    hour = 3_600_000_000

    def add(number, times):
        rows = [(number * 100 + i, 0, 1, 1, t * hour, 0, 0, "", "") for i, t in enumerate(times)]
        spark.createDataFrame(rows, REPORTS).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")

    base = f"{tmp_path}/base"
    add(1, [10, 11])
    assert online.late_events(spark, f"{tmp_path}/in", base=base).count() == 0
    add(2, [8, 12, 10])
    assert [r.rep_us // hour for r in online.late_events(spark, f"{tmp_path}/in", base=base).collect()] == [8]
    # Nothing was ever written: an empty table, not an error.
    os.makedirs(f"{tmp_path}/none")
    assert online.late_events(spark, f"{tmp_path}/none").count() == 0
    assert online.run_to_table(online.trips(online.preprocess(spark, f"{tmp_path}/none"))).count() == 0


def test_sinks(spark, tmp_path):
    from geoaddress.sources import sinks

    rows = [(i, f"city{i % 3}", -1_500_000 + i, 2_000_001) for i in range(30)] + [(99, "city0", None, None)]
    coords = spark.createDataFrame(rows, "addr_id long, city string, lat_e6 long, lng_e6 long")
    sinks.write_by_city(coords, f"{tmp_path}/book")
    sinks.write_by_city(coords.filter("city = 'city1' AND addr_id < 5"), f"{tmp_path}/book")
    back = spark.read.parquet(f"{tmp_path}/book")
    assert back.groupBy("city").count().orderBy("city").collect() == [("city0", 11), ("city1", 2), ("city2", 10)]
    features = [json.loads(r.feature) for r in sinks.geojson(coords, "addr_id", "city").collect()]
    assert features[0] == {"type": "Feature", "geometry": {"type": "Point", "coordinates": [2.000001, -1.5]}, "properties": {"addr_id": 0, "city": "city0"}} and features[-1]["geometry"] is None
    assert coords.select(sinks.wkt().alias("w")).first().w == "POINT (2.000001 -1.500000)"
    track = spark.createDataFrame([(i % 4, i, 0, 0) for i in range(40)], "courier_id long, t_us long, lat_e6 long, lng_e6 long")
    sinks.write_bucketed(track, "bucketed_points", 4)
    plan = spark.table("bucketed_points").groupBy("courier_id").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and spark.table("bucketed_points").count() == 40
    spark.sql("DROP TABLE bucketed_points")


def test_nmea(spark, tmp_path):
    from geoaddress.sources import sinks

    def line(body):
        value = 0
        for c in body:
            value ^= ord(c)
        return f"${body}*{value:02X}"

    good = line("GPRMC,123519.50,A,4807.038,N,01131.000,W,022.4,084.4,230324,003.1,W")
    (tmp_path / "log.txt").write_text("\n".join([good, good.replace("4807", "4808"), line("GPRMC,000000,V,,,,,,,010124,,"), line("GPGGA,1"), "$GPRMC,broken", ""]))
    got = sinks.read_nmea(spark, str(tmp_path / "log.txt")).collect()
    assert [(r.t_us, r.lat_e6, r.lng_e6, r.valid) for r in got][0] == (1711197319_500000, 48117300, -11516667, True)
    assert [r.valid for r in got] == [True, False, False, False]


def test_runs_of_an_automaton():
    """The longest common run with any other text, by comparing all substrings."""
    import random

    from geoaddress.operators.text_index import Runs

    rnd = random.Random(4)
    for _ in range(150):
        texts = ["".join(rnd.choice("abc") for _ in range(rnd.randint(0, 14))) for _ in range(rnd.randint(1, 8))]
        texts += texts[:1]
        ids = rnd.sample(range(50), len(texts))
        runs = Runs(ids, texts)
        for own, text in [*zip(ids, texts), (99, "cabba")]:
            best = (0, -1)
            for other, y in sorted(zip(ids, texts)):
                n = max((j - i for i in range(len(text)) for j in range(i + 1, len(text) + 1) if text[i:j] in y), default=0)
                if other != own and n > best[0]:
                    best = (n, other)
            assert runs.best(text, own) == best


