"""Worked cases of clustering, trips, sequences, stays, ranking and texts, with literal expectations."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from geoaddress.functions import text
from geoaddress.functions.geo import cell, haversine_m
from geoaddress.operators import apps, baselines, metrics, place_book, ranking, stays, visit_graph
from geoaddress.operators.components import components
from geoaddress.operators.dbscan import dbscan

MIN = 60_000_000


def _points(spark, rows):
    return spark.createDataFrame(rows, "key string, id long, lat long, lng long")


def _labels(df):
    return {r.id: (r.label, r.core) for r in df.collect()}


@pytest.mark.parametrize("plan", ["grid", "cells", "grouped"])
def test_dbscan_cases(spark, plan):
    rows = []
    # Four points are too few, five are a cluster, one at exactly eps belongs to it.
    rows += [("four", i, 1000, 1000 + i) for i in range(4)]
    rows += [("five", 10 + i, 5000, 5000 + i) for i in range(5)] + [("five", 15, 5000, 5004 + 300), ("five", 16, 5000, 5004 + 301 + 300)]
    # Equal positions count one by one.
    rows += [("equal", 20 + i, 7, 7) for i in range(5)]
    # A border point between two clusters goes to the nearer core, then to the smaller label.
    rows += [("border", 30 + i, 0, 0) for i in range(5)] + [("border", 40 + i, 0, 600) for i in range(5)] + [("border", 50, 0, 300), ("tie", 90, -5, -400)]
    got = _labels(dbscan(_points(spark, rows), plan=plan))
    assert {got[i] for i in range(4)} == {(None, False)}
    assert {got[10 + i][0] for i in range(6)} == {10} and got[15] == (10, False) and got[16][0] is None
    assert {got[20 + i] for i in range(5)} == {(20, True)}
    assert got[50] == (30, True) or got[50] == (30, False)
    assert got[90] == (None, False)


def test_dbscan_plans_agree_on_random_points(spark):
    rnd = random.Random(5)
    rows = [(f"k{i % 4}", i, rnd.randint(-2500, 2500) // (1 + i % 3), rnd.randint(-2500, 2500) // (1 + i % 3)) for i in range(900)]
    points = _points(spark, rows)
    want = _labels(dbscan(points, plan="grouped"))
    assert _labels(dbscan(points, plan="grid")) == want
    assert _labels(dbscan(points, plan="cells")) == want
    # Keys over the cap leave the in-memory plan, with the same result, whatever the partitions.
    assert _labels(dbscan(points.repartition(7), plan="grouped", cap=100)) == want
    assert dbscan(points.limit(0)).count() == 0


def test_centres_take_the_most_populous_cluster(spark):
    rows = [("a", i, 100, 100) for i in range(5)] + [("a", 10 + i, 9000, 9000 + i) for i in range(6)] + [("b", 20 + i, 0, 0) for i in range(5)] + [("b", 30 + i, 5000, 0) for i in range(5)] + [("c", 40, 1, 1)]
    got = {r.key: (r.lat_e6, r.lng_e6, r.n_points) for r in place_book.centres(dbscan(_points(spark, rows))).collect()}
    assert got == {"a": (9000, 9003, 6), "b": (0, 0, 5)}


def test_components_of_paths_cycles_and_hubs(spark):
    edges = [(i, i + 1) for i in range(30)] + [(100, 101), (101, 102), (102, 100)] + [(500, 600 + i) for i in range(50)] + [(9, 9), (700, 700)]
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "src long, dst long")).collect()}
    assert {got[i] for i in range(31)} == {0} and {got[100], got[101], got[102]} == {100} and {got[600 + i] for i in range(50)} == {500} and got[700] == 700
    assert components(spark.createDataFrame([], "src long, dst long")).count() == 0
    # Hubs above the bound are salted, with the same result.
    rnd = random.Random(3)
    edges = [(rnd.choice((5, 7)), 1000 + rnd.randrange(3000)) for _ in range(4000)] + [(1000, 9000), (9000, 4)]
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "src long, dst long")).collect()}
    top = {n: n for e in edges for n in e}

    def find(n):
        while top[n] != n:
            n = top[n]
        return n

    for x, y in edges:
        x, y = sorted((find(x), find(y)))
        top[y] = x
    assert got == {n: find(n) for n in top}


def _visits(spark, rows):
    return spark.createDataFrame([(c, e, a, t * MIN, 0, 0, e) for c, e, a, t in rows], "courier_id long, event_id long, addr_id long, rep_us long, rep_lat_e6 long, rep_lng_e6 long, order_id long")


def test_trips_cut_at_the_gap(spark):
    rows = [(1, 1, 1, 0), (1, 2, 2, 179), (1, 3, 1, 179 + 180), (1, 4, 4, 1439), (1, 5, 5, 1445), (2, 6, 1, 5)]
    want = {1: (1, 1), 2: (1, 2), 3: (2, 1), 4: (3, 1), 5: (3, 2), 6: (1, 1)}
    for bounded in (True, False):
        got = visit_graph.trips(_visits(spark, rows), bounded=bounded)
        assert {r.event_id: (r.trip_no, r.stop_no) for r in got.collect()} == want
    shape = {(r.courier_id, r.trip_no): r.is_path for r in visit_graph.shape(visit_graph.trips(_visits(spark, [(1, 1, 1, 0), (1, 2, 2, 1), (1, 3, 1, 2), (2, 4, 1, 0), (2, 5, 2, 1)]))).collect()}
    assert shape == {(1, 1): False, (2, 1): True}
    sessions = visit_graph.trips_session(_visits(spark, rows))
    assert sorted((r.courier_id, r.n_visits) for r in sessions.collect()) == [(1, 1), (1, 2), (1, 2), (2, 1)]


def test_sequences_and_their_classes(spark):
    # Stops: known 1, unknown 2, known 3 (reported far away), unknown 4, known 5; the last gap is the bound itself.
    rows = [(1, 1, 1, 0), (1, 2, 2, 10), (1, 3, 3, 20), (1, 4, 4, 30), (1, 5, 5, 30 + 120)]
    tripped = visit_graph.trips(_visits(spark, rows))
    book = spark.createDataFrame([(1, 0, 0), (3, 90000, 0), (5, 0, 0)], "addr_id long, lat_e6 long, lng_e6 long")
    noted = visit_graph.annotate(tripped, book)
    all_ = {r.b_event: (r.a_event, r.c_event, r.seq_class) for r in visit_graph.sequences(noted).collect()}
    assert all_ == {2: (1, 3, 2)}
    wide = {r.b_event: (r.a_event, r.c_event, r.seq_class) for r in visit_graph.sequences(noted, 180, classes=(1,)).collect()}
    assert wide == {2: (1, 5, 1), 4: (1, 5, 1)}
    assert {(r.b_event, r.a_event, r.c_event) for r in visit_graph.sequences(noted, 180, "all").collect()} == {(2, 1, 3), (2, 1, 5), (4, 1, 5), (4, 3, 5)}
    assert {(r.b_event, r.seq_class) for r in visit_graph.sequences(noted, 180, "adjacent").collect()} == {(2, 2), (4, 2)}


def test_stays_walk_from_anchor_to_anchor(spark):
    def track(points):
        return spark.createDataFrame([(1, 0, 10**12, t * 1_000_000, lat, 0) for t, lat in points], "courier_id long, a_us long, c_us long, t_us long, lat_e6 long, lng_e6 long")

    walk = track([(0, 0), (60, 500), (120, 300), (200, 5000), (260, 5200), (300, 5100), (310, 20000)])
    got = [(r.t_in // 1_000_000, r.t_out // 1_000_000, r.lat_e6, r.n_points) for r in stays.detect(walk).orderBy("stay_no").collect()]
    assert got == [(0, 120, 267, 3)]
    assert [(r.t_in // 1_000_000, r.n_points) for r in stays.detect(walk, min_dwell_s=100).orderBy("stay_no").collect()] == [(0, 3), (200, 3)]
    assert stays.detect(track([(5, 1)])).count() == 0 and stays.detect(track([])).count() == 0
    assert stays.detect(track([(0, 0), (200, 0)]), algo="islands").first().n_points == 2


def test_shared_stays(spark):
    rows = [(7, 1, 1, 0, 0, 9), (7, 2, 1, 300, 0, 9), (7, 1, 2, 50000, 0, 9), (8, 3, 1, 0, 0, 9)]
    own = spark.createDataFrame(rows, "b_addr long, b_event long, stay_no long, lat_e6 long, lng_e6 long, dwell_us long")
    got = {(r.b_addr, r.b_event, r.stay_no): r.support for r in stays.shared(own).collect()}
    # Two sequences share a stay and the third stay is private; the other address shares none and keeps all.
    assert got == {(7, 1, 1): 2, (7, 2, 1): 2, (8, 3, 1): 1}


def test_ranking_prefers_the_longer_common_run(spark):
    addresses = spark.createDataFrame([(1, "North City, Oak Tower Gym"), (2, "North City, Oak Building"), (3, "North City, Elm Market")], "addr_id long, text string")
    cand = spark.createDataFrame([(1, 10, 1, 0, 0, 5, 1), (1, 10, 2, 50000, 0, 9, 2)], "b_addr long, b_event long, stay_no long, lat_e6 long, lng_e6 long, dwell_us long, support long")
    book = spark.createDataFrame([(2, 100, 0), (3, 50100, 0)], "addr_id long, lat_e6 long, lng_e6 long")
    ranked = ranking.rank(ranking.describe(cand, book, addresses), addresses)
    picked = ranking.pick(ranked).first()
    assert (picked.addr_id, picked.lat_e6, picked.score) == (1, 0, len("north city oak "))


def _runs(a, b):
    return max((j - i for i in range(len(a)) for j in range(i + 1, len(a) + 1) if a[i:j] in b), default=0)


def _sub(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        now = [0]
        for j, y in enumerate(b):
            now.append(row[j] + 1 if x == y else max(row[j + 1], now[-1]))
        row = now
    return row[-1]


def test_longest_common_runs(spark):
    rnd = random.Random(7)
    pairs = [("", ""), ("", "a"), ("a", ""), ("abc", "abc"), ("é楼a", "x楼a"), ("aab", "ab")] + [("".join(rnd.choice("abc") for _ in range(rnd.randint(0, 25))), "".join(rnd.choice("abc") for _ in range(rnd.randint(0, 25)))) for _ in range(200)]
    rows = spark.createDataFrame(pairs, "a string, b string").select("a", "b", text.lcs_contiguous("a", "b").alias("run"), text.lcs_subsequence("a", "b").alias("sub"), text.lcs_long("a", "b").alias("long"))
    for r in rows.collect():
        assert r.run == r.long == _runs(r.a, r.b)
        assert r.sub == _sub(r.a, r.b) and r.run <= r.sub <= min(len(r.a), len(r.b))


def test_normalised_text_and_functions(spark):
    row = spark.createDataFrame([("  ＡＢ，Road　7;; x ", None)], "a string, b string").select(text.normalised("a").alias("a"), text.normalised("b").alias("b")).first()
    assert (row.a, row.b) == ("ab road 7 x", "")
    text.register(spark)
    got = spark.sql("SELECT lcs_long('abcd', 'xbcy') AS a, haversine_m(0, 0, 1000000, 0) AS d, cell_id(-1, 300) AS c, mix(5, 1) AS m").first()
    assert (got.a, got.c) == (2, -1) and abs(got.d - 111194.9) < 0.2 and got.m == ((5 + 7919) % 2147483647 * 48271 % 2147483647) * 16807 % 2147483647


def test_table_functions_and_aggregates(spark):
    text.register(spark)
    got = spark.sql("SELECT ci, cj FROM cells_around(-1, 650, 300)").collect()
    assert {tuple(r) for r in got} == {(i, j) for i in (-2, -1, 0) for j in (1, 2, 3)}
    assert spark.sql("SELECT * FROM cells_around(CAST(NULL AS BIGINT), 1, 300)").count() == 0
    assert [tuple(r) for r in spark.sql("SELECT * FROM segment_points(0, 0, 10, -4, 2)").collect()] == [(0, 0, 0), (1, 5, -2), (2, 10, -4)]
    rnd = random.Random(1)
    rows = [(i % 3, i, rnd.randint(-50, 50), rnd.randint(-50, 50)) for i in range(60)]
    spark.createDataFrame(rows, "k int, id long, lat long, lng long").createOrReplaceTempView("spots")
    want = {}
    for k in range(3):
        own = [r for r in rows if r[0] == k]
        want[k] = min((sum(abs(a[2] - b[2]) + abs(a[3] - b[3]) for b in own), a[1]) for a in own)[1]
    assert {r.k: r.m for r in spark.sql("SELECT k, medoid(id, lat, lng) AS m FROM spots GROUP BY k").collect()} == want


def test_gazetteer_of_any_size(spark):
    from geoaddress.operators.tagger import rules

    addresses = spark.createDataFrame([(1, "North, Park Tower, Unit 3"), (2, "Elm"), (3, None), (4, "x ab y")], "addr_id long, text string")
    names = spark.createDataFrame([("park tower",), ("ark tow",), ("Tower",), ("ab",), ("",), (None,), ("elm",)], "name string")
    assert {r.addr_id: r.poi for r in rules.gazetteer(addresses, names).collect()} == {1: "park tower", 2: "elm", 4: "ab"}


def test_distance_and_cells(spark):
    row = spark.range(1).select(haversine_m(F.lit(0), F.lit(0), F.lit(2700), F.lit(0)).alias("d"), cell(F.lit(-300), 300).alias("a"), cell(F.lit(-301), 300).alias("b")).first()
    assert abs(row.d - 300.2) < 0.2 and (row.a, row.b) == (-1, -2)


def test_accuracy_is_strict_and_over_inferred(spark):
    addresses = spark.createDataFrame([(i,) for i in range(4)], "addr_id long")
    truth = spark.createDataFrame([(i, 0, 0) for i in range(4)], "addr_id long, true_lat_e6 long, true_lng_e6 long")
    coords = spark.createDataFrame([(0, 0, 0), (1, 4000, 0)], "addr_id long, lat_e6 long, lng_e6 long")
    r = metrics.accuracy(metrics.errors(addresses, coords, truth)).first()
    assert (r.n_all, r.n_inferred, r.recall, r.acc_300, r.acc_500) == (4, 2, 0.5, 0.5, 1.0)
    assert metrics.accuracy(metrics.errors(addresses, coords.limit(0), truth)).first().acc_300 is None


def test_linkage_and_medoid(spark):
    points = spark.createDataFrame([(1, i, 500 * i, 0) for i in range(5)] + [(1, 9, 90000, 0)], "addr_id long, id long, lat long, lng long")
    assert baselines.linkage(points, "single").first().lat_e6 == 1000
    assert baselines.linkage(points, "complete").first().lat_e6 == 250
    reports = spark.createDataFrame([(1, 1, 0, 0, 1), (1, 2, 10, 0, 2), (1, 3, 90, 0, 3)], "addr_id long, event_id long, rep_lat_e6 long, rep_lng_e6 long, rep_us long")
    assert {p: baselines.last_report(reports, p).first().lat_e6 for p in ("latest", "first", "mean", "medoid")} == {"latest": 90, "first": 0, "mean": 33, "medoid": 10}


def test_privacy(spark):
    df = spark.createDataFrame([(1, 7 * 3600_000_000), (2, 9 * 3600_000_000)], "courier_id long, t_us long")
    assert [r.courier_id for r in apps.work_hours(df).collect()] == [2]
    assert len({r.courier_id for r in apps.pseudonymised(df, ["courier_id"], "s").collect()}) == 2
    assert apps.without_optout(df, df.filter("courier_id = 1")).count() == 1


def test_crf_gradient_and_decoding():
    from geoaddress.operators.tagger import crf

    random_ = np.random.default_rng(0)
    unary, move, start = random_.normal(size=(4, crf.T)), random_.normal(size=(crf.T, crf.T)), random_.normal(size=crf.T)
    gold = np.array([0, 3, 4, 2])
    base, gu, gm, gs = crf.chain_gradient(unary, move, start, gold)
    for array, grad in ((unary, gu), (move, gm), (start, gs)):
        at = tuple(random_.integers(0, s) for s in array.shape)
        array[at] += 1e-5
        assert abs((crf.chain_gradient(unary, move, start, gold)[0] - base) / 1e-5 - grad[at]) < 1e-3
        array[at] -= 1e-5
    best = crf.best_path(unary, move, start)
    score = lambda p: start[p[0]] + sum(unary[i, t] for i, t in enumerate(p)) + sum(move[a, b] for a, b in zip(p, p[1:]))
    assert all(score(best) >= score(random_.integers(0, crf.T, 4)) for _ in range(500))
    net = crf.Lstm3(hidden=3, embed=3, words=20)
    out, memory = net.forward(["a", "b", "c"])
    target = random_.normal(size=out.shape)
    grads = net.backward(memory, target)
    for name in ("e", "w0", "w1", "w2", "b1", "o"):
        at = tuple(random_.integers(0, s) for s in net.p[name].shape) if name != "e" else (int(net.rows(["a"])[0]), 1)
        net.p[name][at] += 1e-6
        assert abs(((net.forward(["a", "b", "c"])[0] - out) * target).sum() / 1e-6 - grads[name][at]) < 1e-3
        net.p[name][at] -= 1e-6
