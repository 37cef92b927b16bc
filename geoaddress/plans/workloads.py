"""The experiments, re-expressed on the derived inputs; each returns one table."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import apps, metrics, text_index
from ..operators.components import reliable
from ..sources.schemas import read
from . import oracles as o
from .params import DEFAULT
from .pipeline import METHODS, World

ALL = replace(DEFAULT, classes=(1, 2, 3))
SPARSE = replace(DEFAULT, window="sparse")


def _tagged(df: DataFrame, **values) -> DataFrame:
    for name, value in values.items():
        df = df.withColumn(name, F.lit(value))
    return df


def w01(w: World) -> DataFrame:
    """Method by city: accuracy and recall."""
    return metrics.union_all([_tagged(metrics.accuracy(w.errors(w.method(m), "city"), "city"), method=m) for m in METHODS])


def w01_total(w: World) -> DataFrame:
    return metrics.union_all([_tagged(metrics.accuracy(w.errors(w.method(m))), method=m) for m in METHODS])


def w02(w: World) -> DataFrame:
    """Place grain against address grain, by window and radius."""
    return metrics.union_all([_tagged(metrics.accuracy(w.errors(w.book(p, g))), grain=g, days=p.window) for p in (SPARSE, DEFAULT) for g in ("poi", "address")])


def _unknown(w: World, p=DEFAULT) -> DataFrame:
    """Addresses that were visited but not clustered: the scope of the ranking stage."""
    return w.addresses().join(w.reports(p).select("addr_id").distinct(), "addr_id", "left_semi").join(w.book(p).select("addr_id"), "addr_id", "left_anti")


def _ranking_errors(w: World, p, *keep: str) -> DataFrame:
    return metrics.errors(_unknown(w, p), w.picked(p), w.view("truth"), *keep)


def w03(w: World) -> DataFrame:
    """The ranking stage by city, with sequences of class 1 only, which is the method's default, and with all."""
    return metrics.union_all([_tagged(metrics.accuracy(_ranking_errors(w, p, "city"), "city"), classes=c) for c, p in (("one", DEFAULT), ("all", ALL))])


def w04(w: World) -> DataFrame:
    """The ranking stage by radius, for both."""
    return metrics.union_all([_tagged(metrics.accuracy_long(_ranking_errors(w, p)), classes=c) for c, p in (("one", DEFAULT), ("all", ALL))])


def _ranking_accuracy(w: World, p) -> DataFrame:
    """The ranking stage's one row for a case of a sweep.

    It is cut before the next case begins: one plan for all cases has the driver build all their broadcast tables at once.
    """
    return reliable(metrics.accuracy(_ranking_errors(w, p)))


def w05(w: World) -> DataFrame:
    """The time bound's sweep."""
    return metrics.union_all([_tagged(_ranking_accuracy(w, replace(p, seq_gap_min=g)), seq_gap_min=g, classes=c) for g in (30, 60, 120, 180) for c, p in (("one", DEFAULT), ("all", ALL))])


def w05_reach(w: World) -> DataFrame:
    """Unknown addresses with a sequence, by time bound."""
    return metrics.union_all([_tagged(w.sequences(replace(DEFAULT, seq_gap_min=g)).agg(F.countDistinct("b_addr").alias("addresses"), F.count(F.lit(1)).alias("sequences")), seq_gap_min=g) for g in (30, 60, 120, 180)])


def w06(w: World) -> DataFrame:
    """Two audits: one city first, then all, each behind the gate."""
    rows = w.errors(w.method("full_pipeline"), "city")
    first = rows.filter(F.col("city") == "NATION_1")
    return metrics.union_all([_tagged(metrics.gate(metrics.audit(first, 1000, 1)), phase=1), *(_tagged(metrics.gate(metrics.audit(rows, 1000, s)), phase=s) for s in (2, 3))])


def _arms(w: World) -> DataFrame:
    from .catalogue import _routed

    a = _routed(w, "last_report").filter("order_id % 2 = 0").withColumn("arm", F.lit("A"))
    b = _routed(w, "full_recall").filter("order_id % 2 = 1").withColumn("arm", F.lit("B"))
    return a.unionByName(b)


def w07(w: World) -> DataFrame:
    """Daily re-routes of the two arms over a month of ship dates."""
    return apps.daily(_arms(w), "arm").filter("day >= 10957 AND day < 10988")


def w08(w: World) -> DataFrame:
    """Abnormal rates per region over a week."""
    return apps.abnormal_rates(w.regional(w.reports(SPARSE)), w.method("full_pipeline"))


def w09(w: World) -> DataFrame:
    """Orders per address in a week."""
    return apps.orders_per(w.reports(SPARSE), "addr_id")


def _orders(w: World, key: str) -> DataFrame:
    return w.reports().join(w.addresses().select("addr_id", "poi_id"), "addr_id").groupBy(key).agg(F.count(F.lit(1)).alias("n"))


def w10(w: World) -> DataFrame:
    """Orders per place against orders per address: medians, and the share of places with more than three times an address's mean."""
    address = _orders(w, "addr_id").agg(F.median("n").alias("median_address"), F.avg("n").alias("mean"))
    places = _orders(w, "poi_id").crossJoin(F.broadcast(address))
    over = F.round(F.avg((F.col("n") > 3 * F.col("mean")).cast("int")), 6).alias("share_over_3")
    return places.agg(F.count(F.lit(1)).alias("pois"), F.median("n").alias("median_poi"), F.max("median_address").alias("median_address"), F.round(F.max("mean"), 6).alias("mean_address"), over)


def w10_distribution(w: World) -> DataFrame:
    """How many places, and how many addresses, have each number of orders."""
    return metrics.union_all([_tagged(apps.orders_per(w.reports().join(w.addresses().select("addr_id", "poi_id"), "addr_id"), key), grain=g) for g, key in (("poi", "poi_id"), ("address", "addr_id"))])


def w11(w: World) -> DataFrame:
    """Deviation of reports from the truth."""
    return apps.deviation_cdf(w.reports(), w.view("truth"))


def w12(w: World) -> DataFrame:
    """Re-routes by tier: last-report dispatch to a station other than the true one."""
    from .catalogue import _routed

    tiers = w.addresses().join(w.view("places").select("poi_id", "tier"), "poi_id").select("addr_id", "tier")
    return _routed(w, "last_report").join(tiers, "addr_id").groupBy("tier").agg(F.count(F.lit(1)).alias("n_parcels"), F.count_if("rerouted").alias("n"))


def w12_daily(w: World) -> DataFrame:
    """The daily number of re-routes as a distribution over days."""
    from .catalogue import _routed

    return apps.daily_distribution(_routed(w, "last_report"))


def w12_reached(w: World) -> DataFrame:
    """The daily number of re-routes that four in five days reach."""
    from .catalogue import _routed

    return apps.exceeded(_routed(w, "last_report"))


def w13(w: World) -> DataFrame:
    """A paid provider's accuracy and fees beside the pipeline's, which asks for none."""
    return metrics.union_all([_tagged(metrics.accuracy(w.errors(w.method(m))).withColumn("fees", F.round(F.col("n_all") * fee, 4)), method=m) for m, fee in (("provider", 0.01), ("full_recall", 0.0))])


def w17(w: World) -> DataFrame:
    """Names from the template, from patterns and from the tagger: what each makes of the pipeline."""
    cases = [replace(DEFAULT, names=n) for n in ("gold", "rules", "tagged")]
    return metrics.union_all([_tagged(metrics.accuracy(w.errors(w.method(m, p))), names=p.names, method=m) for p in cases for m in ("poi_clustering", "full_pipeline", "full_recall")])


def w18(w: World) -> DataFrame:
    """Rows that leave each stage, counted while the stages are written."""
    return metrics.stage_rows(w.spark, {"reports": w.reports(), "clusters": w.clusters(), "book": w.book(), "trips": w.trips(), "sequences": w.sequences(), "stays": w.stays(), "shared": w.shared(), "described": w.described(), "ranked": w.ranked(), "picked": w.picked()})


GRID = {
    "eps": (150, 300, 600), "min_pts": (3, 5, 8), "reach": ("nearest", "adjacent", "all"), "classes": ((1,), (1, 2, 3)), "min_support": (2, 3, "every"), "mode": ("contiguous", "subsequence"), "near_m": (150, 300, 600), "scope": ("segment", "track"),
}


def w14(w: World, names: tuple[str, ...] = ("eps", "min_pts", "reach", "classes")) -> DataFrame:
    """One parameter at a time: what the full pipeline gives."""
    return metrics.union_all([_tagged(metrics.accuracy(w.errors(w.infer(replace(DEFAULT, **{n: v})))), parameter=n, value=str(v)) for n in names for v in GRID[n]])


def w14a(w: World) -> DataFrame:
    """Drift and sparse tracks."""
    cases = [replace(ALL, drift=d) for d in (1, 3, 10)] + [replace(ALL, sparsity=s) for s in (10, 30, 50)]
    return metrics.union_all([_tagged(_ranking_accuracy(w, p), drift=p.drift, sparsity=p.sparsity) for p in cases])


def w14b(w: World) -> DataFrame:
    """Error against the extent of a place's addresses, by quartile."""
    from pyspark.sql import Window

    truth = w.view("truth").join(w.addresses().select("addr_id", "poi_id"), "addr_id")
    extent = truth.groupBy("poi_id").agg((F.max("true_lat_e6") - F.min("true_lat_e6") + F.max("true_lng_e6") - F.min("true_lng_e6")).alias("extent"))
    quartile = extent.withColumn("quartile", F.ntile(4).over(Window.orderBy("extent", "poi_id")).cast("bigint"))
    rows = w.errors(w.book(), "poi_id").join(quartile, "poi_id")
    return metrics.accuracy(rows, "quartile")


def w16(w: World) -> DataFrame:
    """Known passages in documents: longest shared run of each pair that shares 40 characters."""
    return text_index.long_runs(read(w.spark, w.folder, "benchmark"), read(w.spark, w.folder, "documents"), 40)


def register(add) -> None:
    union = " UNION ALL ".join
    keep = "n_all, n_inferred, recall, acc_100, acc_200, acc_300, acc_500, acc_1000, effective_300"
    add("w01", w01, union(f"SELECT city, {keep}, '{m}' AS method FROM ({o.accuracy(o.errors(o.METHOD[m], 'city'), 'city')})" for m in METHODS))
    add("w01_total", w01_total, union(f"SELECT {keep}, '{m}' AS method FROM ({o.accuracy(o.errors(o.METHOD[m]))})" for m in METHODS))
    books = {("poi", "sparse"): "book_sparse", ("address", "sparse"): "abook_sparse", ("poi", "dense"): "book_dense", ("address", "dense"): "abook_dense"}
    add("w02", w02, union(f"SELECT {keep}, '{g}' AS grain, '{d}' AS days FROM ({o.accuracy(o.errors(v))})" for (g, d), v in books.items()))
    unknown = "addr_id IN (SELECT addr_id FROM reports_dense) AND addr_id NOT IN (SELECT addr_id FROM book_dense)"
    ranked = "SELECT addr_id, lat_e6, lng_e6, 'rank' AS source FROM rka_pick"
    both = {"rka_coords": ranked, "rk_coords": ranked.replace("rka_pick", "rk_pick")}
    e = {c: f"SELECT * FROM ({o.errors(f'{v}_coords', 'city')}) WHERE {unknown}" for c, v in (("one", "rk"), ("all", "rka"))}
    add("w03", w03, union(f"SELECT city, {keep}, '{c}' AS classes FROM ({o.accuracy(x, 'city')})" for c, x in e.items()), **both)
    radii = "SELECT radius, acc, '{1}' AS classes FROM (SELECT acc_100, acc_200, acc_300, acc_500, acc_1000 FROM ({0})) UNPIVOT (acc FOR radius IN (acc_100, acc_200, acc_300, acc_500, acc_1000))"
    add("w04", w04, union(radii.format(o.accuracy(x), c) for c, x in e.items()), **both)
    sweep, more = [], {}
    for g in (30, 60, 120, 180):
        for c, seq in (("one", f"seq1_{g}"), ("all", f"seq_{g}")):
            n = f"z{c}{g}"
            more |= {f"{n}_span": f"SELECT DISTINCT courier_id, a_us, c_us FROM {seq}", f"{n}_pts": f"SELECT t.courier_id, a_us, c_us, t_us, lat_e6, lng_e6 FROM tracks_dense t JOIN {n}_span s ON s.courier_id = t.courier_id AND t_us BETWEEN a_us AND c_us"}
            more |= o.walk(f"{n}_st", f"{n}_pts") | o.ranking(n, seq, f"{n}_st", "book_dense")
            more[f"{n}_co"] = f"SELECT addr_id, lat_e6, lng_e6, 'rank' AS source FROM {n}_pick"
            sweep.append(f"SELECT {keep}, CAST({g} AS INTEGER) AS seq_gap_min, '{c}' AS classes FROM ({o.accuracy('SELECT * FROM (' + o.errors(f'{n}_co') + ') WHERE ' + unknown)})")
    add("w05", w05, union(sweep), **more)
    add("w05_reach", w05_reach, union(f"SELECT count(DISTINCT b_addr) AS addresses, count(*) AS sequences, CAST({g} AS INTEGER) AS seq_gap_min FROM seq1_{g}" for g in (30, 60, 120, 180)))
    mark = lambda s: f"(((((addr_id + {s * 7919}) % 2147483647) * 48271 % 2147483647) * 16807) % 2147483647)"
    audits = [(1, "AND city = 'NATION_1'"), (2, ""), (3, "")]
    share = "round(avg(CASE WHEN error_m < 300 THEN 1 ELSE 0 END), 6)"
    add("w06", w06, union(f"SELECT count(*) AS n_audited, {share} AS acc_300, {share} > 0.9 AS release, CAST({s} AS INTEGER) AS phase FROM (SELECT * FROM ({o.errors('pipe', 'city')}) WHERE error_m IS NOT NULL {c} ORDER BY {mark(s)}, addr_id LIMIT 1000)" for s, c in audits))
    from .catalogue import REGIONS, _ROUTES, _dispatched

    arm = "SELECT day, '{1}' AS arm, count(*) AS n_parcels, count(*) FILTER (g.station_id <> t.station_id) AS n FROM parcels p JOIN to_{0} g ON g.addr_id = p.addr_id JOIN to_true t ON t.addr_id = p.addr_id WHERE order_id % 2 = {2} AND day >= 10957 AND day < 10988 GROUP BY day"
    add("w07", w07, arm.format("last", "A", 0) + " UNION ALL " + arm.format("all", "B", 1), to_all=_dispatched("pipe_all"), **_ROUTES)
    far = f"{o.hav('rep_lat_e6', 'rep_lng_e6', 'c.lat_e6', 'c.lng_e6')} > 300"
    add("w08", w08, f"SELECT region, rep_us // {apps.DAY_US} AS day, count(*) AS n_reports, count(*) FILTER ({far}) AS n_abnormal, round(count(*) FILTER ({far}) / count(*), 6) AS rate FROM reports_sparse r JOIN pipe c ON c.addr_id = r.addr_id JOIN regions g ON g.addr_id = r.addr_id GROUP BY 1, 2 HAVING count(*) >= 5", regions=REGIONS)
    add("w09", w09, "SELECT n, count(*) AS keys FROM (SELECT addr_id, count(*) AS n FROM reports_sparse GROUP BY addr_id) GROUP BY n")
    per = {"per_address": "SELECT addr_id, count(*) AS n FROM reports_dense GROUP BY addr_id", "per_poi": "SELECT poi_id, count(*) AS n FROM reports_dense JOIN addresses USING (addr_id) GROUP BY poi_id"}
    add("w10", w10, """SELECT count(*) AS pois, median(n) AS median_poi, (SELECT median(n) FROM per_address) AS median_address, (SELECT round(avg(n), 6) FROM per_address) AS mean_address,
        round(count(*) FILTER (n > 3 * (SELECT avg(n) FROM per_address)) / count(*), 6) AS share_over_3 FROM per_poi""", **per)  # fmt: skip
    add("w10_distribution", w10_distribution, "SELECT n, count(*) AS keys, 'poi' AS grain FROM per_poi GROUP BY n UNION ALL SELECT n, count(*) AS keys, 'address' AS grain FROM per_address GROUP BY n", **per)
    bins = f"SELECT least(CAST(floor({o.hav('rep_lat_e6', 'rep_lng_e6', 'true_lat_e6', 'true_lng_e6')} / 100) AS BIGINT), 50) AS bin, count(*) AS n FROM reports_dense JOIN truth USING (addr_id) GROUP BY 1"
    add("w11", w11, f"SELECT bin, n, round(sum(n) OVER (ORDER BY bin) / sum(n) OVER (), 6) AS share FROM ({bins})")
    add("w12", w12, "SELECT tier, count(*) AS n_parcels, count(*) FILTER (g.station_id <> t.station_id) AS n FROM parcels p JOIN to_last g ON g.addr_id = p.addr_id JOIN to_true t ON t.addr_id = p.addr_id JOIN addresses a ON a.addr_id = p.addr_id JOIN places q ON q.poi_id = a.poi_id GROUP BY tier", **_ROUTES)
    from .catalogue import _DAILY as by_day

    add("w12_daily", w12_daily, f"SELECT day, n_parcels, n, round(cume_dist() OVER (ORDER BY n), 6) AS share FROM ({by_day.format('last')})", **_ROUTES)
    add("w12_reached", w12_reached, f"SELECT quantile_cont(n, 0.2) AS n_reached, count(*) AS days FROM ({by_day.format('last')})", **_ROUTES)
    fees = [("provider", "prov", "0.01"), ("full_recall", "pipe_all", "0.0")]
    add("w13", w13, union(f"SELECT {keep}, round(n_all * {f}, 4) :: DOUBLE AS fees, '{m}' AS method FROM ({o.accuracy(o.errors(v))})" for m, v, f in fees), prov="SELECT addr_id, lat_e6, lng_e6, 'provider' AS source FROM provider_table")
    add("w17", w17)
    stages = {"reports": "reports_dense", "clusters": "poi_dense", "book": "book_dense", "trips": "trips_dense", "sequences": "seq1_120", "stays": "rk_own", "shared": "rk_shared", "described": "rk_near", "ranked": "rk_ranked", "picked": "rk_pick"}
    add("w18", w18, union(f"SELECT '{k}' AS stage, count(*) AS n FROM {v}" for k, v in stages.items()))
    add("w14", w14)
    add("w14_rank", lambda w: w14(w, ("min_support", "near_m", "scope", "mode")))
    add("w14a", w14a)
    spread = "SELECT poi_id, ntile(4) OVER (ORDER BY extent, poi_id) AS quartile FROM (SELECT poi_id, max(true_lat_e6) - min(true_lat_e6) + max(true_lng_e6) - min(true_lng_e6) AS extent FROM truth JOIN addresses USING (addr_id) GROUP BY poi_id)"
    add("w14b", w14b, o.accuracy(f"SELECT e.*, q.quartile FROM ({o.errors('pcoords', 'poi_id')}) e JOIN ({spread}) q ON q.poi_id = e.poi_id", "quartile"))
    add("w16", w16)

