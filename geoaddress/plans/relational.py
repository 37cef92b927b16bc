"""Relational operators around the methods, one query each."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import geo
from ..operators import baselines
from ..sources.schemas import read
from . import oracles as o
from .pipeline import World

DAY = 86_400_000_000


def _t(w: World, name: str) -> DataFrame:
    return read(w.spark, w.folder, name)


def _events(w: World) -> DataFrame:
    return _t(w, "events").withColumn("us", F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)"))


def _n():
    return F.count(F.lit(1)).alias("n")


def _order():
    return Window.partitionBy("courier_id").orderBy("rep_us", "event_id")


def _ranks():
    return Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")


def _turns():
    return Window.partitionBy("conv_id").orderBy("turn")


def register(add) -> None:
    r = lambda w: w.reports()
    add("op_bbox_filter", lambda w: r(w).filter("rep_lat_e6 BETWEEN 22000000 AND 24000000 AND rep_lng_e6 BETWEEN 100000000 AND 104500000").select("event_id"), "SELECT event_id FROM reports_dense WHERE rep_lat_e6 BETWEEN 22000000 AND 24000000 AND rep_lng_e6 BETWEEN 100000000 AND 104500000")
    add("op_predicates", lambda w: _t(w, "customer").filter("c_mktsegment IN ('BUILDING', 'MACHINERY') AND c_name LIKE '%7' AND c_name RLIKE '0[0-9]7$' AND NOT c_nationkey <=> 3").select("c_custkey", F.expr("CASE WHEN c_acctbal < 0 THEN 'debt' ELSE 'credit' END").alias("side")),
        "SELECT c_custkey, CASE WHEN c_acctbal < 0 THEN 'debt' ELSE 'credit' END AS side FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY') AND c_name LIKE '%7' AND regexp_matches(c_name, '0[0-9]7$') AND c_nationkey IS DISTINCT FROM 3")
    add("op_star_join", lambda w: r(w).join(w.view("waybills").select("order_id", "status"), "order_id").join(w.addresses().select("addr_id", "city"), "addr_id").groupBy("city", "status").agg(_n()), "SELECT city, status, count(*) AS n FROM reports_dense r JOIN waybills b ON b.order_id = r.order_id JOIN addresses a ON a.addr_id = r.addr_id GROUP BY ALL")
    add("op_semi", lambda w: w.addresses().join(r(w), "addr_id", "left_semi").select("addr_id"), "SELECT addr_id FROM addresses WHERE addr_id IN (SELECT addr_id FROM reports_dense)")
    add("op_anti", lambda w: w.addresses().join(r(w), "addr_id", "left_anti").select("addr_id"), "SELECT addr_id FROM addresses WHERE addr_id NOT IN (SELECT addr_id FROM reports_dense)")
    books = lambda w: (w.view("reports_sparse").groupBy("addr_id").agg(F.max("rep_lat_e6").alias("old")), r(w).groupBy("addr_id").agg(F.max("rep_lat_e6").alias("new")))
    add("op_full_outer", lambda w: (lambda b: b[0].join(b[1], "addr_id", "full_outer").select("addr_id", "old", "new", (~F.col("old").eqNullSafe(F.col("new"))).alias("changed")))(books(w)),
        "SELECT coalesce(a.addr_id, b.addr_id) AS addr_id, a.old, b.new, a.old IS DISTINCT FROM b.new AS changed FROM (SELECT addr_id, max(rep_lat_e6) AS old FROM reports_sparse GROUP BY 1) a FULL JOIN (SELECT addr_id, max(rep_lat_e6) AS new FROM reports_dense GROUP BY 1) b ON a.addr_id = b.addr_id")
    add("op_theta_nl", lambda w: w.view("stations").alias("a").join(F.broadcast(w.view("stations").alias("b")), F.expr("a.city = b.city AND a.station_id < b.station_id")).select(F.col("a.station_id").alias("a_id"), F.col("b.station_id").alias("b_id"), geo.haversine_m("a.lat_e6", "a.lng_e6", "b.lat_e6", "b.lng_e6").alias("m")),
        f"SELECT a.station_id AS a_id, b.station_id AS b_id, {o.hav('a.lat_e6', 'a.lng_e6', 'b.lat_e6', 'b.lng_e6')} AS m FROM stations a JOIN stations b ON a.city = b.city AND a.station_id < b.station_id")
    left = lambda w: r(w).select(F.col("courier_id").alias("key"), F.col("rep_us").alias("at"))
    right = lambda w: w.view("reports_sparse").select(F.col("courier_id").alias("key"), (F.col("rep_us") + 1).alias("at"), F.col("event_id").alias("value"))
    add("op_asof_join", lambda w: baselines.nearest_in_time(left(w), right(w)).groupBy("key").agg(F.count("value").alias("n"), F.sum("value").alias("s")),
        "SELECT key, count(value) AS n, CAST(sum(value) AS BIGINT) AS s FROM (SELECT l.courier_id AS key, (SELECT max(e.event_id) FROM reports_sparse e WHERE e.courier_id = l.courier_id AND e.rep_us + 1 = (SELECT max(x.rep_us + 1) FROM reports_sparse x WHERE x.courier_id = l.courier_id AND x.rep_us + 1 <= l.rep_us)) AS value FROM reports_dense l) GROUP BY key")
    bins = lambda c, w: F.expr(f"{c} div {w}")
    hours = 3_600_000_000
    def ranged(w: World) -> DataFrame:
        a = r(w).select("courier_id", "event_id", "rep_us").withColumn("bin", F.explode(F.expr(f"sequence(rep_us div {hours}, (rep_us + 600000000) div {hours})")))
        b = r(w).select("courier_id", F.col("event_id").alias("other"), F.col("rep_us").alias("us")).withColumn("bin", bins("us", hours))
        return a.join(b, ["courier_id", "bin"]).filter("us > rep_us AND us <= rep_us + 600000000").groupBy("event_id").agg(_n())
    add("op_range_join", ranged, "SELECT a.event_id, count(*) AS n FROM reports_dense a JOIN reports_dense b ON a.courier_id = b.courier_id AND b.rep_us > a.rep_us AND b.rep_us <= a.rep_us + 600000000 GROUP BY 1")
    add("op_lateral_topk", lambda w: _lateral(w), "SELECT c_nationkey, c_custkey, rk FROM (SELECT c_nationkey, c_custkey, row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS rk FROM customer) WHERE rk <= 3")
    add("op_cube", lambda w: _events(w).groupBy("event_type", F.expr("user_id % 3").alias("u")).agg(F.sum("value").alias("v")).cube("event_type", "u").agg(F.round(F.sum("v"), 2).alias("total"), F.grouping_id().alias("gid")),
        "SELECT event_type, u, round(sum(value), 2) AS total, CAST(grouping(event_type, u) AS BIGINT) AS gid FROM (SELECT event_type, user_id % 3 AS u, value FROM events) GROUP BY CUBE (event_type, u)")
    add("op_rollup", lambda w: w.addresses().rollup("city", "district").agg(_n()), "SELECT city, district, count(*) AS n FROM addresses GROUP BY ROLLUP (city, district)")
    add("op_grouping_sets", lambda w: w.addresses().groupingSets([["city"], ["district"], []], "city", "district").agg(_n()), "SELECT city, district, count(*) AS n FROM addresses GROUP BY GROUPING SETS ((city), (district), ())")
    types = ("click", "error", "purchase", "scroll", "signup", "view")
    add("op_pivot", lambda w: _events(w).groupBy(F.expr("user_id % 5").alias("u")).pivot("event_type", list(types)).agg(F.count(F.lit(1))).na.fill(0), "SELECT user_id % 5 AS u, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS {t}" for t in types) + " FROM events GROUP BY 1")
    add("op_having", lambda w: r(w).groupBy("addr_id").agg(_n()).filter("n > 10"), "SELECT addr_id, count(*) AS n FROM reports_dense GROUP BY 1 HAVING count(*) > 10")
    add("op_distinct_counts", lambda w: r(w).groupBy("courier_id").agg(F.countDistinct("addr_id").alias("addresses"), F.count_if(F.expr("note = 'error'")).alias("errors"), F.max_by("event_id", "rep_us").alias("latest"), F.median("rep_lat_e6").alias("mid")),
        "SELECT courier_id, count(DISTINCT addr_id) AS addresses, count(*) FILTER (note = 'error') AS errors, arg_max(event_id, rep_us) AS latest, median(rep_lat_e6) AS mid FROM reports_dense GROUP BY 1")
    add("op_approx_distinct", lambda w: r(w).groupBy("courier_id").agg(F.approx_count_distinct("addr_id", 0.02).alias("addresses"), F.approx_percentile("rep_us", 0.5).alias("mid_us")))
    add("op_listagg", lambda w: w.addresses().groupBy("poi_id").agg(F.array_join(F.array_sort(F.collect_set("district")), ";").alias("districts"), F.array_sort(F.collect_list("addr_id")).alias("members")), "SELECT poi_id, string_agg(DISTINCT district, ';' ORDER BY district) AS districts, list(addr_id ORDER BY addr_id) AS members FROM addresses GROUP BY 1")
    add("op_lag_lead", lambda w: r(w).select("event_id", (F.col("rep_us") - F.lag("rep_us").over(_order())).alias("before"), (F.lead("rep_us").over(_order()) - F.col("rep_us")).alias("after")), "SELECT event_id, rep_us - lag(rep_us) OVER w AS before, lead(rep_us) OVER w - rep_us AS after FROM reports_dense WINDOW w AS (PARTITION BY courier_id ORDER BY rep_us, event_id)")
    add("op_window_range_frame", lambda w: r(w).select("event_id", F.count(F.lit(1)).over(Window.partitionBy("courier_id").orderBy("rep_us").rangeBetween(-3_600_000_000, 0)).alias("n")), "SELECT event_id, count(*) OVER (PARTITION BY courier_id ORDER BY rep_us RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM reports_dense")
    add("op_ranks", lambda w: _t(w, "customer").select("c_custkey", F.rank().over(_ranks()).alias("rk"), F.dense_rank().over(_ranks()).alias("dr"), F.round(F.percent_rank().over(_ranks()), 6).alias("pr"), F.round(F.cume_dist().over(_ranks()), 6).alias("cd"), F.nth_value("c_custkey", 2).over(_ranks()).alias("second")),
        "SELECT c_custkey, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd, nth_value(c_custkey, 2) OVER w AS second FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)")
    add("op_ntile", lambda w: _t(w, "customer").select("c_custkey", F.ntile(4).over(_ranks()).alias("quarter")), "SELECT c_custkey, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS quarter FROM customer")
    add("op_moving_average", lambda w: w.parcels().groupBy("day").agg(_n()).select("day", F.round(F.avg("n").over(Window.partitionBy(F.expr("day div 365")).orderBy("day").rowsBetween(-6, 0)), 6).alias("week")), f"SELECT day, round(avg(n) OVER (PARTITION BY day // 365 ORDER BY day ROWS BETWEEN 6 PRECEDING AND CURRENT ROW), 6) AS week FROM (SELECT epoch_us(l_shipdate) // {DAY} AS day, count(*) AS n FROM lineitem JOIN orders ON o_orderkey = l_orderkey GROUP BY 1)")
    add("op_topk_per_key", lambda w: r(w).groupBy("courier_id").agg(F.max_by("event_id", F.struct("rep_us", "event_id")).alias("event_id")), "SELECT courier_id, event_id FROM (SELECT *, row_number() OVER (PARTITION BY courier_id ORDER BY rep_us DESC, event_id DESC) AS rk FROM reports_dense) WHERE rk = 1")
    add("op_order_limit_offset", lambda w: r(w).select("event_id", "rep_us").orderBy(F.desc("rep_us"), "event_id").offset(5).limit(20), "SELECT event_id, rep_us FROM reports_dense ORDER BY rep_us DESC, event_id LIMIT 20 OFFSET 5")
    two = lambda w: (w.view("reports_sparse").select("addr_id"), r(w).filter("rep_lat_e6 > 24000000").select("addr_id"))
    a, b = "SELECT addr_id FROM reports_sparse", "SELECT addr_id FROM reports_dense WHERE rep_lat_e6 > 24000000"
    for name, f, word in (("op_intersect", "intersect", "INTERSECT"), ("op_except", "subtract", "EXCEPT"), ("op_intersect_all", "intersectAll", "INTERSECT ALL"), ("op_except_all", "exceptAll", "EXCEPT ALL"), ("op_union_all", "unionAll", "UNION ALL")):
        add(name, lambda w, f=f: (lambda p: getattr(p[0], f)(p[1]))(two(w)), f"{a} {word} {b}")
    add("op_union_distinct", lambda w: (lambda p: p[0].union(p[1]).distinct())(two(w)), f"{a} UNION {b}")
    add("op_json_props", lambda w: _events(w).select("event_id", F.from_json("props", "k INT")["k"].cast("bigint").alias("k")).groupBy("k").agg(_n()), "SELECT CAST(json_extract(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
    add("op_regex_url", lambda w: _t(w, "pages").select("page_id", F.regexp_extract("url", r"^(\w+)://([^/]+)", 2).alias("host"), (F.size(F.split("url", "/")) - 1).cast("bigint").alias("slashes")), "SELECT page_id, regexp_extract(url, '^(\\w+)://([^/]+)', 2) AS host, CAST(len(string_split(url, '/')) - 1 AS BIGINT) AS slashes FROM pages")
    add("op_strings", lambda w: w.addresses().select("addr_id", F.levenshtein("city", "poi_text").cast("bigint").alias("d"), F.locate("Road", "text").cast("bigint").alias("at"), F.upper(F.substring("poi_text", 1, 3)).alias("head"), F.translate("road", "Rd", "rD").alias("tr"), F.concat_ws("/", "province", "city").alias("path")),
        "SELECT addr_id, levenshtein(city, poi_text) AS d, instr(text, 'Road') AS at, upper(substr(poi_text, 1, 3)) AS head, translate(road, 'Rd', 'rD') AS tr, concat_ws('/', province, city) AS path FROM addresses")
    add("op_array_hof", lambda w: w.addresses().select("addr_id", F.aggregate(F.transform(F.filter(F.split("text", " "), lambda x: F.length(x) > 3), lambda x: F.length(x)), F.lit(0), lambda s, x: s + x).cast("bigint").alias("long"), F.size(F.array_distinct(F.split("text", " "))).cast("bigint").alias("kinds")),
        "SELECT addr_id, CAST(coalesce(list_sum(list_transform(list_filter(string_split(text, ' '), lambda x: length(x) > 3), lambda x: length(x))), 0) AS BIGINT) AS long, len(list_distinct(string_split(text, ' '))) AS kinds FROM addresses")
    add("op_map_ops", lambda w: w.addresses().groupBy("city").agg(F.map_from_entries(F.array_sort(F.collect_set(F.struct("road", F.length("road"))))).alias("m")).select("city", F.size(F.map_keys("m")).cast("bigint").alias("roads"), F.size(F.map_filter("m", lambda k, v: k.endswith("1"))).cast("bigint").alias("ends_1")),
        "SELECT city, count(DISTINCT road) AS roads, count(DISTINCT CASE WHEN road LIKE '%1' THEN road END) AS ends_1 FROM addresses GROUP BY city")
    add("op_sessionize_events", lambda w: _events(w).groupBy("user_id", F.session_window("ts", "6 hours")).agg(_n(), F.round(F.sum("value"), 4).alias("v")).select("user_id", F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', session_window.start)").alias("first_us"), "n", "v"),
        "SELECT user_id, min(us) AS first_us, count(*) AS n, round(sum(value), 4) AS v FROM (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY us, event_id) AS s FROM (SELECT *, CASE WHEN us - lag(us) OVER (PARTITION BY user_id ORDER BY us, event_id) < 21600000000 THEN 0 ELSE 1 END AS f FROM (SELECT *, epoch_us(ts) AS us FROM events))) GROUP BY user_id, s")
    start = "timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', window.start)"
    add("op_tumbling_events", lambda w: _events(w).groupBy(F.window("ts", "1 day"), "event_type").agg(_n()).select(F.expr(start).alias("start_us"), "event_type", "n"), f"SELECT (epoch_us(ts) // {DAY}) * {DAY} AS start_us, event_type, count(*) AS n FROM events GROUP BY ALL")
    add("op_sliding_events", lambda w: _events(w).groupBy(F.window("ts", "2 days", "1 day")).agg(_n()).select(F.expr(start).alias("start_us"), "n"), f"SELECT (epoch_us(ts) // {DAY} - k) * {DAY} AS start_us, count(*) AS n FROM events, (SELECT unnest([0, 1]) AS k) GROUP BY 1")
    add("op_times", lambda w: _events(w).select("event_id", F.hour("ts").cast("bigint").alias("h"), F.date_format("ts", "yyyy-MM-dd").alias("d"), F.date_format(F.date_trunc("month", F.col("ts")), "yyyy-MM").alias("m"), F.expr("date_format(ts + INTERVAL '1' DAY, 'MM-dd')").alias("next")),
        "SELECT event_id, hour(ts) AS h, strftime(ts, '%Y-%m-%d') AS d, strftime(date_trunc('month', ts), '%Y-%m') AS m, strftime(ts + INTERVAL 1 DAY, '%m-%d') AS next FROM events")
    add("op_geo", lambda w: w.view("stations").select("station_id", geo.cell("lat_e6", 3600).alias("ci"), geo.haversine_m("lat_e6", "lng_e6", F.lit(24000000), F.lit(102000000)).alias("m"), geo.equirectangular_m("lat_e6", "lng_e6", F.col("lat_e6") + 900, F.col("lng_e6") + 900).alias("flat_m"), geo.bearing_deg("lat_e6", "lng_e6", F.lit(24000000), F.lit(102000000)).alias("deg")),
        f"""SELECT station_id, CAST(floor(lat_e6 / 3600) AS BIGINT) AS ci, {o.hav('lat_e6', 'lng_e6', '24000000', '102000000')} AS m,
            round(6371000.0 * sqrt(pow(radians((lng_e6 + 900 - lng_e6) / 1e6) * cos(radians((lat_e6 + lat_e6 + 900) / 2e6)), 2) + pow(radians((lat_e6 + 900 - lat_e6) / 1e6), 2)), 1) AS flat_m,
            round(fmod(degrees(atan2(sin(radians(102.0) - radians(lng_e6 / 1e6)) * cos(radians(24.0)), cos(radians(lat_e6 / 1e6)) * sin(radians(24.0)) - sin(radians(lat_e6 / 1e6)) * cos(radians(24.0)) * cos(radians(102.0) - radians(lng_e6 / 1e6)))) + 360, 360), 3) AS deg FROM stations""")  # fmt: skip
    add("op_hash_sample", lambda w: w.addresses().withColumn("mark", F.expr("((((addr_id + 7919) % 2147483647) * 48271 % 2147483647) * 16807) % 2147483647")).filter("mark % 10 = 0").select("addr_id"), "SELECT addr_id FROM addresses WHERE (((((addr_id + 7919) % 2147483647) * 48271 % 2147483647) * 16807) % 2147483647) % 10 = 0")
    add("op_stratified_sample", lambda w: w.addresses().sampleBy("district", {"District 0": 0.5, "District 1": 0.2}, 3).groupBy("district").agg(_n()))
    add("op_exists", lambda w: w.spark.sql(f"SELECT c_custkey FROM parquet.`{w.folder}/customer.parquet` c WHERE EXISTS (SELECT 1 FROM parquet.`{w.folder}/orders.parquet` q WHERE q.o_custkey = c.c_custkey AND q.o_totalprice > (SELECT avg(o_totalprice) * 1.9 FROM parquet.`{w.folder}/orders.parquet`))"),
        "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders q WHERE q.o_custkey = c.c_custkey AND q.o_totalprice > (SELECT avg(o_totalprice) * 1.9 FROM orders))")
    add("op_recursive_cte", lambda w: w.spark.sql("WITH RECURSIVE steps(n, total) AS (SELECT 1L, 1L UNION ALL SELECT n + 1, total + n + 1 FROM steps WHERE n < 50) SELECT n, total FROM steps"), "SELECT n, CAST(total AS BIGINT) AS total FROM steps", steps="SELECT 1 :: BIGINT AS n, 1 :: BIGINT AS total UNION ALL SELECT n + 1, total + n + 1 FROM steps WHERE n < 50")
    add("op_conversation_neighbours", lambda w: _t(w, "conversations").select("conv_id", "turn", "role", F.last(F.when(F.col("role") == "user", F.col("turn")), True).over(_turns().rowsBetween(Window.unboundedPreceding, -1)).alias("user_before"), F.first(F.when(F.col("role") == "user", F.col("turn")), True).over(_turns().rowsBetween(1, Window.unboundedFollowing)).alias("user_after")).filter("role = 'assistant'"),
        "SELECT conv_id, turn, role, (SELECT max(turn) FROM conversations x WHERE x.conv_id = c.conv_id AND x.turn < c.turn AND x.role = 'user') AS user_before, (SELECT min(turn) FROM conversations x WHERE x.conv_id = c.conv_id AND x.turn > c.turn AND x.role = 'user') AS user_after FROM conversations c WHERE role = 'assistant'")
    heuristic = lambda w: _t(w, "documents").select("doc_id", (F.length(F.regexp_replace("text", r"[A-Za-z\s]", "")) * 8 < F.length("text")).alias("good")).join(_t(w, "labels"), "doc_id")
    add("op_label_metrics", lambda w: heuristic(w).agg(F.count_if(F.expr("good AND quality = 1")).alias("tp"), F.count_if(F.expr("good AND quality = 0")).alias("fp"), F.count_if(F.expr("NOT good AND quality = 1")).alias("fn")),
        "SELECT count(*) FILTER (good AND quality = 1) AS tp, count(*) FILTER (good AND quality = 0) AS fp, count(*) FILTER (NOT good AND quality = 1) AS fn FROM (SELECT doc_id, length(regexp_replace(text, '[A-Za-z\\s]', '', 'g')) * 8 < length(text) AS good FROM documents) JOIN labels USING (doc_id)")


def _lateral(w: World) -> DataFrame:
    order = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return _t(w, "customer").select("c_nationkey", "c_custkey", F.row_number().over(order).alias("rk")).filter("rk <= 3")
