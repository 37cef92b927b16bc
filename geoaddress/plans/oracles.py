"""Independent DuckDB programs for the methods: all pairs and recursion instead of grids, windows and Arrow groups.

``sql(select)`` puts before ``select`` the scenario views and the method views that it reads. View names end with the reports' window.
"""

from __future__ import annotations

from ..sources.scenario import Dialect, statement

MIN = 60_000_000
DAY = 86_400_000_000


def hav(a: str, b: str, c: str, d: str) -> str:
    return (
        f"round(12742000.0 * asin(sqrt((pow(sin((radians(({c}) / 1e6) - radians(({a}) / 1e6)) / 2), 2) + cos(radians(({a}) / 1e6)) * cos(radians(({c}) / 1e6))"
        f" * pow(sin((radians(({d}) / 1e6) - radians(({b}) / 1e6)) / 2), 2)))), 1)"
    )


def normal(text: str) -> str:
    return f"trim(regexp_replace(lower({text}), '[\\s,.;:!?]+', ' ', 'g'))"


def lcs(a: str, b: str) -> str:
    """By enumerating substrings from every start."""
    return (
        f"coalesce(list_max(list_transform(range(1, length({a}) + 1), lambda i: list_max(list_transform(range(0, length({a}) - i + 2), lambda l: CASE WHEN contains({b}, substr({a}, i, l)) THEN l ELSE 0 END)))), 0)"
    )


def dbscan(name: str, points: str, near: str, d: str, min_pts: int = 5) -> dict[str, str]:
    return {
        f"{name}_nb": f"SELECT a.key AS key, a.id AS a, b.id AS b, {d} AS d FROM {points} a JOIN {points} b ON a.key = b.key AND {near}",
        f"{name}_core": f"SELECT a AS id FROM {name}_nb GROUP BY a HAVING count(*) >= {min_pts}",
        f"{name}_reach": f"SELECT id, id AS label FROM {name}_core UNION SELECT n.b, r.label FROM {name}_reach r JOIN {name}_nb n ON n.a = r.id JOIN {name}_core c ON c.id = n.b",
        f"{name}_lab": f"SELECT id, min(label) AS label FROM {name}_reach GROUP BY id",
        f"{name}_edge": f"SELECT a AS id, first(label ORDER BY d, label) AS label FROM {name}_nb JOIN {name}_lab l ON l.id = b WHERE a NOT IN (SELECT id FROM {name}_core) GROUP BY a",
        name: f"SELECT p.key, p.id, p.lat, p.lng, coalesce(l.label, e.label) AS label, l.id IS NOT NULL AS core FROM {points} p LEFT JOIN {name}_lab l ON l.id = p.id LEFT JOIN {name}_edge e ON e.id = p.id",
        f"{name}_centres": f"""SELECT key, (2 * sa + n) // (2 * n) AS lat_e6, (2 * so + n) // (2 * n) AS lng_e6, n AS n_points FROM (
            SELECT *, row_number() OVER (PARTITION BY key ORDER BY n DESC, label) AS rk FROM (
                SELECT key, label, count(*) AS n, CAST(sum(lat) AS BIGINT) AS sa, CAST(sum(lng) AS BIGINT) AS so FROM {name} WHERE label IS NOT NULL GROUP BY key, label)) WHERE rk = 1""",
    }


DEGREES = ("(a.lat - b.lat) * (a.lat - b.lat) + (a.lng - b.lng) * (a.lng - b.lng) <= 90000", "(a.lat - b.lat) * (a.lat - b.lat) + (a.lng - b.lng) * (a.lng - b.lng)")
FULL_KEY = "concat_ws('|', province, city, district, poi_text)"


def sequences(name: str, annotated: str, gap_min: int, reach: str = "nearest", classes: str = "(1, 2, 3)", usable: str = "known") -> dict[str, str]:
    gap = gap_min * MIN
    stop = {"nearest": ("(SELECT max(x.stop_no) FROM {0} x WHERE x.courier_id = b.courier_id AND x.trip_no = b.trip_no AND x.stop_no < b.stop_no AND {1})", "(SELECT min(x.stop_no) FROM {0} x WHERE x.courier_id = b.courier_id AND x.trip_no = b.trip_no AND x.stop_no > b.stop_no AND {1})")}
    if reach == "nearest":
        a_on, c_on = (f"{{0}}.stop_no = {s.format(annotated, usable)}" for s in stop["nearest"])
    elif reach == "adjacent":
        a_on, c_on = "{0}.stop_no = b.stop_no - 1", "{0}.stop_no = b.stop_no + 1"
    else:
        a_on, c_on = "{0}.stop_no < b.stop_no", "{0}.stop_no > b.stop_no"
    same = "{0}.courier_id = b.courier_id AND {0}.trip_no = b.trip_no AND " + ("{0}.known AND {0}.normal" if "normal" in usable else "{0}.known")
    return {
        name: f"""SELECT * FROM (SELECT b.courier_id, b.trip_no, b.event_id AS b_event, b.addr_id AS b_addr, b.rep_us AS b_us,
              a.event_id AS a_event, a.rep_us AS a_us, a.addr_id AS a_addr, a.known_lat_e6 AS a_lat_e6, a.known_lng_e6 AS a_lng_e6,
              c.event_id AS c_event, c.rep_us AS c_us, c.addr_id AS c_addr, c.known_lat_e6 AS c_lat_e6, c.known_lng_e6 AS c_lng_e6,
              CASE WHEN a.normal AND c.normal THEN 1 WHEN a.normal OR c.normal THEN 2 ELSE 3 END AS seq_class
            FROM {annotated} b JOIN {annotated} a ON {same.format("a")} AND {a_on.format("a")} JOIN {annotated} c ON {same.format("c")} AND {c_on.format("c")}
            WHERE NOT b.known AND b.rep_us - a.rep_us < {gap} AND c.rep_us - b.rep_us < {gap}) WHERE seq_class IN {classes}"""
    }


def walk(name: str, points: str, max_m: float = 100, dwell_s: int = 120) -> dict[str, str]:
    """Anchor walks over ``points(courier_id, a_us, c_us, t_us, lat_e6, lng_e6)`` by recursion from anchor to anchor."""
    key = "courier_id, a_us, c_us"
    return {
        f"{name}_p": f"SELECT *, row_number() OVER (PARTITION BY {key} ORDER BY t_us, lat_e6, lng_e6) AS i, count(*) OVER (PARTITION BY {key}) AS m FROM {points}",
        f"{name}_end": f"""SELECT p.courier_id, p.a_us, p.c_us, p.i, p.m, p.t_us, coalesce(min(q.i) - 1, p.m) AS j
            FROM {name}_p p LEFT JOIN {name}_p q ON q.courier_id = p.courier_id AND q.a_us = p.a_us AND q.c_us = p.c_us AND q.i > p.i AND {hav("p.lat_e6", "p.lng_e6", "q.lat_e6", "q.lng_e6")} > {max_m}
            GROUP BY p.courier_id, p.a_us, p.c_us, p.i, p.m, p.t_us""",
        f"{name}_ok": f"SELECT e.*, q.t_us - e.t_us >= {dwell_s} * 1000000 AS ok FROM {name}_end e JOIN {name}_p q ON q.courier_id = e.courier_id AND q.a_us = e.a_us AND q.c_us = e.c_us AND q.i = e.j",
        f"{name}_walk": f"SELECT {key}, CAST(1 AS BIGINT) AS i FROM {name}_ok WHERE i = 1 UNION ALL SELECT e.courier_id, e.a_us, e.c_us, CASE WHEN e.ok THEN e.j + 1 ELSE e.i + 1 END FROM {name}_walk w JOIN {name}_ok e ON e.courier_id = w.courier_id AND e.a_us = w.a_us AND e.c_us = w.c_us AND e.i = w.i",
        name: f"""SELECT courier_id, a_us, c_us, row_number() OVER (PARTITION BY courier_id, a_us, c_us ORDER BY i) AS stay_no, t_in, t_out, lat_e6, lng_e6, n_points FROM (
            SELECT e.courier_id, e.a_us, e.c_us, e.i, min(q.t_us) AS t_in, max(q.t_us) AS t_out,
              CAST((2 * sum(q.lat_e6) + count(*)) // (2 * count(*)) AS BIGINT) AS lat_e6, CAST((2 * sum(q.lng_e6) + count(*)) // (2 * count(*)) AS BIGINT) AS lng_e6, count(*) AS n_points
            FROM {name}_walk w JOIN {name}_ok e ON e.courier_id = w.courier_id AND e.a_us = w.a_us AND e.c_us = w.c_us AND e.i = w.i AND e.ok
            JOIN {name}_p q ON q.courier_id = e.courier_id AND q.a_us = e.a_us AND q.c_us = e.c_us AND q.i BETWEEN e.i AND e.j GROUP BY e.courier_id, e.a_us, e.c_us, e.i)""",
    }


def ranking(name: str, seqs: str, stays: str, book: str, share: float = 100, support: str = "2", near: float = 300) -> dict[str, str]:
    return {
        f"{name}_own": f"SELECT q.b_addr, q.b_event, s.stay_no, s.lat_e6, s.lng_e6, s.t_out - s.t_in AS dwell_us FROM {seqs} q JOIN {stays} s ON s.courier_id = q.courier_id AND s.a_us = q.a_us AND s.c_us = q.c_us",
        f"{name}_sup": f"""SELECT a.*, (SELECT count(DISTINCT o.b_event) FROM {name}_own o WHERE o.b_addr = a.b_addr AND {hav("a.lat_e6", "a.lng_e6", "o.lat_e6", "o.lng_e6")} <= {share}) AS support,
              (SELECT count(DISTINCT o.b_event) FROM {name}_own o WHERE o.b_addr = a.b_addr) AS n_seq FROM {name}_own a""",
        f"{name}_shared": f"SELECT b_addr, b_event, stay_no, lat_e6, lng_e6, dwell_us, support FROM (SELECT *, bool_or(support >= {support}) OVER (PARTITION BY b_addr) AS any_ok FROM {name}_sup) WHERE support >= {support} OR NOT any_ok",
        f"{name}_near": f"""SELECT s.*, k.addr_id AS near_addr, x.text AS near_text FROM {name}_shared s JOIN {book} k ON abs(k.lat_e6 - s.lat_e6) <= 6000 AND abs(k.lng_e6 - s.lng_e6) <= 12000 AND {hav("s.lat_e6", "s.lng_e6", "k.lat_e6", "k.lng_e6")} <= {near}
              JOIN addresses x ON x.addr_id = k.addr_id""",
        f"{name}_pairs": f"SELECT b_addr, near_addr, {lcs('u', 'v')} AS score FROM (SELECT DISTINCT b_addr, near_addr, {normal('y.text')} AS u, {normal('near_text')} AS v FROM {name}_near JOIN addresses y ON y.addr_id = b_addr)",
        f"{name}_ranked": f"SELECT n.b_addr, n.b_event, n.stay_no, n.lat_e6, n.lng_e6, n.dwell_us, n.support, max(p.score) AS score, count(*) AS n_near FROM {name}_near n JOIN {name}_pairs p ON p.b_addr = n.b_addr AND p.near_addr = n.near_addr GROUP BY ALL",
        f"{name}_pick": f"SELECT b_addr AS addr_id, lat_e6, lng_e6, score FROM (SELECT *, row_number() OVER (PARTITION BY b_addr ORDER BY score DESC, support DESC, dwell_us DESC, b_event, stay_no) AS rk FROM {name}_ranked) WHERE rk = 1",
    }


def _views() -> dict[str, str]:
    v: dict[str, str] = {}
    for w in ("dense", "sparse"):
        r = f"reports_{w}"
        v[f"pts_poi_{w}"] = f"SELECT {FULL_KEY} AS key, event_id AS id, rep_lat_e6 AS lat, rep_lng_e6 AS lng FROM {r} JOIN addresses USING (addr_id)"
        v[f"pts_addr_{w}"] = f"SELECT CAST(addr_id AS VARCHAR) AS key, event_id AS id, rep_lat_e6 AS lat, rep_lng_e6 AS lng FROM {r}"
        v |= dbscan(f"poi_{w}", f"pts_poi_{w}", *DEGREES) | dbscan(f"addr_{w}", f"pts_addr_{w}", *DEGREES)
        v[f"book_{w}"] = f"SELECT addr_id, lat_e6, lng_e6, 'cluster' AS source, n_points FROM addresses JOIN poi_{w}_centres ON key = {FULL_KEY}"
        v[f"abook_{w}"] = f"SELECT addr_id, lat_e6, lng_e6, 'address_cluster' AS source, n_points FROM addresses JOIN addr_{w}_centres ON key = CAST(addr_id AS VARCHAR)"
        v[f"trips_{w}"] = f"""SELECT *, row_number() OVER (PARTITION BY courier_id, trip_no ORDER BY rep_us, event_id) AS stop_no FROM (
            SELECT * EXCLUDE (fresh), CAST(sum(fresh) OVER (PARTITION BY courier_id ORDER BY rep_us, event_id) AS BIGINT) AS trip_no FROM (
                SELECT *, CASE WHEN rep_us - lag(rep_us) OVER (PARTITION BY courier_id ORDER BY rep_us, event_id) < {180 * MIN} THEN 0 ELSE 1 END AS fresh FROM {r}))"""
        v[f"visits_{w}"] = f"""SELECT t.*, k.lat_e6 AS known_lat_e6, k.lng_e6 AS known_lng_e6, k.addr_id IS NOT NULL AS known,
            coalesce({hav("rep_lat_e6", "rep_lng_e6", "k.lat_e6", "k.lng_e6")} <= 300, false) AS normal FROM trips_{w} t LEFT JOIN book_{w} k ON k.addr_id = t.addr_id"""
    v |= dbscan("metres", "pts_poi_dense", hav("a.lat", "a.lng", "b.lat", "b.lng") + " <= 30", hav("a.lat", "a.lng", "b.lat", "b.lng"))
    for gap in (30, 60, 120, 180):
        v |= sequences(f"seq_{gap}", "visits_dense", gap) | sequences(f"seq1_{gap}", "visits_dense", gap, classes="(1)", usable="x.known AND x.normal")
    v |= sequences("seq_adjacent", "visits_dense", 120, "adjacent") | sequences("seq_all", "visits_dense", 120, "all")
    v["span"] = "SELECT DISTINCT courier_id, a_us, c_us FROM seq1_120"
    v["span_points"] = "SELECT t.courier_id, a_us, c_us, t_us, lat_e6, lng_e6 FROM tracks_dense t JOIN span s ON s.courier_id = t.courier_id AND t_us BETWEEN a_us AND c_us"
    v["day_points"] = f"SELECT courier_id, (t_us // {DAY}) * {DAY} AS a_us, (t_us // {DAY}) * {DAY} + {DAY - 1} AS c_us, t_us, lat_e6, lng_e6 FROM tracks_dense"
    v |= walk("span_stays", "span_points") | walk("day_stays", "day_points")
    v |= ranking("rk", "seq1_120", "span_stays", "book_dense")
    v["span_all"] = "SELECT DISTINCT courier_id, a_us, c_us FROM seq_120"
    v["span_all_points"] = "SELECT t.courier_id, a_us, c_us, t_us, lat_e6, lng_e6 FROM tracks_dense t JOIN span_all s ON s.courier_id = t.courier_id AND t_us BETWEEN a_us AND c_us"
    v |= walk("span_all_stays", "span_all_points") | ranking("rka", "seq_120", "span_all_stays", "book_dense")
    v |= {k: s for k, s in ranking("rke", "seq1_120", "span_stays", "book_dense", support="n_seq").items() if k in ("rke_own", "rke_sup", "rke_shared")}
    v["pipe"] = "SELECT addr_id, lat_e6, lng_e6, source FROM book_dense UNION ALL SELECT addr_id, lat_e6, lng_e6, 'rank' FROM rk_pick"
    v["left_over"] = f"SELECT addr_id, city, {normal('text')} AS t FROM addresses WHERE addr_id NOT IN (SELECT addr_id FROM pipe)"
    v["fallback"] = f"""SELECT addr_id, match_id FROM (SELECT *, row_number() OVER (PARTITION BY addr_id ORDER BY s DESC, match_id) AS rk FROM (
        SELECT l.addr_id, a.addr_id AS match_id, {lcs("l.t", "x.t")} AS s FROM left_over l JOIN addresses a ON a.city = l.city JOIN (SELECT addr_id, {normal("text")} AS t FROM addresses) x ON x.addr_id = a.addr_id
        WHERE a.addr_id IN (SELECT addr_id FROM pipe))) WHERE rk = 1"""
    v["pipe_all"] = "SELECT * FROM pipe UNION ALL SELECT f.addr_id, p.lat_e6, p.lng_e6, 'text' FROM fallback f JOIN pipe p ON p.addr_id = f.match_id"
    v["last"] = "SELECT addr_id, rep_lat_e6 AS lat_e6, rep_lng_e6 AS lng_e6, 'last_report' AS source FROM (SELECT *, row_number() OVER (PARTITION BY addr_id ORDER BY rep_us DESC, event_id DESC) AS rk FROM reports_dense) WHERE rk = 1"
    v["mid"] = """SELECT b_addr AS addr_id, CAST((2 * sum(a_lat_e6 + c_lat_e6) + 2 * count(*)) // (4 * count(*)) AS BIGINT) AS lat_e6, CAST((2 * sum(a_lng_e6 + c_lng_e6) + 2 * count(*)) // (4 * count(*)) AS BIGINT) AS lng_e6, 'ac_midpoint' AS source FROM seq_120 GROUP BY b_addr
        UNION ALL SELECT addr_id, lat_e6, lng_e6, source FROM book_dense"""
    words = f"list_distinct(string_split({normal('text')}, ' '))"
    v["bags"] = f"SELECT addr_id, city, district, {words} AS bag FROM addresses"
    v["lookup"] = """SELECT addr_id, match_id, similarity FROM (SELECT *, row_number() OVER (PARTITION BY addr_id ORDER BY similarity DESC, match_id) AS rk FROM (
        SELECT a.addr_id, b.addr_id AS match_id, round(len(list_intersect(a.bag, b.bag)) / len(list_distinct(list_concat(a.bag, b.bag))), 6) AS similarity
        FROM bags a JOIN bags b ON a.city = b.city AND a.district = b.district AND a.addr_id <> b.addr_id WHERE b.addr_id IN (SELECT addr_id FROM book_dense)) WHERE similarity >= 0.5) WHERE rk = 1"""
    v["text_coords"] = "SELECT l.addr_id, k.lat_e6, k.lng_e6, 'text_lookup' AS source FROM lookup l JOIN book_dense k ON k.addr_id = l.match_id"
    v["dcluster"] = "SELECT addr_id, lat_e6, lng_e6, 'delivery_cluster' AS source FROM abook_dense"
    v["dwell_stay"] = f"""SELECT addr_id, event_id, lat_e6, lng_e6 FROM (SELECT r.addr_id, r.event_id, s.lat_e6, s.lng_e6,
          row_number() OVER (PARTITION BY r.event_id ORDER BY greatest(s.t_in - r.rep_us, r.rep_us - s.t_out, 0), s.t_in) AS rk
        FROM reports_dense r JOIN day_stays s ON s.courier_id = r.courier_id AND s.a_us // {DAY} = r.rep_us // {DAY}) WHERE rk = 1"""
    v["dwell_point"] = f"""SELECT addr_id, event_id, lat_e6, lng_e6 FROM (SELECT r.addr_id, r.event_id, t.lat_e6, t.lng_e6,
          row_number() OVER (PARTITION BY r.event_id ORDER BY abs(t.t_us - r.rep_us), t.t_us, t.lat_e6, t.lng_e6) AS rk
        FROM reports_dense r JOIN tracks_dense t ON t.courier_id = r.courier_id AND t.t_us // {DAY} = r.rep_us // {DAY} WHERE r.event_id NOT IN (SELECT event_id FROM dwell_stay)) WHERE rk = 1"""
    v["dwell"] = "SELECT CAST(addr_id AS VARCHAR) AS key, event_id AS id, lat_e6 AS lat, lng_e6 AS lng FROM (SELECT * FROM dwell_stay UNION ALL SELECT * FROM dwell_point)"
    d = hav("a.lat", "a.lng", "b.lat", "b.lng")
    v |= dbscan("dwellc", "dwell", f"{d} <= 100", d, 1)
    v["dwell_coords"] = "SELECT CAST(key AS BIGINT) AS addr_id, lat_e6, lng_e6, 'dwell_hierarchy' AS source FROM dwellc_centres"
    v["acoords"] = "SELECT addr_id, lat_e6, lng_e6, source FROM abook_dense"
    v["pcoords"] = "SELECT addr_id, lat_e6, lng_e6, source FROM book_dense"
    return v


VIEWS = _views()
#: The view that holds each method's coordinates.
METHOD = {
    "full_pipeline": "pipe", "full_recall": "pipe_all", "poi_clustering": "pcoords", "address_clustering": "acoords", "last_report": "last", "text_lookup": "text_coords",
    "delivery_cluster": "dcluster", "dwell_hierarchy": "dwell_coords", "ac_midpoint": "mid",
}


def sql(select: str, **more: str) -> str:
    return statement(Dialect(False), select, VIEWS | more, recursive=True)


def accuracy(errors: str, *by: str, radii: tuple[int, ...] = (100, 200, 300, 500, 1000)) -> str:
    """An aggregation over ``errors``, a sub-query with ``error_m``."""
    head = "".join(f"{b}, " for b in by)
    acc = ", ".join(f"round(avg(CASE WHEN error_m IS NOT NULL THEN CASE WHEN error_m < {r} THEN 1 ELSE 0 END END), 6) AS acc_{r}" for r in radii)
    group = f" GROUP BY {', '.join(by)}" if by else ""
    inner = f"SELECT {head}count(*) AS n_all, count(error_m) AS n_inferred, round(count(error_m) / count(*), 6) AS recall, {acc} FROM ({errors}) e{group}"
    return f"SELECT *, round(acc_300 * recall, 6) AS effective_300 FROM ({inner}) f" if 300 in radii else inner


def errors(coords: str, *keep: str) -> str:
    extra = "".join(f", a.{k}" for k in keep)
    return f"SELECT a.addr_id{extra}, c.source, {hav('c.lat_e6', 'c.lng_e6', 'true_lat_e6', 'true_lng_e6')} AS error_m FROM addresses a JOIN truth t ON t.addr_id = a.addr_id LEFT JOIN {coords} c ON c.addr_id = a.addr_id"
