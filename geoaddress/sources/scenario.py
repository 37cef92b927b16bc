"""Delivery inputs derived from the given tables by integer formulas that Spark and DuckDB evaluate alike.

Each view is one SELECT over earlier views or given tables. ``view`` opens one in Spark; ``ctes`` gives the same definitions to the
oracles. Inputs only: no inference method reads ``truth`` or ``visits_true``.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

DAY_US = 86_400_000_000


@dataclass(frozen=True)
class Dialect:
    """How one engine writes what both can do. ``folder`` is Spark's; DuckDB has the tables as views."""

    spark: bool
    folder: str = ""

    def div(self, a: str, b: str) -> str:
        return f"(({a}) div ({b}))" if self.spark else f"(({a}) // ({b}))"

    def us(self, ts: str) -> str:
        return f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', {ts})" if self.spark else f"epoch_us({ts})"

    def long(self, a: str) -> str:
        return f"CAST({a} AS BIGINT)"

    def mix(self, k: str, s: int) -> str:
        return f"(((((({k}) + {s * 7919}) % 2147483647) * 48271 % 2147483647) * 16807) % 2147483647)"

    def table(self, name: str) -> str:
        return f"parquet.`{self.folder}/{name}.parquet`" if self.spark else name

    def cast_text(self, a: str) -> str:
        return f"CAST({a} AS STRING)" if self.spark else f"CAST({a} AS VARCHAR)"

    def explode(self, values: str, name: str) -> str:
        return f"LATERAL VIEW explode(array({values})) AS {name}" if self.spark else f"CROSS JOIN unnest([{values}]) AS _u({name})"


SUFFIXES = ("Tower", "Market", "School", "Garden")


def definitions(d: Dialect) -> dict[str, str]:
    n, pb, tb, mix, div = d.long("c_nationkey"), d.div("c_custkey", "100"), d.div("c_custkey", "1500"), d.mix, d.div
    suffix = lambda k: "CASE " + " ".join(f"WHEN ({k}) % 4 = {i} THEN '{s}'" for i, s in enumerate(SUFFIXES)) + " END"
    second = "split_part(p_name, ' ', 2)"
    views = {}
    views["words"] = f"""SELECT w, row_number() OVER (ORDER BY w) - 1 AS i, count(*) OVER () AS m FROM (SELECT DISTINCT {second} AS w FROM {d.table("part")}) q"""
    views["blocks"] = f"SELECT DISTINCT {n} AS n, {pb} AS pb, {tb} AS tb FROM {d.table('customer')}"
    views["spots"] = f"""
        SELECT n, n * 1000000 + pb AS poi_id, n * 1000000 + tb AS town_id, (n * 1000000 + tb) * 5 + pb % 5 AS compound_id, pb % 5 AS comp,
               20000000 + {div("n", "5")} * 2000000 + tb * 80000 AS town_lat_e6, 100000000 + (n % 5) * 2000000 AS town_lng_e6 FROM blocks"""
    views["places"] = f"""
        SELECT poi_id, town_id, compound_id, comp, n_name AS city, r_name AS province, 'District ' || {d.cast_text("comp % 2")} AS district,
               'Road ' || {d.cast_text("comp")} AS road, p_name AS part_name, {mix("poi_id", 14)} % 4 AS suffix_no,
               p_name || ' ' || {suffix(mix("poi_id", 14))} AS poi_name, n AS city_id, r_regionkey AS tier,
               town_lat_e6 + {mix("compound_id", 11)} % 60000 - 30000 + {mix("poi_id", 1)} % 4000 - 2000 AS spot_lat_e6,
               town_lng_e6 + {mix("compound_id", 12)} % 60000 - 30000 + {mix("poi_id", 2)} % 4000 - 2000 AS spot_lng_e6,
               {mix("poi_id", 3)} % 100 < 15 AS scatter
        FROM spots CROSS JOIN (SELECT count(*) AS parts FROM {d.table("part")}) q
        JOIN {d.table("part")} ON p_partkey = {mix("poi_id", 13)} % parts
        JOIN {d.table("nation")} ON n_nationkey = n JOIN {d.table("region")} ON r_regionkey = n_regionkey"""
    views["addresses"] = f"""
        SELECT addr_id, poi_id, town_id, alias, city, province, district, road, poi_text, city_id,
               province || ' Province, ' || city || ' City, ' || district || ', ' || road || ', ' || poi_text || ', Unit ' || {d.cast_text("addr_id % 100")} AS text
        FROM (SELECT c_custkey AS addr_id, poi_id, town_id, city, province, district, road, city_id, {mix("c_custkey", 6)} % 100 < 10 AS alias,
                     CASE WHEN {mix("c_custkey", 6)} % 100 < 10 THEN split_part(part_name, ' ', 1) || ' ' || w || ' ' || {suffix("suffix_no + 1")} ELSE poi_name END AS poi_text
              FROM {d.table("customer")} JOIN places ON poi_id = {n} * 1000000 + {pb}
              JOIN words ON i = {mix("c_custkey", 15)} % m) q"""
    views["noisy_addresses"] = f"""
        SELECT addr_id, CASE {mix("addr_id", 16)} % 10
            WHEN 0 THEN city || ' City, ' || district || ', ' || road || ', ' || poi_text || ', Unit ' || {d.cast_text("addr_id % 100")}
            WHEN 1 THEN province || ' Province, ' || city || ' City, ' || district || ', ' || poi_text || ', Unit ' || {d.cast_text("addr_id % 100")}
            WHEN 2 THEN province || ' Province, ' || city || ' City, ' || road || ', ' || district || ', ' || poi_text || ', Unit ' || {d.cast_text("addr_id % 100")}
            WHEN 3 THEN text || ', please call before noon'
            WHEN 4 THEN upper(text) WHEN 5 THEN '  ' || text || ' ' ELSE text END AS text
        FROM addresses"""
    views["stations"] = f"""
        SELECT s_suppkey AS station_id, n_name AS city, 20000000 + {div(d.long("s_nationkey"), "5")} * 2000000 + {mix("s_suppkey", 19)} % 60000 - 30000 AS lat_e6,
               100000000 + ({d.long("s_nationkey")} % 5) * 2000000 + {mix("s_suppkey", 23)} % 60000 - 30000 AS lng_e6
        FROM {d.table("supplier")} JOIN {d.table("nation")} ON n_nationkey = s_nationkey"""
    views["town_stations"] = """
        SELECT town_id, station_id FROM (
            SELECT town_id, station_id, row_number() OVER (PARTITION BY town_id ORDER BY abs(t.lat - s.lat_e6) + abs(t.lng - s.lng_e6), station_id) AS rk
            FROM (SELECT town_id, city, min(spot_lat_e6) AS lat, min(spot_lng_e6) AS lng FROM places GROUP BY town_id, city) t JOIN stations s ON s.city = t.city) q
        WHERE rk = 1"""
    views["waybills"] = f"""
        SELECT o_orderkey AS order_id, o_custkey AS addr_id, a.town_id AS courier_id, coalesce(station_id, -1) AS station_id, o_orderstatus AS status, {d.us("o_orderdate")} AS order_us
        FROM {d.table("orders")} JOIN addresses a ON a.addr_id = o_custkey LEFT JOIN town_stations s ON s.town_id = a.town_id"""
    views["visits_true"] = f"""
        SELECT event_id, order_id, w.addr_id, a.poi_id, courier_id, {d.us("ts")} AS at_us, {div(d.us("ts"), str(DAY_US))} AS day, event_type, props, spot_lat_e6, spot_lng_e6,
               CASE WHEN scatter THEN CASE WHEN event_id % 2 = 0 THEN 'late' ELSE 'early' END
                    WHEN event_type = 'error' THEN 'late' WHEN event_type = 'purchase' THEN 'early' ELSE 'normal' END AS habit
        FROM {d.table("events")} JOIN waybills w ON w.order_id = event_id JOIN addresses a ON a.addr_id = w.addr_id JOIN places p ON p.poi_id = a.poi_id"""
    w = "(PARTITION BY courier_id, day ORDER BY at_us, event_id)"
    views["walks"] = "SELECT *, " + ", ".join(
        f"{f}({c}) OVER {w} AS {p}_{c}" for p, f in (("next", "lead"), ("prev", "lag")) for c in ("at_us", "spot_lat_e6", "spot_lng_e6")
    ) + " FROM visits_true"
    kind = "CASE WHEN next_at_us IS NULL OR prev_at_us IS NULL THEN 'normal' ELSE habit END"
    part = lambda a, b: f"{a} + {div(f'45 * ({b} - {a})', '100')}"
    pick = lambda a: f"CASE kind WHEN 'late' THEN {part(a, 'next_' + a)} WHEN 'early' THEN {part(a, 'prev_' + a)} ELSE {a} END"
    noise = lambda a, b: f"CASE kind WHEN 'normal' THEN {mix('event_id', a)} % 200 - 100 ELSE {mix('event_id', b)} % 6000 - 3000 END"
    views["kinds"] = f"SELECT *, {kind} AS kind FROM walks"
    views["reports_dense"] = f"""
        SELECT event_id, order_id, courier_id, addr_id, {pick("at_us")} + 30000000 AS rep_us, {pick("spot_lat_e6")} + {noise(7, 9)} AS rep_lat_e6,
               {pick("spot_lng_e6")} + {noise(8, 10)} AS rep_lng_e6, event_type AS note, props FROM kinds"""
    first = div(d.us("min(ts)"), str(DAY_US))
    views["reports_sparse"] = f"""
        SELECT r.* FROM reports_dense r JOIN {d.table("events")} e ON e.event_id = r.event_id CROSS JOIN (SELECT {first} AS day0 FROM {d.table("events")}) q
        WHERE {div(d.us("ts"), str(DAY_US))} < day0 + 7"""
    gap = lambda g: div(f"least(540000000, {g})", "3")
    views["halves"] = f"""
        SELECT *, coalesce({gap("least(coalesce(next_at_us - at_us, 540000000), coalesce(at_us - prev_at_us, 540000000))")}, 180000000) AS half FROM kinds"""
    views["legs"] = f"SELECT *, lead(half) OVER {w} AS next_half FROM halves"
    views["pauses"] = f"""
        SELECT event_id, courier_id, at_us, half, spot_lat_e6, spot_lng_e6, next_at_us, next_spot_lat_e6, next_spot_lng_e6, next_half, next_at_us - at_us AS gap,
               {mix("event_id", 17)} % 100 < 30 AS decoy, {mix("event_id", 18)} % 100 < 10 AS silent FROM legs"""
    minutes = 60_000_000
    on_line = lambda a, m: f"{a} + {div(f'({m}) * (next_{a} - {a})', '4')}"
    views["tracks_dense"] = f"""
        SELECT courier_id, at_us + {div("k * half", "3")} AS t_us, spot_lat_e6 + {mix("event_id * 10 + k + 3", 21)} % 300 - 150 AS lat_e6,
               spot_lng_e6 + {mix("event_id * 10 + k + 3", 22)} % 300 - 150 AS lng_e6
        FROM pauses {d.explode("-3, -2, -1, 0, 1, 2, 3", "k")} WHERE NOT silent
        UNION ALL
        SELECT courier_id, at_us + half + {div("m * (gap - half - next_half)", "4")}, {on_line("spot_lat_e6", "m")}, {on_line("spot_lng_e6", "m")}
        FROM pauses {d.explode("1, 2, 3", "m")} WHERE gap < {180 * minutes}
        UNION ALL
        SELECT courier_id, at_us + half + {div("gap - half - next_half", "2")} + j * 40000000, {on_line("spot_lat_e6", "2")}, {on_line("spot_lng_e6", "2")}
        FROM pauses {d.explode("1, 2, 3, 4", "j")} WHERE gap < {180 * minutes} AND gap > {30 * minutes} AND decoy"""
    views["truth"] = f"""
        SELECT addr_id, spot_lat_e6 + {mix("addr_id", 4)} % 2000 - 1000 AS true_lat_e6, spot_lng_e6 + {mix("addr_id", 5)} % 2000 - 1000 AS true_lng_e6
        FROM addresses a JOIN places p ON p.poi_id = a.poi_id"""
    views["provider_table"] = f"""
        SELECT addr_id, true_lat_e6 + CASE WHEN {mix("addr_id", 20)} % 100 < 19 THEN 20000 ELSE 300 END AS lat_e6, true_lng_e6 AS lng_e6 FROM truth"""
    return views


def needed(views: dict[str, str], names: list[str]) -> list[str]:
    """The named views and what they read, in order of definition."""
    import re

    wanted, todo = set(), list(names)
    while todo:
        name = todo.pop()
        if name in wanted or name not in views:
            continue
        wanted.add(name)
        todo += set(re.findall(r"\w+", views[name])) & views.keys()
    return [name for name in views if name in wanted]


def statement(d: Dialect, select: str, more: dict[str, str] | None = None, recursive: bool = False) -> str:
    """``select`` with all views that it reads, and ``more`` ones, before it."""
    import re

    views = definitions(d) | (more or {})
    names = needed(views, re.findall(r"\w+", select))
    head = "WITH " + ("RECURSIVE " if recursive else "") + ",\n".join(f"{name} AS ({views[name]})" for name in names) if names else ""
    return f"{head}\n{select}"


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.sql(statement(Dialect(True, sf_dir), f"SELECT * FROM {name}"))
