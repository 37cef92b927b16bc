"""The inference pipeline over one set of inputs: clustering, visit graph, ranking, and the text fallback.

A ``World`` opens the derived inputs of one folder and keeps each stage's result for the session, as stages are shared by methods,
baselines and workloads; ``World.forget`` drops them. On a cluster each would be a table partitioned by city. ``infer`` runs the same
stages on a user's own frames, with nothing kept beyond the call.
"""

from __future__ import annotations

import uuid
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import tokens
from ..operators import apps, baselines, metrics, place_book, ranking, stays, text_index, visit_graph
from ..operators.components import reliable
from ..operators.dbscan import dbscan
from ..operators.tagger import crf, labels, rules
from ..sources import scenario
from .params import DEFAULT, Params

_worlds: dict[tuple, "World"] = {}
#: Labelled addresses that the tagger learns from, at most.
TAGGER_ROWS = 4000


def stored(df: DataFrame) -> DataFrame:
    """The rows as compressed columns in the session's shared folder."""
    spark = df.sparkSession
    reliable(spark.range(1))  # makes sure that a shared folder is set
    path = f"{spark.sparkContext.getCheckpointDir()}/kept-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


class World:
    def __init__(self, spark: SparkSession, folder: str):
        self.spark, self.folder, self.kept, self.models = spark, folder, {}, {}

    @classmethod
    def of(cls, spark: SparkSession, folder: str) -> "World":
        key = (spark.sparkContext.applicationId, id(spark), folder)
        if key not in _worlds:
            _worlds[key] = cls(spark, folder)
        return _worlds[key]

    @staticmethod
    def forget() -> None:
        """Drops all kept results, so that files that changed are read again."""
        _worlds.clear()

    def keep(self, key: tuple, make) -> DataFrame:
        if key not in self.kept:
            # A checkpoint, not a cache: later plans begin at its files instead of carrying and comparing the whole derivation.
            self.kept[key] = reliable(make())
        return self.kept[key]

    def view(self, name: str) -> DataFrame:
        if not name.startswith("tracks_"):
            return self.keep(("view", name), lambda: scenario.view(self.spark, self.folder, name))
        # Track points are by far the most rows: as columns they take a fraction of a checkpoint's disk.
        key = ("view", name)
        if key not in self.kept:
            self.kept[key] = stored(scenario.view(self.spark, self.folder, name))
        return self.kept[key]

    def reports(self, p: Params = DEFAULT) -> DataFrame:
        return self.view(f"reports_{p.window}")

    def addresses(self) -> DataFrame:
        return self.view("addresses")

    def named(self, p: Params = DEFAULT) -> DataFrame:
        """Addresses with the components that name their place: of the template, or as taken from the irregular texts."""
        if p.names == "gold":
            return self.addresses()
        parts = ("province", "city", "district", "road", "poi_text")

        def make() -> DataFrame:
            if p.names == "rules":
                found = rules.components(self.view("noisy_addresses")).withColumnRenamed("poi", "poi_text")
            else:
                found = labels.columns(crf.tag_distinct(self.tagger(), self.view("noisy_addresses").select("addr_id", tokens("text").alias("tokens"))))
            return self.addresses().drop(*parts).join(found, "addr_id")

        return self.keep(("named", p.names), make)

    def place(self, p: Params = DEFAULT) -> str:
        """Which parts make a place's key."""
        return "full" if p.names == "gold" else "city"

    def labelled(self) -> DataFrame:
        """Irregular texts with gold tags."""
        variant = F.expr("(((((addr_id + 16 * 7919) % 2147483647) * 48271 % 2147483647) * 16807) % 2147483647) % 10")
        return self.keep(("labelled",), lambda: labels.gold_noisy(self.addresses(), self.view("noisy_addresses"), variant))

    def tagger(self) -> crf.CrfModel:
        """The CRF, trained on the labelled texts of at most ``TAGGER_ROWS`` addresses, a fixed share of three in four."""
        if "tagger" not in self.models:
            rows = self.labelled().filter("addr_id % 4 <> 0").orderBy(F.xxhash64("addr_id"), "addr_id").limit(TAGGER_ROWS)
            self.models["tagger"] = crf.fit(rows)
        return self.models["tagger"]

    def track(self, p: Params = DEFAULT) -> DataFrame:
        t = self.view("tracks_dense")
        if p.sparsity:
            t = t.filter((F.xxhash64("courier_id", "t_us", "lat_e6") % 100 + 100) % 100 >= p.sparsity)
        if p.drift > 1:
            jitter = lambda c, s: F.expr(f"{c} + ({p.drift} - 1) * (((t_us div 1000000 + courier_id * 31 + {s}) * 48271 % 2147483647) % 300 - 150)")
            t = t.withColumn("lat_e6", jitter("lat_e6", 1)).withColumn("lng_e6", jitter("lng_e6", 2))
        return t

    def clusters(self, p: Params = DEFAULT, grain: str = "poi") -> DataFrame:
        key = ("clusters", p.window, p.names, p.eps, p.min_pts, p.metric, p.plan, grain)
        return self.keep(key, lambda: dbscan(place_book.positions(self.reports(p), self.named(p), grain, self.place(p)), p.eps, p.min_pts, p.metric, p.plan))

    def book(self, p: Params = DEFAULT, grain: str = "poi") -> DataFrame:
        key = ("book", p.window, p.names, p.eps, p.min_pts, p.metric, p.plan, grain)
        return self.keep(key, lambda: place_book.assign(self.named(p), place_book.centres(self.clusters(p, grain)), grain, self.place(p), source="cluster" if grain == "poi" else "address_cluster"))

    def trips(self, p: Params = DEFAULT) -> DataFrame:
        return self.keep(("trips", p.window, p.trip_gap_min), lambda: visit_graph.trips(self.reports(p), p.trip_gap_min))

    def annotated(self, p: Params = DEFAULT) -> DataFrame:
        key = ("annotated", p.window, p.names, p.eps, p.min_pts, p.metric, p.trip_gap_min, p.delta_m)
        return self.keep(key, lambda: visit_graph.annotate(self.trips(p), self.book(p), p.delta_m))

    def sequences(self, p: Params = DEFAULT) -> DataFrame:
        key = ("sequences", p.window, p.names, p.eps, p.min_pts, p.metric, p.trip_gap_min, p.delta_m, p.seq_gap_min, p.reach, p.classes)
        return self.keep(key, lambda: visit_graph.sequences(self.annotated(p), p.seq_gap_min, p.reach, p.classes))

    def points(self, p: Params = DEFAULT) -> DataFrame:
        return stays.clip(self.track(p), stays.spans(self.sequences(p)))

    def stays(self, p: Params = DEFAULT) -> DataFrame:
        """Stays of the sequences' segments; the known addresses' visits were removed before any track is read."""
        key = ("stays", *(getattr(p, f) for f in p.__dataclass_fields__))

        def make() -> DataFrame:
            if p.scope == "track":
                days = stays.detect(stays.whole_days(self.track(p)), p.stay_m, p.stay_s).drop("a_us", "c_us")
                spans = stays.spans(self.sequences(p))
                day = F.expr(f"t_in div {visit_graph.DAY_US}")
                inside = days.withColumn("day", day).join(spans.withColumn("day", F.explode(F.expr(f"sequence(a_us div {visit_graph.DAY_US}, c_us div {visit_graph.DAY_US})"))), ["courier_id", "day"])
                found = inside.filter("t_in >= a_us AND t_out <= c_us").drop("day")
            else:
                found = stays.detect(self.points(p), p.stay_m, p.stay_s)
            return stays.of_sequences(self.sequences(p), found)

        return self.keep(key, make)

    def day_stays(self, p: Params = DEFAULT) -> DataFrame:
        return self.keep(("day_stays", p.stay_m, p.stay_s), lambda: stays.detect(stays.whole_days(self.track(p)), p.stay_m, p.stay_s))

    def shared(self, p: Params = DEFAULT) -> DataFrame:
        key = ("shared", *(getattr(p, f) for f in p.__dataclass_fields__))
        return self.keep(key, lambda: stays.shared(self.stays(p), p.share_m, p.min_support))

    def described(self, p: Params = DEFAULT) -> DataFrame:
        key = ("described", *(getattr(p, f) for f in p.__dataclass_fields__))
        return self.keep(key, lambda: ranking.describe(self.shared(p), self.book(p), self.addresses(), p.near_m))

    def ranked(self, p: Params = DEFAULT) -> DataFrame:
        key = ("ranked", *(getattr(p, f) for f in p.__dataclass_fields__))
        return self.keep(key, lambda: ranking.rank(self.described(p), self.addresses(), p.mode))

    def picked(self, p: Params = DEFAULT) -> DataFrame:
        key = ("picked", *(getattr(p, f) for f in p.__dataclass_fields__))
        return self.keep(key, lambda: ranking.pick(self.ranked(p)))

    def infer(self, p: Params = DEFAULT) -> DataFrame:
        """The full pipeline: ``addr_id, lat_e6, lng_e6, source``."""
        known = self.book(p).select("addr_id", "lat_e6", "lng_e6", "source")
        return known.unionByName(self.picked(p).select("addr_id", "lat_e6", "lng_e6", F.lit("rank").alias("source")))

    def infer_all(self, p: Params = DEFAULT) -> DataFrame:
        """The full-recall variant: what is left takes the coordinate of the most similar inferred text of its city."""
        found = self.infer(p)
        left = self.addresses().join(found.select("addr_id"), "addr_id", "left_anti")
        matches = text_index.text_lookup(left, self.addresses().join(found.select("addr_id"), "addr_id", "left_semi"), "lcs", block=("city",))
        return found.unionByName(text_index.located(matches, found, "text"))

    def method(self, name: str, p: Params = DEFAULT) -> DataFrame:
        """Coordinates of any method by its name."""
        key = ("method", name, *(getattr(p, f) for f in p.__dataclass_fields__))
        columns = ["addr_id", "lat_e6", "lng_e6", "source"]

        def make() -> DataFrame:
            if name == "full_pipeline":
                return self.infer(p)
            if name == "full_recall":
                return self.infer_all(p)
            if name == "poi_clustering":
                return self.book(p)
            if name == "address_clustering":
                return self.book(p, "address")
            if name == "ranking":
                return self.picked(p).withColumn("source", F.lit("rank"))
            if name == "last_report":
                return baselines.last_report(self.reports(p))
            if name == "text_lookup":
                book = self.book(p)
                refs = self.addresses().join(book.select("addr_id"), "addr_id", "left_semi")
                return text_index.located(text_index.text_lookup(self.addresses(), refs, "jaccard", 0.5), book, "text_lookup")
            if name == "delivery_cluster":
                return baselines.delivery_cluster(self.reports(p), self.addresses())
            if name == "dwell_hierarchy":
                return baselines.dwell_hierarchy(self.reports(p), self.day_stays(p), self.track(p))
            if name == "ac_midpoint":
                return baselines.ac_midpoint(self.sequences(replace(p, classes=(1, 2, 3))), self.book(p))
            if name == "provider":
                return baselines.provider_lookup(self.addresses(), self.view("provider_table"))
            raise ValueError(name)

        return self.keep(key, lambda: make().select(columns))

    def errors(self, coords: DataFrame, *keep: str) -> DataFrame:
        return metrics.errors(self.addresses(), coords, self.view("truth"), *keep)

    def parcels(self) -> DataFrame:
        from ..sources.schemas import read

        lines = read(self.spark, self.folder, "lineitem").select(F.col("l_orderkey").alias("order_id"), "l_linenumber", F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', l_shipdate) div {apps.DAY_US}").alias("day"))
        return lines.join(self.view("waybills").select("order_id", "addr_id"), "order_id")

    def regional(self, reports: DataFrame) -> DataFrame:
        """Reports with the region of their address, a district of a city; couriers are never regions."""
        return reports.join(self.addresses().select("addr_id", F.concat_ws(", ", "city", "district").alias("region")), "addr_id")


class Given(World):
    """The same stages over a user's own frames."""

    def __init__(self, frames: dict[str, DataFrame], tagger: crf.CrfModel | None = None):
        super().__init__(frames["addresses"].sparkSession, "")
        self.frames = frames
        if tagger is not None:
            self.models["tagger"] = tagger

    def view(self, name: str) -> DataFrame:
        plain = name.split("_")[0] if name.startswith(("reports_", "tracks_")) else name
        if plain not in self.frames:
            raise ValueError(f"no {plain} were given")
        return self.frames[plain]

    def named(self, p: Params = DEFAULT) -> DataFrame:
        known = self.frames["addresses"]
        if "poi_text" in known.columns:
            return known
        if "tagger" not in self.models:
            raise ValueError("addresses need province, city, district and poi_text, or a tagger for their texts")

        def make() -> DataFrame:
            found = labels.columns(crf.tag_distinct(self.models["tagger"], known.select("addr_id", tokens("text").alias("tokens"))))
            return known.select("addr_id", "text").join(found, "addr_id")

        return self.keep(("named",), make)

    def place(self, p: Params = DEFAULT) -> str:
        return "full" if "poi_text" in self.frames["addresses"].columns else "city"

    def addresses(self) -> DataFrame:
        return self.named()


def infer(reports: DataFrame, tracks: DataFrame, addresses: DataFrame, params: Params = DEFAULT, everywhere: bool = False, tagger: crf.CrfModel | None = None) -> DataFrame:
    """Coordinates ``addr_id, lat_e6, lng_e6, source`` from behaviour data alone.

    ``reports`` has ``event_id, order_id, courier_id, addr_id, rep_us, rep_lat_e6, rep_lng_e6``, ``tracks`` has ``courier_id, t_us, lat_e6, lng_e6``, and
    ``addresses`` has ``addr_id, text`` with either the columns ``province, city, district, poi_text`` or a ``tagger`` to take them from the
    text. Other columns are ignored. ``everywhere`` adds the text fallback, so that each address of a city with any coordinate gets one.
    """
    needed = {"reports": (reports, "event_id order_id courier_id addr_id rep_us rep_lat_e6 rep_lng_e6"), "tracks": (tracks, "courier_id t_us lat_e6 lng_e6"), "addresses": (addresses, "addr_id text")}
    for name, (frame, columns) in needed.items():
        if missing := set(columns.split()) - set(frame.columns):
            raise ValueError(f"{name} lack {sorted(missing)}")
    parts = [c for c in ("province", "city", "district", "poi_text") if c in addresses.columns]
    frames = {name: frame.select(*columns.split(), *(parts if name == "addresses" and len(parts) == 4 else [])) for name, (frame, columns) in needed.items()}
    world = Given(frames, tagger)
    return world.infer_all(params) if everywhere else world.infer(params)


METHODS = ("full_pipeline", "full_recall", "poi_clustering", "address_clustering", "last_report", "text_lookup", "delivery_cluster", "dwell_hierarchy", "ac_midpoint")
