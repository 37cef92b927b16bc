"""Accuracy, recall and cost measures. The only operators that read the truth."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.geo import haversine_m

#: The five granularities, in metres.
RADII = (100, 200, 300, 500, 1000)


def errors(addresses: DataFrame, coords: DataFrame, truth: DataFrame, *keep: str) -> DataFrame:
    """Every address with the deviation of its coordinate, null where none was inferred."""
    base = addresses.select("addr_id", *keep).join(truth, "addr_id")
    return base.join(coords, "addr_id", "left").withColumn("error_m", haversine_m("lat_e6", "lng_e6", "true_lat_e6", "true_lng_e6"))


def _within(radius: int) -> Column:
    return F.round(F.avg((F.col("error_m") < radius).cast("int")), 6)


def accuracy(rows: DataFrame, *by: str, radii: tuple[int, ...] = RADII) -> DataFrame:
    """Share of inferred addresses with an error below each radius, recall over all, and their product at 300 m; one pass."""
    out = rows.groupBy(*by).agg(
        F.count(F.lit(1)).alias("n_all"), F.count("error_m").alias("n_inferred"), F.round(F.count("error_m") / F.count(F.lit(1)), 6).alias("recall"), *[_within(r).alias(f"acc_{r}") for r in radii]
    )
    return out.withColumn("effective_300", F.round(F.col("acc_300") * F.col("recall"), 6)) if 300 in radii else out


def accuracy_long(rows: DataFrame, *by: str) -> DataFrame:
    """The same as one row per radius."""
    return accuracy(rows, *by).unpivot(list(by), [f"acc_{r}" for r in RADII], "radius", "acc")


def rollup(rows: DataFrame, *by: str) -> DataFrame:
    """With subtotals; ``level`` is the grouping id."""
    return rows.rollup(*by).agg(F.grouping_id().alias("level"), F.count("error_m").alias("n_inferred"), _within(300).alias("acc_300"))


def tradeoff(scored: DataFrame, thresholds: list[float], n_all: Column) -> DataFrame:
    """Accuracy and recall of ``scored(similarity, error_m)`` above each threshold."""
    grid = scored.sparkSession.createDataFrame([(float(t),) for t in thresholds], "threshold double")
    kept = F.col("similarity") >= F.col("threshold")
    return scored.crossJoin(F.broadcast(grid)).groupBy("threshold").agg(
        F.count_if(kept).alias("n_inferred"), F.round(F.count_if(kept) / n_all, 6).alias("recall"), F.round(F.avg(F.when(kept, (F.col("error_m") < 300).cast("int"))), 6).alias("acc_300")
    )


def audit(rows: DataFrame, n: int, seed: int = 1) -> DataFrame:
    """A reproducible sample of ``n`` inferred addresses: the first by a keyed mix of their ids."""
    mark = F.expr(f"(((((addr_id + {seed * 7919}) % 2147483647) * 48271 % 2147483647) * 16807) % 2147483647)")
    return rows.filter("error_m IS NOT NULL").withColumn("mark", mark).orderBy("mark", "addr_id").limit(n)


def gate(sample: DataFrame, needed: float = 0.90) -> DataFrame:
    """Whether the audited accuracy at 300 m is above what a release needs."""
    return sample.agg(F.count(F.lit(1)).alias("n_audited"), _within(300).alias("acc_300")).withColumn("release", F.col("acc_300") > needed)


def failures(addresses: DataFrame, book: DataFrame, sequences: DataFrame, stays: DataFrame, ranked: DataFrame, visits: DataFrame) -> DataFrame:
    """How many addresses each stage leaves, by the first thing they lack.

    ``visits`` are the annotated stops. An address without a sequence has only visits at an end of the known part of their trips (no
    known address before or after in the trip), or known ones beyond the time bound; one without a stay has sequences over sparse track.
    """
    order = ["courier_id", "trip_no"]
    known = visits.filter("known").groupBy(*order).agg(F.min("stop_no").alias("first_known"), F.max("stop_no").alias("last_known"))
    between = visits.join(known, order, "left").groupBy("addr_id").agg(F.max(F.coalesce((F.col("stop_no") > F.col("first_known")) & (F.col("stop_no") < F.col("last_known")), F.lit(False))).alias("between"))
    marks = {
        "clustered": book.select("addr_id"),
        "sequenced": sequences.select(F.col("b_addr").alias("addr_id")),
        "stayed": stays.select(F.col("b_addr").alias("addr_id")),
        "ranked": ranked.select("addr_id"),
    }
    base = addresses.select("addr_id").join(between, "addr_id", "left")
    for name, rows in marks.items():
        base = base.join(rows.distinct().withColumn(name, F.lit(True)), "addr_id", "left")
    has = lambda name: F.coalesce(name, F.lit(False))
    reason = (
        F.when(has("clustered"), "clustered").when(has("ranked"), "ranked").when(F.col("between").isNull(), "never_reported")
        .when(~has("sequenced") & ~has("between"), "end_of_trip").when(~has("sequenced"), "no_sequence").when(~has("stayed"), "sparse_track").otherwise("no_known_address_near")
    )
    return base.groupBy(reason.alias("outcome")).agg(F.count(F.lit(1)).alias("n"))


def tagging(tagged: DataFrame, gold: str = "gold", found: str = "found") -> DataFrame:
    """Span precision, recall and F1 over arrays of spans, and counts."""
    sums = tagged.agg(F.sum(F.size(gold)).alias("n_gold"), F.sum(F.size(found)).alias("n_found"), F.sum(F.size(F.array_intersect(gold, found))).alias("n_both"))
    p, r = F.col("n_both") / F.col("n_found"), F.col("n_both") / F.col("n_gold")
    return sums.select("n_gold", "n_found", "n_both", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(2 * p * r / (p + r), 6).alias("f1"))


def token_accuracy(tagged: DataFrame, gold: str = "gold", found: str = "found") -> DataFrame:
    """Share of tokens whose tag is the gold one, over parallel arrays."""
    same = F.size(F.filter(F.zip_with(gold, found, lambda a, b: a == b), lambda x: x))
    return tagged.agg(F.sum(F.size(gold)).alias("n_tokens"), F.round(F.sum(same) / F.sum(F.size(gold)), 6).alias("token_accuracy"))


def annual_cost(daily: DataFrame, unit_cost: float, column: str = "n", days: int = 365) -> DataFrame:
    """Money a year from mean daily counts at a cost per unit."""
    return daily.agg(F.round(F.avg(column), 6).alias("daily_mean"), F.round(F.avg(column) * unit_cost * days, 4).alias("annual_cost"))


def union_all(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def observed(df: DataFrame, name: str):
    """A frame and an observation of its rows, free of another pass."""
    from pyspark.sql import Observation

    watch = Observation(name)
    return df.observe(watch, F.count(F.lit(1)).alias("n")), watch


def stage_rows(spark: SparkSession, stages: dict[str, DataFrame]) -> DataFrame:
    """``stage, n``: the rows of each stage, observed while it is written to nowhere."""
    found = []
    for name, df in stages.items():
        watched, watch = observed(df, f"rows of {name}")
        watched.write.format("noop").mode("overwrite").save()
        found.append((name, watch.get["n"]))
    return spark.createDataFrame(found, "stage string, n long")
