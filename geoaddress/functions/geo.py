"""Distances and grid cells on integer micro-degrees, as columns."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

EARTH_M = 6_371_000.0


def _c(x) -> Column:
    return F.col(x) if isinstance(x, str) else x


def haversine_m(lat1, lng1, lat2, lng2) -> Column:
    """Great-circle metres, rounded to 0.1 m, so that limits mean the same in every engine."""
    a1, b1, a2, b2 = (F.radians(_c(x) / 1e6) for x in (lat1, lng1, lat2, lng2))
    h = F.pow(F.sin((a2 - a1) / 2), 2) + F.cos(a1) * F.cos(a2) * F.pow(F.sin((b2 - b1) / 2), 2)
    # Not least(), which would pass over a null.
    return F.round(F.lit(2 * EARTH_M) * F.asin(F.sqrt(F.when(h > 1, 1.0).otherwise(h))), 1)


def equirectangular_m(lat1, lng1, lat2, lng2) -> Column:
    """The cheap plane approximation, for short distances."""
    mean = F.radians((_c(lat1) + _c(lat2)) / 2e6)
    x, y = F.radians((_c(lng2) - _c(lng1)) / 1e6) * F.cos(mean), F.radians((_c(lat2) - _c(lat1)) / 1e6)
    return F.round(F.lit(EARTH_M) * F.sqrt(x * x + y * y), 1)


def bearing_deg(lat1, lng1, lat2, lng2) -> Column:
    a1, b1, a2, b2 = (F.radians(_c(x) / 1e6) for x in (lat1, lng1, lat2, lng2))
    y = F.sin(b2 - b1) * F.cos(a2)
    x = F.cos(a1) * F.sin(a2) - F.sin(a1) * F.cos(a2) * F.cos(b2 - b1)
    return F.round(F.pmod(F.degrees(F.atan2(y, x)) + 360, F.lit(360.0)), 3)


def cell(x, side: int) -> Column:
    """Index of the grid interval that holds a coordinate, for negative ones too."""
    return F.floor(_c(x) / F.lit(side)).cast("bigint")


def around(x, side: int, reach: int = 1) -> Column:
    """One row per interval within ``reach`` of the coordinate's own."""
    own = cell(x, side)
    return F.explode(F.sequence(own - reach, own + reach))


def mean_of(total: str, n: str) -> Column:
    """The integer mean of values that sum to ``total``, rounded to the nearest, halves up, also below zero; both are SQL expressions."""
    return F.expr(f"(2 * {total} + {n} - pmod(2 * {total} + {n}, 2 * {n})) div (2 * {n})")


#: Metres that a micro-degree of latitude spans, and micro-degrees of a whole parallel.
UNIT_M = EARTH_M * math.pi / 180 / 1e6
AROUND = 360_000_000


def rows_of(radius_m: float) -> int:
    """Height in micro-degrees of rows that a pair within ``radius_m`` (after rounding to 0.1 m) can't skip."""
    return math.ceil((radius_m + 0.1) / UNIT_M) + 1


def _cosine(micro: Column) -> Column:
    return F.cos(F.radians(F.least(micro, F.lit(90_000_000)) / 1e6))


def _farthest(row: Column, side: int) -> Column:
    """The greatest distance of a row of latitudes from the equator."""
    return F.greatest(F.abs(row * side), F.abs((row + 1) * side))


def _columns(row: Column, side: int) -> Column:
    """How many cells a row has around the globe: fewer towards the poles, where a metre spans more degrees."""
    return F.greatest(F.lit(1), F.floor(AROUND * _cosine(_farthest(row, side)) / side)).cast("bigint")


def _east(lng: Column) -> Column:
    return F.pmod(lng + AROUND // 2, F.lit(AROUND))


def near_join(left: DataFrame, right: DataFrame, radius_m: float, left_at: tuple[str, str], right_at: tuple[str, str], keys: tuple[str, ...] = ()) -> DataFrame:
    """Pairs of rows, equal in ``keys``, within ``radius_m`` of each other anywhere on the globe: an equi-join on cells with the distance as its residual.

    The left side is spread over the cells that can hold a partner; both sides keep their columns, which must differ but for ``keys``.
    """
    side = rows_of(radius_m)
    lat, lng = (F.col(c) for c in left_at)
    row = cell(lat, side)
    spread = left.withColumn("_row", F.explode(F.sequence(row - 1, row + 1)))
    reach = side / F.greatest(_cosine(F.greatest(F.abs(lat), _farthest(F.col("_row"), side))), F.lit(1e-9)) * 1.01 + 1
    n = _columns(F.col("_row"), side)
    whole = reach * 2 >= AROUND
    first = F.floor((_east(lng) - reach) * n / AROUND).cast("bigint")
    last = F.floor((_east(lng) + reach) * n / AROUND).cast("bigint")
    cells = F.when(whole, F.sequence(F.lit(0).cast("bigint"), n - 1)).otherwise(F.sequence(first, last))
    spread = spread.withColumn("_col", F.explode(F.array_distinct(F.transform(cells, lambda x: F.pmod(x, n)))))
    own = cell(right_at[0], side)
    placed = right.withColumn("_row", own).withColumn("_col", (_east(F.col(right_at[1])) * _columns(F.col("_row"), side) / AROUND).cast("bigint"))
    met = spread.join(placed, [*keys, "_row", "_col"])
    return met.filter(haversine_m(*left_at, *right_at) <= radius_m).drop("_row", "_col")


def small_cells(lat: str, lng: str, radius_m: float) -> tuple[Column, Column]:
    """Row and column of cells so small that all points of one are within ``radius_m`` of each other."""
    side = max(1, int((radius_m - 0.1) / 2**0.5 / UNIT_M))
    row = cell(lat, side)
    nearest = F.least(F.abs(row * side), F.abs((row + 1) * side))
    # A row that holds the equator is widest there.
    n = F.ceil(AROUND * F.when((row == -1) | (row == 0), F.lit(1.0)).otherwise(_cosine(nearest)) / side).cast("bigint") + 1
    return row, (_east(F.col(lng)) * n / AROUND).cast("bigint")
