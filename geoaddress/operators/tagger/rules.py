"""A rule tagger: components by their marker words, and the place name between the road and the unit."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ...functions.text import ngrams, normalised


#: The place's name: the words between the last part before it and the unit.
POI = r"(?:road \d+ |city district \d+ )?(\S+ \S+ (?:tower|market|school|garden))"


def components(addresses: DataFrame) -> DataFrame:
    """``addr_id, province, city, district, road, poi`` by patterns on the normalised text; "" where a part is missing."""
    t = normalised("text")
    patterns = {"province": r"(\S+) province", "city": r"(\S+) city", "district": r"(district \d+)", "road": r"(road \d+)", "poi": POI}
    return addresses.select("addr_id", *[F.regexp_extract(t, pattern, 1).alias(name) for name, pattern in patterns.items()])


def gazetteer(addresses: DataFrame, names: DataFrame, k: int = 4) -> DataFrame:
    """``addr_id, poi``: the longest of ``names(name)`` that the text holds, then the last; lists of any size.

    A text that holds a name has the name's first ``k`` characters, so both meet by an equi-join on their hash; shorter names by their first one.
    """
    listed = names.select(normalised("name").alias("name")).filter("name <> ''").distinct()
    texts = addresses.select("addr_id", normalised("text").alias("t"))
    found = None
    for size, some in ((k, listed.filter(F.length("name") >= k)), (1, listed.filter(F.length("name") < k))):
        grams = texts.select("addr_id", "t", F.explode(F.array_distinct(F.transform(ngrams("t", size), lambda g: F.xxhash64(g)))).alias("gram"))
        met = grams.join(some.withColumn("gram", F.xxhash64(F.substring("name", 1, size))), "gram").filter(F.contains("t", "name")).select("addr_id", "name")
        found = met if found is None else found.union(met)
    return found.groupBy("addr_id").agg(F.max_by("name", F.struct(F.length("name"), F.col("name"))).alias("poi"))
