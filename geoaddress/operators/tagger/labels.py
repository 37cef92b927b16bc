"""Labels, gold tags of templated addresses, and spans."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ...functions.text import tokens

#: The component kinds, and O for the rest.
KINDS = ("PROVINCE", "CITY", "DISTRICT", "ROAD", "POI")
TAGS = ("O", *(f"{edge}-{kind}" for kind in KINDS for edge in "BI"))


def gold(addresses: DataFrame) -> DataFrame:
    """``addr_id, tokens, tags``: tags follow from the template's components, in its order."""
    pieces = [("PROVINCE", F.concat("province", F.lit(" Province"))), ("CITY", F.concat("city", F.lit(" City"))), ("DISTRICT", F.col("district")), ("ROAD", F.col("road")), ("POI", F.col("poi_text"))]
    words = [(kind, tokens(text)) for kind, text in pieces]
    tags = [_edge(w, kind) for kind, w in words]
    rest = F.slice(tokens("text"), F.size(F.concat(*[w for _, w in words])) + 1, F.size(tokens("text")))
    return addresses.select("addr_id", tokens("text").alias("tokens"), F.concat(*tags, F.transform(rest, lambda _: F.lit("O"))).alias("tags"))


def gold_noisy(addresses: DataFrame, noisy: DataFrame, variant: Column) -> DataFrame:
    """``addr_id, tokens, tags`` of the irregular texts: their parts are known by how each was made.

    ``variant`` is 0 and 1 where the province and the road are left out, 2 where road and district are swapped; what follows the parts is O.
    """
    words = {"PROVINCE": F.concat("province", F.lit(" Province")), "CITY": F.concat("city", F.lit(" City")), "DISTRICT": F.col("district"), "ROAD": F.col("road"), "POI": F.col("poi_text")}
    words = {kind: _edge(tokens(text), kind) for kind, text in words.items()}
    order = {0: ("CITY", "DISTRICT", "ROAD", "POI"), 1: ("PROVINCE", "CITY", "DISTRICT", "POI"), 2: ("PROVINCE", "CITY", "ROAD", "DISTRICT", "POI")}
    parts = F.concat(*words.values())
    for number, kinds in order.items():
        parts = F.when(variant == number, F.concat(*(words[k] for k in kinds))).otherwise(parts)
    both = addresses.withColumn("parts", parts).select("addr_id", "parts").join(noisy.select("addr_id", tokens("text").alias("tokens")), "addr_id")
    rest = F.transform(F.slice("tokens", F.size("parts") + 1, F.size("tokens")), lambda _: F.lit("O"))
    return both.select("addr_id", "tokens", F.concat("parts", rest).alias("tags"))


def columns(tagged: DataFrame) -> DataFrame:
    """``addr_id, province, city, district, road, poi_text``: the first span of each kind, "" where there is none."""
    found = spans(tagged)
    value = lambda kind: F.coalesce(F.try_element_at(F.filter("spans", lambda x: x.startswith(f"{kind}:")), F.lit(1)), F.lit(""))
    names = {"PROVINCE": "province", "CITY": "city", "DISTRICT": "district", "ROAD": "road", "POI": "poi_text"}
    return found.select("addr_id", *[F.substr(value(kind), F.lit(len(kind) + 2)).alias(name) for kind, name in names.items()])


def _edge(words: Column, kind: str) -> Column:
    return F.transform(words, lambda _, i: F.when(i == 0, F.lit(f"B-{kind}")).otherwise(F.lit(f"I-{kind}")))


def spans(tagged: DataFrame, tags_col: str = "tags") -> DataFrame:
    """``addr_id, spans``: ``KIND:text`` of each run of B- and I- tags; an I- that follows no tag of its kind begins a run."""
    place = F.sequence(F.lit(1), F.size(tags_col))
    tag = lambda i: F.element_at(F.col(tags_col), i)
    word = lambda i: F.element_at(F.col("tokens"), i)
    start = F.struct(F.array().cast("array<string>").alias("done"), F.lit("").alias("now"), F.lit("O").alias("kind"))

    def step(held: Column, i: Column) -> Column:
        kind = F.regexp_replace(tag(i), "^[BI]-", "")
        goes_on = tag(i).startswith("I-") & (held["kind"] == kind)
        closed = F.when(held["now"] != "", F.concat(held["done"], F.array(held["now"]))).otherwise(held["done"])
        return (
            F.when(goes_on, F.struct(held["done"].alias("done"), F.concat(held["now"], F.lit(" "), word(i)).alias("now"), held["kind"].alias("kind")))
            .when(kind == "O", F.struct(closed.alias("done"), F.lit("").alias("now"), F.lit("O").alias("kind")))
            .otherwise(F.struct(closed.alias("done"), F.concat(kind, F.lit(":"), word(i)).alias("now"), kind.alias("kind")))
        )

    found = F.aggregate(place, start, step, lambda held: F.when(held["now"] != "", F.concat(held["done"], F.array(held["now"]))).otherwise(held["done"]))
    return tagged.select("addr_id", F.when(F.size(tags_col) > 0, found).otherwise(F.array().cast("array<string>")).alias("spans"))
