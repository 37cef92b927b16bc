"""A hidden Markov tagger with closed-form counts; decoding is a fold over the token array, in the engine."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .labels import TAGS


def counts(tagged: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``prev, tag, n`` with ``^`` before the first tag, and ``tag, token, n``; digits of tokens are one shape."""
    moves = tagged.select(F.explode(F.arrays_zip(F.concat(F.array(F.lit("^")), F.col("tags")).alias("prev"), F.col("tags").alias("tag"))).alias("m")).filter("m.tag IS NOT NULL")
    words = tagged.select(F.explode(F.arrays_zip(F.col("tags").alias("tag"), F.transform("tokens", shape).alias("token"))).alias("m"))
    return (
        moves.groupBy(F.col("m.prev").alias("prev"), F.col("m.tag").alias("tag")).agg(F.count(F.lit(1)).alias("n")),
        words.groupBy(F.col("m.tag").alias("tag"), F.col("m.token").alias("token")).agg(F.count(F.lit(1)).alias("n")),
    )


def shape(token):
    return F.regexp_replace(token, r"\d+", "0")


def decode(texts: DataFrame, moves: DataFrame, words: DataFrame) -> DataFrame:
    """Most probable tags with add-one smoothing; ties go to the smaller tag number.

    The tables are bounded: eleven tags, and the emissions of the training vocabulary, kept as one map per token.
    """
    n = len(TAGS)
    spark = texts.sparkSession
    tags = spark.createDataFrame([(i, t) for i, t in enumerate(TAGS)], "i int, tag string")
    vocabulary = words.select("token").distinct().count()
    grid = tags.select(F.col("tag").alias("prev"), F.col("i").alias("pi")).union(spark.createDataFrame([("^", n)], "prev string, pi int")).crossJoin(tags)
    rows = grid.join(moves, ["prev", "tag"], "left").withColumn("total", F.sum(F.coalesce("n", F.lit(0))).over(_by("prev")))
    step = {(r.pi, r.i): r.p for r in rows.select("pi", "i", F.log((F.coalesce("n", F.lit(0)) + 1) / (F.col("total") + n)).alias("p")).collect()}
    totals = words.groupBy("tag").agg(F.sum("n").alias("total"))
    unseen = {r.tag: r.p for r in totals.select("tag", F.log(1 / (F.col("total") + vocabulary)).alias("p")).collect()}
    emit = words.join(totals, "tag").join(tags, "tag").groupBy("token").agg(F.map_from_entries(F.collect_list(F.struct("i", F.log((F.col("n") + 1) / (F.col("total") + vocabulary)).alias("p")))).alias("emit"))
    base = F.array(*[F.lit(float(unseen.get(t, -30.0))) for t in TAGS])
    # Emissions join by token, so the vocabulary may be of any size; a text's tokens are then put in order again.
    tokens = texts.select("addr_id", F.posexplode(F.transform("tokens", shape)).alias("at", "token")).join(emit, "token", "left")
    scored = tokens.select("addr_id", "at", F.transform(base, lambda b, i: F.coalesce(F.element_at("emit", i), b)).alias("e"))
    lines = scored.groupBy("addr_id").agg(F.array_sort(F.collect_list(F.struct("at", "e"))).alias("lines"))
    matrix = F.array(*[F.array(*[F.lit(float(step[p, t])) for p in range(n)]) for t in range(n)])
    begin = F.array(*[F.lit(float(step[n, t])) for t in range(n)])
    first = F.transform(F.zip_with(begin, F.element_at("lines", 1)["e"], lambda a, b: a + b), lambda s, i: F.struct(s.alias("s"), F.array(i).alias("path")))

    def forward(held, line):
        def best(row, t):
            options = F.zip_with(held, row, lambda h, p: F.struct((h["s"] + p).alias("s"), h["path"].alias("path")))
            top = F.aggregate(F.slice(options, 2, n), F.element_at(options, 1), lambda a, b: F.when(b["s"] > a["s"], b).otherwise(a))
            return F.struct((top["s"] + F.get(line["e"], t)).alias("s"), F.concat(top["path"], F.array(t)).alias("path"))

        return F.transform(matrix, best)

    last = F.aggregate(F.slice("lines", 2, F.greatest(F.size("lines") - 1, F.lit(0))), first, forward)
    top = F.aggregate(F.slice(last, 2, n), F.element_at(last, 1), lambda a, b: F.when(b["s"] > a["s"], b).otherwise(a))
    names = F.array(*[F.lit(t) for t in TAGS])
    found = lines.select("addr_id", F.transform(top["path"], lambda i: F.get(names, i)).alias("tags"))
    return texts.select("addr_id", "tokens").join(found, "addr_id")


def _by(column: str):
    from pyspark.sql import Window

    return Window.partitionBy(column)
