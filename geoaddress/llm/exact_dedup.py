"""Exact deduplication with a heavy-hitter split.

Method. Texts are reduced to a digest of the text without ASCII white space. Misra-Gries summaries of the digests, made per
partition and merged in two levels, hold every digest above its share of all rows, ``1 / (HITTERS + 1)``. The candidates are
counted exactly, their winners verified, and the few that are left broadcast: their rows are decided on the map side,
without a shuffle. All other digests take an ordinary shuffle: an aggregation with map-side combine, and a join back, where no group
is larger than that share.

Scale. Text is read once; what is checkpointed and shuffled is 60 bytes a row. The broadcast has at most ``HITTERS`` rows. No window
or list gathers a group.

Defined results. Null counts as empty text; all empty texts are equal. The row with the most code points in its original text stays,
then the smallest id, of any type that has an order. Rows that tie in both (repeated rows) name the same keeper; ``kept`` marks every row whose id is the keeper's
and whose length is the winner's, or exactly one of them with ``single=True``. A null id sorts last. Extra columns are not returned.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, unused

HITTERS = 1023


def normalised_sha256(text: Column) -> Column:
    """Binary SHA-256 of the text without ``[\\x20\\x09-\\x0D]``."""
    return F.unhex(F.sha2(F.encode(F.regexp_replace(F.coalesce(text, F.lit("")), r"[ \t-\r]+", ""), "UTF-8"), 256))


def merge_summaries(counts: dict[bytes, int], most: int) -> dict[bytes, int]:
    """Misra-Gries reduction: subtract the (most+1)-th largest count from all and keep what is left above zero."""
    if len(counts) <= most:
        return counts
    less = sorted(counts.values(), reverse=True)[most]
    return {k: n - less for k, n in counts.items() if n > less}


def summaries(digests: DataFrame, most: int) -> DataFrame:
    """``digest, n`` of each partition's Misra-Gries summary of weighted digests."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[bytes, int] = {}
        for batch in batches:
            for digest, n in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                held[digest] = held.get(digest, 0) + n
            held = merge_summaries(held, most)
        yield pa.RecordBatch.from_arrays([pa.array(held.keys(), pa.binary()), pa.array(held.values(), pa.int64())], names=["digest", "n"])

    return digests.select("digest", "n").mapInArrow(run, "digest binary, n long")


def frequent(digests: DataFrame, most: int = HITTERS) -> DataFrame:
    """At most ``most`` digests, among them each that more than one in ``most + 1`` rows has."""
    first = summaries(digests.withColumn("n", F.lit(1).cast("long")), most)
    spread = max(1, round(digests.rdd.getNumPartitions() ** 0.5)) if not digests.isStreaming else 1
    second = summaries(first.repartition(spread, F.spark_partition_id() % spread), most)
    return summaries(second.coalesce(1), most)


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", hitters: int = HITTERS) -> DataFrame:
    """``id_col, keep_id, group_size, kept, text_sha256, n_points`` for every row."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = cut(docs.select(F.col(id_col).alias("id"), F.char_length(text).cast("long").alias("n_points"), normalised_sha256(text).alias("digest")))
    best = F.min(F.struct((-F.col("n_points")).alias("less"), F.col("id").isNull().alias("none"), "id"))

    def winners(found: DataFrame) -> DataFrame:
        out = found.groupBy("digest").agg(F.count(F.lit(1)).alias("group_size"), best.alias("best"))
        return out.select("digest", "group_size", F.col("best.id").alias("keep_id"), (-F.col("best.less")).alias("most_points"))

    candidates = cut(frequent(rows, hitters))
    heavy = cut(winners(rows.join(F.broadcast(candidates.select("digest")), "digest", "left_semi")).filter("group_size > 1"))
    by_map = rows.join(F.broadcast(heavy), "digest")
    rest = rows.join(F.broadcast(heavy.select("digest")), "digest", "left_anti")
    by_shuffle = rest.join(winners(rest), "digest")
    columns = ["digest", "id", "n_points", "group_size", "keep_id", "most_points"]
    return (
        by_map.select(columns)
        .unionByName(by_shuffle.select(columns))
        .select(
            F.col("id").alias(id_col),
            "keep_id",
            "group_size",
            (F.col("id").eqNullSafe(F.col("keep_id")) & (F.col("n_points") == F.col("most_points"))).alias("kept"),
            F.lower(F.hex("digest")).alias("text_sha256"),
            "n_points",
        )
    )


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns: one for each text, or more where the very row is repeated.

    The texts stream past a hash table of the keepers' ids, without a sort.
    """
    keeper, digest = unused(docs, "_keeper"), unused(docs, "_digest")
    chosen = exact_dedup(docs, id_col, text_col).filter("kept").select(F.col(id_col).alias(keeper), F.unhex("text_sha256").alias(digest))
    same = F.col(id_col).eqNullSafe(F.col(keeper)) & (normalised_sha256(F.col(text_col)) == F.col(digest))
    return docs.join(chosen.dropDuplicates().hint("shuffle_hash"), same, "left_semi")
