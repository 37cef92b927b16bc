"""Connected components of an undirected graph by alternating large-star and small-star steps.

Every step is an aggregation with map-side combine and an equi-join. The joins' keys are salted for nodes of more than ``HEAVY`` neighbours, which a
list of at most ``SLOTS`` hash values marks, so a hub's edges never meet in one task. The number of rounds is logarithmic in the graph's diameter; each round's edges are checkpointed to the shared folder, and the
driver sees one pair of numbers per round. No join broadcasts a side.
"""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def reliable(df: DataFrame) -> DataFrame:
    """Checkpoint in the session's shared folder; a folder of our own only on a single machine whose session names none."""
    spark = df.sparkSession
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="geoaddress-checkpoint-"))
    return df.checkpoint()


def merged(df: DataFrame) -> DataFrame:
    """A side of a join that is never broadcast.

    Statistics would choose broadcasts for several joins of a round at once, and the driver's heap has to hold each table while it is built.
    """
    return df.hint("merge")


def _mark(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("src", "dst").cast("decimal(38,0)"))).first()
    return tuple(row)


#: Neighbours that make a node heavy, hash values that mark such nodes, and tasks that a heavy node's edges are dealt to.
HEAVY, SLOTS, SALT = 500, 4096, 32


def _slot(node: str):
    return F.pmod(F.xxhash64(node), F.lit(SLOTS)).cast("int")


def _heavy(edges: DataFrame) -> list[int]:
    """Hash values of the nodes with many edges."""
    ends = edges.select(F.explode(F.array("src", "dst")).alias("node")).groupBy("node").count()
    return ends.filter(F.col("count") > HEAVY).agg(F.collect_set(_slot("node"))).first()[0]


def _star(directed: DataFrame, least: DataFrame, bound, heavy: list[int]) -> DataFrame:
    keys = ["src"]
    if heavy:
        hot = _slot("src").isin(heavy)
        keys.append("_salt")
        directed = directed.withColumn("_salt", F.when(hot, F.pmod(F.xxhash64("dst"), F.lit(SALT)).cast("int")).otherwise(0))
        least = least.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.when(hot, F.lit(SALT - 1)).otherwise(0))))
    return directed.join(merged(least), keys).filter(bound).select(F.col("dst").alias("src"), F.col("low").alias("dst")).filter("src <> dst")


def components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 40) -> DataFrame:
    """``node, component`` for every node of an edge; the component is its smallest node.

    Self-edges give nodes of their own. Raises if ``max_rounds`` don't suffice; labels are never returned unfinished.
    """
    pairs = edges.select(F.col(src).alias("src"), F.col(dst).alias("dst"))
    nodes = pairs.select(F.col("src").alias("node")).union(pairs.select("dst")).distinct()
    now = reliable(pairs.filter("src <> dst").select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).distinct())
    mark = _mark(now)
    for _ in range(max_rounds):
        if mark[0] == 0:
            break
        heavy = _heavy(now) if mark[0] > HEAVY else []
        # Large star: each neighbour above a node moves to the smallest of the node's neighbourhood.
        both = now.union(now.select("dst", "src"))
        low = both.groupBy("src").agg(F.min("dst").alias("low")).select("src", F.least("src", "low").alias("low"))
        large = _star(both, low, F.col("dst") > F.col("src"), heavy).distinct()
        # Small star: a node and its smaller neighbours move to the smallest of them.
        down = large.select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst"))
        low = down.groupBy("src").agg(F.min("dst").alias("low"))
        small = _star(down, low, F.lit(True), heavy).union(low.select("src", F.col("low").alias("dst"))).distinct()
        now = reliable(small)
        after = _mark(now)
        if after == mark:
            break
        mark = after
    else:
        raise RuntimeError(f"components are not final after {max_rounds} rounds")
    return nodes.join(merged(now.groupBy(F.col("src").alias("node")).agg(F.min("dst").alias("component"))), "node", "left").select(
        "node", F.coalesce("component", "node").alias("component")
    )
