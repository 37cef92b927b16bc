"""Known passages in long texts, without a row per gram of the long texts."""

import random

from pyspark.sql import functions as F

from geoaddress.functions.text import common_run
from geoaddress.operators import text_index as ti


def test_hashes_of_runs():
    r = random.Random(1)
    text = "".join(r.choices("abé\U0001f600", k=300)) * 2
    for k in (1, 2, 3, 5, 8, 40, 41):
        grams = [text[i : i + k] for i in range(len(text) - k + 1)]
        hashes = ti.gram_hashes(text, k).tolist()
        assert len(hashes) == len(grams) and len(set(zip(grams, hashes))) == len(set(grams)) == len(set(hashes))
    assert len(ti.gram_hashes("abc", 4)) == len(ti.gram_hashes("", 4)) == 0


def test_pairs_are_those_of_all_pairs(spark, monkeypatch):
    r = random.Random(3)
    passages = ["".join(r.choices("ab é", k=r.randrange(0, 150))) for _ in range(30)] + [None, "x" * 60]
    texts = [None, "", "x" * 41, "y" * 500, "x" * 39]
    for _ in range(60):
        p = r.choice(passages) or ""
        a = r.randrange(0, len(p) + 1)
        texts.append("".join(r.choices("cd ", k=r.randrange(0, 200))) + p[a : a + r.randrange(0, 120)] + "".join(r.choices("cd ", k=r.randrange(0, 200))))
    short = spark.createDataFrame([(i, t) for i, t in enumerate(passages)], "item_id long, text string")
    long = spark.createDataFrame([(1000 + i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    runs = {(i, 1000 + j): common_run(a or "", b or "") for i, a in enumerate(passages) for j, b in enumerate(texts)}
    want = {x: n for x, n in runs.items() if n >= 40}
    assert len(want) > 5
    assert {(a, b): n for a, b, n in ti.long_runs(short, long, 40).collect()} == want
    # A bitmap that tells nothing changes no row.
    monkeypatch.setattr(ti, "_bitmap", lambda grams: __import__("numpy").full(1 << (ti.BITS - 3), 255, "uint8"))
    assert {(a, b): n for a, b, n in ti.long_runs(short, long, 40).collect()} == want


def test_only_met_texts_go_on(spark):
    """Before, each run of 40 characters of each long text was a row of a join."""
    short = spark.createDataFrame([(1, "p" * 20 + "q" * 30)], "item_id long, text string")
    long = spark.range(50).select(F.col("id").alias("doc_id"), F.when(F.col("id") == 7, "z" + "p" * 20 + "q" * 30).otherwise(F.repeat(F.col("id").cast("string"), F.lit(400))).alias("text"))
    out = ti.long_runs(short, long, 40)
    assert [tuple(x) for x in out.collect()] == [(1, 7, 50)]
    assert "array_distinct" not in out._jdf.queryExecution().analyzed().toString()
