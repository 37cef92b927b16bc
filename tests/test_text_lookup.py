"""The most similar text by edits and by weighted tokens, without rows for the pairs of a region."""

import random

import pytest
from pyspark.sql import functions as F

from geoaddress.functions.text import levenshtein_share, normalised
from geoaddress.operators import text_index as ti


def _distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        row, before = [i], row
        for j, y in enumerate(b, 1):
            row.append(min(before[j] + 1, row[-1] + 1, before[j - 1] + (x != y)))
    return row[-1]


def _addresses(spark):
    r = random.Random(8)
    words = ["road", "tower", "unit", "azure", "é-ü", "x" * 70, "lemon"]
    texts = ["", " , ", "a", "same road", "same road", "same road"] + [" ".join(r.choices(words, k=r.randrange(1, 6))) + f" {r.randrange(30)}" for _ in range(90)]
    return spark.createDataFrame([(i * 7 % 101, t, "c", f"d{i % 2}") for i, t in enumerate(texts)], "addr_id long, text string, city string, district string")


def _pairs(rows, refs):
    block = lambda df, n: df.select(F.col("addr_id").alias(f"{n}_id"), normalised("text").alias(n), "city", "district")
    return block(rows, "a").join(block(refs, "b"), ["city", "district"]).filter("a_id <> b_id")


def _best(scored, threshold):
    out = {}
    for a, b, s in scored:
        if s >= threshold and (a not in out or (-s, b) < (-out[a][1], out[a][0])):
            out[a] = (b, s)
    return out


def test_edits():
    r = random.Random(2)
    for _ in range(600):
        a, b = ("".join(r.choices("abé", k=r.randrange(0, 75))) for _ in range(2))
        assert ti.edits(a, b) == _distance(a, b)
        assert ti._bounds([a], [b])[0, 0] <= _distance(a, b)


@pytest.mark.parametrize("size", [4, 2000])
def test_levenshtein_is_that_of_all_pairs(spark, monkeypatch, size):
    monkeypatch.setattr(ti, "CHUNK", size)
    monkeypatch.setattr(ti, "ROWS", size * 3)
    rows = _addresses(spark)
    refs = rows.filter("addr_id % 3 <> 0")
    for threshold in (0.0, 0.6):
        want = _best(_pairs(rows, refs).select("a_id", "b_id", levenshtein_share("a", "b")).collect(), threshold)
        assert {r[0]: (r[1], r[2]) for r in ti.text_lookup(rows, refs, "levenshtein", threshold).collect()} == want


@pytest.mark.parametrize("size", [4, 2000])
def test_tfidf_is_that_of_all_pairs(spark, monkeypatch, size):
    monkeypatch.setattr(ti, "CHUNK", size)
    monkeypatch.setattr(ti, "ROWS", size * 3)
    rows = _addresses(spark)
    refs = rows.filter("addr_id % 3 <> 0")
    v = {}
    for r in ti.tfidf_vectors(rows.select(F.col("addr_id").alias("id"), "text")).collect():
        v.setdefault(r.id, {})[r.token] = r.w
    scored = [(a, b, round(sum(w * v[b][t] for t, w in v[a].items() if t in v[b]), 6)) for a, b in _pairs(rows, refs).select("a_id", "b_id").collect() if v.get(a, {}).keys() & v.get(b, {}).keys()]
    got = {r[0]: (r[1], r[2]) for r in ti.text_lookup(rows, refs, "tfidf", 0.3).collect()}
    want = _best(scored, 0.3)
    assert got.keys() == want.keys() and all(abs(got[a][1] - s) < 2e-6 for a, (_, s) in want.items())
    assert sum(got[a][0] == b for a, (b, _) in want.items()) > 0.95 * len(want)


def test_no_rows_of_pairs(spark):
    rows = _addresses(spark)
    for kind in ("levenshtein", "tfidf"):
        plan = ti.text_lookup(rows, rows, kind, 0.3)._jdf.queryExecution().analyzed().toString()
        assert "FlatMapCoGroupsInArrow" in plan
