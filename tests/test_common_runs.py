"""Longest common runs of many pairs at once."""

import random

from geoaddress.functions import text


def test_many_pairs_at_once(monkeypatch):
    r = random.Random(8)
    make = lambda: "".join(r.choice(["a", "b", "\x01", "\x02", "é", "\U0001f600", "\U0010ffff", "\ud800"]) for _ in range(r.choice([0, 1, 5, 30, 80, 300])))
    pairs = [(make(), make()) for _ in range(1500)]
    want = [text.common_run(a, b) for a, b in pairs]
    calls = []
    monkeypatch.setattr(text, "common_run", lambda a, b, run=text.common_run: calls.append(1) or run(a, b))
    got = text.common_runs([a for a, _ in pairs], [b for _, b in pairs])
    assert got.tolist() == want
    # The automaton is left to pairs with a long text.
    assert len(calls) == sum(len(a) > text.SHORT or len(b) > text.SHORT for a, b in pairs)
    assert text.common_runs([], []).tolist() == []


def test_pairs_are_dealt_over_tasks(spark):
    """A small table gives many pairs, which the size of its shuffle doesn't show."""
    import __spark_entry__ as e
    from pyspark.sql import functions as F

    rows = e.queries()["lcs_long_pairs"](spark, "/root/testdata/sf0.001").select(F.spark_partition_id().alias("p")).groupBy("p").count().collect()
    assert len(rows) >= 16 and max(r[1] for r in rows) * 4 < sum(r[1] for r in rows)
