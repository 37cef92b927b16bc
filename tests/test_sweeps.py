"""Sweeps of the ranking stage take their cases one after the other."""

import pytest

from geoaddress.operators import metrics
from geoaddress.plans import workloads


class Small:
    """Five addresses; the picked coordinates differ by the case."""

    def __init__(self, spark):
        self.spark = spark

    def rows(self, values, schema):
        return self.spark.createDataFrame(values, schema)

    def addresses(self):
        return self.rows([(i,) for i in range(5)], "addr_id long")

    def reports(self, p):
        return self.rows([(i,) for i in (0, 1, 1, 2, 3)], "addr_id long")

    def book(self, p):
        return self.rows([(0, 0, 0)], "addr_id long, lat_e6 long, lng_e6 long")

    def view(self, name):
        return self.rows([(i, i * 10_000, 0) for i in range(5)], "addr_id long, true_lat_e6 long, true_lng_e6 long")

    def picked(self, p):
        far = p.seq_gap_min * 10 + p.drift * 1000 + p.sparsity * 100
        return self.rows([(1, 10_000 + far, 0), (2, 20_000, 0)][: len(p.classes)], "addr_id long, lat_e6 long, lng_e6 long")


@pytest.mark.parametrize("query, n", [(workloads.w05, 8), (workloads.w14a, 6)])
def test_cases_are_cut(spark, query, n, monkeypatch):
    got = query(Small(spark))
    plan = got._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(workloads, "reliable", lambda df: df)
    want = query(Small(spark))
    assert got.schema == want.schema
    assert got.count() == n and sorted(map(str, got.collect())) == sorted(map(str, want.collect()))
    assert "Join" in want._jdf.queryExecution().executedPlan().toString() and "Join" not in plan
