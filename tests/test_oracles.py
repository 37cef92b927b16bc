"""Queries against their DuckDB twins on the smallest tables, and what the workloads must show."""

import os

import duckdb
import pandas as pd
import pytest

SF = "/root/testdata/sf0.001"
SHAPE = "/root/testdata/sf0.01"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="the given tables are not here")
NAMES = (
    "places addresses reports_dense tracks_summary dbscan_poi_labels dbscan_poi_cells_plan poi_assign trips trips_unbounded graph_edges sequences_nearest class1_sequences stays_segment shared_stays rank_stays "
    "full_pipeline full_recall last_report_medoid text_lookup_jaccard dwell_hierarchy ac_midpoint recall_by_city gate reroute_ab abnormal_rates gold_tags span_assembly hmm_transitions op_asof_join op_range_join op_cube stream_equals_batch"
).split()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def _plain(value):
    if hasattr(value, "tolist"):
        value = value.tolist()
    if isinstance(value, list):
        return tuple(_plain(v) for v in value)
    if pd.isna(value):
        return None
    return round(value, 9) if isinstance(value, float) else int(value) if isinstance(value, bool) is False and hasattr(value, "__index__") else value


@pytest.mark.parametrize("name", NAMES)
def test_same_rows(spark, duck, name):
    from geoaddress.plans import catalogue

    got, want = catalogue.queries()[name](spark, SF).toPandas(), duck.execute(catalogue.oracle_sql()[name]).df()
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    rows = [sorted((tuple(map(_plain, r)) for r in df[columns].itertuples(index=False, name=None)), key=repr) for df in (got, want)]
    assert rows[0] == rows[1]


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_shapes_of_the_experiments(spark):
    from geoaddress.plans import workloads
    from geoaddress.plans.pipeline import World

    w = World.of(spark, SHAPE)
    by = {r.method: r for r in workloads.w01_total(w).collect()}
    assert by["full_recall"].recall == 1 > by["full_pipeline"].recall and by["full_pipeline"].recall > by["delivery_cluster"].recall
    # On these inputs every delivery leaves a clean stay, so dwell_hierarchy is not below the pipeline, unlike in the paper.
    assert all(by["full_pipeline"].acc_300 > by[m].acc_300 for m in ("ac_midpoint", "last_report", "text_lookup"))
    assert by["poi_clustering"].recall > by["address_clustering"].recall
    reach = {r.seq_gap_min: r.addresses for r in workloads.w05_reach(w).collect()}
    assert reach[30] < reach[60] < reach[120] <= reach[180]
    radii = {r.radius: r.acc for r in workloads.w04(w).filter("classes = 'all'").collect()}
    assert radii["acc_100"] < radii["acc_300"] <= radii["acc_1000"]


def test_methods_never_read_the_truth():
    import pathlib

    import geoaddress

    root = pathlib.Path(geoaddress.__file__).parent
    for path in (root / "operators").rglob("*.py"):
        if path.name not in ("metrics.py", "baselines.py", "apps.py"):
            assert "true_lat" not in path.read_text() and "visits_true" not in path.read_text(), path
