"""Kept track points are columns on disk, not serialised rows."""

import os

from geoaddress.plans.pipeline import World
from geoaddress.sources import scenario

SF = "/root/testdata/sf0.001"


def test_tracks_are_kept_as_columns(spark):
    w = World(spark, SF)
    kept, plain = w.view("tracks_dense"), scenario.view(spark, SF, "tracks_dense")
    assert kept.dtypes == plain.dtypes and sorted(kept.collect()) == sorted(plain.collect())
    assert w.view("tracks_dense") is kept
    files = [f.removeprefix("file:") for f in kept.inputFiles()]
    assert files and sum(map(os.path.getsize, files)) < 24 * kept.count()
