"""Queries that used to work on made-up data, or on the driver only, follow the given tables."""

import os
import shutil

import pytest

from repsample import catalog


@pytest.fixture(scope="module")
def halved(spark, tiny, tmp_path_factory):
    """The smallest tables with half of their events and line items."""
    there = tmp_path_factory.mktemp("halved")
    for name in os.listdir(tiny):
        shutil.copyfile(f"{tiny}/{name}", there / name)
    for name, key in (("events", "event_id"), ("lineitem", "l_orderkey")):
        os.unlink(there / f"{name}.parquet")
        spark.read.parquet(f"{tiny}/{name}.parquet").where(f"{key} % 2 = 0").coalesce(1).write.parquet(f"{there}/{name}.parquet")
    return str(there)


@pytest.mark.parametrize("name", ["time_at_accuracy", "scan_cost", "synth_stats", "udtf_subsets"])
def test_result_follows_the_tables(spark, tiny, halved, name):
    whole, half = (sorted(map(tuple, catalog.queries()[name](spark, d).collect())) for d in (tiny, halved))
    assert whole and half and whole != half
    if name == "scan_cost":
        assert whole[0][3] > half[0][3] > 0
