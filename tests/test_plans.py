"""Plans that must hold: columns and filters reach the scan, no product joins, no single partition of points."""

import re

import numpy as np
import pytest

from tilefathom.catalog import QUERIES, SCORES
from tilefathom.operators.exact import brute_force, with_ranks
from tilefathom.sources import datasets as D


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_point_scan_reads_its_columns_only(spark, sf):
    text = plan(D.point_set(spark, sf, "orders2").df)
    assert re.search(r"ReadSchema: struct<o_orderkey:bigint,o_totalprice:double,o_orderdate:timestamp_ntz>", text)


@pytest.mark.parametrize("name", ["omega_low_high", "window_bounds", "histogram_quantile", "grouped__segment", "grid_levels", "exact_ranks"])
def test_no_product_of_data(spark, sf, name):
    assert "CartesianProduct" not in plan(QUERIES[name](spark, sf))


def test_ranks_have_no_single_partition_of_points(spark, sf):
    ps = D.point_set(spark, sf, "orders2")
    text = plan(brute_force(ps, SCORES["dist"][0](), ["0.5"]))
    for part in text.split("Exchange SinglePartition")[1:]:
        assert "partial_count" in part.split("\n", 3)[1] + part.split("\n", 3)[2] or "__part" in part.split("\n", 2)[1]
    assert "Python" not in plan(with_ranks(ps.df.select("key"), [], ["key"]))


def test_scores_stay_in_generated_code(spark, sf, capsys):
    tt = D.tile_tree(spark, sf, "orders2")
    scan = tt.scan_scored(np.arange(3), SCORES["nearest4"][0](), high=0.1)
    scan.explain("formatted")
    text = capsys.readouterr().out
    assert "* Project" in text and "* Filter" in text and "Python" not in text and "PushedFilters: [" in text
