"""Mining queries go over all levels, and the rules have rows."""

import pytest

from repsample import catalog


@pytest.mark.parametrize("name", ["mine_levelwise", "mine_tree", "mine_vertical", "accuracy_by_k", "topk_per_level"])
def test_sets_of_more_than_three_items_are_mined(spark, tiny, name):
    assert {r["k"] for r in catalog.queries()[name](spark, tiny).select("k").distinct().collect()} >= {1, 2, 3, 4, 5}


@pytest.mark.parametrize("name", ["assoc_rules", "rule_measures", "pipeline_rules"])
def test_rules_have_rows(spark, tiny, name):
    assert catalog.queries()[name](spark, tiny).count() > 0
