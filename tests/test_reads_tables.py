"""Queries that once made their data up read a given table."""

import pytest
from twin import SF

from joinsize.plans.catalogue import QUERIES


@pytest.mark.parametrize("name", [
    "class_hashes",
    "eq_classes_example",
    "p_inc",
    "plan_probs",
    "sign_range_sum",
    "sketch_filter_range",
    "sketch_filter_union",
])
def test_a_table_is_read(spark, name):
    assert QUERIES[name](spark, SF).inputFiles()
