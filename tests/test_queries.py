import pytest

from anonspark.registry import methods, relational  # noqa: F401
from anonspark.registry.base import ORACLES, QUERIES
from tests.oracle import compare


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(spark, sf, name):
    compare(spark, sf, name, QUERIES[name], ORACLES[name])


@pytest.mark.parametrize("name", ["noise_reconstruct_bayes", "noise_stump", "line_on_synthetic", "data_size_effect", "perturbation_of_regression"])
def test_query_runs(spark, sf, name):
    assert QUERIES[name](spark, sf).count() > 0
