"""Shortest distances are whole, or an error."""

import pytest

from graphagg.algorithms.programs import sssp


def test_bound_is_an_error(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(4)], "src long, dst long")
    with pytest.raises(RuntimeError):
        sssp(chain, 0, max_rounds=2)
    assert {tuple(r) for r in sssp(chain, 0, max_rounds=5).collect()} == {(i, float(i)) for i in range(5)}
