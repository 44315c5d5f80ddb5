"""Iterations end when nothing moves, or say that they did not."""

import pytest

from quadlets.operators.graph import degeneracy


def test_core_numbers_of_a_chain(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(23)], "src long, dst long").coalesce(1).persist()
    assert {(r.id, r.core) for r in degeneracy(chain).collect()} == {(i, 1) for i in range(24)}
    with pytest.raises(RuntimeError):
        degeneracy(chain, 2)
