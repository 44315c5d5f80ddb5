"""Work against output counts by closed forms: a page hub's stars are never enumerated."""

import contextlib
import io

from quadlets.queries import workloads


def test_no_graphlet_is_enumerated(spark, tiny):
    with contextlib.redirect_stdout(io.StringIO()) as plan:
        workloads.queries()["workload_work"](spark, tiny).explain()
    assert "FlatMapGroupsInArrow" not in plan.getvalue() and "Scan parquet" in plan.getvalue()
