"""The profile of the event graph makes no pair of users, however many share a slot."""

import __spark_entry__ as driver
from quadlets.operators import extras, graph, relational, twins


def test_no_pairs(spark, tiny, monkeypatch):
    want = driver.queries()["graph_profile_co_event10"](spark, tiny).first()
    for module, name in ((twins, "co_occurrence"), (extras, "co_occurrence"), (graph, "arcs_of"), (relational, "triangles")):
        monkeypatch.setattr(module, name, None)
    assert driver.queries()["graph_profile_co_event10"](spark, tiny).first() == want and want.m == 4
