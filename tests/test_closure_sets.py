import os

import pytest

from __spark_entry__ import queries
from triplegrid.plans import services

SF = "/root/testdata/sf0.001"


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")
def test_progress_labels_a_graph_once_a_scheme(spark, monkeypatch):
    """The iterative scheme is measured on the tree that the interval scheme was measured on."""
    made, make = [], services.closure_set
    monkeypatch.setattr(services, "closure_set", lambda kb, kind, depth, scheme, *more: made.append(scheme) or make(kb, kind, depth, scheme, *more))
    got = {r.scheme for r in queries()["w8_progress"](spark, SF).select("scheme").distinct().collect()}
    assert got == {"prefix", "interval", "iterative"} and sorted(made) == ["interval", "prefix"]
