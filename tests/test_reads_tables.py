import os

import pytest

from __spark_entry__ import queries

SF = "/root/testdata/sf0.001"


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")
def test_transitive_text_reads_the_tables(spark, monkeypatch):
    """The classes that the text query walks come from tables as well as from the fixed ontology."""
    from triplegrid.model import Kb

    read, table = set(), Kb.table
    monkeypatch.setattr(Kb, "table", lambda kb, name: read.add(name) or table(kb, name))
    assert {r.x for r in queries()["q18_transitive_text"](spark, SF).collect()} == {"Party", "Vendor", "Agent", "Thing"}
    assert {"part", "customer", "orders"} <= read


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")
def test_closures_of_properties_and_hops_come_from_the_events(spark, monkeypatch):
    """Neither is made from fixed rows alone: both read the events, and tell what is in them."""
    from triplegrid.model import Kb

    read, table = set(), Kb.table
    monkeypatch.setattr(Kb, "table", lambda kb, name: read.add(name) or table(kb, name))
    kinds = {r.event_type for r in spark.read.parquet(f"{SF}/events.parquet").select("event_type").distinct().collect()}
    above = {(r.below, r.above) for r in queries()["r5_sp_closure"](spark, SF).collect()}
    assert "events" in read and {(f"performs_{k}", "relatedTo") for k in kinds} <= above
    read.clear()
    rows = queries()["c8_closure_hops"](spark, SF).collect()
    users = spark.read.parquet(f"{SF}/events.parquet").groupBy("user_id").count().where("count > 1").count()
    assert read == {"events"} and sum(r.chains for r in rows) == users and all(r.iterative == 8 * r.depth and r.labelled == 8 for r in rows)
