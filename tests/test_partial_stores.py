import os

import pytest

from triplegrid.model import Kb, facts_sql, may_meet
from triplegrid.operators.label import LABELS
from triplegrid.operators.patterns import Box, Pattern, Range, Var
from triplegrid.operators.store import keyed
from triplegrid.plans import retrieval

SF = "/root/testdata/sf0.001"


def test_a_constant_tells_the_predicates():
    meets = lambda s, p, o: may_meet(Box.of(Pattern(s, p, o)).ranges, retrieval.BASED)
    assert meets("o:100", Var("p"), Var("z")) == ["placedBy", "orderedOn", "containsPart"]
    assert meets("n:1", Var("p"), "r:1") == ["inRegion"] and meets(Var("x"), "basedIn", Var("z")) == ["basedIn"]
    assert meets(Var("x"), Var("p"), "c:0") == ["placedBy", "orderedOn"]  # a literal may be any text
    assert may_meet({"s": Range("a", "z")}, retrieval.BASED) == list(retrieval.BASED)


def test_keyed_keeps_triples_without_labels(spark):
    triples = spark.createDataFrame([("a", "q", "b", "iri"), ("a", "r", "b", "iri"), ("a", "q", "c", "iri")], "s string, p string, o string, o_kind string")
    labels = spark.createDataFrame([("q", "b", "b", False, 7, [], 0, None)], LABELS)
    assert {(r.p, r.o, r.o_post) for r in keyed(triples, labels).collect()} == {("q", "b", 7), ("r", "b", -1), ("q", "c", -1)}


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")
def test_a_query_writes_the_predicates_it_asks_for(spark, monkeypatch):
    monkeypatch.setattr(retrieval, "_STORES", {})
    store = retrieval.box_store(Kb(spark, SF), Box.of(Pattern("o:100", "orderedOn", Var("z"))), *retrieval.BASED)
    assert [r.p for r in store.read().select("p").distinct().collect()] == ["orderedOn"]


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")
def test_points_in_time_have_no_letter(spark):
    """A column of points in time makes no term that begins with a letter; a date is met still."""
    times = Kb(spark, SF).times("orders")
    assert times == {"o_orderdate"}
    assert may_meet(Box.of(Pattern(Var("x"), Var("p"), "c:0")).ranges, retrieval.BASED, times) == ["placedBy"]
    assert "orderedOn" in may_meet(Box.of(Pattern(Var("x"), Var("p"), "1998-10-03")).ranges, retrieval.BASED, times)


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")
def test_pairs_of_whole_numbers_are_made_distinct_as_numbers(spark):
    kb = Kb(spark, SF)
    for p in ("containsPart", "availableFrom"):
        made = kb.triples(p)
        groups = [x for x in made._jdf.queryExecution().optimizedPlan().toString().split("\n") if "Aggregate" in x]
        assert len(groups) == 1 and "concat" not in groups[0].split("]")[0]
        assert made.exceptAll(made.distinct()).isEmpty()
        line = kb.table("lineitem")
        keys = ("l_orderkey", "l_partkey") if p == "containsPart" else ("l_partkey", "l_suppkey")
        assert made.count() == line.select(*keys).distinct().count()
    assert "SELECT DISTINCT concat" in facts_sql("containsPart")
