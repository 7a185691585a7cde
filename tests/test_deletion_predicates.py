from triplegrid.plans import rules

SCHEMA = [("supplied", "sp", "involves", "iri"), ("placed", "sp", "involves", "iri"), ("involves", "sp", "related", "iri")]
FACTS = [("o1", "supplied", "x", "iri"), ("o1", "placed", "x", "iri"), ("o2", "supplied", "y", "iri"), ("o3", "holds", "z", "iri"), ("o2", "related", "y", "iri")]
TRIPLE = "s string, p string, o string, o_kind string"


def test_deletion_compares_only_predicates_that_can_lose(spark, monkeypatch):
    """Without (supplied sp involves) no type is in doubt, so none is looked up; what falls is what a new closure lacks."""
    monkeypatch.setattr(rules, "typed_again", lambda *_: (_ for _ in ()).throw(AssertionError("types were looked up")))
    asserted, gone = spark.createDataFrame(SCHEMA + FACTS, TRIPLE), spark.createDataFrame(SCHEMA[:1], TRIPLE)
    want = rules.materialize(spark.createDataFrame(SCHEMA[1:] + FACTS, TRIPLE))
    assert sorted(rules.delete(asserted, gone).collect()) == sorted(want.collect())


def test_what_loses_nothing_stays_as_it_is(spark):
    rows = [("a", "p", "b"), ("a", "q", "b"), ("a", None, "b"), ("c", "q", "d")]
    triples, removed = (spark.createDataFrame(r, "s string, p string, o string") for r in (rows, rows[3:]))
    left = rules.without(triples, removed)
    assert sorted(map(str, left.collect())) == sorted(str(r) for r in triples.where("s = 'a'").collect())
    assert rules.without(triples, removed.limit(0)).count() == 4
