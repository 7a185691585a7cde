import os

import pytest

from triplegrid.model import Kb
from triplegrid.operators.patterns import Box, Pattern, Range, Var
from triplegrid.operators.store import Store
from triplegrid.plans import retrieval

SF = "/root/testdata/sf0.001"
ROWS = [(f"s{i:03d}", "pq"[i % 2], f"o{i * 7 % 50:02d}", "iri") for i in range(400)]


def test_a_planned_store_writes_the_zones_that_boxes_meet(spark, tmp_path):
    """What boxes read is the same as from all triples, zones come once each, and the catalogue counts all of them unwritten."""
    rows = spark.createDataFrame(ROWS, "s string, p string, o string, o_kind string")
    store = Store.planned(rows, str(tmp_path / "kb"), len(ROWS), 16)
    assert not store.filled and sum(r.n for r in store.catalogue().collect()) == len(ROWS)
    boxes = [Box.of(Pattern("s007", "q", Var("x"))), Box({"p": Range("p", "p"), "o": Range("o10", "o20")}), Box({"p": Range("p", "p"), "o": Range("o15", "o30")})]
    for n, b in enumerate(boxes):
        want = sorted(r[:3] for r in ROWS if all((x.lo is None or x.lo <= r["spo".index(d)]) and (x.hi is None or r["spo".index(d)] <= x.hi) for d, x in b.ranges.items()))
        assert sorted((r.s, r.p, r.o) for r in store.read(b).collect()) == want
        assert n or 0 < len(store.filled) < len(store.splits.zones)
    assert store.read().count() == len(ROWS) and len(store.filled) == len(store.splits.zones)


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")
def test_boxes_without_numbers_need_no_labels(spark, monkeypatch):
    monkeypatch.setattr(retrieval, "_STORES", {})
    for scheme in ("interval", "prefix"):
        monkeypatch.setattr(retrieval.label, scheme, lambda *_: pytest.fail("labels were made"))
    kb = Kb(spark, SF)
    box = Box.of(Pattern("n:1", Var("p"), "r:1"))
    assert {r.p for r in retrieval.box_store(kb, box, *retrieval.BASED).read(box).collect()} <= {"inRegion"}


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")
def test_rows_are_bounded_without_making_them_distinct(spark):
    kb = Kb(spark, SF)
    for p in ("containsPart", "partOfDomain", "placedBy"):
        assert kb.most(retrieval.facts_sql(p)) >= kb.triples(p).count() > 0
