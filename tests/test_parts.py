import pytest
from pyspark.sql import functions as F

from triplegrid.operators import label


@pytest.fixture(scope="module")
def edges(spark):
    """Many short chains, a part of twenty edges with a cycle, and a flat one of 102 edges."""
    rows = [(f"a{k}-{i}", f"a{k}-{i + 1}") for k in range(40) for i in range(k % 5 + 1)]
    rows += [(f"b{i}", f"b{(i + 1) % 20}") for i in range(20)] + [(f"c{i}", f"c{i % 3}") for i in range(3, 103)] + [("c1", "c0"), ("c2", "c0")]
    return spark.createDataFrame([("q", a, b) for a, b in rows], "p string, src string, dst string").repartition(7).cache()


def test_weak_parts(edges):
    got = label.weak_parts(edges.select(F.xxhash64("src").alias("a"), F.xxhash64("dst").alias("b"))).groupBy("part").count().collect()
    assert sorted(r["count"] for r in got) == sorted([*(k % 5 + 2 for k in range(40)), 20, 103])


def test_labels_by_parts_tell_the_same(edges, monkeypatch):
    """Bins of small parts and levels of a large one give the pairs that one task gives, and numbers that do not overlap."""
    monkeypatch.setattr(label, "BIN", 30)
    pairs = lambda df: {(r.below, r.above) for r in df.collect()}
    want = pairs(label.closure_interval(label.interval(edges, "up")))
    by_parts = label.materialise(label.interval(edges, "up", local_max=50))
    assert pairs(label.closure_interval(by_parts)) == want
    each = by_parts.groupBy("comp").agg(F.max("post").alias("post"))
    assert each.count() == each.select("post").distinct().count()
    prefixes = label.materialise(label.prefix(edges, "up", local_max=50))
    assert pairs(label.closure_prefix(prefixes)) == want
    own = prefixes.where("kind = 'own'").groupBy("comp").agg(F.max("label").alias("label"))
    assert own.count() == own.select("label").distinct().count()
