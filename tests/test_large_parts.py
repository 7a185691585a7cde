"""Large parts without a cycle: numbered in one task, and their closure without finding a pair twice."""

import random

import pytest

from triplegrid.operators import label


def edges_of(n=60, seed=3):
    rng = random.Random(seed)
    return sorted({(f"n{a}", f"n{a + rng.randint(1, 9)}") for a in range(n) for _ in range(3)})


def reach(edges):
    known = set(edges)
    while True:
        more = known | {(a, d) for a, b in known for c, d in edges if b == c}
        if more == known:
            return known
        known = more


def rows(labels):
    return {x.node: (x.comp, x.cyclic, x.post, [(i.lo, i.hi) for i in x.ivals], x.depth, x.tree_parent) for x in labels.collect()}


@pytest.mark.parametrize("orient, tree", [("up", "first"), ("down", "deepest")])
def test_a_large_part_without_a_cycle_is_numbered_without_rounds(spark, monkeypatch, orient, tree):
    def rounds(*_):
        raise AssertionError("rounds over an acyclic part")

    monkeypatch.setattr(label, "condensed", rounds)
    edges = edges_of()
    labels = label.interval(spark.createDataFrame([("p", *e) for e in edges], "p string, src string, dst string"), orient, tree, local_max=10)
    assert rows(labels) == {n: tuple(more) for n, *more in label.label_intervals(edges, orient, tree)}
    got = [(r.below, r.above) for r in label.closure_interval(labels, orient, apart=True).collect()]
    assert len(got) == len(set(got)) and set(got) == reach(edges)


def test_a_large_part_with_a_cycle(spark, monkeypatch):
    monkeypatch.setattr(label, "SPAN", 4)
    edges = [*edges_of(24), ("n9", "n2"), ("n5", "n5"), ("x", "x")]
    labels = label.interval(spark.createDataFrame([("p", *e) for e in edges], "p string, src string, dst string"), "up", local_max=10)
    got = [(r.below, r.above) for r in label.closure_interval(labels, "up", apart=True).collect()]
    assert len(got) == len(set(got)) and set(got) == reach(edges)


def test_dag_posts_refuses_cycles():
    import pyarrow as pa

    assert label.dag_posts(pa.array(["a", "b"]), pa.array(["b", "a"])) is None and label.dag_posts(pa.array(["a"]), pa.array(["a"])) is None
