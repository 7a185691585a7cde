"""Overlays of closures are split by all keys, and their measures count all keys, whether or not the driver can hold them."""

import os

import pytest

from triplegrid.model import Kb
from triplegrid.operators import overlay
from triplegrid.plans import services

SF = "/root/testdata/sf0.001"


def zones(tree):
    return [(x.lo, x.hi, x.first, x.last, x.left, x.right) for x in tree.nodes]


def test_a_tree_grown_from_a_table(spark):
    points = [(f"s{i % 50:02d}", "p", f"o{i * 7 % 41 if i > 200 else 0:02d}", f"{i * 13 % 97:03d}") for i in range(400)]
    for n in (1, 2, 37):
        want, (tree, kept) = overlay.Tree(points, n), overlay.grown(spark.createDataFrame(points, "s string, p string, o string, id string"), n)
        assert zones(tree) == zones(want) and tree.paths == want.paths and tree.leaf == want.leaf
        assert sorted(tuple(r) for r in kept.collect()) == sorted((*x, k) for k, at in enumerate(want.leaf) for x in want.nodes[at].points)


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")
def test_closures_count_all_keys(spark, monkeypatch):
    """With more keys than the driver takes the visits are those of all keys."""
    kb, seen = Kb(spark, SF), []
    for most in (services.POINTS, 100):
        monkeypatch.setattr(services, "POINTS", most)
        made = services.closure_set(kb, "tree", 4, "interval", 5)
        seen.append([sorted(tuple(r) for r in services.closure_visits(kb, "tree", 4, scheme, made=made).collect()) for scheme in ("interval", "iterative")])
    assert seen[0] == seen[1] and any(r[-1] for r in seen[0][0])
