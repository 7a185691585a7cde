import random

import pytest
from brute import reach

from triplegrid.functions.labels import code, merge_intervals
from triplegrid.operators import label

FIGURE = [("u", "v"), ("u", "w"), ("v", "x"), ("v", "y"), ("w", "y"), ("w", "z"), ("x", "p"), ("y", "q"), ("z", "r")]


def test_worked_example_upwards():
    got = {r[0]: (r[3], r[4]) for r in label.label_intervals(FIGURE)}
    assert got == {
        "p": (1, [(1, 1)]), "x": (2, [(1, 2)]), "q": (3, [(3, 3)]), "y": (4, [(3, 4)]), "v": (5, [(1, 5)]), "r": (6, [(6, 6)]),
        "z": (7, [(6, 7)]), "w": (8, [(3, 4), (6, 8)]), "u": (9, [(1, 9)]),
    }


def test_worked_example_downwards():
    got = {r[0]: (r[3], r[4]) for r in label.label_intervals(FIGURE, "down")}
    assert got["w"] == (5, [(1, 1), (5, 5)]) and got["y"] == (6, [(1, 2), (5, 6)]) and got["r"] == (9, [(1, 1), (5, 5), (8, 9)])


def test_unfolded_prefixes_have_a_label_for_each_path():
    own = [(n, lab) for n, _, _, lab, kind in label.label_prefixes(FIGURE, "up", "unfold") if kind == "own"]
    root = code(0)
    assert sorted(lab for n, lab in own if n == "y") == [root + code(0) + code(1), root + code(1) + code(0)]


def test_sibling_codes_keep_order_and_are_prefix_free():
    codes = [code(i) for i in range(5000)]
    assert codes == sorted(codes)
    assert not any(b.startswith(a) for a, b in zip(codes, codes[1:], strict=False))


def test_unfolding_refuses_too_many_paths():
    ladder = [e for i in range(20) for e in ((f"a{i}", f"b{i}"), (f"a{i}", f"c{i}"), (f"b{i}", f"a{i + 1}"), (f"c{i}", f"a{i + 1}"))]
    with pytest.raises(label.TooManyPaths):
        label.label_prefixes(ladder, "up", "unfold")
    assert label.label_prefixes(ladder, "up", "graft")


def test_merging_intervals():
    assert merge_intervals([(5, 6), (1, 2), (3, 3), (1, 1), (9, 9)]) == [(1, 3), (5, 6), (9, 9)]
    assert merge_intervals(merge_intervals([(4, 8), (1, 9)])) == [(1, 9)]


@pytest.mark.parametrize("seed", range(60))
def test_labels_tell_reachability(seed):
    r = random.Random(seed)
    n = r.randint(2, 14)
    edges = [(f"n{a}", f"n{b}") for a, b in ((r.randrange(n), r.randrange(n)) for _ in range(r.randint(1, 24))) if seed % 2 or a < b]
    if not edges:
        return
    want = reach(edges)
    for orient in ("up", "down"):
        for tree in ("first", "deepest", "max_reach"):
            rows = label.label_intervals(edges, orient, tree)
            got = {(a[0], b[0]) for a in rows for b in rows if any(lo <= b[3] <= hi for lo, hi in a[4]) and (a[0] != b[0] or a[2])}
            assert (got if orient == "up" else {(b, a) for a, b in got}) == want
            assert len({x[3] for x in rows}) == len({x[1] for x in rows})
        for mode in ("graft", "unfold"):
            rows = label.label_prefixes(edges, orient, mode)
            got = {(a[0], b[0]) for a in rows if a[4] == "root" for b in rows if b[4] == "own" and b[3].startswith(a[3]) and (a[0] != b[0] or a[2])}
            assert (got if orient == "up" else {(b, a) for a, b in got}) == want


def test_level_wise_plan_equals_in_task_plan(spark):
    r = random.Random(4)
    edges = [(f"n{r.randrange(18)}", f"n{r.randrange(18)}") for _ in range(26)] + [("a", "b"), ("b", "a"), ("b", "c"), ("s", "s")]
    df = spark.createDataFrame([("x", a, b) for a, b in edges], "p string, src string, dst string")
    for orient in ("up", "down"):
        out = label.closure_interval(label.interval(df, orient, "deepest" if orient == "up" else "first", orient == "down", local_max=0), orient)
        assert {(x.below, x.above) for x in out.collect()} == reach(edges)
        out = label.closure_prefix(label.prefix(df, orient, local_max=0), orient)
        assert {(x.below, x.above) for x in out.collect()} == reach(edges)


def test_level_wise_labels_equal_in_task_labels(spark):
    """The same numbers and labels whatever the size, on a forest with shared nodes."""
    r = random.Random(9)
    edges = sorted({(f"n{a:02d}", f"n{b:02d}") for a, b in ((r.randrange(20), r.randrange(20)) for _ in range(30)) if a < b} | {(f"r{k}", f"l{k}") for k in range(9)})
    df = spark.createDataFrame([("x", a, b) for a, b in edges], "p string, src string, dst string")
    for tree, compress in (("max_reach", False),):
        got = {x.node: (x.post, [(i.lo, i.hi) for i in x.ivals], x.depth, x.tree_parent) for x in label.interval(df, "up", tree, compress, local_max=0).collect()}
        assert got == {n: (post, ivals, depth, parent) for n, _, _, post, ivals, depth, parent in label.label_intervals(edges, "up", tree, compress)}
    for mode in ("graft", "unfold"):
        got = {(x.node, x.label, x.kind) for x in label.prefix(df, "up", mode, local_max=0).collect()}
        assert got == {(n, lab, kind) for n, _, _, lab, kind in label.label_prefixes(edges, "up", mode)}


def test_refresh_touches_only_changed_parts(spark):
    edges = [("a", "b"), ("b", "c"), ("u", "v"), ("v", "w"), ("k", "l")]
    frame = lambda e: spark.createDataFrame([("x", *t) for t in e], "p string, src string, dst string")
    before = label.interval(frame(edges)).cache()
    after, labels = label.refresh(frame(edges), before, frame([("c", "d"), ("w", "u")]), frame([("a", "b")]))
    now = [("b", "c"), ("u", "v"), ("v", "w"), ("k", "l"), ("c", "d"), ("w", "u")]
    assert {(r.src, r.dst) for r in after.collect()} == set(now)
    assert {(r.below, r.above) for r in label.closure_interval(labels).collect()} == reach(now)
    old, new = ({r.node: (r.post, str(r.ivals)) for r in x.collect()} for x in (before, labels))
    assert {n for n in ("k", "l") if old[n] == new[n]} == {"k", "l"}


def test_upper_bounds_walk_siblings(spark):
    rows = [("x", lab, "own") for lab in ("a0", "a0a0", "a0a1", "a0a1a0", "a0a1a1", "a1", "a1a0")]
    got = {r.label: r.upper for r in label.upper_bounds(spark.createDataFrame(rows, "p string, label string, kind string")).collect()}
    assert got == {"a0": "a1", "a0a0": "a0a1", "a0a1": "a1", "a0a1a0": "a0a1a1", "a0a1a1": "a1", "a1": None, "a1a0": None}


def test_level_wise_plan_of_a_long_cycle(spark):
    """A cycle longer than any fixed number of rounds stays one component, with a tail in front and one behind."""
    edges = [(f"n{k:03d}", f"n{(k + 1) % 500:03d}") for k in range(500)] + [("a", "n250"), ("n100", "z")]
    df = spark.createDataFrame([("x", a, b) for a, b in edges], "p string, src string, dst string")
    rows = {r.node: r for r in label.interval(df, local_max=0).collect()}
    ring = [r for n, r in rows.items() if n not in ("a", "z")]
    assert len(ring) == 500 and {(r.comp, r.cyclic) for r in ring} == {("n000", True)} and len({r.post for r in ring}) == 1
    inside = lambda a, b: any(i["lo"] <= rows[b].post <= i["hi"] for i in rows[a].ivals)
    assert inside("a", "n007") and inside("n007", "z") and not inside("n007", "a") and not inside("z", "n007")


def test_range_lookup_of_a_node_with_many_roots(spark):
    edges = [e for k in range(1100) for e in ((f"a{k:04d}", f"k{k:04d}"), ("x", f"k{k:04d}"))]  # every k hangs under its a; x only refers to it
    df = spark.createDataFrame([("p", a, b) for a, b in edges], "p string, src string, dst string")
    labels = label.prefix(df).cache()
    assert {r.node for r in label.reachable_by_range(labels, ["x"]).collect()} == {f"k{k:04d}" for k in range(1100)}
    assert {r.node for r in label.reachable_by_range(labels, ["a0007"]).collect()} == {"k0007"}


def test_forests_are_labelled_by_levels_like_any_graph(spark):
    """A forest gets the same labels without the walk of a graph; other shapes are left to it."""
    import pyarrow as pa

    forest = [("r", "b"), ("r", "a"), ("a", "c"), ("a", "é"), ("b", "d"), ("x", "y"), ("x", "y")] + [(f"k{i}", f"k{i + 1}") for i in range(300)]
    columns = lambda e: [pa.array(x) for x in zip(*e, strict=True)]
    names = ("node", "comp", "cyclic", "post", "ivals", "depth", "tree_parent")
    got = label.forest_intervals(*columns(forest))
    rows = sorted(zip(*[got[c].to_pylist() for c in names], strict=True), key=lambda r: r[0])
    want = [(n, c, cy, post, [{"lo": a, "hi": b} for a, b in ivals], depth, parent) for n, c, cy, post, ivals, depth, parent in label.label_intervals(sorted(set(forest)))]
    assert rows == sorted(want, key=lambda r: r[0])
    for other in ([("a", "c"), ("b", "c")], [("a", "a")], [("a", "b"), ("b", "a"), ("x", "y")]):
        assert label.forest_intervals(*columns(other)) is None
    df = spark.createDataFrame([("p", a, b) for a, b in forest], "p string, src string, dst string")
    out = sorted(((r.node, r.comp, r.cyclic, r.post, [i.asDict() for i in r.ivals], r.depth, r.tree_parent) for r in label.interval(df).collect()), key=lambda r: r[0])
    assert out == rows
