import pytest
from pyspark.sql import functions as F

from triplegrid.functions.labels import dyadic_blocks
from triplegrid.operators import label, overlay, pubsub
from triplegrid.operators.checkpoints import shared_path
from triplegrid.operators.joins import range_join
from triplegrid.operators.patterns import Box, Pattern, Range, Var, bindings, merge_boxes
from triplegrid.operators.store import Store
from triplegrid.plans import parser
from triplegrid.sources import ntriples

ART = [
    ("Cubist", "sc", "Painter"), ("Painter", "sc", "Artist"), ("Sculptor", "sc", "Artist"), ("picasso", "type", "Cubist"), ("michelangelo", "type", "Painter"),
    ("michelangelo", "type", "Sculptor"), ("michelangelo", "creates", "david"), ("picasso", "paints", "guernica"), ("paints", "sp", "creates"),
]


@pytest.fixture(scope="module")
def art(spark):
    return spark.createDataFrame([(*t, "iri") for t in ART], "s string, p string, o string, o_kind string").cache()


def test_painter_examples(art):
    assert [r.w for r in bindings(art, Pattern("picasso", "paints", Var("w"))).collect()] == ["guernica"]
    found = parser.run(art, "SELECT ?a WHERE { { ?x type Sculptor } { ?x type Painter } { ?x creates ?a } }")
    assert [r.a for r in found.collect()] == ["david"]


def test_text_errors_name_the_place():
    with pytest.raises(parser.SyntaxProblem, match="expected"):
        parser.parse("SELECT ?x WHERE { ?x type }")
    with pytest.raises(parser.SyntaxProblem, match="WHERE|variable"):
        parser.parse("SELECT x WHERE { ?x type C }")


def test_boxes_that_touch_become_one():
    a, b, c = (Box({"p": Range("q", "q"), "o": Range(lo, hi)}) for lo, hi in ((1, 5), (4, 9), (20, 30)))
    assert [x.ranges["o"] for x in merge_boxes([a, b, c])] == [Range(1, 9), Range(20, 30)]


def test_range_join_equals_nested_loop(spark):
    points = spark.range(0, 60).select(F.col("id").alias("x"))
    ranges = spark.createDataFrame([(k, (k * 7) % 50, (k * 7) % 50 + k % 13) for k in range(30)], "k int, lo bigint, hi bigint")
    want = {(r.x, r.k) for r in points.join(ranges, F.expr("x BETWEEN lo AND hi")).collect()}
    rows = range_join(points, ranges, "x", "lo", "hi").collect()
    assert {(r.x, r.k) for r in rows} == want and len(rows) == len(want)


def test_dyadic_blocks_cover_exactly(spark):
    df = spark.createDataFrame([(a, b) for a in range(20) for b in range(a, 20)], "lo bigint, hi bigint")
    for r in df.select("lo", "hi", dyadic_blocks(F.col("lo"), F.col("hi"), 6).alias("b")).collect():
        covered = sorted(x for k in r.b for x in range(k.block << k.level, (k.block + 1) << k.level))
        assert covered == list(range(r.lo, r.hi + 1))


def test_zones_hold_every_triple_once_and_prune(spark):
    rows = spark.range(2000).select(F.concat(F.lit("s"), F.col("id")).alias("s"), F.when(F.col("id") % 3 == 0, "a").otherwise("b").alias("p"), F.concat(F.lit("o"), F.col("id") % 50).alias("o"), F.lit("iri").alias("o_kind"))
    store = Store.build(rows, shared_path(spark, "zones"), "zone", 8)
    held = store.read().select(rows.columns)
    assert held.exceptAll(rows).isEmpty() and rows.exceptAll(held).isEmpty()
    box = Box({"p": Range("a", "a"), "s": Range("s1", "s1")})
    assert len(store.folders(box)) < len(store.folders(Box()))


def test_overlay_claims():
    points = [(f"s{i:04d}", f"p{i % 5}", f"o{i % 37:03d}") for i in range(3000)]
    mean = {}
    for n in (32, 128, 512):
        tree, walk = overlay.Tree(points, n), overlay.WalkRing(points, n)
        assert tree.n == n
        for name, o in (("tree", tree), ("walk", walk)):
            routes = [o.route(k, (None, f"p{k % 5}", None), (None, f"p{k % 5}", None)) if name == "tree" else o.route(k, None, f"p{k % 5}", None) for k in range(20)]
            mean[name, n] = sum(max(v[1] for v in r) for r in routes) / 20
        routes = tree.route(3, ("s0010", None, None), ("s0500", None, None))
        peers = [v[0] for v in routes]
        assert len(peers) == len(set(peers)) and max(v[1] for v in routes) <= tree.depth()
        hit = {k for k in range(n) if tree.meets(tree.leaf[k], ("s0010", None, None), ("s0500", None, None))}
        assert hit == {v[0] for v in routes if v[2]} and sum(v[3] for v in routes) == 491
    assert mean["tree", 512] < mean["tree", 32] + 8  # a hop or two for each doubling
    assert mean["walk", 512] > 8 * mean["walk", 32]  # linear in the peers
    assert mean["walk", 512] > 5 * mean["tree", 512]


def test_closure_costs(spark):
    """Labelled closures do not wait longer in deeper graphs; iterative ones do, and ask many more peers."""
    cost = {}
    for depth in (2, 16):
        edges = [(f"g:{d}-{i:02d}", "q", f"g:{d + 1}-{i // 2:02d}") for d in range(depth) for i in range(40)]
        post = {r[0]: r[3:5] for r in label.label_intervals([(a, b) for a, _, b in edges])}
        text = "{:06d}".format
        tree = overlay.Tree([(*e, text(post[e[2]][0])) for e in edges], 64)
        asked, at = [], [f"g:0-{i:02d}" for i in range(0, 40, 8)]
        for k, node in enumerate(at):
            path, i = [], int(node[-2:])
            for d in range(depth):
                path.append([f"g:{d}-{i:02d}"])
                i //= 2
            asked.append((k, path, [(text(a), text(b)) for a, b in post[node][1]]))
        q = spark.createDataFrame(asked, "qid bigint, levels array<array<string>>, ranges array<struct<lo: string, hi: string>>")
        for scheme in ("interval", "iterative"):
            rows = overlay.closure_routed(q, tree, "q", scheme, 3).groupBy("qid").agg({"hop": "max", "peer": "count"}).collect()
            cost[depth, scheme] = [sum(r[c] for r in rows) / len(rows) for c in ("max(hop)", "count(peer)")]
    assert cost[16, "interval"][0] <= cost[2, "interval"][0] + 4
    assert cost[16, "iterative"][0] > 4 * cost[2, "iterative"][0] and cost[16, "iterative"][0] > 3 * cost[16, "interval"][0]


def test_latency_after_departures():
    tree = overlay.Tree([(f"s{i:04d}", f"p{i % 5}", f"o{i % 37:03d}") for i in range(3000)], 256)
    holder = overlay.shrink(tree, 200)
    assert len(set(holder)) == 56 and all(holder[h] == h for h in holder)
    left = tree.bare(holder)
    box = (None, "p3", "o003")
    mean = lambda t: sum(max(v[1] for v in t.route(k, box, box, False)) for k in range(60)) / 60
    assert {v[0] for v in left.route(5, box, box, False)} <= set(holder) and mean(left) <= mean(tree)


def test_fragments_are_the_zones_that_boxes_meet(spark):
    rows = spark.createDataFrame([(f"s{k % 50:02d}", f"p{k % 4}", f"o{k % 23:02d}", "iri") for k in range(2000)], "s string, p string, o string, o_kind string")
    splits = Store.build(rows, shared_path(spark, "z"), "zone", 24).splits
    boxes = [Box({"s": Range("s10", "s20")}), Box({"p": Range("p1", "p1"), "o": Range("o05", "o09")}), Box({"o": Range("o07", "o07")}), Box()]
    subs = pubsub.subscriptions(spark, [(k, "x", b) for k, b in enumerate(boxes)])
    got = {(r.group_id, r.zone) for r in pubsub.fragment(subs, splits).collect()}
    assert got == {(k, z) for k, b in enumerate(boxes) for z, zone in enumerate(splits.zones) if zone.overlaps(b)}
    notices = lambda s: sorted(map(str, pubsub.match(rows.select("s", "p", "o").distinct(), subs, splits=s).collect()))
    assert notices(splits) == notices(None)


def test_ntriples_roundtrip_with_quotes(spark):
    rows = [("a", "type", "C", "iri"), ("a", "says", 'he "said" \\ so', "lit"), ("b", "sc", "type", "iri")]
    path = shared_path(spark, "nt")
    ntriples.write(spark.createDataFrame(rows, "s string, p string, o string, o_kind string"), path)
    assert {tuple(r) for r in ntriples.read(spark, path).collect()} == set(rows)
    assert ntriples.malformed(spark, path).count() == 0
