"""Queries of subscriptions, streams, overlays, measures and workloads."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..model import facts_sql, ontology_sql, types_sql, union_sql
from ..operators import label, metrics, overlay, pubsub
from ..operators.checkpoints import materialise
from ..operators.patterns import Box, Range
from ..streaming import feed
from .registry import closure_cte, query
from .retrieval import kb_store

CHANGES = union_sql([facts_sql("performedBy"), types_sql("events")])
REQUESTS = [
    (0, "ann", Box({"p": Range("performedBy", "performedBy"), "o": Range("u:7", "u:7")})),
    (1, "bob", Box({"p": Range("type", "type"), "o": Range("Ev_c", "Ev_e")})),
    (2, "cy", ("or", Box({"o": Range("u:1", "u:12")}), Box({"o": Range("u:11", "u:13")}), Box({"s": Range("e:5", "e:5")}))),
    (3, "di", ("and", Box({"s": Range("e:1", "e:3")}), ("or", Box({"p": Range("type", "type")}), Box({"o": Range("u:9", "u:9")})))),
]
_TEST = {
    0: "p = 'performedBy' AND o = 'u:7'",
    1: "p = 'type' AND o BETWEEN 'Ev_c' AND 'Ev_e'",
    2: "(o BETWEEN 'u:1' AND 'u:13' OR s = 'e:5')",
    3: "s BETWEEN 'e:1' AND 'e:3' AND (p = 'type' OR o = 'u:9')",
}
NOTICES = " UNION ALL ".join(f"SELECT {g}::BIGINT AS group_id, s, p, o FROM ({CHANGES}) t WHERE {w}" for g, w in _TEST.items())


def subs(kb):
    return materialise(pubsub.subscriptions(kb.spark, REQUESTS))


def change_rows(kb):
    return kb.triples("performedBy").unionByName(kb.types("events")).select("s", "p", "o")


def requested(kb):
    """Requests taken from the tables: each nation follows one user, each region asks for a disjunction and a conjunction of boxes."""
    nations = [(r.n_nationkey, f"n:{r.n_nationkey}", Box({"p": Range("performedBy", "performedBy"), "o": Range(f"u:{r.n_nationkey}", f"u:{r.n_nationkey}")})) for r in kb.table("nation").collect()]
    out = list(nations)
    for r in kb.table("region").collect():
        k = r.r_regionkey
        out.append((100 + k, f"r:{k}", ("or", Box({"o": Range(f"u:{k}", f"u:{k}2")}), Box({"o": Range(f"u:{k}1", f"u:{k}5")}), Box({"s": Range(f"e:{k}", f"e:{k}")}))))
        out.append((200 + k, f"r:{k}", ("and", Box({"s": Range("e:1", "e:5")}), Box({"s": Range(f"e:{k}", None)}), ("or", Box({"p": Range("type", "type")}), Box({"o": Range(f"u:{k}", f"u:{k}")})))))
    return pubsub.subscriptions(kb.spark, out)


@query("s1_subscriptions", "SELECT n_nationkey AS group_id, 1::BIGINT AS n FROM nation UNION ALL SELECT 100 + r_regionkey, 2 FROM region UNION ALL SELECT 200 + r_regionkey, 2 FROM region WHERE 'e:' || r_regionkey <= 'e:5'")
def s1(kb):
    return requested(kb).groupBy("group_id").agg(F.count("*").alias("n"))


@query("s2_compound", """SELECT 100 + r_regionkey AS group_id, NULL::VARCHAR AS s_lo, NULL::VARCHAR AS s_hi, NULL::VARCHAR AS p_lo, 'u:' || r_regionkey AS o_lo, 'u:' || r_regionkey || '5' AS o_hi FROM region
UNION ALL SELECT 100 + r_regionkey, 'e:' || r_regionkey, 'e:' || r_regionkey, NULL, NULL, NULL FROM region
UNION ALL SELECT 200 + r_regionkey, greatest('e:1', 'e:' || r_regionkey), 'e:5', 'type', NULL, NULL FROM region WHERE 'e:' || r_regionkey <= 'e:5'
UNION ALL SELECT 200 + r_regionkey, greatest('e:1', 'e:' || r_regionkey), 'e:5', NULL, 'u:' || r_regionkey, 'u:' || r_regionkey FROM region WHERE 'e:' || r_regionkey <= 'e:5'""")
def s2(kb):
    """Disjunctions become boxes, ranges that overlap along one dimension one box; conjunctions intersect."""
    return requested(kb).where("group_id >= 100").select("group_id", "s_lo", "s_hi", "p_lo", "o_lo", "o_hi")


def zones(kb):
    """The split tree of the store."""
    return kb_store(kb, schemes=("interval",))[0].splits


@query("s3_fragments")
def s3(kb):
    """The zones of the store that each request's boxes overlap."""
    return pubsub.fragment(subs(kb), zones(kb)).select("group_id", "sub_id", "zone")


@query("s4_match", NOTICES)
def s4(kb):
    return pubsub.match(change_rows(kb), subs(kb), splits=zones(kb)).select("group_id", "s", "p", "o")


_OP = "CASE WHEN CAST(substr(s, 3) AS BIGINT) % 10 = 0 THEN 'delete' WHEN CAST(substr(s, 3) AS BIGINT) % 10 = 1 THEN 'update' ELSE 'insert' END"


@query("s5_notify_stream", f"SELECT group_id, {_OP} AS op, s, p, o FROM ({NOTICES}) q")
def s5(kb):
    """Inserts, updates and deletes are told alike, with their kind."""
    op = F.when(F.col("event_id") % 10 == 0, "delete").when(F.col("event_id") % 10 == 1, "update").otherwise("insert")
    return feed.drained(feed.notices(feed.changes(feed.events(kb.spark, kb.sf_dir), op), subs(kb), splits=zones(kb))).select("group_id", "op", "s", "p", "o")


@query("s10_unsubscribe", f"SELECT * FROM ({NOTICES}) q WHERE group_id <> 2")
def s10(kb):
    left = pubsub.unsubscribe(subs(kb), kb.spark.createDataFrame([(2,)], "group_id bigint"))
    return pubsub.match(change_rows(kb), left, splits=zones(kb)).select("group_id", "s", "p", "o")


@query("s6_dedup", f"SELECT group_id, count(*) AS n FROM ({NOTICES}) q GROUP BY group_id")
def s6(kb):
    """Overlapping boxes of a group give one notice."""
    doubled = pubsub.subscriptions(kb.spark, REQUESTS + REQUESTS)
    return pubsub.match(change_rows(kb), doubled).groupBy("group_id").agg(F.count("*").alias("n"))


DERIVED = f"""WITH RECURSIVE t AS ({CHANGES}), o AS ({ontology_sql('fixed', 'classes')}), {closure_cte('c', f"SELECT s, o FROM ({ontology_sql('fixed', 'classes')}) q WHERE p = 'sc'")}
SELECT DISTINCT 9::BIGINT AS group_id, s, 'type' AS p, 'Event' AS o FROM t WHERE p = 'type' AND o IN (SELECT a FROM c WHERE b = 'Event')"""


@query("s7_derived_notices", DERIVED)
def s7(kb):
    wanted = pubsub.subscriptions(kb.spark, [(9, "eve", Box({"p": Range("type", "type"), "o": Range("Event", "Event")}))])
    return feed.with_inference(feed.changes(feed.events(kb.spark, kb.sf_dir)), kb.ontology("fixed", "classes"), wanted).distinct()


@query("s8_polling_cost", f"SELECT group_id, s, p, o FROM ({NOTICES}) q WHERE s >= 'e:5'")
def s8(kb):
    rows = materialise(change_rows(kb))
    return pubsub.poll(rows.where("s < 'e:5'"), rows, subs(kb)).select("group_id", "s", "p", "o")


@query("s8_polling_load", f"""WITH n AS ({NOTICES}), t AS (SELECT * FROM (VALUES ('e:3'), ('e:6'), ('e:9'), ('f')) v(upto)), g AS (SELECT group_id, count(*) AS boxes FROM (VALUES (0), (1), (2), (2), (3), (3)) v(group_id) GROUP BY 1)
SELECT g.group_id::BIGINT AS group_id, 4 * g.boxes AS requests, (SELECT count(*) FROM n, t WHERE n.group_id = g.group_id AND n.s < t.upto) AS rows_back, (SELECT count(*) FROM n WHERE n.group_id = g.group_id) AS rows_new FROM g""")
def s8_load(kb):
    """What four ticks of polling cost, against one notice for each new row."""
    rows = materialise(change_rows(kb))
    return pubsub.polling_cost([rows.where(F.col("s") < x) for x in ("e:3", "e:6", "e:9", "f")], subs(kb))


@query("s9_topic_vs_content", f"SELECT g AS group_id, count(*) AS n FROM (SELECT 0::BIGINT AS g FROM ({CHANGES}) t WHERE p = 'performedBy' UNION ALL SELECT 1 FROM ({CHANGES}) t WHERE p = 'type' UNION ALL SELECT 2 FROM ({CHANGES}) t UNION ALL SELECT 3 FROM ({CHANGES}) t) q GROUP BY g")
def s9(kb):
    """Requests that leave the predicate open hear everything."""
    return pubsub.topic_match(change_rows(kb), subs(kb)).groupBy("group_id").agg(F.count("*").alias("n"))


# streams

@query("st_tumbling", "SELECT event_type, date_trunc('hour', ts) AS start, count(*) AS n FROM events GROUP BY 1, 2")
def st_tumbling(kb):
    e = feed.events(kb.spark, kb.sf_dir)
    out = feed.drained(e.groupBy("event_type", F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")), "complete")
    return out.select("event_type", F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("st_sliding", "SELECT date_trunc('hour', ts) - to_hours(h::INT) AS start, count(*) AS n FROM events, range(2) r(h) GROUP BY 1")
def st_sliding(kb):
    e = feed.events(kb.spark, kb.sf_dir)
    out = feed.drained(e.groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count("*").alias("n")), "complete")
    return out.select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


@query("st_session", """SELECT user_id, count(*) AS n FROM (SELECT user_id, g FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g
FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events) a) b GROUP BY user_id, g) c GROUP BY user_id""")
def st_session(kb):
    """Sessions that end after thirty minutes of silence, counted a user."""
    e = feed.events(kb.spark, kb.sf_dir)
    out = feed.drained(e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("k")), "complete")
    return out.groupBy("user_id").agg(F.count("*").alias("n"))


@query("st_state_count", "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def st_state(kb):
    out = feed.drained(feed.counted(feed.events(kb.spark, kb.sf_dir).select("user_id"), "user_id"), "update")
    return out.groupBy("user_id").agg(F.max("n").alias("n"))


@query("st_late_kept")
def st_late(kb):
    """Events moved back two hours against a watermark of one: rows that arrive after their window closed are dropped."""
    e = feed.events(kb.spark, kb.sf_dir).withColumn("ts", F.when(F.col("event_id") % 17 == 0, F.col("ts") - F.expr("INTERVAL 2 HOURS")).otherwise(F.col("ts")))
    out = feed.drained(e.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")), "append")
    return out.select(F.col("w.start").alias("start"), "n")


# overlays and measures

FACTS = ("placedBy", "orderedOn", "basedIn")
RING = facts_sql(*FACTS)


POINTS = 200_000
SIMULATED = 200
RUNS = 20
_KEYS = union_sql([RING, types_sql("customer", "orders")])


def keys(kb):
    return kb.triples(*FACTS).unionByName(kb.types("customer", "orders")).select("s", "p", "o")


def sampled_points(kb, n=POINTS):
    """Keys (s, p, o) that zones are split by: all of them, or the ``n`` of smallest md5 if there are more."""
    rows = keys(kb).orderBy(F.md5(F.concat_ws("|", "s", "p", "o"))).limit(n).collect()
    return [tuple(r) for r in rows]


def query_set(kb, kind: str, n: int | None = None, seed: int = 1):
    """Queries from random triples: rangeX fixes predicate and object, rangeZ subject and predicate, rangeXZ the predicate.

    ``n`` is an eighth of the triples if it is not given: about 4,000 a kind at the second scale, 40,000 at the third.
    """
    every = kb.triples(*FACTS).select("s", "p", "o", F.md5(F.concat_ws("|", "s", "p", "o", F.lit(str(seed)))).alias("h"))
    rows = every.orderBy("h", "s", "p", "o").limit(n if n is not None else every.count() // 8)
    keep = {"x": ("p", "o"), "z": ("s", "p"), "xz": ("p",)}[kind]
    cols = [F.col(c) if c in keep else F.lit(None).cast("string").alias(c) for c in "spo"]
    return rows.select(F.conv(F.substring("h", 1, 8), 16, 10).cast("bigint").alias("qid"), *cols)


def _qset(n: str) -> str:
    return f"SELECT * FROM (SELECT s, p, o, md5(concat_ws('|', s, p, o, '1')) AS h FROM ({RING}) t ORDER BY h, s, p, o LIMIT {n}) q"


_QSET = _qset(f"(SELECT count(*) // 8 FROM ({RING}) n)")


@query("w4_query_set", f"SELECT ('0x' || substr(h, 1, 8))::BIGINT AS qid, NULL::VARCHAR AS s, p, o FROM ({_QSET})")
def w4(kb):
    return query_set(kb, "x")


for _kind, _on in (("x", "p, o"), ("z", "s, p"), ("xz", "p")):

    @query(f"w5_batch_answers_{_kind}", f"SELECT ('0x' || substr(q.h, 1, 8))::BIGINT AS qid, n FROM ({_QSET}) q JOIN (SELECT {_on}, count(*) AS n FROM ({RING}) t GROUP BY {_on}) c USING ({_on})")
    def w5(kb, kind=_kind):
        q = query_set(kb, kind)
        by = {"x": ["p", "o"], "z": ["s", "p"], "xz": ["p"]}[kind]
        counts = kb.triples(*FACTS).join(q.select(*by).distinct(), by, "left_semi").groupBy(*by).agg(F.count("*").alias("n"))
        return q.join(counts, by).select("qid", "n")


W1 = {"w1_range_x": {"p": "orderedOn", "o": "1998-10-03"}, "w2_range_z": {"p": "placedBy", "s": "o:200"}, "w3_range_xz": {"p": "placedBy"}}
for _name, _fixed in W1.items():

    @query(_name, f"SELECT s, o FROM ({RING}) t WHERE " + " AND ".join(f"{d} = '{v}'" for d, v in _fixed.items()))
    def w1(kb, fixed=_fixed):
        return kb_store(kb, fixed["p"], schemes=())[0].read(Box({d: Range(v, v) for d, v in fixed.items()})).select("s", "o")


@query("w9_predicate_freq", f"SELECT p, count(*) AS n FROM ({facts_sql()}) t GROUP BY p")
def w9(kb):
    return kb.triples().groupBy("p").agg(F.count("*").alias("n"))


@query("w10_class_freq", f"SELECT o AS class, count(*) AS n FROM ({types_sql()}) t GROUP BY o")
def w10(kb):
    return kb.types().groupBy(F.col("o").alias("class")).agg(F.count("*").alias("n"))


@query("w11_top_share", f"SELECT k, (10000 * sum(n) OVER (ORDER BY k) // sum(n) OVER ())::BIGINT AS share FROM (SELECT row_number() OVER (ORDER BY n DESC, p) AS k, n FROM (SELECT p, count(*) AS n FROM ({union_sql([facts_sql(), types_sql()])}) t GROUP BY p) a) b")
def w11(kb):
    """Ten-thousandths of all triples that the k most frequent predicates have."""
    from pyspark.sql import Window

    by = kb.triples().unionByName(kb.types()).groupBy("p").agg(F.count("*").alias("n"))
    k = F.row_number().over(Window.orderBy(F.col("n").desc(), "p")).cast("bigint")
    ranked = by.select(k.alias("k"), "n")
    return ranked.select("k", F.floor(10000 * F.sum("n").over(Window.orderBy("k")) / F.sum("n").over(Window.partitionBy())).alias("share"))


@query("w12_object_kinds", f"SELECT o_kind, count(*) AS n, count(DISTINCT o) AS n_o FROM ({facts_sql()}) t GROUP BY o_kind")
def w12(kb):
    return kb.triples().groupBy("o_kind").agg(F.count("*").alias("n"), F.countDistinct("o").alias("n_o"))


def ring_loads(kb, n=64):
    every = kb.triples(*FACTS).unionByName(kb.types("customer", "orders"))
    peer = F.shiftright(F.conv(F.substring(F.md5("t"), 1, 8), 16, 10).cast("bigint") * n, 32)
    return every.select(F.explode(F.array("s", "p", "o")).alias("t")).groupBy(peer.alias("peer")).agg(F.count("*").alias("load"))


_LOADS = f"SELECT ('0x' || substr(md5(t), 1, 8))::BIGINT * 64 >> 32 AS peer, count(*) AS load FROM (SELECT unnest([s, p, o]) AS t FROM ({union_sql([RING, types_sql('customer', 'orders')])}) q) r GROUP BY 1"


@query("o2_hash_load", _LOADS)
def o2_load(kb):
    return ring_loads(kb)


@query("w13_hash_skew", f"SELECT (1000 * max(load) // sum(load))::BIGINT AS top_share FROM ({_LOADS}) q")
def w13(kb):
    """Thousandths of all stored copies at the fullest peer of the hash ring."""
    return ring_loads(kb).agg(F.floor(1000 * F.max("load") / F.sum("load")).alias("top_share"))


@query("c5_fairness_hash", f"SELECT floor(1000 * max(load) * 64.0 / sum(load))::BIGINT AS max_over_mean FROM ({_LOADS}) q")
def c5(kb):
    return metrics.fairness(ring_loads(kb), 64).select(F.floor(F.col("max_over_mean") * 1000).alias("max_over_mean"))


PEERS = 256


def overlays(kb, n, points=None):
    points = points or sampled_points(kb)
    return {"tree": overlay.Tree(points, n), "hash": overlay.HashRing(n), "walk": overlay.WalkRing(points, n)}


def visits_of(kb, system: str, n: int, kind: str, queries: int = SIMULATED, runs: int = 1):
    return overlay.routed(query_set(kb, kind, queries), overlays(kb, n)[system], runs)


def _some(select: str) -> str:
    return f"WITH q AS ({_qset(str(SIMULATED))}), r AS (SELECT ('0x' || substr(h, 1, 8))::BIGINT AS qid, s, p, o FROM q), f AS (SELECT *, ('0x' || substr(md5(qid || '|0'), 15, 2))::INT AS origin FROM r){select}"


_HASH = _some(f" SELECT qid, bit_count(((('0x' || substr(md5(o), 1, 8))::BIGINT * {PEERS} >> 32) - origin + {PEERS}) % {PEERS})::BIGINT AS latency FROM f")
_WALK = _some(f""", k AS (SELECT s, p, o FROM ({_KEYS}) t ORDER BY md5(concat_ws('|', s, p, o)) LIMIT {POINTS}),
n AS (SELECT p, o, row_number() OVER (ORDER BY p, o, s) - 1 AS rn, count(*) OVER () AS n FROM k),
b AS (SELECT p, o FROM n WHERE rn IN (SELECT i * y.n // {PEERS} FROM range(1, {PEERS}) x(i), (SELECT max(n) AS n FROM n) y)),
g AS (SELECT f.qid, f.origin, count(*) FILTER (WHERE b.p < f.p OR (b.p = f.p AND b.o < f.o)) AS lo, count(*) FILTER (WHERE b.p < f.p OR (b.p = f.p AND b.o <= f.o)) AS hi FROM f, b GROUP BY f.qid, f.origin)
SELECT qid, (bit_count((lo - origin + {PEERS}) % {PEERS}) + hi - lo)::BIGINT AS latency FROM g""")


for _name, _system, _oracle in (("o1_tree_latency", "tree", None), ("o2_hash_latency", "hash", _HASH), ("o3_walk_latency", "walk", _WALK)):

    @query(_name, _oracle)
    def o_latency(kb, system=_system):
        visits = visits_of(kb, system, PEERS, "x")
        return metrics.walk_latency(visits, PEERS) if system == "walk" else metrics.latency(visits)


def together(frames):
    from functools import reduce

    return reduce(lambda a, b: a.unionByName(b), frames)


def latencies(q, systems: dict, kind: str, n: int, runs: int = RUNS):
    """Mean latency of each system over queries and origins."""
    for name, o in systems.items():
        v = metrics.latency(overlay.routed(q, o.bare() if name == "tree" else o, runs, counted=False))
        yield v.agg(F.lit(n).alias("n"), F.lit(name).alias("system"), F.lit(kind).alias("kind"), F.avg("latency").alias("latency"))


@query("c1_latency")
def c1(kb):
    """Mean latency of the three systems for the three query kinds."""
    systems = overlays(kb, PEERS)
    return together(f for kind in ("x", "z", "xz") for f in latencies(materialise(query_set(kb, kind, SIMULATED // 4)), systems, kind, PEERS)).drop("n")


@query("c2_congestion")
def c2(kb):
    """Queries processed a peer when as many queries as peers are asked, for each system and kind."""
    systems = overlays(kb, PEERS)
    out = []
    for kind in ("x", "z"):
        q = materialise(query_set(kb, kind, PEERS))
        for name, o in systems.items():
            v = overlay.routed(q, o.bare() if name == "tree" else o, counted=False)
            out.append(metrics.congestion(v, PEERS).select(F.lit(name).alias("system"), F.lit(kind).alias("kind"), "congestion"))
    return together(out)


@query("c3_recall")
def c3(kb):
    return metrics.recall(visits_of(kb, "tree", PEERS, "xz", 20))


@query("c4_responsiveness")
def c4(kb):
    return metrics.responsiveness(visits_of(kb, "tree", PEERS, "xz", 20))


@query("c5_fairness_load")
def c5_load(kb):
    """Data load (stored keys) and task load (queries processed) of the three systems: largest over mean, variation, Gini."""
    points = sampled_points(kb)
    systems, out = overlays(kb, 64, points), []
    data = {"tree": [len(systems["tree"].nodes[x].points) for x in systems["tree"].leaf], "walk": [3 * len(points) // 64] * 64}
    for name, o in systems.items():
        held = ring_loads(kb) if name == "hash" else kb.spark.createDataFrame(list(enumerate(data[name])), "peer int, load bigint")
        v = overlay.routed(query_set(kb, "x", 4 * SIMULATED), o.bare() if name == "tree" else o, counted=False)
        for what, loads in (("data", held), ("task", metrics.task_loads(v))):
            out.append(metrics.fairness(loads, 64).select(F.lit(name).alias("system"), F.lit(what).alias("load"), "max_over_mean", "variation", "gini"))
    return together(out)


@query("c6_messages")
def c6(kb):
    return metrics.messages(visits_of(kb, "tree", PEERS, "x", 50))


@query("c9_notice_hops")
def c9(kb):
    """Hops of a notice: the inserted triple finds its peer, one hop more finds the subscriber."""
    new = keys(kb).orderBy(F.md5(F.concat_ws("|", "s", "p", "o", F.lit("new")))).limit(SIMULATED)
    q = new.select(F.conv(F.substring(F.md5(F.concat_ws("|", "s", "p", "o")), 1, 8), 16, 10).cast("bigint").alias("qid"), "s", "p", "o")
    return metrics.notice_hops(overlay.routed(q, overlay.Tree(sampled_points(kb), PEERS).bare(), counted=False))


@query("c10_label_size")
def c10(kb):
    e = kb.ontology().where("p = 'sc'").select("p", F.col("s").alias("src"), F.col("o").alias("dst"))
    return metrics.label_size(label.interval(e, "down"))


@query("c10_prefix_size")
def c10_prefix(kb):
    """Labels of the class graph, grafted and unfolded: how many there are and how long they get."""
    e = kb.ontology().where("p = 'sc'").select("p", F.col("s").alias("src"), F.col("o").alias("dst"))
    return together(metrics.prefix_label_size(label.prefix(e, "up", m)).withColumn("mode", F.lit(m)) for m in ("graft", "unfold"))


@query("c11_exactness", "SELECT 0::BIGINT AS only_left, 0::BIGINT AS only_right")
def c11(kb):
    """Closures by the two label schemes, as sets: none has a pair that the other lacks."""
    e = materialise(kb.ontology().where("p = 'sc'").select("p", F.col("s").alias("src"), F.col("o").alias("dst")))
    return metrics.set_difference(label.closure_interval(materialise(label.interval(e, "up")), "up"), label.closure_prefix(label.prefix(e, "up"), "up"))


@query("w6_latency_vs_n")
def w6(kb):
    """Mean latency by network size, system and query kind, over twenty origins a query."""
    points = sampled_points(kb)
    q = {k: materialise(query_set(kb, k, n)) for k, n in (("x", SIMULATED), ("z", SIMULATED), ("xz", 10))}
    sizes = [n for n in (16, 64, 256, 1024, 4096, 16384, 65536) if n == 16 or 2 * n <= len(points)]
    # rangeXZ reaches a share of all peers, so its visits grow with the network: it is routed up to 4,096 peers
    return together(f for n in sizes for systems in [overlays(kb, n, points)] for kind, some in q.items() if kind != "xz" or n <= 4096 for f in latencies(some, systems, kind, n))


CLOSURE_PEERS = 256


def closure_set(kb, kind: str, depth: int, scheme: str, queries: int = 20):
    """A tree over the labelled edges of a synthetic graph, and closures of nodes of its first layer: (qid, levels, ranges).

    Levels come from the edges themselves, ranges from the labels of the nodes.
    """
    from ..model import synthetic_sql

    edges = materialise(kb.sql(synthetic_sql(kind, depth)).select(F.lit("next").alias("p"), "src", "dst"))
    starts = [r.src for r in edges.where("src LIKE 'g:0-%'").select("src").distinct().orderBy(F.md5("src")).limit(queries).collect()]
    asked = kb.spark.createDataFrame([(k, x) for k, x in enumerate(starts)], "qid bigint, node string")
    if scheme == "prefix":
        labels = materialise(label.prefix(edges, "up"))
        ids = labels.where("kind = 'own'").groupBy("node").agg(F.min("label").alias("id"))
        roots = F.collect_list(F.struct(F.col("label").alias("lo"), F.concat("label", F.lit("~")).alias("hi"))).alias("ranges")
        ranges = labels.where("kind = 'root'").join(asked, "node").groupBy("qid").agg(roots)
    else:
        labels = materialise(label.interval(edges, "up"))
        text = lambda c: F.lpad(c.cast("string"), 12, "0")
        ids = labels.select("node", text(F.col("post")).alias("id"))
        ranges = labels.join(asked, "node").select("qid", F.transform("ivals", lambda i: F.struct(text(i["lo"]).alias("lo"), text(i["hi"]).alias("hi"))).alias("ranges"))
    points = edges.join(ids.withColumnRenamed("node", "dst"), "dst").select("src", "p", "dst", "id")
    at, levels = asked.withColumn("level", F.lit(0)), None
    for d in range(depth):
        at = materialise(at)  # each level once: else it is walked anew from the start for every level above
        here = at.groupBy("qid", "level").agg(F.sort_array(F.collect_set("node")).alias("nodes"))
        levels = here if levels is None else levels.unionByName(here)
        at = at.join(edges.select(F.col("src").alias("node"), "dst"), "node").select("qid", F.col("dst").alias("node"), F.lit(d + 1).alias("level")).distinct()
    levels = levels.groupBy("qid").agg(F.transform(F.sort_array(F.collect_list(F.struct("level", "nodes"))), lambda x: x["nodes"]).alias("levels"))
    asked = materialise(levels.join(ranges, "qid"))
    if edges.count() <= POINTS:
        return overlay.Tree([tuple(r) for r in points.collect()], CLOSURE_PEERS), asked
    tree, kept = overlay.grown(points, CLOSURE_PEERS)
    tree.held = keys_held(kept, asked, "next")
    return tree, asked


def keys_held(kept, asked, predicate: str) -> dict:
    """How many keys of ``kept`` (src, p, dst, id, peer) each peer has in each box that the closures ``asked`` look at."""
    names = asked.select(F.explode(F.flatten("levels")).alias("src")).distinct()
    spans = asked.select(F.explode("ranges").alias("r")).select("r.lo", "r.hi").distinct()
    kept, held = kept.where(F.col("p") == predicate), {}
    for r in kept.join(F.broadcast(names), "src").groupBy("src", "peer").count().collect():
        box = (r["src"], predicate, None, None)
        held.setdefault((box, box), {})[r.peer] = r["count"]
    for r in kept.join(F.broadcast(spans), F.col("id").between(F.col("lo"), F.col("hi"))).groupBy("lo", "hi", "peer").count().collect():
        held.setdefault(((None, predicate, None, r.lo), (None, predicate, None, r.hi)), {})[r.peer] = r["count"]
    return held


def closure_visits(kb, kind: str, depth: int, scheme: str, queries: int = 20, runs: int = 4, made=None):
    tree, asked = made or closure_set(kb, kind, depth, "interval" if scheme == "iterative" else scheme, queries)
    return overlay.closure_routed(asked, tree, "next", scheme, runs)


def _closure_cost(name, scheme):
    @query(name)
    def run(kb):
        """Mean latency, messages and queries a peer processes, of closures by depth of the graph."""
        out = []
        for depth in (2, 4, 8, 16):
            v = closure_visits(kb, "tree", depth, scheme)
            by = v.groupBy("qid").agg(F.max("hop").alias("latency"), (F.count("*") - 1).alias("messages"))
            out.append(by.agg(F.lit(depth).alias("depth"), F.lit(scheme).alias("scheme"), F.avg("latency").alias("latency"), F.avg("messages").alias("messages"), (F.sum(F.col("messages") + 1) / F.count("*")).alias("congestion")))
        return together(out)


for _name, _scheme in (("o4_closure_latency", "iterative"), ("o5_closure_latency", "prefix"), ("o6_closure_latency", "interval")):
    _closure_cost(_name, _scheme)


@query("w8_progress")
def w8(kb):
    """Recall and responsiveness a cycle of closures at depth 16, by scheme."""
    out, numbered = [], closure_set(kb, "tree", 16, "interval")  # the iterative scheme asks the same tree
    for scheme in ("prefix", "interval", "iterative"):
        v = materialise(closure_visits(kb, "tree", 16, scheme, made=None if scheme == "prefix" else numbered))
        out.append(metrics.recall(v).join(metrics.responsiveness(v), ["qid", "hop"]).groupBy("hop").agg(F.avg("recall").alias("recall"), F.avg("responsiveness").alias("responsiveness")).withColumn("scheme", F.lit(scheme)))
    return together(out)


_CHAINS = "SELECT depth, count(*) AS chains FROM (SELECT user_id, count(*) - 1 AS depth FROM events GROUP BY user_id) u WHERE depth > 0 GROUP BY depth"


@query("c8_closure_hops", f"SELECT depth, chains, 8 * depth AS iterative, 8 AS labelled FROM ({_CHAINS}) c")
def c8(kb):
    """Hops that the analysis gives for the chains of events that the users have: a lookup a level, or one, of the logarithm of 256 peers."""
    hops = metrics.closure_hops(F.col("depth"), 256)
    return kb.sql(_CHAINS).select("depth", "chains", hops["iterative"].alias("iterative"), F.lit(hops["labelled"]).alias("labelled"))


@query("o7_dynamics")
def o7(kb):
    """Mean latency at sizes passed while the overlay grows by one split a step, and again while peers leave at random."""
    points, out = sampled_points(kb), []
    q = materialise(query_set(kb, "x", SIMULATED))
    sizes = [n for n in (64, 256, 1024, 4096, 16384, 65536) if n == 64 or 2 * n <= len(points)]
    for n in sizes:
        out += list(f.withColumn("stage", F.lit("growing")) for f in latencies(q, {"tree": overlay.Tree(points, n)}, "x", n))
    full = overlay.Tree(points, sizes[-1])
    for n in sizes[-2::-1]:
        left = full.bare(overlay.shrink(full, full.n - n))
        v = metrics.latency(overlay.routed(q, left, RUNS, counted=False))
        out.append(v.agg(F.lit(n).alias("n"), F.lit("tree").alias("system"), F.lit("x").alias("kind"), F.avg("latency").alias("latency"), F.lit("shrinking").alias("stage")))
    return together(out).select("stage", "n", "latency")
