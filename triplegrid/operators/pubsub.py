"""Content-based subscriptions: boxes over the key, fragmented on zones, matched against inserts, updates and deletes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .patterns import Box, Range, merge_boxes
from .store import KINDS, Splits

DIMENSIONS = ("s", "p", "o", "o_post")
SUBS = "sub_id bigint, group_id bigint, subscriber string, " + ", ".join(f"{d}_lo {KINDS[d]}, {d}_hi {KINDS[d]}" for d in DIMENSIONS)


def compile_request(expr) -> list[Box]:
    """A request to boxes.  ``expr``: Box, ("and", a, b...) or ("or", a, b...); conjunctions intersect, disjunctions list."""
    if isinstance(expr, Box):
        return [expr]
    op, *parts = expr
    done = [compile_request(p) for p in parts]
    if op == "or":
        return merge_boxes(b for bs in done for b in bs)
    out = [Box()]
    for boxes in done:
        out = [c for a in out for b in boxes if (c := intersect(a, b)) is not None]
    return out


def intersect(a: Box, b: Box) -> Box | None:
    out = dict(a.ranges)
    for d, r in b.ranges.items():
        q = out.get(d, Range())
        lo = max((x for x in (q.lo, r.lo) if x is not None), default=None)
        hi = min((x for x in (q.hi, r.hi) if x is not None), default=None)
        if lo is not None and hi is not None and lo > hi:
            return None
        out[d] = Range(lo, hi)
    return Box(out)


def subscriptions(spark: SparkSession, requests: list[tuple[int, str, object]]) -> DataFrame:
    """Rows of boxes; a request of several boxes keeps one group id."""
    rows = []
    for group, subscriber, expr in requests:
        for b in compile_request(expr):
            sides = [b.ranges.get(d, Range()) for d in DIMENSIONS]
            ends = [x for r in sides for x in (r.lo, r.hi)]
            rows.append((len(rows), group, subscriber, *ends))
    return spark.createDataFrame(rows, SUBS)


def inside(row: str = "") -> object:
    """Whether a triple lies in a subscription's box: ends are inclusive, null ends are open."""
    test = F.lit(True)
    for d in DIMENSIONS:
        test = test & (F.col(f"{d}_lo").isNull() | (F.col(d) >= F.col(f"{d}_lo"))) & (F.col(f"{d}_hi").isNull() | (F.col(d) <= F.col(f"{d}_hi")))
    return test


def unsubscribe(subs: DataFrame, gone: DataFrame) -> DataFrame:
    """Subscriptions without those of ``gone`` (sub_id, or group_id for whole requests)."""
    return subs.join(gone.select(*[c for c in ("sub_id", "group_id") if c in gone.columns]).distinct(), [c for c in ("sub_id", "group_id") if c in gone.columns], "left_anti")


def fragment(subs: DataFrame, splits: Splits) -> DataFrame:
    """Each subscription once for every zone of a store that its box overlaps, with the ``zone``: the split tree is walked, nothing is joined."""
    return subs.withColumn("zone", F.explode(splits.zones_of_box()))


def match(changes: DataFrame, subs: DataFrame, dedup: bool = True, splits: Splits | None = None) -> DataFrame:
    """Notices of (op, s, p, o, ...) rows: a change meets the fragments of its zone, by an equi-join.

    Boxes that fix the subject, object or predicate add that constant to the key, so only boxes that fix nothing are tested one by one, and only
    those of the zone.  A change without ``o_post`` has none.  One notice a group and change, whatever the number of its boxes that match.
    """
    splits, columns = splits or Splits(), changes.columns
    changes = changes if "o_post" in columns else changes.withColumn("o_post", F.lit(-1).cast("bigint"))
    placed = changes.withColumn("_zone", splits.zone_of())
    fixed = lambda d: F.col(f"{d}_lo").isNotNull() & (F.col(f"{d}_lo") == F.col(f"{d}_hi"))
    kind = F.when(fixed("s"), "s").when(fixed("o"), "o").when(fixed("p"), "p").otherwise("-")
    pieces = fragment(subs, splits).withColumn("_kind", kind)
    parts = []
    for d in ("s", "o", "p"):
        parts.append(placed.join(pieces.where(F.col("_kind") == d), (F.col("_zone") == F.col("zone")) & (F.col(d) == F.col(f"{d}_lo"))).where(inside()))
    parts.append(placed.join(pieces.where("_kind = '-'"), F.col("_zone") == F.col("zone")).where(inside()))
    out = parts[0]
    for x in parts[1:]:
        out = out.unionByName(x)
    out = out.select("group_id", "subscriber", *columns)
    return out.dropDuplicates(["group_id", *[c for c in ("op", "s", "p", "o") if c in columns]]) if dedup else out


def poll(kb_before: DataFrame, kb_after: DataFrame, subs: DataFrame) -> DataFrame:
    """The polling baseline: each tick every box is queried again and compared with its last answer."""
    now, then = (match(k.select("s", "p", "o"), subs) for k in (kb_after, kb_before))
    return now.join(then, ["group_id", "s", "p", "o"], "left_anti")


def polling_cost(snapshots: list[DataFrame], subs: DataFrame) -> DataFrame:
    """Per group, over all ticks: requests sent, rows sent back, and how many of those were news."""
    asked = subs.groupBy("group_id").agg((F.count("*") * len(snapshots)).alias("requests"))
    back, news, before = None, None, None
    for k in snapshots:
        now = match(k.select("s", "p", "o"), subs)
        back = now if back is None else back.unionByName(now)
        fresh = now if before is None else now.join(before, ["group_id", "s", "p", "o"], "left_anti")
        news, before = fresh if news is None else news.unionByName(fresh), now
    count = lambda df, name: df.groupBy("group_id").agg(F.count("*").alias(name))
    return asked.join(count(back, "rows_back"), "group_id", "left").join(count(news, "rows_new"), "group_id", "left").na.fill(0, ["rows_back", "rows_new"])


def topic_match(changes: DataFrame, subs: DataFrame) -> DataFrame:
    """The topic baseline: topics are predicates, and only equality can be asked for.  A subscriber hears all changes of every predicate that a box
    of its request allows, whatever the rest of the box says; a box open in the predicate hears everything.  Predicates are a vocabulary, not data."""
    known = changes.select("p").distinct()
    allowed = (F.col("p_lo").isNull() | (F.col("p") >= F.col("p_lo"))) & (F.col("p_hi").isNull() | (F.col("p") <= F.col("p_hi")))
    topics = known.join(subs.select("group_id", "subscriber", "p_lo", "p_hi").distinct(), allowed).select("group_id", "subscriber", "p").distinct()
    return changes.join(topics, "p")
