"""Mixing sources to target weights by Pareto order sampling.

Targets are a water level: every source gets weight x level words, at most ``cap`` times its size, and the level
is the largest quotient (words left) / (weights left) over the sources in the order they fill up.

Within a source a document of weight w is wanted min(cap, c x w) times, with the c at which the wanted words are the target (the same
water level, over sums per weight).  The whole part of that number are certain copies.  The fraction is the inclusion probability l of one copy
more: documents are ranked by the odds u/(1-u) of a random number over their inclusion odds l/(1-l), and the ranking is cut where the words
reach the target.  ``doc_weight`` gives w; by default it grows with the length of a document (``length_weight``).

The cut is found from sums per rank bucket (about ``BUCKET`` documents each), in two steps of at most ``STEP`` buckets at a time, so no source
is ever sorted as a whole; within the bucket that is cut, one more document fills the gap if it brings the sum nearer to the target.  All
of that is decided on ids and sizes; texts are read once more at the end and never move.

Null and empty texts have size 0 and take 0 words; a null source is a source of its own, last in order; a null id draws by its text.
The draw is a hash of id and seed, so reruns agree; equal rows are interchangeable.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import WORD, documents, materialise, need

WEIGHTS = (5, 2, 1)
CAP = 3
BUCKET = 4096
STEP = 1024
#: Sizes in words from which a document weighs one more.
LONGER = (64, 512)


def draw(doc_id: str | Column = "doc_id", text: str | Column = "text", seed: int = 0) -> Column:
    """A number in (0, 1) from 52 bits of md5."""
    c, t = (F.col(x) if isinstance(x, str) else x for x in (doc_id, text))
    named = F.when(c.isNull(), F.concat(F.lit(f"{seed}:/"), F.coalesce(t, F.lit("")))).otherwise(F.concat(F.lit(f"{seed}:"), c.cast("string")))
    return (F.conv(F.substring(F.md5(named), 1, 13), 16, 10).cast("double") + 0.5) / F.lit(float(2**52))


def length_weight(size: Column) -> Column:
    """1, and one more for each step of ``LONGER`` that a document reaches."""
    out = F.lit(1)
    for s in LONGER:
        out = out + (size >= s).cast("int")
    return out


def rank_of(u: Column, chance: Column) -> Column:
    """Random odds over inclusion odds, brought back to (0, 1); null without a chance."""
    odds = (u / (1 - u)) / (chance / (1 - chance))
    return F.when(chance > 0, odds / (1 + odds))


def source_targets(classes: DataFrame, weights=WEIGHTS, share: float = 1.0, cap: int = CAP) -> DataFrame:
    """One row a source from sums per source and weight (_src, _w, words, n): _src, source_size, target, buckets."""
    by = classes.groupBy("_src").agg(F.sum("words").alias("source_size"), F.sum("n").alias("n"))
    in_order = Window.orderBy(F.col("_src").asc_nulls_last())
    w = F.element_at(F.array(*[F.lit(x) for x in weights]), (F.row_number().over(in_order) - 1) % len(weights) + 1)
    by = by.withColumn("w", w)
    filling = Window.orderBy(F.col("source_size") / F.col("w"), F.col("_src").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    every = Window.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    total = F.sum("source_size").over(every.partitionBy()) if share == 1.0 else F.sum("source_size").over(every.partitionBy()) * share
    full = F.coalesce(F.sum(F.col("source_size") * cap).over(filling), F.lit(0))
    left = F.sum("w").over(every.partitionBy()) - F.coalesce(F.sum("w").over(filling), F.lit(0))
    level = F.max("quotient").over(every.partitionBy())
    by = by.withColumn("quotient", (total - full) / left)
    by = by.withColumn("target", F.least((F.col("source_size") * cap).cast("double"), F.col("w") * level))
    return by.select("_src", "source_size", "target", F.ceil(F.col("n") / BUCKET).cast("long").alias("buckets"))


def inclusion(classes: DataFrame, targets: DataFrame, cap: int = CAP) -> DataFrame:
    """One row a source and weight: _src, _w, source_size, target, buckets, whole (certain copies), chance (of one more), rest (words to draw)."""
    t = targets.withColumnRenamed("_src", "_src2")
    by = classes.join(t, F.col("_src").eqNullSafe(F.col("_src2"))).drop("_src2").withColumn("_heavy", F.col("_w") * F.col("words"))
    heaviest = Window.partitionBy("_src").orderBy(F.col("_w").desc()).rowsBetween(Window.unboundedPreceding, -1)
    source = Window.partitionBy("_src")
    left = F.sum("_heavy").over(source) - F.coalesce(F.sum("_heavy").over(heaviest), F.lit(0))
    full = F.coalesce(F.sum(F.col("words") * cap).over(heaviest), F.lit(0))
    by = by.withColumn("_level", F.when(left > 0, (F.col("target") - full) / left))
    wanted = F.coalesce(F.least(F.lit(float(cap)), F.max("_level").over(source) * F.col("_w")), F.lit(0.0))
    by = by.withColumn("_wanted", wanted).withColumn("whole", F.floor("_wanted").cast("long")).withColumn("chance", F.col("_wanted") - F.col("whole"))
    by = by.withColumn("rest", F.col("target") - F.sum(F.col("whole") * F.col("words")).over(source))
    return by.select("_src", "_w", "source_size", "target", "buckets", "whole", "chance", "rest")


def _with(rows: DataFrame, other: DataFrame, *keys: str, how: str = "inner") -> DataFrame:
    """A join in which nulls of the keys are equal."""
    o = other.withColumnsRenamed({k: f"_o{k}" for k in keys})
    test = F.lit(True)
    for k in keys:
        test = test & F.col(k).eqNullSafe(F.col(f"_o{k}"))
    return rows.join(o, test, how).drop(*[f"_o{k}" for k in keys])


def cut_bucket(sums: DataFrame) -> DataFrame:
    """(_src, cut, before): the bucket in which a source's words (_src, rest, _bucket, words) pass its rest, and the words before it."""

    def passed(rows: DataFrame, by: str, start) -> DataFrame:
        upto = start + F.sum("words").over(Window.partitionBy("_src").orderBy(by))
        first = F.min(F.struct(by, (F.col("upto") - F.col("words")).alias("before")))
        return rows.withColumn("upto", upto).where(F.col("upto") > F.col("rest")).groupBy("_src").agg(first.alias("c")).select("_src", f"c.{by}", "c.before")

    step = F.floor(F.col("_bucket") / STEP).cast("long")
    coarse = sums.groupBy("_src", "rest", step.alias("_step")).agg(F.sum("words").alias("words"))
    fine = _with(sums.withColumn("_step", step), passed(coarse, "_step", F.lit(0)).withColumnRenamed("before", "_before"), "_src", "_step")
    return passed(fine, "_bucket", F.col("_before")).withColumnRenamed("_bucket", "cut")


def mix(docs: DataFrame, weights=WEIGHTS, share: float = 1.0, cap: int = CAP, seed: int = 0, doc_weight: str | None = None) -> DataFrame:
    """Every row of ``docs`` as the struct _doc, with size, source_size, target and copies.

    ``doc_weight`` names a column of weights instead of ``length_weight``; null counts as 1.
    """
    size = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    weight = F.greatest(F.coalesce(F.col(doc_weight).cast("double"), F.lit(1.0)), F.lit(1e-9)) if doc_weight else length_weight(size).cast("long")
    own = [F.col("source").alias("_src"), F.col("doc_id").alias("_id"), size.alias("_size"), weight.alias("_w"), draw(seed=seed).alias("_u")]
    sized = materialise(docs.select(*own), "sizes")
    classes = materialise(sized.groupBy("_src", "_w").agg(F.sum("_size").alias("words"), F.count("*").alias("n")), "classes")
    chances = materialise(inclusion(classes, source_targets(classes, weights, share, cap), cap), "chances")

    def ranked(rows: DataFrame) -> DataFrame:
        out = _with(rows, chances, "_src", "_w").withColumn("_x", rank_of(F.col("_u"), F.col("chance")))
        return out.withColumn("_bucket", F.floor(F.col("_x") * F.col("buckets")).cast("long"))

    sums = ranked(sized).where("_x IS NOT NULL").groupBy("_src", "rest", "_bucket").agg(F.sum("_size").alias("words"))
    cuts = materialise(cut_bucket(materialise(sums, "sums")), "cuts")
    in_order = Window.partitionBy("_src").orderBy("_x", "_id", "_size")
    in_source = Window.partitionBy("_src")
    edge = _with(ranked(sized), cuts.withColumnRenamed("cut", "_bucket"), "_src", "_bucket")
    edge = (
        edge.withColumn("_n", F.row_number().over(in_order))
        .withColumn("_upto", F.col("before") + F.sum("_size").over(in_order.rowsBetween(Window.unboundedPreceding, 0)))
        .withColumn("_in", F.col("_upto") <= F.col("rest"))
        .withColumn("_gap", F.col("rest") - F.coalesce(F.max(F.when(F.col("_in"), F.col("_upto"))).over(in_source), F.col("before")))
        .withColumn("_off", F.abs(F.col("_gap") - F.col("_size")))
        .withColumn("_extra", F.min(F.when(~F.col("_in") & (F.col("_off") < F.col("_gap")), F.struct("_off", "_n"))).over(in_source))
        .withColumn("_one", F.coalesce(F.col("_extra._n") == F.col("_n"), F.lit(False)))
    )
    # equal rows are one key: up to the last key that is in as a whole all are drawn; at most two more keys give some of their rows
    place = F.struct("_x", "_id", "_size")
    keys = edge.groupBy("_src", place.alias("k")).agg(F.sum(F.col("_in").cast("long")).alias("n_in"), F.sum((F.col("_in") | F.col("_one")).cast("long")).alias("some"), F.count("*").alias("all"))
    odd = F.when((F.col("n_in") < F.col("all")) & (F.col("some") > 0), F.struct("k", "some", "all"))
    ends = keys.groupBy("_src").agg(F.max(F.when(F.col("n_in") == F.col("all"), F.col("k"))).alias("last"), F.collect_list(odd).alias("odd"))
    ends = materialise(_with(cuts.select("_src", "cut"), ends, "_src"), "ends")
    rows = ranked(docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_doc"), *own))
    rows = _with(rows, ends, "_src", how="left").withColumn("_odd", F.get(F.filter("odd", lambda x: x["k"] == place), 0))
    whole = F.col("cut").isNull() | (F.col("_bucket") < F.col("cut")) | ((F.col("_bucket") == F.col("cut")) & (place <= F.col("last")))
    within = F.col("_odd.some") < F.col("_odd.all")
    plain = rows.where(~F.coalesce(within, F.lit(False))).withColumn("drawn", (F.col("_x").isNotNull() & F.coalesce(whole | F.col("_odd").isNotNull(), F.lit(False))).cast("long"))
    keep = ["_doc", F.col("_size").alias("size"), "source_size", "target", (F.col("whole") + F.col("drawn")).alias("copies")]
    if ends.where(F.exists("odd", lambda x: x["some"] < x["all"])).isEmpty():  # the cut parts no equal rows: one scan does
        return plain.select(*keep)
    nth = F.row_number().over(Window.partitionBy("_src", "_id", "_size").orderBy("_x"))
    split = rows.where(within).withColumn("drawn", (nth <= F.col("_odd.some")).cast("long"))
    return plain.select(*keep).unionByName(split.select(*keep))


def repeated(mixed: DataFrame) -> DataFrame:
    """The mix itself: each document as often as it is taken."""
    times = F.explode(F.array_repeat(F.lit(0), F.col("copies").cast("int")))
    return mixed.where(F.col("copies") > 0).select("_doc", times).select("_doc.*")


def op3_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    mixed = mix(need(documents(spark, sf_dir), "doc_id", "source", "text"))
    return mixed.select(F.col("_doc.doc_id").alias("doc_id"), "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))


OP3_SQL = rf"""
WITH d0 AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
         (('0x' || substr(md5(CASE WHEN doc_id IS NULL THEN '0:/' || coalesce(text, '') ELSE '0:' || doc_id::VARCHAR END), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0 AS u
  FROM documents),
d AS (SELECT *, (1 {' '.join(f'+ (size >= {x})::INT' for x in LONGER)})::BIGINT AS w FROM d0),
k AS (SELECT source, w, sum(size)::BIGINT AS words, count(*)::BIGINT AS n FROM d GROUP BY source, w),
s AS (SELECT source, sum(words)::BIGINT AS source_size, sum(n)::BIGINT AS n FROM k GROUP BY source),
o AS (SELECT *, [5, 2, 1][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT]::BIGINT AS v FROM s),
q AS (SELECT *, (sum(source_size) OVER () - coalesce(sum({CAP} * source_size) OVER f, 0))::DOUBLE
                / (sum(v) OVER () - coalesce(sum(v) OVER f, 0))::DOUBLE AS quotient
      FROM o WINDOW f AS (ORDER BY source_size::DOUBLE / v, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
t AS (SELECT source, source_size, ceil(n / {BUCKET}.0)::BIGINT AS buckets, least({CAP}.0::DOUBLE * source_size, v * max(quotient) OVER ()) AS target FROM q),
c1 AS (SELECT k.*, t.source_size, t.target, t.buckets, sum(k.w * k.words) OVER (PARTITION BY k.source) - coalesce(sum(k.w * k.words) OVER h, 0) AS remaining,
              coalesce(sum({CAP} * k.words) OVER h, 0) AS filled
       FROM k JOIN t ON k.source IS NOT DISTINCT FROM t.source
       WINDOW h AS (PARTITION BY k.source ORDER BY k.w DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
c2 AS (SELECT *, CASE WHEN remaining > 0 THEN (target - filled::DOUBLE) / remaining::DOUBLE END AS lev FROM c1),
c3 AS (SELECT *, coalesce(least({CAP}.0::DOUBLE, max(lev) OVER (PARTITION BY source) * w), 0.0::DOUBLE) AS wanted FROM c2),
c4 AS (SELECT *, floor(wanted)::BIGINT AS whole, wanted - floor(wanted) AS chance FROM c3),
c AS (SELECT *, target - (sum(whole * words) OVER (PARTITION BY source))::DOUBLE AS rest FROM c4),
e AS (SELECT d.doc_id, d.source, d.size, c.source_size, c.target, c.buckets, c.whole, c.rest,
             CASE WHEN chance > 0 THEN (u / (1 - u)) / (chance / (1 - chance)) END AS odds
      FROM d JOIN c ON d.source IS NOT DISTINCT FROM c.source AND d.w = c.w),
f AS (SELECT *, odds / (1 + odds) AS x FROM e),
r AS (SELECT *, floor(x * buckets)::BIGINT AS bucket, row_number() OVER p AS n, sum(size) OVER p AS upto
      FROM f WHERE x IS NOT NULL WINDOW p AS (PARTITION BY source ORDER BY x, doc_id NULLS FIRST, size ROWS UNBOUNDED PRECEDING)),
g AS (SELECT *, upto <= rest AS inside, rest - coalesce(max(CASE WHEN upto <= rest THEN upto END) OVER (PARTITION BY source), 0) AS gap,
             min(CASE WHEN upto > rest THEN bucket END) OVER (PARTITION BY source) AS cut FROM r),
x AS (SELECT *, row_number() OVER (PARTITION BY source ORDER BY (NOT inside AND bucket = cut AND abs(gap - size) < gap) DESC, abs(gap - size), n) = 1
             AND (NOT inside AND bucket = cut AND abs(gap - size) < gap) AS extra FROM g)
SELECT doc_id, size, source_size, target, ((whole + (inside OR coalesce(extra, false))::BIGINT) * size)::BIGINT AS taken FROM x
UNION ALL SELECT doc_id, size, source_size, target, (whole * size)::BIGINT FROM f WHERE x IS NULL
"""
