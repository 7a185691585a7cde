from pyspark.sql import functions as F

from triplegrid.operators.patterns import Box, Range
from triplegrid.operators.store import once, split_zones

ROWS = [(f"s{i:03d}", "pq"[i % 2], f"o{i * 7 % 50:02d}", -1) for i in range(400)]
KEY = "s string, p string, o string, o_post bigint"


def test_bounds_of_zones_keep_exactly_their_triples(spark):
    """What passes the bounds of the zones that a box meets is what lies in them, nulls included, with fewer comparisons than naming each row's zone."""
    splits = split_zones(spark.createDataFrame(ROWS, KEY), 16, len(ROWS))
    rows = spark.createDataFrame([*ROWS, ("s005", "p", None, -1), (None, "q", "o49", -1)], KEY)
    for box in (Box({"s": Range("s007", "s007")}), Box({"o": Range("o10", "o12")}), Box({"p": Range("q", "q"), "o": Range("o49", "o49")})):
        met = {k for k, z in enumerate(splits.zones) if z.overlaps(box)}
        assert 0 < len(met) < len(splits.zones)
        want = rows.where(splits.zone_of().isin(met)).collect()
        assert sorted(map(str, rows.where(splits.hull(met)).where(splits.among(met)).collect())) == sorted(map(str, want))
        assert str(splits.among(met)).count("WHEN") < str(splits.zone_of()).count("WHEN")
    every = set(range(len(splits.zones)))
    assert splits.among(every) is True and rows.where(splits.hull(every)).count() == rows.count()
    assert rows.where(F.lit(splits.among(set()))).count() == 0


def test_zones_are_split_where_terms_are_missing(spark):
    """A null lies above all cuts and is none itself."""
    rows = spark.createDataFrame([*ROWS, *[(None, "p", None, -1)] * 300, ("s000", None, "o00", None)], KEY)
    splits = split_zones(rows, 16, len(ROWS) + 301)
    assert len(splits.zones) == 16
    held = {r.zone: r["count"] for r in rows.groupBy(splits.zone_of().alias("zone")).count().collect()}
    assert sum(held.values()) == len(ROWS) + 301 and set(held) == set(range(16))


def test_terms_are_made_once_however_often_zones_compare_them(spark):
    rows = spark.range(400).select(F.concat(F.lit("s"), "id").alias("s"), F.lit("p").alias("p"), F.concat(F.lit("o"), F.col("id") * 7 % 50).alias("o"), F.lit(-1).cast("bigint").alias("o_post"))
    splits = split_zones(rows, 16, 400)
    met = {k for k, z in enumerate(splits.zones) if z.overlaps(Box({"o": Range("o10", "o12")}))}
    kept = once(rows).where(splits.hull(met)).where(splits.among(met))
    assert kept._jdf.queryExecution().optimizedPlan().toString().count("concat(") == 2
    assert kept.drop("_row").exceptAll(rows.where(splits.zone_of().isin(met))).isEmpty() and kept.count() == rows.where(splits.zone_of().isin(met)).count()
