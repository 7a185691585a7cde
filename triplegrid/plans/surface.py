"""The operators around the methods, as queries over the star tables and the triple view."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.labels import code_column, merge_intervals_column, prefixes
from ..model import facts_sql, types_sql
from ..operators.checkpoints import shared_path
from ..operators.joins import asof_join, range_join
from ..sources import ntriples
from ..streaming import feed
from .registry import query

L = "lineitem"


def plain(name: str, sql: str, spark_sql: str | None = None):
    """A query whose declarative form is the same SQL in both engines."""

    @query(name, sql)
    def run(kb) -> DataFrame:
        return kb.sql(spark_sql or sql)

    return run


@query("io_parquet", "SELECT count(*) AS n FROM orders")
def io_parquet(kb):
    return kb.table("orders").agg(F.count("*").alias("n"))


NT = facts_sql("placedBy", "orderedOn", "priority")


@query("io_ntriples", f"SELECT s, p, o, o_kind FROM ({NT}) t")
def io_ntriples(kb):
    path = shared_path(kb.spark, "nt")
    ntriples.write(kb.triples("placedBy", "orderedOn", "priority"), path)
    return ntriples.read(kb.spark, path)


def _round(name, fmt, **options):
    @query(name, f"SELECT s, p, o FROM ({facts_sql('basedIn')}) t")
    def run(kb):
        path = shared_path(kb.spark, fmt)
        kb.triples("basedIn").select("s", "p", "o").write.format(fmt).options(**options).save(path)
        return kb.spark.read.schema("s string, p string, o string").format(fmt).options(**options).load(path)


for _fmt in ("csv", "json", "orc", "parquet"):
    _round(f"io_{_fmt}_roundtrip", _fmt)


@query("io_partition_overwrite", f"SELECT s, p, CASE WHEN p = 'inRegion' THEN 'r:0' ELSE o END AS o FROM ({facts_sql('basedIn', 'inRegion')}) t")
def io_overwrite(kb):
    """Replaces one predicate's partition and leaves the others."""
    path = shared_path(kb.spark, "parts")
    rows = kb.triples("basedIn", "inRegion").select("s", "p", "o")
    rows.write.partitionBy("p").parquet(path)
    new = kb.triples("inRegion").select("s", F.lit("r:0").alias("o"), "p")
    new.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("p").parquet(path)
    return kb.spark.read.schema("s string, o string, p string").parquet(path).select("s", "p", "o")


plain("op_filter", "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '1%' AND o_custkey BETWEEN 10 AND 200")
plain("op_project", "SELECT o_orderkey, CAST(floor(o_totalprice / 100) AS BIGINT) AS hundreds, CASE WHEN o_orderstatus = 'F' THEN 1 ELSE 0 END AS done FROM orders")
for _join, _kind in (("inner", "JOIN"), ("left", "LEFT JOIN"), ("full", "FULL OUTER JOIN")):
    plain(f"op_join_{_join}", f"SELECT c_custkey, o_orderkey FROM customer {_kind} orders ON c_custkey = o_custkey AND o_orderstatus = 'F'")


@query("op_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def op_semi(kb):
    return kb.table("customer").join(kb.table("orders"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("op_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")
def op_anti(kb):
    return kb.table("customer").join(kb.table("orders").where("o_orderstatus = 'F'"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


_RANGES = "SELECT p_partkey AS k, p_partkey * 3 AS lo, p_partkey * 3 + p_size AS hi FROM part"


@query("op_range_join", f"SELECT o_orderkey, k FROM orders JOIN ({_RANGES}) r ON o_orderkey BETWEEN lo AND hi")
def op_range(kb):
    return range_join(kb.table("orders").select("o_orderkey"), kb.sql(_RANGES), "o_orderkey", "lo", "hi").select("o_orderkey", "k")


plain("op_cross", "SELECT r_name, n_name FROM region CROSS JOIN nation")


@query("op_asof", "SELECT e.event_id, max_by(x.event_id, (x.ts, x.event_id)) AS before FROM events e LEFT JOIN events x ON x.user_id = e.user_id AND x.event_type = 'purchase' AND x.ts <= e.ts WHERE e.event_type <> 'purchase' GROUP BY e.event_id")
def op_asof(kb):
    """For each other event, the user's latest purchase at or before it."""
    e = kb.table("events")
    buys = e.where("event_type = 'purchase'").select("user_id", "ts", F.col("event_id").alias("before"))
    return asof_join(e.where("event_type <> 'purchase'").select("user_id", "ts", "event_id"), buys, "user_id", "ts", "before").select("event_id", "before")


plain("op_agg", "SELECT l_returnflag, count(*) AS n, CAST(sum(l_quantity) AS BIGINT) AS q, CAST(min(l_linenumber) AS BIGINT) AS lo, CAST(max(l_linenumber) AS BIGINT) AS hi FROM lineitem GROUP BY l_returnflag")
plain("op_distinct", "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")
_SETS = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY {}"
plain("op_rollup", _SETS.format("ROLLUP (l_returnflag, l_linestatus)"))
plain("op_cube", _SETS.format("CUBE (l_returnflag, l_linestatus)"))
plain("op_grouping_sets", _SETS.format("GROUPING SETS ((l_returnflag), (l_linestatus), ())"))


@query("op_pivot", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o FROM orders GROUP BY 1")
def op_pivot(kb):
    out = kb.table("orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).agg(F.count("o_orderkey"))
    return out.select("o_orderpriority", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


_W = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"
plain("op_rank", f"SELECT event_id, row_number() {_W} AS r FROM events")
plain("op_lead", f"SELECT event_id, lead(event_id) {_W} AS nxt, lag(event_id) {_W} AS prv FROM events")
plain("op_running", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 4 PRECEDING AND CURRENT ROW) AS n FROM events")
plain("op_range_frame", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 500 PRECEDING AND CURRENT ROW) AS n FROM orders")
plain("op_topk", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")


@query("op_group_topk", f"SELECT user_id, event_id FROM (SELECT *, row_number() {_W} AS r FROM events) q WHERE r <= 2")
def op_group_topk(kb):
    r = F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return kb.table("events").withColumn("r", r).where("r <= 2").select("user_id", "event_id")


for _set in ("UNION", "INTERSECT", "EXCEPT"):
    plain(f"op_{_set.lower()}", f"SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F' {_set} SELECT o_custkey FROM orders WHERE o_orderstatus = 'O'")
plain("fn_string", "SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, concat_ws('-', p_brand, p_type) AS c, replace(p_brand, ' ', '') AS r FROM part")
plain("fn_date", "SELECT o_orderkey, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(month(o_orderdate) AS BIGINT) AS m, substr(CAST(o_orderdate AS STRING), 1, 10) AS d FROM orders")
plain("fn_math", "SELECT o_orderkey, CAST(bit_count(o_orderkey) AS BIGINT) AS b, abs(o_custkey - 700) AS a, o_orderkey % 7 AS r FROM orders")
plain("fn_hash", "SELECT o_orderkey, md5(CAST(o_orderkey AS STRING)) AS h FROM orders")


@query("fn_array", "SELECT o_custkey, count(*) AS n, min(o_orderkey) AS first FROM orders GROUP BY 1")
def fn_array(kb):
    a = kb.table("orders").groupBy("o_custkey").agg(F.array_sort(F.collect_list("o_orderkey")).alias("a"))
    return a.select("o_custkey", F.size("a").cast("bigint").alias("n"), F.element_at("a", 1).alias("first"))


@query("fn_map", "SELECT o_custkey, count(DISTINCT o_orderstatus) AS n FROM orders GROUP BY 1")
def fn_map(kb):
    m = kb.table("orders").groupBy("o_custkey", "o_orderstatus").count().groupBy("o_custkey").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "count"))).alias("m"))
    return m.select("o_custkey", F.size(F.map_keys("m")).cast("bigint").alias("n"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(kb):
    return kb.table("events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("fn_intervals", "SELECT user_id, count(*) AS n FROM (SELECT user_id, k - row_number() OVER (PARTITION BY user_id ORDER BY k) AS g FROM (SELECT DISTINCT user_id, event_id // 64 AS k FROM events) a GROUP BY user_id, k) b GROUP BY user_id")
def fn_intervals(kb):
    """Runs of adjacent blocks of events of each user, by merging unit intervals.  Counts blocks, so merged lengths are summed."""
    iv = F.struct(F.floor(F.col("event_id") / 64).cast("bigint").alias("lo"), F.floor(F.col("event_id") / 64).cast("bigint").alias("hi"))
    m = kb.table("events").groupBy("user_id").agg(merge_intervals_column(F.collect_set(iv)).alias("m"))
    return m.select("user_id", F.aggregate("m", F.lit(0).cast("bigint"), lambda s, x: s + x["hi"] - x["lo"] + 1).alias("n"))


@query("udf_code", "SELECT DISTINCT n_nationkey AS k, chr(97) || substr('0123456789abcdefghijklmnopqrstuvwxyz', n_nationkey + 1, 1) AS code FROM nation")
def udf_code(kb):
    return kb.table("nation").select(F.col("n_nationkey").alias("k"), code_column(F.col("n_nationkey")).alias("code")).distinct()


@query("udtf_prefixes", "SELECT n_nationkey AS k, substr('a' || n_nationkey % 5 || 'a' || n_nationkey % 7, 1, x) AS prefix FROM nation, (VALUES (2), (4)) v(x)")
def udtf_prefixes(kb):
    lab = F.concat(F.lit("a"), F.col("n_nationkey") % 5, F.lit("a"), F.col("n_nationkey") % 7)
    return kb.table("nation").select(F.col("n_nationkey").alias("k"), F.explode(prefixes(lab)).alias("prefix"))


@query("sql_view", f"SELECT p, count(*) AS n FROM ({facts_sql('placedBy', 'basedIn')}) t GROUP BY p")
def sql_view(kb):
    return kb.spark.sql("SELECT p, count(*) AS n FROM {t} GROUP BY p", t=kb.triples("placedBy", "basedIn"))


@query("st_stream_join", f"SELECT a.s AS s, b.o AS class FROM ({facts_sql('performedBy')}) a JOIN ({types_sql('events')}) b ON a.s = b.s")
def st_stream_join(kb):
    """Two change feeds joined on the event, each bounded by a watermark."""
    one, two = (feed.changes(feed.events(kb.spark, kb.sf_dir)).where(F.col("p") == p).withWatermark("ts", "1 hour") for p in ("performedBy", "type"))
    out = one.select("s", "ts").join(two.select(F.col("s").alias("s2"), F.col("o").alias("class"), F.col("ts").alias("ts2")), F.expr("s = s2 AND ts2 BETWEEN ts - INTERVAL 1 MINUTE AND ts + INTERVAL 1 MINUTE"))
    return feed.drained(out.select("s", "class"))
