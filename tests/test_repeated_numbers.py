import os
import shutil

import duckdb
import pytest

from triplegrid.operators import metrics, overlay
from triplegrid.plans.registry import ORACLES, QUERIES

SF = "/root/testdata/sf0.001"


def test_queries_that_share_a_number_are_routed_and_measured_apart(spark):
    """Numbers of queries are short hashes; a latency is told for each query, not for each number."""
    ring = overlay.HashRing(64)
    asked = [(7, None, "p", "a"), (7, None, "p", "b"), (7, None, "p", "b"), (9, None, "p", "a")]
    qset = spark.createDataFrame(asked, "qid bigint, s string, p string, o string")
    want = sorted((q, max(hop for _, hop, _, _ in ring.route(overlay.pick(q, 0, n=64), s, p, o))) for q, s, p, o in asked)
    visits = overlay.routed(qset, ring)
    assert sorted(tuple(r) for r in metrics.latency(visits).collect()) == want
    assert sorted(r.qid for r in metrics.messages(visits).collect()) == [7, 7, 7, 9]


@pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")
@pytest.mark.parametrize("name", ["o2_hash_latency", "o3_walk_latency"])
def test_latencies_equal_sql_where_numbers_repeat(spark, tmp_path, name):
    """Orders that are listed twice make triples twice, so two queries of the set have each number."""
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for f in os.listdir(SF):
        shutil.copy(f"{SF}/{f}", tmp_path / f)
    con.execute(f"COPY (SELECT t.* FROM '{SF}/orders.parquet' t, range(2)) TO '{tmp_path}/orders.parquet' (FORMAT parquet)")
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.removesuffix('.parquet')} AS SELECT * FROM '{tmp_path}/{f}'")
    want = sorted(con.execute(f"SELECT qid, latency FROM ({ORACLES[name]}) q").fetchall())
    assert len({q for q, _ in want}) < 200
    assert sorted(tuple(r) for r in QUERIES[name](spark, str(tmp_path)).collect()) == want
