"""Smoke: the flagship runs, names agree, and a few queries equal their SQL on the smallest tables."""

import os

import duckdb
import pytest

import __spark_entry__ as entry
from triplegrid.model import TABLES

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no tables")


def test_flagship(spark):
    assert entry.entry(spark).count() > 0


def test_boxes_read_few_folders(spark):
    """Patterns with a constant and transitive boxes read a fraction of the store."""
    rows = entry.queries()["c12_folders"](spark, SF).collect()
    assert all(r.folders <= r.zones // 2 for r in rows if r.query != "q7_o") and any(r.query.startswith("above_") for r in rows)


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())


COMPARED = """p9_materialize q12_conjunctive q12a_top_objects m1_store_tuples m1_transitive_box m2_interval_reach m3_prefix_reach m3b_upper_bound q1_spo q4_s q5_po q7_o q8_all q9_box
q11_disjunctive_or q13_prefix_up q14_interval_up q15_is_above q17_domains q17_event_chain q19_virtual_product q19_virtual_agent w1_range_x w3_range_xz w5_batch_answers_x w5_batch_answers_xz
s1_subscriptions s2_compound s4_match s9_topic_vs_content s10_unsubscribe p6_delete_sp p6f_delete_fact p8_update p10_duplicates w7_prefix_depth4 o2_hash_latency o3_walk_latency""".split()


@pytest.mark.parametrize("name", COMPARED)
def test_query_equals_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    want = con.sql(entry.oracle_sql()[name])
    columns = sorted(want.columns)
    got = entry.queries()[name](spark, SF)
    assert sorted(got.columns) == columns
    key = lambda rows: sorted(map(str, rows))
    assert key(tuple(r[c] for c in columns) for r in got.collect()) == key(want.select(*[f'"{c}"' for c in columns]).fetchall())
