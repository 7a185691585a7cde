"""Queries by name, each beside the SQL that checks it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from ..model import Kb

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Register ``f(kb) -> DataFrame`` under a name; ``sql`` is its DuckDB counterpart."""

    def register(f: Callable[[Kb], DataFrame]):
        QUERIES[name] = lambda spark, sf_dir: f(Kb(spark, sf_dir))
        if sql is not None:
            ORACLES[name] = sql
        return f

    return register


def closure_cte(name: str, edges: str) -> str:
    """A recursive closure (a, b) of a SELECT of (s, o)."""
    return f"{name}(a, b) AS (SELECT s, o FROM ({edges}) e0 UNION SELECT c.a, e.o FROM {name} c JOIN ({edges}) e ON c.b = e.s)"


def rules_sql(triples: str) -> str:
    """CTEs over ``triples`` (s, p, o, o_kind): kb, spc, scc, domp, ranp, inherited, types, allt (s, p, o)."""
    move = lambda p: f"""(SELECT DISTINCT q AS p, c FROM (
        SELECT coalesce(x.a, d.s) AS q, coalesce(y.b, d.o) AS c FROM kb d
        LEFT JOIN (SELECT a, b FROM spc UNION ALL SELECT DISTINCT s, s FROM kb WHERE p = '{p}') x ON x.b = d.s
        LEFT JOIN (SELECT a, b FROM scc UNION ALL SELECT DISTINCT o, o FROM kb WHERE p = '{p}') y ON y.a = d.o
        WHERE d.p = '{p}'))"""  # noqa: E731
    return f"""WITH RECURSIVE kb AS (SELECT DISTINCT s, p, o, o_kind FROM ({triples}) t),
{closure_cte('spc', "SELECT s, o FROM kb WHERE p = 'sp'")},
{closure_cte('scc', "SELECT s, o FROM kb WHERE p = 'sc'")},
facts AS (SELECT * FROM kb WHERE p NOT IN ('type', 'sc', 'sp', 'domain', 'range')),
domp AS {move('domain')}, ranp AS {move('range')},
inherited AS (SELECT DISTINCT f.s, c.b AS p, f.o, f.o_kind FROM facts f JOIN spc c ON f.p = c.a),
typed AS (SELECT s, c FROM facts f JOIN domp d ON f.p = d.p UNION SELECT o, c FROM facts f JOIN ranp d ON f.p = d.p WHERE o_kind = 'iri'),
types AS (SELECT s, c FROM (SELECT s, o AS c FROM kb WHERE p = 'type' UNION SELECT s, c FROM typed)),
lifted AS (SELECT s, c FROM types UNION SELECT t.s, b FROM types t JOIN scc ON t.c = a),
allt AS (SELECT s, p, o FROM kb UNION SELECT s, p, o FROM inherited UNION SELECT s, 'type', c FROM lifted
  UNION SELECT a, 'sp', b FROM spc UNION SELECT a, 'sc', b FROM scc UNION SELECT p, 'domain', c FROM domp UNION SELECT p, 'range', c FROM ranp)
"""
