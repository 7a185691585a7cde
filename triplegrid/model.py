"""The data model: triples (s, p, o, o_kind) mapped from the star tables, an ontology, and synthetic graphs.

Every mapping is one SELECT in the dialect that Spark SQL and DuckDB share, so a check can read the same facts in another engine.
``Kb.triples`` unions only the predicates that are asked for: a query over ``placedBy`` scans two columns of orders and nothing else.
"""

from __future__ import annotations

import re
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession

TYPE, SC, SP, DOMAIN, RANGE = "type", "sc", "sp", "domain", "range"
SCHEMA_PREDICATES = (SC, SP, DOMAIN, RANGE)
VOCABULARY = (TYPE, *SCHEMA_PREDICATES)


def _t(prefix: str, column: str) -> str:
    return f"concat('{prefix}:', CAST({column} AS STRING))"


def _facts(s: str, p: str, o: str, table: str, where: str = "", kind: str = "iri", distinct: bool = False) -> str:
    return f"SELECT {'DISTINCT ' if distinct else ''}{s} AS s, '{p}' AS p, {o} AS o, '{kind}' AS o_kind FROM {table}{' WHERE ' + where if where else ''}"


_HOST = "regexp_extract(url, '^[a-z]+://([^/:]+)', 1)"
_UP = "regexp_extract({}, '^[^.]+[.](.+)$', 1)"


def _domains() -> list[str]:
    """Edges from a host to the domain it lies in, up to three steps; one SELECT a step."""
    steps, at = [], _HOST
    for _ in range(3):
        up = _UP.format(at)
        steps.append(_facts(_t("h", at), "partOfDomain", _t("h", up), "pages", f"{up} <> ''", distinct=True))
        at = up
    return [" UNION ".join(steps)]


#: predicate -> SELECTs that make its triples
MAPPING: dict[str, list[str]] = {
    "partOfWorld": [_facts(_t("r", "r_regionkey"), "partOfWorld", "'w:0'", "region")],
    "inRegion": [_facts(_t("n", "n_nationkey"), "inRegion", _t("r", "n_regionkey"), "nation")],
    "basedIn": [
        _facts(_t("c", "c_custkey"), "basedIn", _t("n", "c_nationkey"), "customer"),
        _facts(_t("s", "s_suppkey"), "basedIn", _t("n", "s_nationkey"), "supplier"),
    ],
    "sized": [_facts(_t("p", "p_partkey"), "sized", "CAST(p_size AS STRING)", "part", kind="lit")],
    "placedBy": [_facts(_t("o", "o_orderkey"), "placedBy", _t("c", "o_custkey"), "orders")],
    "orderedOn": [_facts(_t("o", "o_orderkey"), "orderedOn", "substr(CAST(o_orderdate AS STRING), 1, 10)", "orders", kind="lit")],
    "priority": [_facts(_t("o", "o_orderkey"), "priority", "o_orderpriority", "orders", kind="lit")],
    "containsPart": [_facts(_t("o", "l_orderkey"), "containsPart", _t("p", "l_partkey"), "lineitem", distinct=True)],
    "suppliedBy": [_facts(_t("o", "l_orderkey"), "suppliedBy", _t("s", "l_suppkey"), "lineitem", distinct=True)],
    "availableFrom": [_facts(_t("p", "l_partkey"), "availableFrom", _t("s", "l_suppkey"), "lineitem", distinct=True)],
    "performedBy": [_facts(_t("e", "event_id"), "performedBy", _t("u", "user_id"), "events")],
    "prop_k": [_facts(_t("e", "event_id"), "prop_k", "regexp_extract(props, '\"k\": *([0-9]+)', 1)", "events", kind="lit")],
    "nextEvent": [
        _facts(_t("e", "event_id"), "nextEvent", _t("e", "n"), "(SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS n FROM events) x", "n IS NOT NULL")
    ],
    "fromSource": [_facts(_t("d", "doc_id"), "fromSource", "source", "documents", "source IS NOT NULL", kind="lit")],
    "quality": [_facts(_t("d", "doc_id"), "quality", "CAST(quality AS STRING)", "labels", kind="lit")],
    "toxic": [_facts(_t("d", "doc_id"), "toxic", "CAST(toxic AS STRING)", "labels", kind="lit")],
    "hostedAt": [_facts(_t("pg", "page_id"), "hostedAt", _t("h", _HOST), "pages")],
    "partOfDomain": _domains(),
    "replyTo": [
        _facts("concat('m:', CAST(conv_id AS STRING), '-', CAST(turn AS STRING))", "replyTo", "concat('m:', CAST(conv_id AS STRING), '-', CAST(turn - 1 AS STRING))", "conversations", "turn > 0 AND turn > (SELECT min(turn) FROM conversations)", distinct=True)
    ],
    "inConversation": [_facts("concat('m:', CAST(conv_id AS STRING), '-', CAST(turn AS STRING))", "inConversation", _t("cv", "conv_id"), "conversations", distinct=True)],
    "sameBlock": [_facts(_t("n", "n_nationkey"), "sameBlock", "concat('n:', CAST((n_nationkey + 5) % 25 AS STRING))", "nation")],
}

_BRAND, _KIND = "concat('Brand_', replace(p_brand, ' ', '_'))", "concat('Type_', replace(p_type, ' ', '_'))"
_LEAF = "concat('PT_', replace(p_brand, ' ', '_'), '_', replace(p_type, ' ', '_'))"
#: class triples, by the table they come from
TYPES: dict[str, str] = {
    "region": _facts(_t("r", "r_regionkey"), TYPE, "'Region'", "region"),
    "nation": _facts(_t("n", "n_nationkey"), TYPE, "'Nation'", "nation"),
    "customer": _facts(_t("c", "c_custkey"), TYPE, "concat('Cust_', c_mktsegment)", "customer"),
    "supplier": _facts(_t("s", "s_suppkey"), TYPE, "'Supplier'", "supplier"),
    "part": _facts(_t("p", "p_partkey"), TYPE, _LEAF, "part"),
    "orders": _facts(_t("o", "o_orderkey"), TYPE, "concat('Order_', o_orderstatus)", "orders"),
    "events": _facts(_t("e", "event_id"), TYPE, "concat('Ev_', event_type)", "events"),
    "documents": _facts(_t("d", "doc_id"), TYPE, "concat('Doc_', lang)", "documents", "lang IS NOT NULL"),
    "conversations": _facts("concat('m:', CAST(conv_id AS STRING), '-', CAST(turn AS STRING))", TYPE, "concat('Msg_', role)", "conversations", distinct=True),
    "embeddings": _facts(_t("v", "vec_id"), TYPE, "concat('Cluster_', CAST(label AS STRING))", "embeddings"),
    "benchmark": _facts(_t("b", "item_id"), TYPE, "'BenchItem'", "benchmark"),
}

_FIXED = """
Customer sc Party; Party sc Agent; Agent sc Thing; Supplier sc Party; Supplier sc Vendor; Vendor sc Agent;
Order sc Transaction; Transaction sc Thing; Product sc Thing; Event sc Thing; Document sc Content; Message sc Content;
Content sc Thing; Nation sc Place; Region sc Place; Place sc Thing;
placedBy sp involvesParty; suppliedBy sp involvesParty; involvesParty sp relatedTo; containsPart sp relatedTo;
basedIn sp locatedIn; inRegion sp locatedIn; performedBy sp involvesParty; replyTo sp relatedTo;
placedBy domain Order; placedBy range Customer; suppliedBy domain Order; suppliedBy range Supplier;
involvesParty domain Transaction; involvesParty range Party; locatedIn range Place;
containsPart domain Order; containsPart range Product; replyTo domain Message; replyTo range Message
"""
FIXED = [tuple(x.split()) for x in _FIXED.replace("\n", " ").split(";")]


_TERM = re.compile(r"SELECT (?:DISTINCT )?(concat\('[a-z]+:'|.).*? AS s, '\w+' AS p, (concat\('[a-z]+:'|substr\(CAST\(\w+|.)")


def may_meet(ranges: dict, predicates: Iterable[str], times: Iterable[str] = ()) -> list[str]:
    """Those of ``predicates`` that can have a subject and an object in ``ranges``, as far as one constant tells: terms that a mapping makes begin
    with its prefix, and those made of a column in ``times``, which holds points in time, with no letter."""

    def fits(d: str, term: str) -> bool:
        r = ranges.get(d)
        if r is not None and r.lo is not None and r.lo == r.hi and r.lo[:1].isalpha() and term.removeprefix("substr(CAST(") in times:
            return False
        return r is None or not term.startswith("concat('") or r.lo is None or r.lo != r.hi or r.lo.startswith(term[len("concat('") : -1])

    def some(p: str) -> bool:
        made = [m.groups() for x in MAPPING[p] for m in _TERM.finditer(x)]
        return not made or any(fits("s", s) and fits("o", o) for s, o in made)

    wanted = ranges.get("p")
    return [p for p in predicates if (wanted is None or wanted.lo != wanted.hi or wanted.lo == p) and some(p)]


def values(rows: Iterable[tuple[str, str, str]]) -> str:
    listed = ", ".join(str(tuple(r)) for r in rows)
    return f"SELECT s, p, o, 'iri' AS o_kind FROM (VALUES {listed}) AS v(s, p, o)"


def _class_of(column: str, above: str, table: str, where: str = "") -> str:
    return _facts(column, SC, above, table, where, distinct=True)


ONTOLOGY: dict[str, list[str]] = {
    "fixed": [values(FIXED)],
    "classes": [
        _class_of("concat('Cust_', c_mktsegment)", "'Customer'", "customer"),
        _class_of("concat('Order_', o_orderstatus)", "'Order'", "orders"),
        _class_of("concat('Ev_', event_type)", "'Event'", "events"),
        _class_of("concat('Doc_', lang)", "'Document'", "documents", "lang IS NOT NULL"),
        _class_of("concat('Msg_', role)", "'Message'", "conversations"),
    ],
    "parts": [_class_of(_LEAF, _BRAND, "part"), _class_of(_LEAF, _KIND, "part"), _class_of(_BRAND, "'Product'", "part"), _class_of(_KIND, "'Product'", "part")],
}


def union_sql(selects: Iterable[str]) -> str:
    return " UNION ALL ".join(f"({s})" if " UNION " in s else s for s in selects)


def facts_sql(*predicates: str) -> str:
    return union_sql(s for p in predicates or MAPPING for s in MAPPING[p])


def types_sql(*tables: str) -> str:
    return union_sql(TYPES[t] for t in tables or TYPES)


def ontology_sql(*parts: str) -> str:
    return union_sql(s for p in parts or ONTOLOGY for s in ONTOLOGY[p])


TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


_PAIR = re.compile(r"SELECT DISTINCT (concat\('\w+:', CAST\((\w+) AS STRING\)\)) AS s, ('\w+') AS p, (concat\('\w+:', CAST\((\w+) AS STRING\)\)) AS o, ('\w+') AS o_kind FROM (\w+)(?! WHERE|\w)")


def on_keys(sql: str, types: dict[str, dict[str, str]]) -> str:
    """The same triples, made distinct as pairs of keys where both are whole numbers or texts: different keys make different terms, and are smaller."""

    def one(m: re.Match) -> str:
        s, a, p, o, b, kind, table = m.groups()
        plain = all(types.get(table, {}).get(c) in ("tinyint", "smallint", "int", "bigint", "string") for c in (a, b))
        return f"SELECT {s} AS s, {p} AS p, {o} AS o, {kind} AS o_kind FROM (SELECT DISTINCT {a}, {b} FROM {table}) k" if plain else m[0]

    return _PAIR.sub(one, sql)


class Kb:
    """Triples of one directory of tables."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.sf_dir}/{name}.parquet")

    def times(self, *tables: str) -> set[str]:
        """Columns that hold points in time."""
        return {c for t in tables for c, kind in self.table(t).dtypes if kind in ("timestamp", "timestamp_ntz", "date")}

    def fingerprint(self) -> str:
        """Names the session and the state of the tables: what was built from them is good for as long as this stays the same."""
        context = self.spark.sparkContext
        path = context._jvm.org.apache.hadoop.fs.Path
        fs, seen = path(self.sf_dir).getFileSystem(context._jsc.hadoopConfiguration()), [context.applicationId, self.sf_dir]
        for t in TABLES:
            at = path(f"{self.sf_dir}/{t}.parquet")
            seen += [f"{f.getPath().getName()} {f.getLen()} {f.getModificationTime()}" for f in (fs.listStatus(at) if fs.exists(at) else [])]
        return "|".join(seen)

    def there(self, where: str) -> bool:
        """Whether a folder exists."""
        context = self.spark.sparkContext
        p = context._jvm.org.apache.hadoop.fs.Path(where)
        return p.getFileSystem(context._jsc.hadoopConfiguration()).exists(p)

    def sql(self, text: str) -> DataFrame:
        """SQL in which bare table names stand for this directory's tables; nothing is registered."""
        used = [t for t in TABLES if re.search(rf"\b(?:FROM|JOIN) {t}\b", text)]
        tables = {t: self.table(t) for t in used}
        text = on_keys(text, {t: dict(f.dtypes) for t, f in tables.items()})
        for t in used:
            text = re.sub(rf"\b(FROM|JOIN) {t}\b", rf"\1 __{t}__", text)
        text = text.replace("{", "{{").replace("}", "}}")
        for t in used:
            text = text.replace(f"__{t}__", "{" + t + "}")
        return self.spark.sql(text, **tables)

    def triples(self, *predicates: str) -> DataFrame:
        return self.sql(facts_sql(*predicates))

    def types(self, *tables: str) -> DataFrame:
        return self.sql(types_sql(*tables))

    def most(self, sql: str) -> int:
        """How many rows ``sql`` gives at most: counted before repeated ones are dropped, so that none is made."""
        return self.sql(sql.replace("SELECT DISTINCT ", "SELECT ").replace(" UNION SELECT ", " UNION ALL SELECT ")).count()

    def ontology(self, *parts: str) -> DataFrame:
        return self.sql(ontology_sql(*parts))


def synthetic_sql(kind: str, depth: int, source: str = "SELECT DISTINCT o_orderkey AS k FROM orders") -> str:
    """Edges (src, dst) of a layered graph made by arithmetic: layer k % (depth + 1), index k div (depth + 1)."""
    d = depth + 1
    n = f"(SELECT CAST(k AS BIGINT) % {d} AS l, CAST(floor(CAST(k AS BIGINT) / {d}) AS BIGINT) AS i FROM ({source}) q)"
    node = lambda l, i: f"concat('g:', CAST({l} AS STRING), '-', CAST({i} AS STRING))"  # noqa: E731, E741
    half = "CAST(floor(i / 2) AS BIGINT)"
    one = lambda to: f"SELECT {node('l', 'i')} AS src, {node('l + 1', to)} AS dst FROM {n} x WHERE l < {depth}"
    return {"chain": one("i"), "tree": one(half), "dag": f"{one(half)} UNION {one('(7 * i + 3) % 97')}"}[kind]
