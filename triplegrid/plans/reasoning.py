"""Queries of inference: closures, rules, insertions, deletions, updates."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..model import MAPPING, TYPES, facts_sql, ontology_sql, types_sql, union_sql
from ..operators import metrics
from ..operators.checkpoints import materialise, shared_path
from . import rules
from .registry import query, rules_sql

KB = union_sql([facts_sql("placedBy", "suppliedBy", "basedIn", "inRegion", "performedBy", "replyTo", "orderedOn"), types_sql("customer", "supplier", "orders", "part", "nation"), ontology_sql()])
SCHEMA = ontology_sql()


def small_kb(kb, *facts, types=()):
    out = kb.triples(*facts) if facts else kb.ontology().limit(0)
    if types:
        out = out.unionByName(kb.types(*types))
    return out.unionByName(kb.ontology())


def sql_of(select: str, *facts: str, types: tuple[str, ...] = ()) -> str:
    parts = [facts_sql(*facts)] if facts else []
    parts += [types_sql(*types)] if types else []
    return rules_sql(union_sql([*parts, ontology_sql()])) + select


PARTY = ("placedBy", "suppliedBy")


@query("r2_domain", sql_of("SELECT DISTINCT s, c AS o FROM facts f JOIN domp d ON f.p = d.p", *PARTY))
def r2(kb):
    every = small_kb(kb, *PARTY)
    return rules.typed(rules.facts_of(every), rules.schema_of(every), ("domain",)).select("s", "o").distinct()


@query("r3_range", sql_of("SELECT DISTINCT f.o AS s, c AS o FROM facts f JOIN ranp d ON f.p = d.p WHERE f.o_kind = 'iri'", "placedBy", "basedIn", "orderedOn"))
def r3(kb):
    every = small_kb(kb, "placedBy", "basedIn", "orderedOn")
    return rules.typed(rules.facts_of(every), rules.schema_of(every), ("range",)).select("s", "o").distinct()


#: Each type of event is performed in a way of its own.
_WAYS = "SELECT DISTINCT concat('performs_', event_type) AS s, 'sp' AS p, 'performedBy' AS o, 'iri' AS o_kind FROM events WHERE event_type IS NOT NULL"


@query("r5_sp_closure", rules_sql(union_sql([_WAYS, ontology_sql()])) + "SELECT a AS below, b AS above FROM spc")
def r5(kb):
    """Properties above each other: those of the ontology, and those that the events make."""
    return rules.closure(kb.sql(_WAYS).unionByName(kb.ontology()), "sp")


@query("r11_sc_closure", sql_of("SELECT a AS below, b AS above FROM scc"))
def r11(kb):
    return rules.closure(kb.ontology(), "sc", "prefix")


@query("r7_inherit", sql_of("SELECT DISTINCT s, p, o FROM inherited", *PARTY, "performedBy"))
def r7(kb):
    every = small_kb(kb, *PARTY, "performedBy")
    return rules.inherit(rules.facts_of(every), rules.closure(every, "sp")).select("s", "p", "o").distinct()


@query("r9_types", sql_of("SELECT DISTINCT k.s, b AS o FROM kb k JOIN scc ON k.o = a WHERE k.p = 'type'", types=("part", "customer", "events", "documents")))
def r9(kb):
    every = small_kb(kb, types=("part", "customer", "events", "documents"))
    return rules.lifted(every, rules.closure(every, "sc")).select("s", "o").distinct()


def _moves(name, p, up, down, cte):
    side = f"(SELECT d.s AS p, y.b AS c FROM kb d JOIN scc y ON y.a = d.o WHERE d.p = '{p}')" if up else f"(SELECT x.a AS p, d.o AS c FROM kb d JOIN spc x ON x.b = d.s WHERE d.p = '{p}')"

    @query(name, sql_of(f"SELECT p, c FROM {side} UNION SELECT s, o FROM kb WHERE p = '{p}'"))
    def run(kb):
        every = kb.ontology()
        return rules.compose(every, p, rules.closure(every, "sp"), rules.closure(every, "sc"), up, down)


_moves("x1_domain_up", "domain", True, False, "domp")
_moves("x2_range_up", "range", True, False, "ranp")
_moves("x3_domain_down", "domain", False, True, "domp")
_moves("x4_range_down", "range", False, True, "ranp")

ALL_FACTS, ALL_TYPES = tuple(MAPPING), tuple(TYPES)


@query("p9_materialize", sql_of("SELECT s, p, o FROM allt", *ALL_FACTS, types=ALL_TYPES))
def p9(kb):
    return rules.materialize(small_kb(kb, *ALL_FACTS, types=ALL_TYPES))


@query("p9_materialize_prefix", sql_of("SELECT s, p, o FROM allt", *ALL_FACTS, types=ALL_TYPES))
def p9_prefix(kb):
    return rules.materialize(small_kb(kb, *ALL_FACTS, types=ALL_TYPES), scheme="prefix")


@query("p9_materialize_iterative", sql_of("SELECT s, p, o FROM allt", *ALL_FACTS, types=ALL_TYPES))
def p9_iterative(kb):
    return rules.materialize(small_kb(kb, *ALL_FACTS, types=ALL_TYPES), scheme="iterative")


@query("p9_subset", sql_of("SELECT s, p, o FROM kb UNION SELECT s, p, o FROM inherited UNION SELECT a, 'sp', b FROM spc", *PARTY))
def p9_subset(kb):
    return rules.materialize(small_kb(kb, *PARTY), rules=("sp_chain", "inherit"))


@query("p9_instances_of", sql_of("SELECT s FROM lifted WHERE c = 'Product'", types=("part", "orders")))
def p9_instances(kb):
    every = small_kb(kb, types=("part", "orders"))
    return rules.materialize(every, rules=("sc_chain", "types")).where("p = 'type' AND o = 'Product'").select("s")


_TOLD = f"SELECT s, 'involvesParty' AS p, o, o_kind FROM ({facts_sql('placedBy')}) f WHERE o LIKE '%0'"


@query("p10_duplicates", rules_sql(union_sql([facts_sql(*PARTY), _TOLD, ontology_sql()])) + """SELECT (SELECT count(*) FROM inherited) + (SELECT count(*) FROM kb f JOIN domp d ON f.p = d.p) AS n_derived,
(SELECT count(*) FROM inherited) + (SELECT count(*) FROM (SELECT DISTINCT f.s, c FROM kb f JOIN domp d ON f.p = d.p)) AS n_distinct,
(SELECT count(*) FROM inherited x WHERE EXISTS (SELECT 1 FROM kb k WHERE k.s = x.s AND k.p = x.p AND k.o = x.o)) AS n_known""")
def p10(kb):
    """Some inherited facts were told already: those are the known ones."""
    every = kb.sql(union_sql([facts_sql(*PARTY), _TOLD, ontology_sql()]))
    schema = rules.schema_of(every)
    facts = materialise(rules.facts_of(every).distinct())
    out = rules.inherit(facts, schema.sp).select("s", "p", "o").distinct().unionByName(rules.typed(facts, schema, ("domain",)))
    return metrics.duplicates(out, every.select("s", "p", "o"))


def delta_sql(select: str, delta: str, rest: str) -> str:
    return f"WITH RECURSIVE d AS (SELECT s, p, o, o_kind FROM ({delta}) q), kb AS (SELECT DISTINCT s, p, o, o_kind FROM ({rest}) q), {select}"


NEW_FACTS = f"SELECT * FROM ({facts_sql('placedBy')}) f WHERE s LIKE 'o:1%'"


def facts_delta(kb):
    return kb.triples("placedBy").where("s LIKE 'o:1%'")


@query("p1_fact_types", delta_sql("x AS (SELECT 1) SELECT d.s, k.o FROM d JOIN kb k ON k.p = 'domain' AND k.s = d.p UNION SELECT d.o, k.o FROM d JOIN kb k ON k.p = 'range' AND k.s = d.p", NEW_FACTS, SCHEMA))
def p1(kb):
    return rules.on_fact_types(facts_delta(kb), kb.ontology()).select("s", "o")


def one(kb, s, p, o):
    return kb.spark.createDataFrame([(s, p, o, "iri")], "s string, p string, o string, o_kind string")


@query("p2_domain_insert", f"SELECT DISTINCT s, 'Shipment' AS o FROM ({facts_sql('suppliedBy')}) f")
def p2(kb):
    return rules.on_domain(one(kb, "suppliedBy", "domain", "Shipment"), kb.triples("suppliedBy", "placedBy")).select("s", "o")


@query("p2r_range_insert", f"SELECT DISTINCT o AS s, 'Buyer' AS o FROM ({facts_sql('placedBy')}) f")
def p2r(kb):
    return rules.on_range(one(kb, "placedBy", "range", "Buyer"), kb.triples("suppliedBy", "placedBy")).select("s", "o")


_WITHOUT = f"SELECT * FROM ({union_sql([facts_sql('placedBy'), ontology_sql()])}) t WHERE NOT (s = 'placedBy' AND p = 'sp')"
_WITH = union_sql([facts_sql("placedBy"), ontology_sql()])


@query("p3_sp_insert", rules_sql(_WITH) + f""", older AS (SELECT DISTINCT s, p, o FROM ({_WITHOUT}) t)
SELECT * FROM (SELECT s, p, o FROM inherited WHERE p IN ('involvesParty', 'relatedTo') UNION SELECT a, 'sp', b FROM spc WHERE a = 'placedBy'
UNION SELECT 'placedBy', 'domain', o FROM kb WHERE p = 'domain' AND s IN ('involvesParty', 'relatedTo') UNION SELECT 'placedBy', 'range', o FROM kb WHERE p = 'range' AND s IN ('involvesParty', 'relatedTo')) q""")
def p3(kb):
    older = kb.triples("placedBy").unionByName(kb.ontology()).where("NOT (s = 'placedBy' AND p = 'sp')")
    return rules.on_subproperty(one(kb, "placedBy", "sp", "involvesParty"), older)


@query("p4_sc_insert", rules_sql(union_sql([types_sql("part"), ontology_sql()])) + """
SELECT a AS s, 'sc' AS p, b AS o FROM scc WHERE b = 'Thing' AND (a = 'Product' OR a IN (SELECT a FROM scc WHERE b = 'Product'))
UNION SELECT k.s, 'type', 'Thing' FROM kb k WHERE k.p = 'type' AND (k.o = 'Product' OR k.o IN (SELECT a FROM scc WHERE b = 'Product'))
UNION SELECT k.s, k.p, 'Thing' FROM kb k WHERE k.p IN ('domain', 'range') AND (k.o = 'Product' OR k.o IN (SELECT a FROM scc WHERE b = 'Product'))""")
def p4(kb):
    """The edge (Product sc Thing) arrives after all lower edges: both sides are paired."""
    older = kb.types("part").unionByName(kb.ontology()).where("NOT (s = 'Product' AND p = 'sc')")
    return rules.on_subclass(one(kb, "Product", "sc", "Thing"), older)


@query("p5_type_insert", rules_sql(union_sql([types_sql("events"), ontology_sql()])) + "SELECT DISTINCT k.s, 'type' AS p, b AS o FROM kb k JOIN scc ON k.o = a WHERE k.p = 'type'")
def p5(kb):
    return rules.on_type(kb.types("events"), kb.ontology())


@query("p7b_fact_inherit", rules_sql(union_sql([NEW_FACTS, ontology_sql()])) + "SELECT DISTINCT s, p, o FROM inherited")
def p7b(kb):
    return rules.on_fact_inherit(facts_delta(kb), kb.ontology())


@query("px_domain_insert", rules_sql(union_sql([ontology_sql(), "SELECT 'relatedTo' AS s, 'domain' AS p, 'Document' AS o, 'iri' AS o_kind"])) + """
SELECT x.q AS s, 'domain' AS p, y.c AS o FROM (SELECT 'relatedTo' AS q UNION SELECT a FROM spc WHERE b = 'relatedTo') x, (SELECT 'Document' AS c UNION SELECT b FROM scc WHERE a = 'Document') y""")
def px(kb):
    return rules.on_domain_up(one(kb, "relatedTo", "domain", "Document"), kb.ontology())


@query("p11b_late_edge", rules_sql(ontology_sql()) + "SELECT a AS below, b AS above FROM scc WHERE b IN ('Thing', 'Agent') AND (a = 'Party' OR a IN (SELECT a FROM scc WHERE b = 'Party'))")
def p11b(kb):
    older = kb.ontology().where("NOT (s = 'Party' AND p = 'sc')")
    return rules.new_pairs(one(kb, "Party", "sc", "Agent"), older, "sc")


@query("p12_incremental", rules_sql(union_sql([NEW_FACTS, ontology_sql()])) + f""", before AS (SELECT 1) SELECT s, p, o FROM allt WHERE s LIKE 'o:%' OR o LIKE 'c:%' OR s LIKE 'c:%'""")
def p12(kb):
    """What new facts add to a closed schema equals the difference of the two closures."""
    closed = materialise(rules.materialize(kb.ontology()).withColumn("o_kind", F.lit("iri")))
    return rules.on_insert(facts_delta(kb), closed)


HELD = facts_sql("placedBy", "suppliedBy", "containsPart")
_LESS = f"SELECT * FROM ({union_sql([HELD, ontology_sql('fixed')])}) t WHERE NOT (s = 'suppliedBy' AND p = 'sp')"
_CLOSED: dict[tuple[str, str], tuple[str, str]] = {}


def stored(kb, name, asserted):
    """The asserted triples and their closure as tables, written once a session and directory: what deletions and updates work on."""
    key = (kb.fingerprint(), name)
    if key not in _CLOSED or not all(map(kb.there, _CLOSED[key])):
        paths = shared_path(kb.spark, f"{name}-asserted"), shared_path(kb.spark, f"{name}-closed")
        asserted().select("s", "p", "o", "o_kind").write.parquet(paths[0])
        rules.materialize(kb.spark.read.parquet(paths[0])).write.parquet(paths[1])
        _CLOSED[key] = paths
    return tuple(kb.spark.read.parquet(p) for p in _CLOSED[key])


@query("p6_delete_sp", rules_sql(_LESS) + "SELECT s, p, o FROM allt")
def p6(kb):
    """Without (suppliedBy sp involvesParty), other support stays: by placedBy, and by what was asserted."""
    asserted, closed = stored(kb, "held", lambda: kb.triples("placedBy", "suppliedBy", "containsPart").unionByName(kb.ontology("fixed")))
    return rules.delete(asserted, one(kb, "suppliedBy", "sp", "involvesParty"), closed)


@query("p6_delete_sp_one_sided", f"""WITH kb AS (SELECT DISTINCT s, p, o FROM ({union_sql([HELD, ontology_sql('fixed')])}) t UNION SELECT s, 'involvesParty', o FROM ({HELD}) f WHERE p IN ('placedBy', 'suppliedBy')),
lost AS (SELECT s, o FROM ({HELD}) f WHERE p = 'suppliedBy' EXCEPT SELECT k.s, k.o FROM kb k JOIN kb g ON g.p = 'sp' AND g.o = 'involvesParty' AND g.s <> 'suppliedBy' AND g.s = k.p)
SELECT * FROM kb WHERE NOT (p IN ('involvesParty', 'relatedTo') AND EXISTS (SELECT 1 FROM lost l WHERE l.s = kb.s AND l.o = kb.o)) AND NOT (s = 'suppliedBy' AND p = 'sp')""")
def p6_one_sided(kb):
    facts = kb.triples("placedBy", "suppliedBy", "containsPart")
    derived = facts.where("p IN ('placedBy', 'suppliedBy')").withColumn("p", F.lit("involvesParty"))
    closed = materialise(facts.unionByName(derived).unionByName(kb.ontology("fixed")).distinct())
    return rules.delete_subproperty(closed, "suppliedBy", "involvesParty", "one_sided")


_EVEN = "(o LIKE '%0' OR o LIKE '%2' OR o LIKE '%4' OR o LIKE '%6' OR o LIKE '%8')"
_GONE = "s LIKE 'o:%00'"
_SUP = facts_sql("suppliedBy")
_SECOND = f"SELECT s, 'deliveredBy' AS p, o, o_kind FROM ({_SUP}) f WHERE {_EVEN}"
_EXTRA = "SELECT 'deliveredBy' AS s, 'sp' AS p, 'involvesParty' AS o, 'iri' AS o_kind"


def delivered(kb):
    facts = kb.triples("suppliedBy")
    return facts.unionByName(facts.where(_EVEN).withColumn("p", F.lit("deliveredBy"))).unionByName(kb.ontology("fixed")).unionByName(one(kb, "deliveredBy", "sp", "involvesParty"))


@query("p6f_delete_fact", rules_sql(union_sql([f"SELECT * FROM ({_SUP}) f WHERE NOT ({_GONE})", _SECOND, ontology_sql("fixed"), _EXTRA])) + "SELECT s, p, o FROM allt")
def p6f(kb):
    """Facts go, and what they derived goes unless another property still gives it."""
    asserted, closed = stored(kb, "delivered", lambda: delivered(kb))
    return rules.delete(asserted, asserted.where(f"p = 'suppliedBy' AND {_GONE}"), closed)


_MOVED = "s LIKE 'c:%' AND (s = 'c:0' OR s LIKE '%00' OR s LIKE '%50')"
_BASED = facts_sql("basedIn")


def based(kb):
    return stored(kb, "based", lambda: kb.triples("basedIn").unionByName(kb.ontology("fixed")))


@query("p6x_delete_any", rules_sql(union_sql([f"SELECT * FROM ({_BASED}) f WHERE NOT ({_MOVED})", ontology_sql("fixed")])) + "SELECT s, p, o FROM allt")
def p6x(kb):
    asserted, closed = based(kb)
    return rules.delete(asserted, asserted.where(f"p = 'basedIn' AND {_MOVED}"), closed)


@query("p8_update", rules_sql(union_sql([f"SELECT s, p, CASE WHEN {_MOVED} THEN 'n:7' ELSE o END AS o, o_kind FROM ({_BASED}) f", ontology_sql("fixed")])) + "SELECT s, p, o FROM allt")
def p8(kb):
    asserted, closed = based(kb)
    old = asserted.where(f"p = 'basedIn' AND {_MOVED}")
    return rules.update(asserted, old, old.withColumn("o", F.lit("n:7")), closed)
