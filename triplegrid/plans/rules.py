"""Forward chaining of ten RDFS rules, set at a time: whole batches, insertions, deletions and updates.

The batch order needs no fixpoint over facts: close sp and sc, compose domain and range with both closures, then one pass over the
facts and one over the types, and a single distinct.  The schema tables are written first, so the planner knows their size: small ones
are broadcast by its own threshold and facts are not shuffled before the distinct; large ones are joined by shuffle.
That order is complete unless schema triples speak about the vocabulary itself; ``materialize`` then repeats it until nothing is new.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DOMAIN, RANGE, SC, SCHEMA_PREDICATES, SP, TYPE, VOCABULARY
from ..operators import label
from ..operators.checkpoints import materialise

RULES = ("domain", "range", "sp_chain", "inherit", "types", "sc_chain", "domain_up", "range_up", "domain_down", "range_down")


def spo(df: DataFrame, s, p, o) -> DataFrame:
    return df.select(*[(F.col(x) if isinstance(x, str) else x).alias(n) for x, n in zip((s, p, o), "spo", strict=True)])


def edges(triples: DataFrame, p: str) -> DataFrame:
    return triples.where(F.col("p") == p).select("p", F.col("s").alias("src"), F.col("o").alias("dst"))


def closure(triples: DataFrame, p: str, scheme: str = "interval", orient: str = "down") -> DataFrame:
    """(below, above) of one transitive predicate, by labels or by the iterative baseline."""
    e = edges(triples, p)
    if scheme == "iterative":
        return label.iterative(e)[0]
    if scheme == "prefix":
        out = label.closure_prefix(label.prefix(e, orient), orient)
    else:
        out = label.closure_interval(materialise(label.interval(e, orient)), orient)
    return materialise(out.select("below", "above"))


def reflexive(closed: DataFrame, nodes: DataFrame) -> DataFrame:
    """``closed`` and every node of ``nodes`` (node) above itself."""
    return closed.unionByName(nodes.select(F.col("node").alias("below"), F.col("node").alias("above"))).distinct()


@dataclass
class Schema:
    """Closed schema: sp and sc (below, above), domain and range (p, c)."""

    sp: DataFrame
    sc: DataFrame
    domain: DataFrame
    range: DataFrame


def compose(triples: DataFrame, p: str, sp: DataFrame, sc: DataFrame, up: bool = True, down: bool = True) -> DataFrame:
    """Domain or range with everything it moves to: up the classes, down the properties."""
    own = triples.where(F.col("p") == p).select(F.col("s").alias("q"), F.col("o").alias("c"))
    if up:
        own = own.unionByName(own.join(sc, own.c == sc.below).select("q", F.col("above").alias("c")))
    if down:
        own = own.unionByName(own.join(sp, own.q == sp.above).select(F.col("below").alias("q"), "c"))
    return own.select(F.col("q").alias("p"), "c").distinct()


def schema_of(triples: DataFrame, rules=RULES, scheme: str = "interval") -> Schema:
    known = materialise(triples.where(F.col("p").isin(*SCHEMA_PREDICATES)).select("s", "p", "o"))
    none = lambda p: known.where(F.col("p") == p).select(F.col("s").alias("below"), F.col("o").alias("above")).distinct()
    sp = closure(known, SP, scheme) if "sp_chain" in rules else none(SP)
    sc = closure(known, SC, scheme) if "sc_chain" in rules else none(SC)
    dom = materialise(compose(known, DOMAIN, sp, sc, "domain_up" in rules, "domain_down" in rules))
    ran = materialise(compose(known, RANGE, sp, sc, "range_up" in rules, "range_down" in rules))
    return Schema(sp, sc, dom, ran)


def facts_of(triples: DataFrame) -> DataFrame:
    return triples.where(~F.col("p").isin(*VOCABULARY))


def inherit(facts: DataFrame, sp: DataFrame) -> DataFrame:
    """A fact holds for every property above its own."""
    out = facts.join(sp, facts.p == sp.below)
    return out.select("s", F.col("above").alias("p"), "o", "o_kind")


def typed(facts: DataFrame, schema: Schema, rules=RULES, literals: bool = False) -> DataFrame:
    """Types of subjects by domains, of objects by ranges; literals get none unless asked for."""
    by_domain = spo(facts.join(schema.domain, "p"), "s", F.lit(TYPE), "c")
    ranged = facts if literals else facts.where("o_kind = 'iri'")
    by_range = spo(ranged.join(schema.range, "p"), "o", F.lit(TYPE), "c")
    out = [d for d, r in ((by_domain, "domain"), (by_range, "range")) if r in rules]
    return out[0].unionByName(out[1]) if len(out) == 2 else out[0] if out else by_domain.limit(0)


def lifted(types: DataFrame, sc: DataFrame) -> DataFrame:
    """A member of a class is one of every class above it."""
    return spo(types.where(F.col("p") == TYPE).join(sc, F.col("o") == sc.below), "s", "p", "above")


def schema_triples(schema: Schema) -> DataFrame:
    out = spo(schema.sp, "below", F.lit(SP), "above").unionByName(spo(schema.sc, "below", F.lit(SC), "above"))
    return out.unionByName(spo(schema.domain, "p", F.lit(DOMAIN), "c")).unionByName(spo(schema.range, "p", F.lit(RANGE), "c"))


def derived(triples: DataFrame, rules=RULES, scheme: str = "interval", literals: bool = False, schema: Schema | None = None) -> DataFrame:
    """One pass of the batch order, duplicates included."""
    schema = schema or schema_of(triples, rules, scheme)
    facts = facts_of(triples)
    more = inherit(facts, schema.sp) if "inherit" in rules else facts.limit(0)
    # domain and range already hold for the properties below, so the facts themselves carry all types
    sources = facts if "domain_down" in rules and "range_down" in rules and "inherit" in rules else facts.unionByName(more.select(facts.columns))
    types = triples.where(F.col("p") == TYPE).select("s", "p", "o").unionByName(typed(sources, schema, rules, literals))
    if "types" in rules:
        types = types.unionByName(lifted(types, schema.sc))
    return more.select("s", "p", "o").unionByName(types).unionByName(schema_triples(schema))


def is_stratified(triples: DataFrame) -> bool:
    """Whether no schema triple speaks about the vocabulary, so that one pass is complete."""
    odd = ((F.col("p") == SP) & F.col("o").isin(*VOCABULARY)) | (F.col("p").isin(SP, DOMAIN, RANGE) & F.col("s").isin(*VOCABULARY))
    return triples.where(odd).isEmpty()


def materialize(triples: DataFrame, rules=RULES, scheme: str = "interval", literals: bool = False, dedup: bool = True) -> DataFrame:
    """(s, p, o): the triples and all that the rules derive from them."""
    out = triples.select("s", "p", "o").unionByName(derived(triples, rules, scheme, literals))
    out = out.distinct() if dedup else out
    if is_stratified(triples):
        return out
    now = materialise(out.distinct())
    while True:
        again = now.select("s", "p", "o", F.lit("iri").alias("o_kind")).join(triples.select("s", "p", "o", F.col("o_kind").alias("k")), ["s", "p", "o"], "left").select("s", "p", "o", F.coalesce("k", "o_kind").alias("o_kind"))
        new = materialise(again.select("s", "p", "o").unionByName(derived(again, rules, scheme, literals)).distinct())
        if new.count() == now.count():
            return new
        now = new


# insertion: what new triples add to a closed kb; all results are (s, p, o)


def _above(sc_or_sp: DataFrame, start: DataFrame) -> DataFrame:
    """(start, above) with the start itself."""
    strict = start.join(sc_or_sp, start.x == sc_or_sp.below).select("x", "above")
    return strict.unionByName(start.select("x", F.col("x").alias("above"))).distinct()


def _of(df: DataFrame, p: str) -> DataFrame:
    return df.where(F.col("p") == p)


def on_fact_types(delta: DataFrame, kb: DataFrame) -> DataFrame:
    """New facts: types by the domains and ranges of their properties."""
    dom, ran = (_of(kb, p).select(F.col("s").alias("p"), F.col("o").alias("c")) for p in (DOMAIN, RANGE))
    facts = facts_of(delta)
    return spo(facts.join(dom, "p"), "s", F.lit(TYPE), "c").unionByName(spo(facts.where("o_kind = 'iri'").join(ran, "p"), "o", F.lit(TYPE), "c")).distinct()


def on_domain(delta: DataFrame, kb: DataFrame) -> DataFrame:
    """New domains: types of the subjects of their properties' facts."""
    new = _of(delta, DOMAIN).select(F.col("s").alias("p"), F.col("o").alias("c"))
    return spo(facts_of(kb).join(new, "p"), "s", F.lit(TYPE), "c").distinct()


def on_range(delta: DataFrame, kb: DataFrame) -> DataFrame:
    new = _of(delta, RANGE).select(F.col("s").alias("p"), F.col("o").alias("c"))
    return spo(facts_of(kb).where("o_kind = 'iri'").join(new, "p"), "o", F.lit(TYPE), "c").distinct()


def new_pairs(delta: DataFrame, kb: DataFrame, p: str, symmetric: bool = True) -> DataFrame:
    """(below, above) pairs that new edges make: below-or-self of the subject with above-or-self of the object.

    One-sided, only the subject itself is paired, so edges that arrive after lower ones lose the pairs of those.
    """
    every = _of(kb, p).select("s", "p", "o").unionByName(_of(delta, p).select("s", "p", "o")).distinct()
    closed = closure(every, p)
    new = _of(delta, p).select(F.col("s").alias("b"), F.col("o").alias("x"))
    pairs = new.join(_above(closed, new.select("x").distinct()), "x").select("b", "above")
    if symmetric:
        under = closed.select(F.col("below").alias("u"), F.col("above").alias("b2"))
        pairs = pairs.unionByName(pairs.join(under, pairs.b == under.b2).select(F.col("u").alias("b"), "above"))
    return pairs.select(F.col("b").alias("below"), "above").distinct()


def on_subproperty(delta: DataFrame, kb: DataFrame, symmetric: bool = True) -> DataFrame:
    """New sp edges: longer chains, inherited facts, domains and ranges that move down."""
    pairs = materialise(new_pairs(delta, kb, SP, symmetric))
    out = spo(pairs, "below", F.lit(SP), "above").unionByName(inherit(facts_of(kb), pairs).select("s", "p", "o"))
    for p in (DOMAIN, RANGE):
        own = _of(kb, p)
        out = out.unionByName(spo(own.join(pairs, own.s == pairs.above), "below", "p", "o"))
    return out.distinct()


def on_subclass(delta: DataFrame, kb: DataFrame, symmetric: bool = True) -> DataFrame:
    """New sc edges: longer chains, lifted types, domains and ranges that move up."""
    pairs = materialise(new_pairs(delta, kb, SC, symmetric))
    out = spo(pairs, "below", F.lit(SC), "above")
    for p in (TYPE, DOMAIN, RANGE):
        own = _of(kb, p)
        out = out.unionByName(spo(own.join(pairs, own.o == pairs.below), "s", "p", "above"))
    return out.distinct()


def on_type(delta: DataFrame, kb: DataFrame) -> DataFrame:
    return lifted(delta, closure(kb.select("s", "p", "o"), SC)).distinct()


def on_fact_inherit(delta: DataFrame, kb: DataFrame) -> DataFrame:
    return inherit(facts_of(delta), closure(kb.select("s", "p", "o"), SP)).select("s", "p", "o").distinct()


def on_domain_up(delta: DataFrame, kb: DataFrame, p: str = DOMAIN) -> DataFrame:
    """New domains (or ranges) move up the classes and down the properties."""
    triples = kb.select("s", "p", "o")
    return spo(compose(delta, p, closure(triples, SP), closure(triples, SC)), "p", F.lit(p), "c")


def on_insert(delta: DataFrame, kb: DataFrame) -> DataFrame:
    """What ``materialize`` would add for ``delta`` to the closed ``kb``: work grows with the delta, not with the kb."""
    state = State.of(kb.select("s", "p", "o", "o_kind"), kb.select("s", "p", "o"))
    return gained(state, delta)[0]


# deletion


def delete_subproperty(kb: DataFrame, alpha: str, beta: str, mode: str = "exact", asserted: DataFrame | None = None) -> DataFrame:
    """The closed kb without (alpha sp beta) and what it alone supported.

    ``one_sided`` looks for support only among the other properties directly below beta and forgets which triples were asserted;
    ``exact`` does both right, and is the general deletion.
    """
    gone = kb.where((F.col("s") == alpha) & (F.col("p") == SP) & (F.col("o") == beta)).select("s", "p", "o")
    if mode == "exact":
        if asserted is None:
            raise ValueError("exact deletion needs the asserted triples")
        return delete(asserted, gone)
    sp = closure(kb.select("s", "p", "o"), SP)
    above = sp.where(F.col("below") == beta).select(F.col("above").alias("q")).unionByName(kb.sparkSession.createDataFrame([(beta,)], "q string")).distinct()
    facts = kb.where(F.col("p") == alpha).select("s", "o")
    others = kb.where((F.col("p") == SP) & (F.col("o") == beta) & (F.col("s") != alpha)).select(F.col("s").alias("p"))
    backed = kb.join(others, "p", "left_semi").select("s", "o").distinct()
    lost = facts.join(backed, ["s", "o"], "left_anti").crossJoin(above).select("s", F.col("q").alias("p"), "o")
    return kb.select("s", "p", "o").join(lost.unionByName(gone), ["s", "p", "o"], "left_anti")


@dataclass
class State:
    """A closed knowledge base: what was asserted (s, p, o, o_kind), its closed schema, and the closure (s, p, o)."""

    asserted: DataFrame
    schema: Schema
    closed: DataFrame

    @classmethod
    def of(cls, asserted: DataFrame, closed: DataFrame | None = None) -> State:
        if closed is None:
            closed = materialise(materialize(asserted))
        known = materialise(closed.where(F.col("p").isin(*SCHEMA_PREDICATES)))
        pairs = lambda p, a, b: known.where(F.col("p") == p).select(F.col("s").alias(a), F.col("o").alias(b))
        return cls(asserted, Schema(pairs(SP, "below", "above"), pairs(SC, "below", "above"), pairs(DOMAIN, "p", "c"), pairs(RANGE, "p", "c")), closed)


KEY = ["s", "p", "o"]


def _less(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.join(b, a.columns, "left_anti")


def difference(a: Schema, b: Schema) -> Schema:
    """What ``a`` has and ``b`` has not, written: the joins that follow see how small it is."""
    return Schema(*[materialise(_less(x, y)) for x, y in ((a.sp, b.sp), (a.sc, b.sc), (a.domain, b.domain), (a.range, b.range))])


def heads(facts: DataFrame, types: DataFrame, schema: Schema) -> DataFrame:
    """All facts and types that closed schema rows derive from asserted facts and types in one step each."""
    out = inherit(facts, schema.sp).select(*KEY).unionByName(typed(facts, schema))
    return out.unionByName(lifted(types, schema.sc))


def _split(triples: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    return facts_of(triples), triples.where(F.col("p") == TYPE), triples.where(F.col("p").isin(*SCHEMA_PREDICATES))


def predicates(triples: DataFrame) -> list[str]:
    return [r.p for r in triples.select("p").distinct().collect()]


def within(triples: DataFrame, ps: list[str], inside: bool = True) -> DataFrame:
    """Those triples whose predicate is one of ``ps``, or those whose is not."""
    found = F.coalesce(F.col("p").isin(ps), F.lit(False))
    return triples.where(found if inside else ~found)


def without(triples: DataFrame, removed: DataFrame) -> DataFrame:
    """``triples`` less ``removed``: those of predicates that lose none are not compared, so they are not shuffled."""
    ps = predicates(removed)
    return within(triples, ps, False).unionByName(within(triples, ps).join(removed, KEY, "left_anti").select(triples.columns))


def lost(state: State, gone: DataFrame) -> tuple[DataFrame, State]:
    """The triples of the closure that fall with ``gone``, and what is left of assertions and schema.

    Doubtful are the heads of deleted facts and types, and the heads that lost schema rows gave.  Of those stay the asserted ones and the ones
    that what is left derives; premises are looked up only for subjects and objects of doubtful heads, and only under predicates that can give such heads.  The schema is small and closed anew.
    """
    gone = materialise(state.asserted.join(gone.select(*KEY), KEY, "left_semi"))
    kept = state.asserted.join(gone.select(*KEY), KEY, "left_anti")
    facts, types, schema = _split(kept)
    gone_facts, gone_types, gone_schema = _split(gone)
    doubtful = heads(gone_facts, gone_types, state.schema).unionByName(gone.where(~F.col("p").isin(*SCHEMA_PREDICATES)).select(*KEY))
    after, removed = state.schema, None
    if not gone_schema.isEmpty():
        after = schema_of(schema)
        off = difference(state.schema, after)
        doubtful = doubtful.unionByName(heads(facts, types, off))
        removed = schema_triples(off)
    doubtful = materialise(doubtful.distinct())
    ps = predicates(doubtful)
    doubtful = doubtful.join(within(kept, ps).join(doubtful, KEY, "left_semi").select(*KEY), KEY, "left_anti")
    of_facts, of_types = doubtful.where(F.col("p") != TYPE), doubtful.where(F.col("p") == TYPE).select("s").distinct()
    ends = of_facts.select("s", "o").distinct()
    below = [r.below for r in after.sp.where(F.col("above").isin(ps)).select("below").distinct().collect()]
    again = inherit(within(facts, below).join(ends, ["s", "o"], "left_semi").select("s", "p", "o", "o_kind"), after.sp).select(*KEY)
    if TYPE in ps:
        again = again.unionByName(typed_again(facts, types, of_types, after))
    fallen = doubtful.join(doubtful.join(again, KEY, "left_semi"), KEY, "left_anti").select(*KEY)
    removed = materialise(fallen if removed is None else fallen.unionByName(removed))
    return removed, State(kept, after, without(state.closed, removed))


def typed_again(facts: DataFrame, types: DataFrame, of_types: DataFrame, after: Schema) -> DataFrame:
    """Types of the subjects ``of_types`` (s) that facts and types give under the schema ``after``."""
    about, at = facts.join(of_types, "s", "left_semi"), facts.join(of_types.withColumnRenamed("s", "o"), "o", "left_semi").select(facts.columns)
    return typed(about, after, ("domain",)).unionByName(typed(at, after, ("range",))).unionByName(lifted(types.join(of_types, "s", "left_semi"), after.sc))


def gained(state: State, new: DataFrame) -> tuple[DataFrame, State]:
    """The triples that ``new`` adds to the closure, and the state with them."""
    new = materialise(new.select("s", "p", "o", "o_kind"))
    facts, types, schema = _split(new)
    asserted = state.asserted.unionByName(new)
    if not (is_stratified(new) and is_stratified(state.asserted)):
        every = materialise(materialize(asserted))
        return every.join(state.closed.select(*KEY), KEY, "left_anti"), State.of(asserted, every)
    after = state.schema
    out = new.select(*KEY)
    if not schema.isEmpty():
        old_facts, old_types, _ = _split(state.asserted)
        after = schema_of(schema_triples(state.schema).unionByName(schema.select(*KEY)))
        more = difference(after, state.schema)
        out = out.unionByName(schema_triples(more)).unionByName(heads(old_facts, old_types, more))
    out = materialise(out.unionByName(heads(facts, types, after)).distinct())
    known = state.closed.select(*KEY).join(out, KEY, "left_semi")  # the small side is the one that is looked up
    added = materialise(out.join(known, KEY, "left_anti"))
    return added, State(asserted, after, state.closed.select(*KEY).unionByName(added))


def delete(asserted: DataFrame, gone: DataFrame, closed: DataFrame | None = None) -> DataFrame:
    """The closure of ``asserted`` without ``gone``; ``closed`` is the closure of ``asserted`` where it is at hand."""
    if not is_stratified(asserted):
        return materialize(asserted.join(gone.select(*KEY), KEY, "left_anti"))
    return lost(State.of(asserted, closed), gone)[1].closed.select(*KEY)


def update(asserted: DataFrame, old: DataFrame, new: DataFrame, closed: DataFrame | None = None) -> DataFrame:
    """A deletion of the old triples, then an insertion of the new ones."""
    if not is_stratified(asserted):
        return materialize(asserted.join(old.select(*KEY), KEY, "left_anti").select("s", "p", "o", "o_kind").unionByName(new.select("s", "p", "o", "o_kind")))
    return gained(lost(State.of(asserted, closed), old)[1], new)[1].closed.select(*KEY)
