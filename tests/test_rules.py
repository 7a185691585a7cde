import random

from brute import VOCABULARY, fixpoint

from triplegrid.plans import rules

KB = "s string, p string, o string, o_kind string"


def frame(spark, triples):
    return spark.createDataFrame([(*t, "iri") for t in triples], KB)


def as_set(df):
    return {(r.s, r.p, r.o) for r in df.collect()}


CASES = [
    ([("a", "domain", "x"), ("u", "a", "v"), ("a", "range", "z")], {("u", "type", "x"), ("v", "type", "z")}),
    ([("a", "sp", "b"), ("b", "sp", "ze"), ("ze", "sp", "xi"), ("u", "b", "v")], {("a", "sp", "ze"), ("a", "sp", "xi"), ("b", "sp", "xi"), ("u", "ze", "v"), ("u", "xi", "v")}),
    ([("u", "sc", "v"), ("v", "sc", "w"), ("w", "sc", "y"), ("x", "type", "w")], {("u", "sc", "w"), ("u", "sc", "y"), ("v", "sc", "y"), ("x", "type", "y")}),
    ([("a", "domain", "u"), ("u", "sc", "v"), ("v", "sc", "w"), ("b", "range", "v")], {("a", "domain", "v"), ("a", "domain", "w"), ("b", "range", "w"), ("u", "sc", "w")}),
    ([("a", "domain", "u"), ("b", "sp", "a"), ("ze", "sp", "b"), ("a", "range", "v")], {("b", "domain", "u"), ("ze", "domain", "u"), ("b", "range", "v"), ("ze", "range", "v"), ("ze", "sp", "a")}),
]


def test_worked_examples(spark):
    for given, derived in CASES:
        assert as_set(rules.materialize(frame(spark, given))) == set(given) | derived


def test_random_schemas_equal_the_naive_fixpoint(spark):
    for seed in range(4):
        r = random.Random(seed)
        names, classes = [f"p{i}" for i in range(4)], [f"C{i}" for i in range(5)]
        triples = {(r.choice(names), "sp", r.choice(names)) for _ in range(4)} | {(r.choice(classes), "sc", r.choice(classes)) for _ in range(5)}
        triples |= {(r.choice(names), r.choice(["domain", "range"]), r.choice(classes)) for _ in range(3)}
        triples |= {(f"i{r.randrange(5)}", r.choice(names), f"i{r.randrange(5)}") for _ in range(5)} | {(f"i{r.randrange(5)}", "type", r.choice(classes)) for _ in range(3)}
        for scheme in ("interval", "iterative") if seed else ("prefix",):
            assert as_set(rules.materialize(frame(spark, triples), scheme=scheme)) == fixpoint(triples)


def test_rules_about_the_vocabulary_need_a_fixpoint(spark):
    given = {("p", "sp", "sc"), ("A", "p", "B"), ("x", "type", "A")}
    assert not rules.is_stratified(frame(spark, given))
    assert {("A", "sc", "B"), ("x", "type", "B")} <= as_set(rules.materialize(frame(spark, given)))


def test_insertion_order_matters_only_one_sided(spark):
    edges = [("u", "sc", "v"), ("v", "sc", "w"), ("w", "sc", "y")]
    want = fixpoint(set(edges))
    orders = [edges, edges[::-1], [edges[1], edges[0], edges[2]]]

    def arrive(order, symmetric):
        known = set()
        for e in order:
            closed = frame(spark, known or [("q", "sc", "q2")])
            known |= {e} | as_set(rules.on_subclass(frame(spark, [e]), closed, symmetric)) - {("q", "sc", "q2")}
        return known

    assert all(arrive(order, True) == want for order in orders)
    assert [arrive(order, False) == want for order in orders] == [False, True, False]


def test_deletion_keeps_what_has_other_support(spark):
    given = [("a", "sp", "b"), ("u", "a", "v"), ("u", "g", "v"), ("g", "sp", "b")]
    kb = frame(spark, given)
    for gone in ([given[0]], [given[1]]):
        assert ("u", "b", "v") in as_set(rules.delete(kb, frame(spark, gone)))
    both = as_set(rules.delete(kb, frame(spark, [given[0], given[3]])))
    assert both == fixpoint(set(given) - {given[0], given[3]})


def test_deltas_equal_the_naive_fixpoint(spark):
    """Deletions and updates of facts, types and schema triples, on random schemas with cycles."""
    for seed in (1, 2):
        r = random.Random(seed)
        names, classes = [f"p{i}" for i in range(4)], [f"C{i}" for i in range(5)]
        triples = {(r.choice(names), "sp", r.choice(names)) for _ in range(5)} | {(r.choice(classes), "sc", r.choice(classes)) for _ in range(6)}
        triples |= {(r.choice(names), r.choice(["domain", "range"]), r.choice(classes)) for _ in range(4)}
        triples |= {(f"i{r.randrange(5)}", r.choice(names), f"i{r.randrange(5)}") for _ in range(9)} | {(f"i{r.randrange(5)}", "type", r.choice(classes)) for _ in range(4)}
        gone = set(r.sample(sorted(triples), 6))
        new = {("i0", "p1", "i9"), ("p2", "sp", "p3"), ("C0", "sc", "C4"), ("i7", "type", "C1")}
        kb = frame(spark, sorted(triples)).cache()
        assert as_set(rules.delete(kb, frame(spark, gone))) == fixpoint(triples - gone)
        assert as_set(rules.update(kb, frame(spark, gone), frame(spark, new))) == fixpoint((triples - gone) | new)


def test_one_sided_deletion_forgets_assertions(spark):
    given = [("a", "sp", "b"), ("u", "a", "v"), ("u", "b", "v")]
    kb = frame(spark, given)
    assert ("u", "b", "v") in as_set(rules.delete_subproperty(kb, "a", "b", "exact", kb))
    assert ("u", "b", "v") not in as_set(rules.delete_subproperty(kb, "a", "b", "one_sided"))


def test_literals_are_not_typed_unless_asked(spark):
    kb = spark.createDataFrame([("r", "range", "C", "iri"), ("x", "r", "1999", "lit")], KB)
    assert ("1999", "type", "C") not in as_set(rules.materialize(kb))
    assert ("1999", "type", "C") in as_set(rules.materialize(kb, literals=True))
    assert {"type"} <= VOCABULARY
