"""Personal data by weak supervision: labelers vote on candidate spans, expectation-maximisation weighs them.

1. ``candidates``: one narrow projection finds, per text and kind, every base span and looser candidates (spelt-out
   addresses, phone numbers without a country code, shorter card numbers, eight-part addresses).  Each candidate
   carries the votes of its labelers (regex, gazetteer, context) as a string of ``+``, ``-`` and ``0`` and its features as bits.
2. ``fit``: the corpus is reduced to counts per (kind, votes, features), at most ``MAX_PATTERNS`` rows by construction, whatever its
   size.  EM over the counts estimates how reliable each labeler is; its posteriors are the soft labels of a logistic span classifier.
3. ``decide``: base spans stay; another candidate is added where the classifier gives at least ``threshold`` and no
   base span of its kind overlaps it.

Offsets are code points, end exclusive.  Null and empty texts have no spans; null ids and repeated rows are kept
as they are, one row out for each row in.  Patterns use possessive groups, so no text can make them backtrack or recurse.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, materialise, need

KINDS = ("email", "ip", "card", "phone")
MAX_PATTERNS = 4 * 3**4 * 2**6
CHUNK = 256

# Patterns of the contract, written so that they run in linear time.
_LOCAL = r"[A-Za-z0-9._%+-]"
EMAIL = rf"(?:(?<!{_LOCAL})|\G){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[ -]?[0-9])++"
PHONE = r"\+[0-9][ ().0-9-]+[0-9]"
_PART = r"0*+(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]{1,2})"
IP_IN_RANGE = rf"^(?:0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]?[0-9]))(?:\.0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]?[0-9])){{3}}$"
# Looser patterns of the method.
SPELT_EMAIL = r"(?i)(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+ ?(?:\(at\)|\[at\]) ?[A-Za-z0-9-]{1,63}+(?: ?(?:\(dot\)|\[dot\]|\.) ?[A-Za-z0-9-]{1,63}+){1,8}+"
EIGHT_PART_IP = r"(?<![0-9A-Fa-f:])(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![0-9A-Fa-f:])"
LOCAL_PHONE = r"(?<![0-9+().-])(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9])"
# Gazetteers and context words.
TOP_DOMAINS = "com org net edu gov info io de fr es uk eu us ca au ch at it nl"
COUNTRY_CODES = r"^\+(?:1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])"
CARD_ISSUERS = r"^(?:4|5[1-5]|2[2-7]|3[47]|36|30|6(?:011|5))"
CONTEXT = {
    "email": r"(?i)(?:mail|contact|write|address|adresse|correo|reach)",
    "ip": r"(?i)(?:\bip\b|host|server|address|login|adresse|ping|from)",
    "card": r"(?i)(?:card|visa|credit|debit|karte|carte|tarjeta|pay)",
    "phone": r"(?i)(?:phone|tel\b|tel\.|call|mobile|fax|anruf|appel|llam)",
}
AGAINST = r"(?i)(?:version|isbn|issn|serial|order|ref\b|token|key|secret|hash|sha)"


NO_SPANS = "cast(array() AS array<struct<s: int, e: int, m: string>>)"


def located(text: Column, pattern: str) -> Column:
    """Leftmost non-overlapping matches as array<struct<s, e, m>>: gaps come from split, matches from extract.

    Offsets add up within chunks of ``CHUNK`` matches, and then the chunks': work grows with the matches, not with their square.
    """
    gaps = F.transform(F.split(text, pattern, -1), lambda g: F.length(g))
    matches = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    steps = F.filter(F.arrays_zip(gaps.alias("g"), matches.alias("m")), lambda x: x["m"].isNotNull())
    steps = F.transform(steps, lambda x: F.struct(x["g"].alias("g"), x["m"].alias("m")))
    none = F.expr(NO_SPANS)

    def add(acc, x):
        s = acc["at"] + x["g"]
        e = s + F.length(x["m"])
        return F.struct(e.alias("at"), F.concat(acc["out"], F.array(F.struct(s.alias("s"), e.alias("e"), x["m"].alias("m")))).alias("out"))

    def chunk(of, k):
        return F.aggregate(F.slice(of, k * CHUNK + 1, CHUNK), F.struct(F.lit(0).alias("at"), none.alias("out")), add)

    def starts(chunks):
        first = F.struct(F.lit(0).alias("at"), F.expr("cast(array() AS array<int>)").alias("out"))
        return F.aggregate(chunks, first, lambda acc, c: F.struct((acc["at"] + c["at"]).alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out")), lambda acc: acc["out"])

    def moved(chunks):
        return F.flatten(F.transform(F.arrays_zip(chunks.alias("c"), starts(chunks).alias("at")), lambda z: F.transform(z["c"]["out"], lambda x: F.struct((x["s"] + z["at"]).alias("s"), (x["e"] + z["at"]).alias("e"), x["m"].alias("m")))))

    def placed(of):
        return F.when(F.size(of) > 0, let(F.transform(F.sequence(F.lit(0), F.floor((F.size(of) - 1) / CHUNK).cast("int")), lambda k: chunk(of, k)), moved)).otherwise(none)

    return let(steps, placed)


def let(value: Column, use) -> Column:
    """``use(value)`` with the value computed once."""
    return F.element_at(F.transform(F.array(value), use), 1)


def digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Luhn's test of a string of digits, as an expression."""

    def worth(c, i):
        d = c.cast("int") * F.when(i % 2 == 1, 2).otherwise(1)
        return F.when(d > 9, d - 9).otherwise(d)

    return F.aggregate(F.transform(F.split(F.reverse(number), ""), worth), F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0))) % 10 == 0


def is_base(kind: str, m: Column) -> Column:
    n = F.length(digits(m))
    if kind == "ip":
        return F.rlike(m, F.lit(IP_IN_RANGE))
    if kind == "card":
        return F.when(n.between(16, 19), luhn(digits(m))).otherwise(False)
    if kind == "phone":
        return n.between(8, 15)
    return F.lit(True)


def passing(kind: str):
    return lambda x: is_base(kind, x["m"])


def apart_from(others: Column):
    """A test that a span overlaps none of the others."""
    return lambda x: ~F.exists(others, lambda o: (o["s"] < x["e"]) & (x["s"] < o["e"]))


def looser(kind: str, text: Column) -> Column:
    """Candidates beside the base spans."""
    if kind == "email":
        return F.when(F.rlike(text, F.lit(r"(?i)[(\[]at[)\]]")), located(text, SPELT_EMAIL))
    if kind == "ip":
        return F.when(F.contains(text, F.lit(":")), located(text, EIGHT_PART_IP))
    if kind == "phone":
        return F.when(F.rlike(text, F.lit("[0-9]{3}[ .-][0-9]{4}")), located(text, LOCAL_PHONE))
    short = lambda x: F.when(F.length(digits(x["m"])).between(13, 15), luhn(digits(x["m"]))).otherwise(False)
    return F.when(F.rlike(text, F.lit("[0-9]{2}")), F.filter(located(text, CARD), short))


def judged(kind: str, text: Column, spans: Column, base: bool) -> Column:
    """Votes and features of each span."""

    def one(x):
        m, before = x["m"], F.substring(text, F.greatest(x["s"] - 39, F.lit(1)), F.least(x["s"], F.lit(40)))
        after = F.substring(text, x["e"] + 1, 1)
        edge_l, edge_r = ~F.rlike(before, F.lit(r"[A-Za-z0-9@_]$")), ~F.rlike(after, F.lit(r"^[A-Za-z0-9@_]"))
        known = {
            "email": F.rlike(F.lower(m), F.lit(rf"\.(?:{'|'.join(TOP_DOMAINS.split())})$")) | F.rlike(F.lower(m), F.lit(r"[)\]] ?(?:com|org|net|de|fr|es)$")),
            "ip": ~F.rlike(m, F.lit(r"^(?:0|255)\.|^[0-9]\.[0-9]\.[0-9]\.[0-9]$")),
            "card": F.rlike(digits(m), F.lit(CARD_ISSUERS)),
            "phone": F.rlike(m, F.lit(COUNTRY_CODES)) | F.rlike(m, F.lit(r"^\(?[2-9][0-9]{2}")),
        }[kind]
        near, against = F.rlike(before, F.lit(CONTEXT[kind])), F.rlike(before, F.lit(AGAINST))
        sign = lambda yes, no: F.when(yes, "+").when(no, "-").otherwise("0")
        none = F.lit(False)
        votes = F.concat(F.lit("+" if base else "0"), sign(known, ~known), sign(near, against), sign(edge_l & edge_r, ~(edge_l & edge_r)))
        bits = F.concat(*[F.when(b, "1").otherwise("0") for b in (F.lit(base), known, near, against, edge_l & edge_r, F.length(m) > 20 if kind != "ip" else none)])
        return F.struct(F.lit(KINDS.index(kind)).alias("kind"), x["s"].alias("s"), x["e"].alias("e"), F.lit(base).alias("base"), votes.alias("votes"), bits.alias("bits"))

    return F.transform(spans, one)


def candidates(docs: DataFrame) -> DataFrame:
    """doc_id and spans: array<struct<kind, s, e, base, votes, bits>>, base spans first."""
    t = F.coalesce(F.col("text"), F.lit(""))
    docs = docs.select("doc_id", t.alias("_t"))
    text = F.col("_t")
    gate = {"email": F.contains(text, F.lit("@")), "ip": F.rlike(text, F.lit(r"[0-9]\.[0-9]")), "card": F.rlike(text, F.lit("[0-9]")), "phone": F.rlike(text, F.lit(r"\+[0-9]"))}
    pattern = {"email": EMAIL, "ip": IP, "card": CARD, "phone": PHONE}
    found = docs.select(
        "doc_id",
        "_t",
        *[F.when(gate[k], F.filter(located(text, pattern[k]), passing(k))).alias(f"b_{k}") for k in KINDS],
        *[looser(k, text).alias(f"l_{k}") for k in KINDS],
    )
    parts = []
    for k in KINDS:
        free = F.filter(F.col(f"l_{k}"), apart_from(F.coalesce(F.col(f"b_{k}"), F.expr(NO_SPANS))))
        parts += [judged(k, text, F.col(f"b_{k}"), True), judged(k, text, free, False)]
    none = F.expr("cast(array() AS array<struct<kind: int, s: int, e: int, base: boolean, votes: string, bits: string>>)")
    return found.select("doc_id", F.flatten(F.array(*[F.coalesce(p, none) for p in parts])).alias("spans"))


@dataclass
class Model:
    """Per kind: prior, labeler reliabilities (of + and - votes when they speak), weights and bias of the span classifier."""

    prior: dict[int, float] = field(default_factory=dict)
    right: dict[int, list[tuple[float, float]]] = field(default_factory=dict)
    weights: dict[int, list[float]] = field(default_factory=dict)


def fit(counts: list[tuple[int, str, str, int]], rounds: int = 40) -> Model:
    """EM over vote patterns, then a logistic classifier on their features.  ``counts``: (kind, votes, bits, n)."""
    model = Model()
    for kind in sorted({c[0] for c in counts}):
        rows = [(v, b, n) for k, v, b, n in counts if k == kind]
        labelers = range(len(rows[0][0]))
        prior, right = 0.7, [(0.8, 0.3) for _ in labelers]  # P(+ | personal, speaks), P(+ | not, speaks)
        soft: list[float] = []
        for _ in range(rounds):
            soft = []
            for votes, _, _ in rows:
                yes, no = math.log(prior), math.log(1 - prior)
                for j in labelers:
                    if votes[j] != "0":
                        a, b = right[j]
                        yes += math.log(a if votes[j] == "+" else 1 - a)
                        no += math.log(b if votes[j] == "+" else 1 - b)
                soft.append(1 / (1 + math.exp(min(50.0, no - yes))))
            total = sum(n for _, _, n in rows)
            prior = min(0.95, max(0.05, (sum(p * n for p, (_, _, n) in zip(soft, rows, strict=True)) + 2) / (total + 4)))
            for j in labelers:
                up = [0.0, 0.0]
                spoke = [0.0, 0.0]
                for p, (votes, _, n) in zip(soft, rows, strict=True):
                    if votes[j] != "0":
                        spoke = [spoke[0] + p * n, spoke[1] + (1 - p) * n]
                        if votes[j] == "+":
                            up = [up[0] + p * n, up[1] + (1 - p) * n]
                right[j] = (min(0.99, max(0.5, (up[0] + 8) / (spoke[0] + 10))), min(0.9, max(0.01, (up[1] + 3) / (spoke[1] + 10))))
        width = len(rows[0][1])
        w = [0.0] * (width + 1)
        total = sum(n for _, _, n in rows)
        for _ in range(300):
            grad = [0.01 * x for x in w]
            for p, (_, bits, n) in zip(soft, rows, strict=True):
                x = [1.0, *map(float, bits)]
                off = (1 / (1 + math.exp(-sum(a * b for a, b in zip(w, x, strict=True)))) - p) * n / total
                grad = [g + off * v for g, v in zip(grad, x, strict=True)]
            w = [a - 1.0 * g for a, g in zip(w, grad, strict=True)]
        model.prior[kind], model.right[kind], model.weights[kind] = prior, right, w
    return model


def probability(model: Model, x: Column) -> Column:
    out = F.lit(0.0)
    for kind, w in model.weights.items():
        z = F.lit(w[0])
        for i, a in enumerate(w[1:]):
            z = z + F.when(F.substring(x["bits"], i + 1, 1) == "1", float(a)).otherwise(0.0)
        out = F.when(x["kind"] == kind, 1 / (1 + F.exp(-z))).otherwise(out)
    return out


def find(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """doc_id, spans (accepted ones, with base flag and probability) and the same for other uses such as masking."""
    found = materialise(candidates(docs), "spans")
    patterns = found.select(F.explode("spans").alias("x")).groupBy("x.kind", "x.votes", "x.bits").count().limit(MAX_PATTERNS)
    model = fit([tuple(r) for r in patterns.collect()])
    scored = F.transform("spans", lambda x: F.struct(x["kind"].alias("kind"), x["s"].alias("s"), x["e"].alias("e"), x["base"].alias("base"), probability(model, x).alias("p")))
    return found.select("doc_id", F.array_sort(F.filter(scored, lambda x: x["base"] | (x["p"] >= threshold))).alias("spans"))


def told(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", F.element_at(names, x["kind"] + 1), x["s"].cast("string"), x["e"].cast("string"))), ",")


def op4_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find(need(documents(spark, sf_dir), "doc_id", "text"))
    base = F.filter("spans", lambda x: x["base"])
    of_kind = lambda i: lambda x: x["base"] & (x["kind"] == i)
    n = [F.size(F.filter("spans", of_kind(i))).cast("long").alias(f"n_{k}") for i, k in enumerate(KINDS)]
    return found.select("doc_id", *n, F.sha2(told(base).cast("binary"), 256).alias("base_sha256"), told(F.col("spans")).alias("spans"), F.size("spans").cast("long").alias("n_spans"))
