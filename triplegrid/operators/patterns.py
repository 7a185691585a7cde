"""Triple patterns and boxes over the four key dimensions, as predicates that reach the scan."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Var:
    name: str


Term = str | Var


@dataclass(frozen=True)
class Pattern:
    """A constant or a variable in each position; ``closure`` is '', '+' or '*' and makes the predicate transitive."""

    s: Term
    p: Term
    o: Term
    closure: str = ""

    def terms(self) -> tuple[tuple[str, Term], ...]:
        return (("s", self.s), ("p", self.p), ("o", self.o))

    def variables(self) -> list[str]:
        return list(dict.fromkeys(t.name for _, t in self.terms() if isinstance(t, Var)))


@dataclass(frozen=True)
class Range:
    lo: str | int | None = None
    hi: str | int | None = None
    lo_open: bool = False
    hi_open: bool = False

    def test(self, c: Column) -> Column:
        out = F.lit(True)
        if self.lo is not None:
            out = out & ((c > self.lo) if self.lo_open else (c >= self.lo))
        if self.hi is not None:
            out = out & ((c < self.hi) if self.hi_open else (c <= self.hi))
        return out


@dataclass(frozen=True)
class Box:
    """One range a dimension; a dimension that is not named spans its whole domain."""

    ranges: dict[str, Range] = field(default_factory=dict, hash=False)

    @classmethod
    def of(cls, pattern: Pattern) -> Box:
        return cls({d: Range(t, t) for d, t in pattern.terms() if not isinstance(t, Var)})

    def test(self) -> Column:
        return reduce(lambda a, b: a & b, [r.test(F.col(d)) for d, r in self.ranges.items()], F.lit(True))

    def touches(self, other: Box) -> bool:
        """Whether the boxes overlap or meet in one dimension and agree in all others."""
        differ = [d for d in {*self.ranges, *other.ranges} if self.ranges.get(d) != other.ranges.get(d)]
        if len(differ) != 1:
            return not differ
        a, b = self.ranges.get(differ[0], Range()), other.ranges.get(differ[0], Range())
        first, second = sorted((a, b), key=lambda r: (r.lo is not None, r.lo))
        return first.hi is None or second.lo is None or second.lo <= first.hi

    def joined(self, other: Box) -> Box:
        out = dict(self.ranges)
        for d in {*self.ranges, *other.ranges}:
            a, b = self.ranges.get(d, Range()), other.ranges.get(d, Range())
            if a != b:
                lo = min((a, b), key=lambda r: (r.lo is not None, r.lo, r.lo_open))
                hi = a if b.hi is not None and (a.hi is None or (a.hi, not a.hi_open) >= (b.hi, not b.hi_open)) else b
                out[d] = Range(lo.lo, hi.hi, lo.lo_open, hi.hi_open)
        return Box(out)


def merge_boxes(boxes: Iterable[Box]) -> list[Box]:
    """Boxes that touch along one dimension become one, so they are scanned once."""
    left = list(boxes)
    done = False
    while not done:
        done = True
        for i in range(len(left)):
            for j in range(i + 1, len(left)):
                if left[i].touches(left[j]):
                    left[i] = left[i].joined(left.pop(j))
                    done = False
                    break
            if not done:
                break
    return left


def box(kb: DataFrame, b: Box) -> DataFrame:
    return kb.where(b.test())


def pattern(kb: DataFrame, pat: Pattern) -> DataFrame:
    """Matching triples; a variable that repeats compares positions."""
    out = box(kb, Box.of(pat))
    seen: dict[str, str] = {}
    for d, t in pat.terms():
        if isinstance(t, Var):
            if t.name in seen:
                out = out.where(F.col(d) == F.col(seen[t.name]))
            seen.setdefault(t.name, d)
    return out


def bindings(kb: DataFrame, pat: Pattern, closed=None) -> DataFrame:
    """One column a variable.  ``closed(kb, p, reflexive)`` gives (below, above) for transitive patterns."""
    if pat.closure:
        pairs = closed(kb, pat.p, pat.closure == "*").select(F.col("below").alias("s"), F.lit(pat.p).alias("p"), F.col("above").alias("o"))
        kb = pairs
    out = pattern(kb, pat)
    where = {t.name: d for d, t in reversed(pat.terms()) if isinstance(t, Var)}
    return out.select(*[F.col(where[v]).alias(v) for v in pat.variables()]) if where else out.select(F.lit(1).alias("_hit")).distinct()


def any_of(kb: DataFrame, boxes: list[Box], mode: str = "or") -> DataFrame:
    """A disjunction: one scan with the boxes joined by OR, or one query a box and their distinct union."""
    boxes = merge_boxes(boxes)
    if mode == "or":
        return kb.where(reduce(lambda a, b: a | b, [b.test() for b in boxes], F.lit(False)))
    return reduce(DataFrame.unionByName, [box(kb, b) for b in boxes]).distinct()


def statistics(kb: DataFrame) -> DataFrame:
    """Rows, distinct subjects and distinct objects of each predicate, for ordering members."""
    return kb.groupBy("p").agg(F.count("*").alias("n"), F.countDistinct("s").alias("n_s"), F.countDistinct("o").alias("n_o"))


def sketch_statistics(kb: DataFrame) -> DataFrame:
    """The same with approximate distinct counts: one pass, constant memory a predicate."""
    return kb.groupBy("p").agg(F.count("*").alias("n"), F.approx_count_distinct("s").alias("n_s"), F.approx_count_distinct("o").alias("n_o"))


def frequent_objects(kb: DataFrame, k: int = 20) -> DataFrame:
    """The ``k`` objects of each predicate that occur most (ties by name), with their counts: (p, o, n, rank)."""
    from pyspark.sql import Window

    by = kb.groupBy("p", "o").agg(F.count("*").alias("n"))
    rank = F.row_number().over(Window.partitionBy("p").orderBy(F.col("n").desc(), "o"))
    return by.withColumn("rank", rank.cast("bigint")).where(F.col("rank") <= k)


def post_histogram(kb: DataFrame, parts: int = 16) -> DataFrame:
    """Quantiles of the object numbers of each predicate that has any: (p, bounds), equally deep but for ties."""
    shares = [i / parts for i in range(parts + 1)]
    return kb.where("o_post >= 0").groupBy("p").agg(F.percentile_approx("o_post", shares, 10_000).alias("bounds"))


def estimate(stats: dict[str, tuple], pat: Pattern) -> float:
    """Rows a pattern is expected to match.  ``stats``: rows, distinct subjects, distinct objects and, if known, counts of frequent objects."""
    rows = list(stats.values()) if isinstance(pat.p, Var) else [stats.get(pat.p, (0, 1, 1))]
    total = 0.0
    for n, n_s, n_o, *more in rows:
        frequent = more[0] if more else {}
        left = n / max(1, n_o)
        if frequent and not isinstance(pat.o, Var):  # a frequent object has its own count, others share what is left
            left = frequent.get(pat.o, (n - sum(frequent.values())) / max(1, n_o - len(frequent)))
        total += (n if isinstance(pat.o, Var) else left) / (1 if isinstance(pat.s, Var) else max(1, n_s))
    return total


def ordered(patterns: list[Pattern], stats: dict[str, tuple[int, int, int]]) -> list[Pattern]:
    """Most selective first, then always one that shares a variable with those before."""
    left, out = sorted(patterns, key=lambda p: estimate(stats, p)), []
    while left:
        known = {v for p in out for v in p.variables()}
        k = next((i for i, p in enumerate(left) if known & set(p.variables())), 0)
        out.append(left.pop(k))
    return out


def all_of(kb: DataFrame, patterns: list[Pattern], order: str = "catalyst", stats=None, closed=None, project: list[str] | None = None) -> DataFrame:
    """A conjunction: bindings joined on shared variables; members that add no wanted variable only filter."""
    if order == "histogram":
        stats = stats if stats is not None else {r.p: (r.n, r.n_s, r.n_o) for r in statistics(kb).limit(10_000).collect()}
        patterns = ordered(patterns, stats)
    out = None
    for i, pat in enumerate(patterns):
        found = bindings(kb, pat, closed)
        if out is None:
            out = found
            continue
        shared = [v for v in found.columns if v in out.columns]
        later = {v for p in patterns[i + 1 :] for v in p.variables()} | set(project or [])
        adds = [v for v in found.columns if v not in out.columns and (project is None or v in later)]
        if shared and not adds:
            out = out.join(found, shared, "left_semi")
        else:
            out = out.join(found, shared) if shared else out.crossJoin(found)
    return out.select(*project) if project else out
