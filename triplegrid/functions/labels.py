"""Functions over labels: sibling codes, label prefixes, interval arithmetic, dyadic blocks."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

DIGITS = "0123456789abcdefghijklmnopqrstuvwxyz"


def code(ordinal: int) -> str:
    """A sibling's code: one letter for the number of base-36 digits, then the digits.  Keeps order, and no code starts another."""
    digits = ""
    while True:
        ordinal, r = divmod(ordinal, 36)
        digits = DIGITS[r] + digits
        if not ordinal:
            return chr(96 + len(digits)) + digits


def code_column(ordinal: Column) -> Column:
    digits = F.lower(F.conv(ordinal.cast("string"), 10, 36))
    return F.concat(F.char(F.length(digits) + 96), digits)


def upper(label: Column) -> Column:
    """The exclusive end of the range of a label's subtree: all extensions sort below it."""
    return F.concat(label, F.lit("~"))


def prefixes(label: Column) -> Column:
    """All labels above this one, itself included, shortest first; codes tell their own length."""

    def at(acc: Column, i: Column) -> Column:
        width = F.ascii(F.substring(label, acc["at"], 1)) - 96
        return F.when(acc["at"] > F.length(label), acc).otherwise(
            F.struct((acc["at"] + 1 + width).alias("at"), F.concat(acc["out"], F.array(F.substring(label, 1, acc["at"] + width))).alias("out"))
        )

    start = F.struct(F.lit(1).alias("at"), F.expr("cast(array() AS array<string>)").alias("out"))
    return F.aggregate(F.sequence(F.lit(1), F.length(label)), start, at, lambda acc: acc["out"])


def merge_intervals(ivals: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Closed integer intervals without overlaps: contained ones go, adjacent ones join."""
    out: list[tuple[int, int]] = []
    for lo, hi in sorted(ivals):
        if out and lo <= out[-1][1] + 1:
            out[-1] = (out[-1][0], max(out[-1][1], hi))
        else:
            out.append((lo, hi))
    return out


def merge_intervals_column(ivals: Column) -> Column:
    """The same as an expression over array<struct<lo, hi>>."""

    def step(acc: Column, x: Column) -> Column:
        last = F.element_at(acc, -1)
        joined = F.concat(F.slice(acc, 1, F.size(acc) - 1), F.array(F.struct(last["lo"].alias("lo"), F.greatest(last["hi"], x["hi"]).alias("hi"))))
        return F.when((F.size(acc) > 0) & (x["lo"] <= last["hi"] + 1), joined).otherwise(F.concat(acc, F.array(x)))

    return F.aggregate(F.array_sort(ivals), F.expr("cast(array() AS array<struct<lo: bigint, hi: bigint>>)"), step)


def dyadic_blocks(lo: Column, hi: Column, levels: int = 40) -> Column:
    """A closed range as aligned power-of-two blocks: array<struct<level, block>>, at most two a level."""
    start = F.struct(lo.cast("bigint").alias("lo"), (hi + 1).cast("bigint").alias("hi"), F.expr("cast(array() AS array<struct<level: int, block: bigint>>)").alias("out"))

    def step(acc: Column, level: Column) -> Column:
        a, b = acc["lo"], acc["hi"]
        left, right = (a < b) & (a % 2 == 1), (a < b) & (b % 2 == 1)
        item = lambda v: F.array(F.struct(level.cast("int").alias("level"), v.alias("block")))
        none = F.expr("cast(array() AS array<struct<level: int, block: bigint>>)")
        # an odd start or end cannot be part of a larger aligned block
        return F.struct(
            F.floor((a + left.cast("int")) / 2).alias("lo"),
            F.floor((b - right.cast("int")) / 2).alias("hi"),
            F.concat(acc["out"], F.when(left, item(a)).otherwise(none), F.when(right & ((b - 1 > a) | ~left), item(b - 1)).otherwise(none)).alias("out"),
        )

    return F.aggregate(F.sequence(F.lit(0), F.lit(levels)), start, step, lambda acc: acc["out"])
