"""Quality rules: a threshold table compiled into one Spark projection, without user functions.

``measure`` adds the measures of a text, ``RULES`` is the threshold table, ``apply_rules`` compiles
it.  Null texts have no words; a document fails the base rule when it has fewer than 50 words or when more
than half of its words lie in repeated three-word windows.  The projection is row-local: no shuffle,
no state, equal rows get equal verdicts, and other columns of the input pass through unread.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import SPACE, documents, need

# Function words of the four languages of the corpus, lower case.
STOP_WORDS = (
    "the of and to in a is that it on for was be as with by at from are this "
    "der die und das ist zu den von mit im ein eine auf nicht für dem des es "
    "le la les de des et un une du en que qui est pour dans par au sur avec "
    "el los las del y se con por para su al lo como más o"
).split()


@dataclass(frozen=True)
class Rule:
    """A measure, as an SQL expression over the measures, and the closed range it must lie in."""

    name: str
    measure: str
    low: float | None = None
    high: float | None = None

    def passes(self) -> str:
        sides = [f"({self.measure}) >= {self.low!r}"] if self.low is not None else []
        sides += [f"({self.measure}) <= {self.high!r}"] if self.high is not None else []
        return " AND ".join(sides) or "true"


RULES = (
    Rule("word_length", "word_chars / nullif(n_words, 0)", 1.5, 20.0),
    Rule("symbols", "n_symbols / nullif(n_words, 0)", None, 0.5),
    Rule("stop_words", "n_stop_words / nullif(n_words, 0)", 0.002, None),
    Rule("upper_case", "n_upper / nullif(word_chars, 0)", None, 0.5),
    Rule("duplicate_lines", "n_dup_lines / nullif(n_lines, 0)", None, 0.7),
)


def measure(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_lines, n_dup_lines, n_repeat_words, n_stop_words, n_upper.

    Windows are compared by 64-bit hashes.  Sorting (hash, position) pairs brings equal
    windows together, so a text of n words costs n log n, and only texts that do repeat a window pay it.
    """
    stop = ", ".join(f"'{w}'" for w in sorted(set(STOP_WORDS)))
    kept = [c for c in docs.columns if c != text]
    one = docs.select(
        *kept,
        F.coalesce(F.col(text), F.lit("")).alias("_t"),
        F.array_remove(F.split(F.coalesce(F.col(text), F.lit("")), rf"[{SPACE}]+"), "").alias("_w"),
    )
    two = one.select(
        "*",
        F.expr("transform(slice(_w, 1, greatest(size(_w) - 2, 0)), (w, i) -> xxhash64(w, _w[i + 1], _w[i + 2]))").alias("_h"),
        F.expr(rf"filter(split(_t, '\n'), l -> l rlike '[^{SPACE}]')".replace("\\", "\\\\")).alias("_l"),
        F.array_join("_w", "").alias("_j"),
    )
    three = two.select(
        *kept, "_t", "_w", "_j", "_l",
        F.expr(
            "CASE WHEN size(array_distinct(_h)) < size(_h) THEN sort_array(transform(_h, (h, i) -> struct(h AS h, i AS i))) "
            "ELSE cast(array() AS array<struct<h: bigint, i: int>>) END"
        ).alias("_s"),
    )
    return three.select(
        *kept,
        F.size("_w").cast("long").alias("n_words"),
        F.length("_j").cast("long").alias("word_chars"),
        F.regexp_count("_t", F.lit(r"[#*$%&|<>]")).cast("long").alias("n_symbols"),
        F.size("_l").cast("long").alias("n_lines"),
        (F.size("_l") - F.size(F.array_distinct("_l"))).cast("long").alias("n_dup_lines"),
        F.expr(
            "cast(size(array_distinct(flatten(transform(flatten(zip_with("
            "slice(_s, 1, greatest(size(_s) - 1, 0)), slice(_s, 2, greatest(size(_s) - 1, 0)), "
            "(a, b) -> if(a.h = b.h, array(a.i, b.i), cast(array() AS array<int>)))), "
            "p -> array(p, p + 1, p + 2))))) AS bigint)"
        ).alias("n_repeat_words"),
        F.expr(f"cast(size(filter(_w, w -> w IN ({stop}))) AS bigint)").alias("n_stop_words"),
        F.regexp_count("_j", F.lit("[A-Z]")).cast("long").alias("n_upper"),
    )


def base_failed() -> Column:
    return F.expr("n_words < 50 OR 100 * n_repeat_words > 50 * n_words")


def apply_rules(measured: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Adds base_failed, failed_rules (names in table order) and kept.  A ratio over nothing is null and fails no rule."""
    named = ", ".join(f"CASE WHEN NOT coalesce({r.passes()}, true) THEN '{r.name}' END" for r in rules)
    out = measured.select("*", base_failed().alias("base_failed"), F.expr(f"array_compact(array({named}))" if rules else "cast(array() AS array<string>)").alias("failed_rules"))
    return out.select("*", (~F.col("base_failed") & (F.size("failed_rules") == 0)).alias("kept"))


def op10_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = apply_rules(measure(need(documents(spark, sf_dir), "doc_id", "text")))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


_SQL_STOP = ", ".join(f"'{w}'" for w in sorted(set(STOP_WORDS)))
OP10_SQL = rf"""
WITH d AS (SELECT row_number() OVER () AS k, doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT *, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws,
             list_filter(string_split(t, chr(10)), lambda l: regexp_matches(l, '[^\x20\x09-\x0D]')) AS ls FROM d),
g AS (SELECT k, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS gram
      FROM (SELECT k, ws, unnest(range(1, len(ws) - 1)) AS i FROM w WHERE len(ws) > 2)),
r AS (SELECT k, i FROM (SELECT k, i, count(*) OVER (PARTITION BY k, gram) AS n FROM g) WHERE n > 1),
c AS (SELECT k, count(DISTINCT i + o) AS n_repeat_words FROM r, (VALUES (0), (1), (2)) AS v(o) GROUP BY k),
m AS (SELECT doc_id, len(ws)::BIGINT AS n_words, length(array_to_string(ws, ''))::BIGINT AS word_chars,
             len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols, len(ls)::BIGINT AS n_lines,
             (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words,
             len(list_filter(ws, lambda x: x IN ({_SQL_STOP})))::BIGINT AS n_stop_words,
             len(regexp_extract_all(t, '[A-Z]'))::BIGINT AS n_upper
      FROM w LEFT JOIN c USING (k)),
b AS (SELECT *, (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       (NOT base_failed AND word_chars >= 1.5 * n_words AND word_chars <= 20 * n_words AND n_symbols <= 0.5 * n_words
        AND n_stop_words >= 0.002 * n_words AND n_upper <= 0.5 * word_chars AND n_dup_lines <= 0.7 * n_lines) AS kept
FROM b
"""
