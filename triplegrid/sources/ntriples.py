"""N-Triples: a reader over text files by one regular expression, and a writer."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import VOCABULARY

# The full names of the vocabulary.
NAMES = {
    "type": "http://www.w3.org/1999/02/22-rdf-syntax-ns#type",
    "sc": "http://www.w3.org/2000/01/rdf-schema#subClassOf",
    "sp": "http://www.w3.org/2000/01/rdf-schema#subPropertyOf",
    "domain": "http://www.w3.org/2000/01/rdf-schema#domain",
    "range": "http://www.w3.org/2000/01/rdf-schema#range",
}
LINE = r'^\s*<([^>]*)>\s+<([^>]*)>\s+(?:<([^>]*)>|"((?:[^"\\]|\\.)*)"(?:@[A-Za-z-]+|\^\^<[^>]*>)?)\s*\.\s*$'
assert set(NAMES) == set(VOCABULARY)


def _named(c, back: bool):
    out = c
    for short, full in NAMES.items():
        out = F.when(c == (full if back else short), short if back else full).otherwise(out)
    return out


def write(triples: DataFrame, path: str) -> None:
    quoted = F.regexp_replace(F.regexp_replace("o", r"\\", r"\\\\"), '"', r'\\"')
    o = F.when(F.col("o_kind") == "lit", F.concat(F.lit('"'), quoted, F.lit('"'))).otherwise(F.concat(F.lit("<"), _named(F.col("o"), False), F.lit(">")))
    line = F.concat(F.lit("<"), "s", F.lit("> <"), _named(F.col("p"), False), F.lit("> "), o, F.lit(" ."))
    triples.select(line.alias("value")).write.text(path)


def read(spark: SparkSession, path: str) -> DataFrame:
    """Triples of a folder of N-Triples; comments and malformed lines are left out."""
    part = lambda k: F.regexp_extract("value", LINE, k)
    lines = spark.read.text(path).where(F.col("value").rlike(LINE))
    literal = lines.select(part(1).alias("s"), _named(part(2), True).alias("p"), part(3).alias("i"), part(4).alias("l"), F.col("value").rlike(r'^\s*<[^>]*>\s+<[^>]*>\s+"').alias("lit"))
    text = F.regexp_replace(F.regexp_replace("l", r'\\"', '"'), r"\\\\", r"\\")
    return literal.select("s", "p", F.when(F.col("lit"), text).otherwise(_named(F.col("i"), True)).alias("o"), F.when(F.col("lit"), "lit").otherwise("iri").alias("o_kind"))


def malformed(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.text(path).where(~F.col("value").rlike(LINE) & ~F.col("value").rlike(r"^\s*(#.*)?$"))
