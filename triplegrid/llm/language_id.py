"""Language identification by nearest centroid.

A text is the vector of its hashed byte 2- and 3-grams (A-Z lower-cased), weighed by log term frequency and inverse document
frequency and brought to length 1.  ``fit`` clusters the vectors of each language into ``CLUSTERS`` centroids by spherical k-means, on at most
about ``PER_LANGUAGE`` texts a language, drawn by a hash of the id.  ``predict`` takes the language of the centroid with the largest cosine,
and rejects a text that lies farther from it than all but a thousandth of the centroid's own texts do.

Only the text decides.  Null texts and texts without a letter are ``und`` with score 0; with nothing learned everything is.  Repeated
rows get equal answers.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_of_id, documents, need
from .words import LOWER, pieces, raw

BITS = 12
PER_LANGUAGE = 1_000
CLUSTERS = 4
UNKNOWN = "und"


def counts(column: pa.Array, size: int = 256) -> Iterator[np.ndarray]:
    """N-gram counts of whole texts, in blocks of at most ``size`` rows."""
    data, offsets = raw(column)
    for a, b in pieces(offsets):
        b0 = LOWER[data[offsets[a] : offsets[b]]].astype(np.uint32)
        two = np.uint32(65599) * b0[:-1] + b0[1:]
        two = (two * np.uint32(2654435761)) >> np.uint32(32 - BITS)
        three = np.uint32(65599) * (np.uint32(257) * b0[:-2] + b0[1:-1]) + b0[2:] + np.uint32(7)
        three = (three * np.uint32(2246822519)) >> np.uint32(32 - BITS)
        at = offsets[a : b + 1] - offsets[a]
        for i in range(0, b - a, size):
            out = np.zeros((min(size, b - a - i), 1 << BITS), np.float32)
            for k in range(len(out)):
                x, y = at[i + k], at[i + k + 1]
                if y - x > 1:
                    out[k] = np.bincount(two[x : y - 1], minlength=1 << BITS)
                if y - x > 2:
                    out[k] += np.bincount(three[x : y - 2], minlength=1 << BITS)
            yield out


def unit(v: np.ndarray) -> np.ndarray:
    return v / np.maximum(np.linalg.norm(v, axis=-1, keepdims=True), 1e-12)


@dataclass
class Centroids:
    languages: list[str]  # of each centroid
    centroids: np.ndarray
    floor: np.ndarray  # the cosine below which a centroid's text is rejected
    idf: np.ndarray

    def cosines(self, tf: np.ndarray) -> np.ndarray:
        return unit(np.log1p(tf) * self.idf) @ self.centroids.T


def clusters(v: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    """Spherical k-means from spread-out starts."""
    starts = [int(np.argmax(v @ unit(v.mean(0))))]
    while len(starts) < min(k, len(v)):
        starts.append(int(np.argmin((v @ v[starts].T).max(1))))
    c = v[starts]
    for _ in range(rounds):
        own = np.argmax(v @ c.T, axis=1)
        c = np.stack([unit(v[own == j].mean(0)) if (own == j).any() else c[j] for j in range(len(c))])
    return c


def fit(texts: pa.Array, languages: list[str], k: int = CLUSTERS) -> Centroids:
    np.seterr(over="ignore")
    tf = np.concatenate([*counts(texts), np.zeros((0, 1 << BITS), np.float32)])
    idf = (np.log((1 + len(tf)) / (1 + np.count_nonzero(tf, axis=0))) + 1).astype(np.float32)
    v, names = unit(np.log1p(tf) * idf), np.array(languages, object)
    found, of, floor = [], [], []
    for name in sorted(set(languages)):
        own = v[names == name]
        c = clusters(own, k)
        near = own @ c.T
        best = near.argmax(1)
        for j in range(len(c)):
            found.append(c[j])
            of.append(name)
            floor.append(float(np.quantile(near[best == j, j], 0.001)) if (best == j).any() else 1.0)
    return Centroids(of, np.array(found, np.float32).reshape(-1, 1 << BITS), np.array(floor), idf)


def train(docs: DataFrame, learn: Column, per_language: int = PER_LANGUAGE) -> Centroids:
    known = need(docs, "doc_id", "lang", "text").where(learn & F.col("lang").isNotNull())
    sizes = {r[0]: r[1] for r in known.groupBy("lang").count().collect()}
    draw = F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1 << 30))
    bound = F.lit(0)
    for name, n in sizes.items():
        bound = F.when(F.col("lang") == name, int(min(1.0, per_language / n) * (1 << 30))).otherwise(bound)
    rows = known.where(draw < bound).select("lang", F.coalesce("text", F.lit("")).alias("text")).toArrow()
    rows = rows.sort_by([("lang", "ascending"), ("text", "ascending")]).combine_chunks()
    texts = rows.column("text").combine_chunks() if len(rows) else pa.array([], pa.string())
    return fit(texts, rows.column("lang").to_pylist())


def predict(docs: DataFrame, model: Centroids, carry: tuple[str, ...] | None = None, reject: bool = True) -> DataFrame:
    """The carried columns of each row (all, unless named) as _doc, with lang_pred, score and rejected."""
    carry = tuple(docs.columns) if carry is None else carry

    def run(batches):
        np.seterr(over="ignore")
        for batch in batches:
            near = [model.cosines(tf) for tf in counts(batch.column(1))] if len(model.languages) else []
            near = np.concatenate(near) if near else np.zeros((len(batch), 1))
            best = near.argmax(1)
            score = np.clip(near[np.arange(len(best)), best], 0, 1).astype(np.float64)
            lettered = batch.column(2).to_numpy(zero_copy_only=False).astype(bool) & bool(len(model.languages))
            far = lettered & (score < (model.floor[best] if len(model.languages) else 1))
            told = lettered & ~far if reject else lettered
            names = [model.languages[k] if t else UNKNOWN for k, t in zip(best, told, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(names, pa.string()), pa.array(np.where(lettered, score, 0.0)), pa.array(far)], names=["_doc", "lang_pred", "score", "rejected"])

    lettered = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))
    row = docs.select(F.struct(*[F.col(f"`{c}`") for c in carry]).alias("_doc"), F.col("text"), lettered)
    return row.mapInArrow(run, f"_doc {row.schema['_doc'].dataType.simpleString()}, lang_pred string, score double, rejected boolean")


def op5_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = train(docs, crc_of_id() % 4 != 2)
    out = predict(need(docs, "doc_id", "text"), model, carry=("doc_id",), reject=False)
    return out.select(F.col("_doc.doc_id").alias("doc_id"), (crc_of_id("_doc.doc_id") % 4 == 2).alias("held_out"), "lang_pred", "score", "rejected")
