"""Quality classifier: a generalised additive model with pairwise interactions, scored by adding bins of lookup tables.

``features`` turns each whole text into 16 numbers with numpy over Arrow batches.  ``fit`` learns on at most ``SAMPLE`` labelled rows (drawn by
a hash of the id, so a bounded sample of any table): features are cut into quantile bins, and boosting cycles through
the features, each round adding a small step of a shallow tree (up to three cuts) to the feature's table.  Then the pairs whose
quadrants explain most of the remaining gradient get two-dimensional tables in the same way.  ``scored`` looks up one bin a table and adds.

Only the text is read for a score.  Null and empty texts have all features 0 and a score like any other; repeated rows get equal
scores; without labelled rows of both kinds the score is the smoothed share of label 1.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_of_id, documents, need, trimmed
from .words import SPACED, raw, words_of

SAMPLE = 20_000
THRESHOLD = 0.3
BINS, PAIR_BINS, ROUNDS, PAIRS = 64, 8, 150, 6

#: Classes of bytes that are counted, then turned into ratios.
_CLASSES = {
    "upper": range(65, 91), "lower": range(97, 123), "digit": range(48, 58), "symbol": b"#*$%&|<>@^~=+_{}[]\\/",
    "bang": b"!?", "stop": b".", "comma": b",;:", "beyond": range(128, 256), "line": b"\n",
}
NAMES = ["words", "word_bytes", *[f"{c}_share" for c in _CLASSES], "distinct_words", "repeated_next", "distinct_pairs", "long_words", "line_words"]


def features(column: pa.Array) -> np.ndarray:
    """A row of ``NAMES`` for each text."""
    np.seterr(over="ignore")
    out = np.zeros((len(column), len(NAMES)), np.float32)
    data, offsets = raw(column)
    tables = np.zeros((len(_CLASSES), 256), np.int64)
    for k, members in enumerate(_CLASSES.values()):
        tables[k, list(members)] = 1
    for i in range(len(column)):
        if offsets[i + 1] > offsets[i]:
            seen = np.bincount(data[offsets[i] : offsets[i + 1]], minlength=256)
            out[i, 2 : 2 + len(_CLASSES)] = tables @ seen / max(1, seen[SPACED].sum())
    lines = out[:, 2 + len(_CLASSES) - 1].copy()
    for w in words_of(column):
        sizes = w.ends - w.starts
        for d, (a, b) in enumerate(zip(w.bounds[:-1], w.bounds[1:], strict=True)):
            n = b - a
            if not n:
                continue
            h, i = w.hashes[a:b], w.first + d
            total = sizes[a:b].sum()
            pairs = h[1:] * np.uint64(0x9E3779B97F4A7C15) + h[:-1]
            out[i, 0], out[i, 1] = np.log1p(n), total / n
            out[i, -5:] = (
                len(np.unique(h)) / n, np.count_nonzero(h[1:] == h[:-1]) / n, (len(np.unique(pairs)) / (n - 1) if n > 1 else 1.0),
                np.count_nonzero(sizes[a:b] > 20) / n, n / (1 + lines[i] * total),
            )
    return out


@dataclass
class Gam:
    base: float
    cuts: list[np.ndarray] = field(default_factory=list)  # per feature
    tables: list[np.ndarray] = field(default_factory=list)
    pairs: list[tuple[int, int, np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)  # features, their cuts, table

    def score(self, x: np.ndarray) -> np.ndarray:
        z = np.full(len(x), self.base)
        for j, (cut, table) in enumerate(zip(self.cuts, self.tables, strict=True)):
            z += table[np.searchsorted(cut, x[:, j], "right")]
        for i, j, ci, cj, table in self.pairs:
            z += table[np.searchsorted(ci, x[:, i], "right"), np.searchsorted(cj, x[:, j], "right")]
        return 1 / (1 + np.exp(-z))


def quantiles(v: np.ndarray, bins: int) -> np.ndarray:
    return np.unique(np.quantile(v, np.linspace(0, 1, bins + 1)[1:-1]))


def best_cut(g: np.ndarray, h: np.ndarray, a: int, b: int) -> tuple[float, int]:
    """The gain and place of the best cut of bins a..b."""
    gl, hl = np.cumsum(g[a:b])[:-1], np.cumsum(h[a:b])[:-1]
    if not len(gl):
        return 0.0, a
    gr, hr = g[a:b].sum() - gl, h[a:b].sum() - hl
    gain = gl**2 / (hl + 1) + gr**2 / (hr + 1) - (gl + gr) ** 2 / (hl + hr + 1)
    k = int(np.argmax(gain))
    return float(gain[k]), a + k + 1


def shallow_tree(g: np.ndarray, h: np.ndarray, leaves: int = 4) -> np.ndarray:
    """Newton steps of a tree of a few leaves over the bins of one feature."""
    ends = [0, len(g)]
    while len(ends) - 1 < leaves:
        gain, cut = max(best_cut(g, h, a, b) for a, b in zip(ends[:-1], ends[1:], strict=True))
        if gain <= 1e-9 or cut in ends:
            break
        ends = sorted([*ends, cut])
    out = np.zeros(len(g))
    for a, b in zip(ends[:-1], ends[1:], strict=True):
        out[a:b] = -g[a:b].sum() / (h[a:b].sum() + 1)
    return out


def quadrant_tree(g: np.ndarray, h: np.ndarray) -> tuple[float, np.ndarray]:
    """Gain and steps of the best cross of two cuts over a two-dimensional histogram."""
    cg, ch = np.pad(g, ((1, 0), (1, 0))).cumsum(0).cumsum(1), np.pad(h, ((1, 0), (1, 0))).cumsum(0).cumsum(1)
    best, where = -1.0, (1, 1)
    n, m = g.shape
    i, j = np.meshgrid(np.arange(1, n), np.arange(1, m), indexing="ij")
    if not i.size:
        return 0.0, np.zeros_like(g)

    def box(c, a, b, x, y):
        return c[b, y] - c[a, y] - c[b, x] + c[a, x]

    gain = sum(box(cg, a, b, x, y) ** 2 / (box(ch, a, b, x, y) + 1) for a, b in ((0 * i, i), (i, 0 * i + n)) for x, y in ((0 * j, j), (j, 0 * j + m)))
    k = int(np.argmax(gain))
    where, best = (int(i.flat[k]), int(j.flat[k])), float(gain.flat[k])
    out = np.zeros_like(g)
    for a, b in ((0, where[0]), (where[0], n)):
        for x, y in ((0, where[1]), (where[1], m)):
            out[a:b, x:y] = -g[a:b, x:y].sum() / (h[a:b, x:y].sum() + 1)
    return best, out


def fit(x: np.ndarray, y: np.ndarray, rounds: int = ROUNDS, rate: float = 0.15, pairs: int = PAIRS) -> Gam:
    share = (y.sum() + 1) / (len(y) + 2)
    model = Gam(float(np.log(share / (1 - share))))
    model.cuts = [quantiles(x[:, j], BINS) if len(x) else np.zeros(0) for j in range(x.shape[1])]
    model.tables = [np.zeros(len(c) + 1) for c in model.cuts]
    if len(np.unique(y)) < 2:
        return model
    bins = [np.searchsorted(c, x[:, j], "right") for j, c in enumerate(model.cuts)]
    z = np.full(len(y), model.base)

    def gradient():
        p = 1 / (1 + np.exp(-z))
        return p - y, p * (1 - p)

    for _ in range(rounds):
        for j, b in enumerate(bins):
            g, h = gradient()
            step = rate * shallow_tree(np.bincount(b, g, len(model.tables[j])), np.bincount(b, h, len(model.tables[j])))
            model.tables[j] += step
            z += step[b]
    coarse = [quantiles(x[:, j], PAIR_BINS) for j in range(x.shape[1])]
    cb = [np.searchsorted(c, x[:, j], "right") for j, c in enumerate(coarse)]

    def histogram(i, j, v):
        return np.bincount(cb[i] * (len(coarse[j]) + 1) + cb[j], v, (len(coarse[i]) + 1) * (len(coarse[j]) + 1)).reshape(len(coarse[i]) + 1, -1)

    g, h = gradient()
    ranked = sorted(((quadrant_tree(histogram(i, j, g), histogram(i, j, h))[0], i, j) for i in range(x.shape[1]) for j in range(i)), reverse=True)
    model.pairs = [(i, j, coarse[i], coarse[j], np.zeros((len(coarse[i]) + 1, len(coarse[j]) + 1))) for _, i, j in ranked[:pairs]]
    for _ in range(rounds // 3):
        for i, j, _, _, table in model.pairs:
            g, h = gradient()
            step = rate * quadrant_tree(histogram(i, j, g), histogram(i, j, h))[1]
            table += step
            z += step[cb[i], cb[j]]
    return model


def sampled(docs: DataFrame, labels: DataFrame, learn: Column, bound: int = SAMPLE) -> DataFrame:
    """At most about ``bound`` labelled rows to learn from (text, label), drawn by a hash of the id."""
    known = need(labels, "doc_id", "quality").where("doc_id IS NOT NULL AND quality IN (0, 1)").groupBy("doc_id").agg(F.max("quality").alias("label"))
    n = known.count()
    draw = F.pmod(F.xxhash64("doc_id", F.lit(7)), F.lit(1 << 30))
    known = known.where(draw < int(min(1.0, bound / max(1, n)) * (1 << 30)))
    return need(docs, "doc_id", "text").where(learn).join(known, "doc_id").select("text", "label")


def _numbers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        x = features(batch.column(0))
        yield pa.RecordBatch.from_arrays([pa.array(list(x.astype(np.float64)), pa.list_(pa.float64())), batch.column(1).cast(pa.int32())], names=["x", "label"])


def train(docs: DataFrame, labels: DataFrame, learn: Column, bound: int = SAMPLE) -> Gam:
    rows = sampled(docs, labels, learn, bound).mapInArrow(trimmed(_numbers), "x array<double>, label int").toArrow()
    x = np.array(rows.column("x").to_pylist(), np.float32).reshape(-1, len(NAMES))
    y = np.array(rows.column("label").to_pylist(), np.float64)
    order = np.lexsort((*x.T, y))  # the same model whatever order rows arrive in
    return fit(x[order], y[order])


def scored(docs: DataFrame, model: Gam, carry: tuple[str, ...] | None = None) -> DataFrame:
    """The carried columns of each row (all, unless named) as the struct _doc, and its score.  A text that is carried is sent once."""
    carry = tuple(docs.columns) if carry is None else carry
    beside = [] if "text" in carry else ["text"]

    def run(batches):
        for batch in batches:
            text = batch.column(1) if beside else batch.column(0).field("text")
            score = model.score(features(text)) if len(batch) else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(score, pa.float64())], names=["_doc", "score"])

    row = docs.select(F.struct(*[F.col(f"`{c}`") for c in carry]).alias("_doc"), *beside)
    return row.mapInArrow(trimmed(run), f"_doc {row.schema['_doc'].dataType.simpleString()}, score double")


def held_out() -> Column:
    return crc_of_id() % 5 == 0


def op1_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = need(documents(spark, sf_dir), "doc_id", "text")
    model = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), ~held_out())
    out = scored(docs, model, carry=("doc_id",))
    return out.select(F.col("_doc.doc_id").alias("doc_id"), (crc_of_id("_doc.doc_id") % 5 == 0).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
