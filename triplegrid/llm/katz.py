"""Language-model scores by Katz backoff over bigrams.

Tokens are words of lower-cased text (A-Z only) and one end a document; the first word follows a start mark.  A seen bigram has its
count discounted by Good and Turing's estimate; an unseen one falls back to the unigram times a weight that makes the
probabilities after each context sum to exactly one; an unseen word falls back to the mass the unigrams left over.

1. ``tokenised``: texts become batches of about ``BATCH`` tokens: a dictionary of 64-bit word hashes by falling frequency, training counts, and
   the token stream as dictionary numbers.  Texts are read once; everything after works on numbers.
2. ``unigrams``: dictionaries meet by word; each batch gets the corpus counts and numbers of its words back.  A number is the word's place in
   its partition, with the partition: exact, and as short as the vocabulary allows.  The vocabulary (hash, count by place) is a table.
3. ``cells``: each batch deals its distinct bigrams, with the documents they occur in, to partitions by context.  A context with more
   than a quarter of a partition's share of tokens is dealt by context and word, so no key fills a task.
4. ``tables``: each partition merges its cells into one table row: its bigrams by context and word number with their counts, and where in
   which batch each occurs.  Counts of counts, and for split contexts the sums that normalise them, are the only figures that reach the
   driver (a few numbers, and at most four contexts a partition).
5. ``scored``: each table row evaluates its bigrams and sends sums per document back; batches add them up.

``Trained`` keeps vocabulary and table; ``lookup`` reads P(word | context) of any pair from them.

Null and empty texts are one end token.  Null ids are learned from as the empty id is; repeated rows count as often as they occur.
Without training documents every token has probability one.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_of_id, documents, fresh_path, materialise, n_partitions
from .squeeze import release, squeeze, unsqueeze
from .words import mix, words_of

BATCH = 1_000_000
PARTITION = 2_200_000
K = 5
END, START = np.uint64(0x5851F42D4C957F2D), np.uint64(0x14057B7EF767814F)


def tokenised(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc_id, held, text) to rows of batch, doc_ids, held, sizes, words, train, stream."""
    np.seterr(over="ignore")
    hashes, sizes, ids, held, total, number = [], [], [], [], 0, TaskContext.get().partitionId() << 24

    def flush() -> pa.RecordBatch:
        size, flags = np.concatenate(sizes), np.concatenate(held)
        uniq, inverse, count = np.unique(np.concatenate(hashes), return_inverse=True, return_counts=True)
        hashes.clear()
        order = np.argsort(-count, kind="stable")
        place = np.empty(len(order), np.uint32)
        place[order] = np.arange(len(order), dtype=np.uint32)
        stream = place[inverse]
        train = np.bincount(stream[np.repeat(~flags, size)], minlength=len(order)).astype(np.uint32)
        row = [[number], [pa.concat_arrays(ids).to_pylist()], [flags.tolist()], [size.tolist()], [squeeze(uniq[order])], [squeeze(train)], [squeeze(stream)]]
        return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(row, _BATCH.types, strict=True)], schema=_BATCH)

    for batch in batches:
        flags = batch.column(1).to_numpy(zero_copy_only=False).astype(bool)
        for w in words_of(batch.column(2)):
            n = np.diff(w.bounds)
            tokens = np.full(len(w.hashes) + len(n), END, np.uint64)
            tokens[np.arange(len(w.hashes)) + np.repeat(np.arange(len(n)), n)] = w.hashes
            hashes.append(tokens)
            sizes.append(n + 1)
            ids.append(batch.column(0).slice(w.first, len(n)))
            held.append(flags[w.first : w.first + len(n)])
            total += len(tokens)
            if total >= BATCH:
                yield flush()
                hashes, sizes, ids, held, total, number = [], [], [], [], 0, number + 1
                release()
    if total:
        yield flush()
        release()


_BATCH = pa.schema([("batch", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("held", pa.list_(pa.bool_())), ("sizes", pa.list_(pa.int64())), ("words", pa.binary()), ("train", pa.binary()), ("stream", pa.binary())])
BATCH_DDL = "batch long, doc_ids array<long>, held array<boolean>, sizes array<long>, words binary, train binary, stream binary"
CELL = pa.schema([("p", pa.int32()), ("batch", pa.int64()), ("body", pa.binary())])
CELL_DDL = "p int, batch long, body binary"


def word_parts(words: np.ndarray, parts: int) -> np.ndarray:
    return ((words >> np.uint64(32)) % np.uint64(parts)).astype(np.int64)


def numbered(place: np.ndarray, part: int, parts: int) -> np.ndarray:
    """Word numbers from places in a word partition; all are above 0."""
    return place.astype(np.uint64) * np.uint64(parts) + np.uint64(part + 1)


def part_of(h: np.ndarray, w: np.ndarray, hot: np.ndarray, parts: int) -> np.ndarray:
    """The partition of bigrams of word numbers: by context, hot contexts by context and word."""
    by_context = mix(h + START)
    return (np.where(hot, mix(by_context + w), by_context) % np.uint64(parts)).astype(np.int64)


def deal(parts: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Order by part, and the bounds of each part in that order."""
    order = np.argsort(parts, kind="stable")
    return order, np.searchsorted(parts[order], np.arange(n + 1))


def asked(parts: int):
    def run(batches):
        for table in batches:
            for number, words, train in zip(table.column(0).to_pylist(), table.column(1), table.column(2), strict=True):
                (words,), (train,) = unsqueeze(words.as_buffer()), unsqueeze(train.as_buffer())
                order, at = deal(word_parts(words, parts), parts)
                rows = [(q, number, squeeze(words[i], train[i])) for q in range(parts) if len(i := order[at[q] : at[q + 1]])]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), CELL.types, strict=True)], schema=CELL)

    return run


ANSWER = pa.schema([*CELL, ("sums", pa.list_(pa.int64()))])


def answered(table: pa.Table) -> pa.Table:
    """One word partition: its counts (batch -1, with tokens, types, counts of counts) and the counts each batch asked for."""
    cells = [unsqueeze(b.as_buffer()) for b in table.column("body")]
    uniq, inverse = np.unique(np.concatenate([c[0] for c in cells]), return_inverse=True)
    count = np.bincount(inverse, weights=np.concatenate([c[1] for c in cells])).astype(np.int64)
    q, at = table.column("p")[0].as_py(), np.cumsum([0, *(len(c[0]) for c in cells)])
    low = np.bincount(count[count <= K + 1], minlength=K + 2)[1:]
    rows = [(q, -1, squeeze(uniq, count), [int(count.sum()), int((count > 0).sum()), *low.tolist()])]
    rows += [(q, n, squeeze(count[inverse[a:b]], inverse[a:b].astype(np.uint32)), None) for n, a, b in zip(table.column("batch").to_pylist(), at[:-1], at[1:], strict=True)]
    return pa.table([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), ANSWER.types, strict=True)], schema=ANSWER)


def good_turing(low: list[int]) -> list[float]:
    """Discounts of counts 1..K (index 0 unused) from the counts of counts 1..K+1; half a count where the estimate is no discount."""
    out = [1.0] + [(r - 0.5) / r for r in range(1, K + 1)]
    if all(low[: K + 1]):
        a = (K + 1) * low[K] / low[0]
        for r in range(1, K + 1):
            d = ((r + 1) * low[r] / (r * low[r - 1]) - a) / (1 - a) if a < 1 else 0
            out[r] = d if 0 < d < 1 else out[r]
    return out


@dataclass
class Model:
    tokens: int
    types: int
    first: list[float]  # discounts of unigrams
    unseen: float  # the mass of words that training does not have
    second: list[float] = field(default_factory=list)  # discounts of bigrams
    hot: dict[int, tuple[float, float]] = field(default_factory=dict)  # split contexts: mass left, unigram mass of seen words

    @classmethod
    def of(cls, tokens: int, types: int, low: list[int]) -> Model:
        first = good_turing(low)
        left = sum(n * r * (1 - first[r]) for r, n in enumerate(low[:K], 1))
        if tokens and left <= 0:  # no rare words: keep one count back, evenly
            return cls(tokens, types, [tokens / (tokens + 1)] * (K + 1), 1 / (tokens + 1))
        return cls(tokens, types, first, left / tokens if tokens else 1.0)

    def unigram(self, count: np.ndarray) -> np.ndarray:
        """Probability of a word by its count; all unseen words are one."""
        if not self.tokens:
            return np.ones(len(count))
        factor = np.array([*self.first, self.first[0]])[np.minimum(count, K + 1)]
        return np.where(count > 0, factor * count / self.tokens, self.unseen)


def dealt(model: Model, parts: int, hot_from: int):
    """Batches joined with their answers to cells, and one meta row a batch (p below 0)."""
    floor = np.log10(model.tokens + 0.1 * (model.types + 1))

    def one(batch, ids, held, sizes, words, stream, answers):
        (words,), (stream,) = unsqueeze(words), unsqueeze(stream)
        asked_of, count = word_parts(words, parts), np.zeros(len(words) + 1, np.int64)
        order, at = deal(asked_of, parts)
        number = np.zeros(len(words) + 1, np.uint64)  # 0 is the start mark
        for a in answers:
            own = order[at[a["p"]] : at[a["p"] + 1]]
            count[own], place = unsqueeze(a["body"])
            number[own] = numbered(place, a["p"], parts)
        sizes, held = np.array(sizes, np.int64), np.array(held, bool)
        begin = np.cumsum(sizes) - sizes
        doc = np.repeat(np.arange(len(sizes), dtype=np.uint32), sizes)
        base = np.add.reduceat((np.log10(count + 0.1) - floor)[stream], begin)
        known = np.add.reduceat((count > 0)[stream].astype(np.int32), begin).astype(np.int64)
        null = np.array([i is None for i in ids], bool)
        yield -1 - batch % parts, squeeze(np.array([i or 0 for i in ids], np.int64), null, held, sizes, known, base)
        start = len(words)
        count[start] = count[np.flatnonzero(words == END)[0]]
        key = np.concatenate([[start], stream[:-1]]).astype(np.int64)
        key[begin] = start
        key *= start + 1
        key += stream
        del stream
        order = np.argsort(key, kind="stable")
        key, doc = key[order], doc[order]
        train = ~held[doc]
        new = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        times = np.diff(np.append(new, len(key)))
        trained = np.add.reduceat(train.astype(np.int64), new)
        h, w = np.divmod(key[new], start + 1)
        p = part_of(number[h], number[w], count[h] >= hot_from, parts)
        order, at = deal(p, parts)
        h, w, times, trained = h[order], w[order], times[order], trained[order]
        ends = np.cumsum(times)
        doc = doc[np.repeat(new[order] - (ends - times), times) + np.arange(len(doc))]
        ends = np.append(0, ends)
        for k in range(parts):
            a, b = at[k], at[k + 1]
            if a == b:
                continue
            runs = np.flatnonzero(np.concatenate([[True], h[a + 1 : b] != h[a : b - 1]]))
            numbers = number[w[a:b]]
            _, first = np.unique(numbers, return_index=True)
            # a word's number stands at each of its bigrams: a list of the cell's words would grow with the number of partitions
            yield k, squeeze(
                number[h[a:b][runs]], count[h[a:b][runs]], np.diff(np.append(runs, b - a)), numbers, count[w[a:b][first]],
                trained[a:b].astype(np.uint32), times[a:b].astype(np.uint32), doc[ends[a] : ends[b]],
            )

    def run(batches):
        np.seterr(over="ignore")
        for table in batches:
            for k in range(len(table)):
                release()
                r = table.slice(k, 1).to_pylist()[0]
                r["ids"] = r.pop("doc_ids")
                rows = [(p, r["batch"], body) for p, body in one(**r)]
                for i in range(0, len(rows), 64):
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows[i : i + 64], strict=True), CELL.types, strict=True)], schema=CELL)

    return run


TABLE_DDL = "p int, body binary, low array<long>, hot array<struct<h: long, total: long, low: array<long>, seen: double>>, cells array<struct<batch: long, body: binary>>"
_TABLE = pa.schema([
    ("p", pa.int32()), ("body", pa.binary()), ("low", pa.list_(pa.int64())),
    ("hot", pa.list_(pa.struct([("h", pa.int64()), ("total", pa.int64()), ("low", pa.list_(pa.int64())), ("seen", pa.float64())]))),
    ("cells", pa.list_(pa.struct([("batch", pa.int64()), ("body", pa.binary())]))),
])


def merged(model: Model, hot_from: int):
    def run(table: pa.Table) -> pa.Table:
        release()
        p, numbers, bodies = table.column("p")[0].as_py(), table.column("batch").to_pylist(), table.column("body")
        if p < 0:
            cells = [{"batch": n, "body": b.as_py()} for n, b in zip(numbers, bodies, strict=True)]
            return pa.table([pa.array([v], t) for v, t in zip((p, None, None, None, cells), _TABLE.types, strict=True)], schema=_TABLE)
        parts = [unsqueeze(b.as_buffer()) for b in bodies]
        contexts, hi = np.unique(np.concatenate([c[0] for c in parts]), return_inverse=True)
        words, wi = np.unique(np.concatenate([c[3] for c in parts]), return_inverse=True)
        of_context, of_word = np.zeros(len(contexts), np.int64), np.zeros(len(words), np.int64)
        of_context[hi] = np.concatenate([c[1] for c in parts])
        keys, ha, wa = [], 0, 0
        for c in parts:
            of_word[np.searchsorted(words, np.unique(c[3]))] = c[4]
            h = np.repeat(hi[ha : ha + len(c[0])], c[2])
            keys.append(h * len(words) + wi[wa : wa + len(c[3])])
            ha, wa = ha + len(c[0]), wa + len(c[3])
        del wi
        uniq, inverse = np.unique(np.concatenate(keys), return_inverse=True)
        keys.clear()
        count = np.bincount(inverse, weights=np.concatenate([c[5] for c in parts])).astype(np.int64)
        h, w = np.divmod(uniq, len(words))
        word = of_word[w]
        low = np.bincount(count[count <= K + 1], minlength=K + 2)[1:]
        hot, hot_at = [], np.flatnonzero(of_context >= hot_from)
        for k in hot_at:
            a, b = np.searchsorted(h, [k, k + 1])
            c = count[a:b]
            hot.append({"h": int(contexts[k]), "total": int(of_context[k]), "low": np.bincount(c[c <= K], minlength=K + 1)[1:].tolist(), "seen": float(model.unigram(word[a:b][c > 0]).sum())})
        cells, at = [], 0
        for n, c in zip(numbers, parts, strict=True):
            which = inverse[at : at + len(c[3])]
            at += len(which)
            order = np.argsort(which)  # ascending numbers are small steps
            times, ends = c[6][order].astype(np.int64), np.cumsum(c[6].astype(np.int64))
            first = (ends - c[6])[order]
            doc = c[7][np.repeat(first - (np.cumsum(times) - times), times) + np.arange(len(c[7]))]
            cells.append({"batch": n, "body": squeeze(np.diff(which[order], prepend=0).astype(np.uint32), times.astype(np.uint32), doc)})
        body = squeeze(contexts, of_context, np.bincount(h, minlength=len(contexts)).astype(np.uint32), words, of_word, w.astype(np.uint32), count, hot_at)
        return pa.table([pa.array([v], t) for v, t in zip((p, body, low.tolist(), hot, cells), _TABLE.types, strict=True)], schema=_TABLE)

    return run


def log_probabilities(model: Model, contexts, of_context, width, words, of_word, w, count, hot_at) -> tuple[np.ndarray, np.ndarray]:
    """log10 P(word | context) of each bigram of one table row, and the backoff weight of each context."""
    of_word = of_word[w]
    h = np.repeat(np.arange(len(width)), width)
    total, p1 = of_context[h].astype(np.float64), model.unigram(of_word)
    factor = np.array([*model.second, 1.0])[np.minimum(count, K + 1)]
    seen = count > 0
    # what the discounts of a context leave, and what the unigrams give to its seen words
    left = np.bincount(h[seen], weights=((1 - factor) * count)[seen], minlength=len(width)) / np.maximum(of_context, 1)
    given = np.bincount(h[seen], weights=p1[seen], minlength=len(width))
    for k in hot_at:
        left[k], given[k] = model.hot[int(contexts[k])]
    none = left < 1e-12  # nothing was discounted: keep one count back
    left = np.where(none, 1 / (of_context + 1), left)
    scale = np.where(none, of_context / (of_context + 1), 1.0)
    weight = left / np.maximum(1 - given, 1e-300)
    with np.errstate(divide="ignore", invalid="ignore"):
        p = np.where(seen, scale[h] * factor * count / total, np.where(total > 0, weight[h] * p1, p1))
        return np.log10(p), weight


def evaluated(model: Model):
    def run(batches):
        for table in batches:
            for body, cells in zip(table.column(0), table.column(1), strict=True):
                logs = log_probabilities(model, *unsqueeze(body.as_buffer()))[0] if body.is_valid else None
                rows = []
                for cell in cells:
                    n, blob = cell["batch"].as_py(), cell["body"].as_buffer()
                    if logs is None:
                        rows.append((-1, n, blob.to_pybytes()))
                        continue
                    step, times, doc = unsqueeze(blob)
                    total = np.bincount(doc, weights=np.repeat(logs[np.cumsum(step, dtype=np.int64)], times))
                    present = np.unique(doc)
                    rows.append((0, n, squeeze(present, total[present])))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), CELL.types, strict=True)], schema=CELL)

    return run


def added(table: pa.Table) -> pa.Table:
    """The rows of one batch: sums of its documents."""
    score, meta = None, None
    for p, body in zip(table.column("p").to_pylist(), table.column("body"), strict=True):
        if p < 0:
            meta = unsqueeze(body.as_buffer())
            score = np.zeros(len(meta[0])) if score is None else np.pad(score, (0, len(meta[0]) - len(score)))
            continue
        doc, total = unsqueeze(body.as_buffer())
        score = np.zeros(0) if score is None else score
        if len(score) <= int(doc[-1]):
            score = np.pad(score, (0, int(doc[-1]) + 1 - len(score)))
        score[doc] += total
    ids, null, held, sizes, known, base = meta
    cols = [pa.array(ids, pa.int64(), mask=null.astype(bool)), pa.array(held.astype(bool)), pa.array(sizes), pa.array(known), pa.array(base), pa.array(score)]
    return pa.table(cols, names=["doc_id", "held_out", "n_tokens", "n_known", "base_score", "score"])


@dataclass
class Trained:
    """A model on disk: ``vocabulary`` (p, body: word hashes and counts by place), ``table`` (p, body) and the few numbers of ``model``."""

    model: Model
    parts: int
    hot_from: int
    vocabulary: DataFrame
    table: DataFrame

    def _row(self, df: DataFrame, p: int) -> list[np.ndarray] | None:
        found = df.where(F.col("p") == int(p)).select("body").first()
        return unsqueeze(found[0]) if found else None

    def word(self, word: str | None) -> tuple[int, int]:
        """Number and count of a word as it stands in lower-cased text; None is the end; (0, 0) if training did not see it."""
        name = np.array([END if word is None else next(iter(words_of(pa.array([word])))).hashes[0]], np.uint64)
        p = int(word_parts(name, self.parts)[0])
        names, counts = self._row(self.vocabulary, p) or (np.zeros(0, np.uint64), np.zeros(0, np.int64))
        at = int(np.searchsorted(names, name[0]))
        if at < len(names) and names[at] == name[0] and counts[at]:
            return int(numbered(np.array([at]), p, self.parts)[0]), int(counts[at])
        return 0, 0

    def lookup(self, context: str | None, word: str | None) -> float:
        """log10 P(word | context) from the stored tables alone; a context of None is the start of a text, a word of None its end."""
        h, of_h = (0, self.word(None)[1]) if context is None else self.word(context)
        w, of_w = self.word(word)
        p1 = float(self.model.unigram(np.array([of_w]))[0])
        if not of_h:
            return float(np.log10(p1))
        at = part_of(np.array([h], np.uint64), np.array([w], np.uint64), np.array([of_h >= self.hot_from]), self.parts)
        row = self._row(self.table, int(at[0]))
        if row is None:
            return float(np.log10(p1))
        logs, weight = log_probabilities(self.model, *row)
        contexts, _, width, words, _, of, *_ = row
        k = int(np.searchsorted(contexts, np.uint64(h)))
        if k == len(contexts) or contexts[k] != h:  # a split context of which this partition has no word
            left, given = self.model.hot[h]
            return float(np.log10(left / (1 - given) * p1))
        a = int(width[:k].sum())
        own = words[of[a : a + int(width[k])]]
        hit = np.flatnonzero(own == w) if w else []
        return float(logs[a + hit[0]]) if len(hit) else float(np.log10(weight[k] * p1))


def train(docs: DataFrame, held_out=None) -> tuple[Trained, DataFrame]:
    """The model of the documents that are not held out, and its table rows with the cells of all documents."""
    spark, least = docs.sparkSession, n_partitions(docs)
    held_out = held_out if held_out is not None else crc_of_id() % 10 == 0
    rows = docs.select(F.col("doc_id").cast("long"), F.coalesce(held_out, F.lit(False)), "text")
    name = f"triplegrid_{uuid.uuid4().hex}"
    rows.mapInArrow(tokenised, BATCH_DDL).write.bucketBy(least, "batch").option("path", fresh_path(spark, "batches")).saveAsTable(name)
    try:
        batches = spark.table(name)
        total = batches.agg(F.sum(F.aggregate("sizes", F.lit(0).cast("long"), lambda a, x: a + x))).first()[0] or 0
        parts = max(1, -(-total // PARTITION))
        asks = batches.select("batch", "words", "train").mapInArrow(asked(parts), CELL_DDL)
        answers = materialise(asks.groupBy("p").applyInArrow(answered, f"{CELL_DDL}, sums array<long>"), "unigrams")
        sums = answers.where("batch = -1").agg(*[F.coalesce(F.sum(F.col("sums")[i]), F.lit(0)) for i in range(K + 3)]).first()
        model = Model.of(sums[0], sums[1], list(sums[2:]))
        hot_from = max(K + 2, model.tokens // (4 * parts)) if parts > 1 else 1 << 62
        back = answers.where("batch >= 0").groupBy("batch").agg(F.collect_list(F.struct("p", "body")).alias("answers"))
        cells = batches.drop("train").join(back, "batch").mapInArrow(dealt(model, parts, hot_from), CELL_DDL)
        tables = materialise(cells.groupBy("p").applyInArrow(merged(model, hot_from), TABLE_DDL), "bigrams")
    finally:
        spark.sql(f"DROP TABLE IF EXISTS {name}")
    low = tables.where("p >= 0").agg(*[F.coalesce(F.sum(F.col("low")[i]), F.lit(0)) for i in range(K + 1)]).first()
    model.second = good_turing(list(low))
    hot = tables.select(F.explode("hot").alias("x")).groupBy("x.h").agg(F.max("x.total"), F.sum("x.seen"), *[F.sum(F.col("x.low")[i]) for i in range(K)])
    for h, of_h, seen, *low in hot.limit(4 * parts + 4).collect():
        model.hot[h] = (sum(n * r * (1 - model.second[r]) for r, n in enumerate(low, 1)) / of_h, seen)
    kept = Trained(model, parts, hot_from, answers.where("batch = -1").select("p", "body"), tables.where("p >= 0").select("p", "body"))
    return kept, tables


def score(docs: DataFrame, held_out=None) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every document; learns from those not held out."""
    trained, tables = train(docs, held_out)
    model = trained.model
    sums_back = tables.select("body", "cells").mapInArrow(evaluated(model), CELL_DDL)
    out = sums_back.groupBy("batch").applyInArrow(added, "doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double")
    return out.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(model.tokens).cast("long").alias("train_tokens"), "base_score", "score")


def op8_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(documents(spark, sf_dir))
