"""Benchmark decontamination by one FM-index per training shard.

A shard is a run of documents of about ``SHARD`` words.  Words no phrase uses become separators (a phrase cannot
span one), so the index covers every word a phrase can match.  All phrases are searched backwards together, occurrences are
located, and overlapping ones merge into removal spans.  Nothing is shuffled; the phrases are sent to the tasks in
blocks of at most ``BLOCK_WORDS`` words, and every shard is searched for all blocks, one in memory at a time, before its rows are given.

A phrase is a window of ``window`` consecutive words of an item, or a shorter item as a whole; items without words have none.  Null
texts have no words and no hits; item ids that repeat count once; a null item id is left out.  Each row of documents gives one row.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, give_back, need, trimmed
from .fm_index import FmIndex
from .words import ALPHANUMERIC, words_of

WINDOW = 13
SHARD = 1_000_000
BLOCK_WORDS = 2_000_000


class Phrases:
    """Distinct phrases of a block of items, as padded rows of word numbers, and the items of each."""

    def __init__(self, items: list[tuple[str, str]], window: int):
        np.seterr(over="ignore")
        ids = sorted({i for i, _ in items})
        number = {x: k for k, x in enumerate(ids)}
        hashes: list[np.ndarray] = []
        for w in words_of(pa.array([t for _, t in items], pa.string()), ALPHANUMERIC):
            hashes += [w.hashes[a:b] for a, b in zip(w.bounds[:-1], w.bounds[1:], strict=True)]
        self.vocabulary = np.unique(np.concatenate(hashes)) if hashes else np.zeros(0, np.uint64)
        of: dict[tuple[int, ...], set[int]] = {}
        for (item, _), h in zip(items, hashes, strict=True):
            words = (np.searchsorted(self.vocabulary, h) + 1).tolist()
            for a in range(max(1, len(words) - window + 1)) if words else ():
                of.setdefault(tuple(words[a : a + window]), set()).add(number[item])
        self.items = np.array(ids, object)
        self.lengths = np.array([len(p) for p in of], np.int64)
        self.rows = np.zeros((len(of), window), np.int64)
        for k, p in enumerate(of):
            self.rows[k, : len(p)] = p
        self.owners = np.array([i for s in of.values() for i in sorted(s)], np.int64)
        self.owner_bounds = np.cumsum([0, *(len(s) for s in of.values())])

    def number(self, hashes: np.ndarray) -> np.ndarray:
        """1.. for words of the phrases, 0 for others."""
        if not len(self.vocabulary):
            return np.zeros(len(hashes), np.int64)
        at = np.searchsorted(self.vocabulary, hashes)
        return np.where(self.vocabulary[np.minimum(at, len(self.vocabulary) - 1)] == hashes, at + 1, 0)


def shard_hits(numbers: np.ndarray, bounds: np.ndarray, phrases: Phrases, hit: np.ndarray, items: list[set]) -> None:
    """Marks the words of a shard that phrases hit and adds, per document, the items found."""
    cut = np.zeros(len(numbers) + 1, bool)
    cut[bounds[1:]] = True  # a separator after each document
    at = np.flatnonzero(numbers > 0)
    if not len(at):
        return
    gap = np.ones(len(at), bool)  # a separator before this word
    ends = np.cumsum(cut)
    gap[1:] = (np.diff(at) > 1) | (ends[at[1:]] != ends[at[:-1]])
    place = np.arange(len(at)) + np.cumsum(gap) - 1
    symbols = np.zeros(int(place[-1]) + 2, np.int32)
    symbols[place] = numbers[at]
    where = np.zeros(len(symbols), np.int64)
    where[place] = at
    index = FmIndex(symbols, len(phrases.vocabulary))
    lo, hi = index.search(phrases.rows, phrases.lengths)
    found = np.flatnonzero(hi > lo)
    if not len(found):
        return
    which = np.repeat(found, hi[found] - lo[found])
    rows = np.concatenate([np.arange(lo[k], hi[k]) for k in found])
    start = where[index.locate(rows)]
    doc = np.searchsorted(bounds, start, "right") - 1
    depth = np.zeros(len(numbers) + 1, np.int64)
    np.add.at(depth, start, 1)
    np.add.at(depth, start + phrases.lengths[which], -1)
    hit |= np.cumsum(depth) > 0
    pairs = np.unique(np.stack([doc, which]), axis=1)
    for d, k in pairs.T:
        items[d].update(phrases.items[i] for i in phrases.owners[phrases.owner_bounds[k] : phrases.owner_bounds[k + 1]])


def spans_of(hit: np.ndarray, bounds: np.ndarray) -> list[list]:
    """Per document: merged spans of hit words [lo, hi)."""
    spans: list[list] = [[] for _ in range(len(bounds) - 1)]
    edge = np.diff(np.concatenate([[0], hit[:-1].astype(np.int8), [0]]))
    edge[bounds[1:-1]] = np.where(hit[bounds[1:-1]] & hit[bounds[1:-1] - 1], 2, edge[bounds[1:-1]])  # touching spans of two documents
    begins, finishes = np.flatnonzero(edge > 0), np.flatnonzero((edge < 0) | (edge == 2))
    for d, a, b in zip(np.searchsorted(bounds, begins, "right") - 1, begins, finishes, strict=True):
        spans[d].append({"lo": int(a - bounds[d]), "hi": int(b - bounds[d])})
    return spans


_SPAN = pa.list_(pa.struct([("lo", pa.int64()), ("hi", pa.int64())]))


def loaded(sent: list[Broadcast]) -> Iterator[Phrases]:
    """The blocks one after the other: one alone stays loaded, several are read again for each shard so that memory holds one."""
    for b in sent:
        path = getattr(b, "_path", None)
        yield b.load_from_path(path) if len(sent) > 1 and path else b.value


def search(sent: list[Broadcast], inside: bool = False):
    """Batches of (key, text), or of keys that have their text ``inside``."""

    def flush(parts: list[tuple], keys: list) -> pa.RecordBatch:
        hashes = np.concatenate([p[0] for p in parts])
        sizes = np.concatenate([p[1] for p in parts])
        bounds = np.concatenate([[0], np.cumsum(sizes)])
        hit, found = np.zeros(len(hashes) + 1, bool), [set() for _ in sizes]
        for phrases in loaded(sent):
            shard_hits(phrases.number(hashes).astype(np.int32), bounds, phrases, hit, found)
        spans, items = spans_of(hit, bounds), [sorted(x) for x in found]
        key = pa.concat_arrays(keys)
        return pa.RecordBatch.from_arrays([key, pa.array(sizes, pa.int64()), pa.array(spans, _SPAN), pa.array(items, pa.list_(pa.string()))], names=["key", "n_words", "spans", "items"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        np.seterr(over="ignore")
        parts, keys, words = [], [], 0
        for batch in batches:
            for w in words_of(batch.column(0).field("text") if inside else batch.column(1), ALPHANUMERIC):
                sizes = np.diff(w.bounds)
                parts.append((w.hashes, sizes))
                keys.append(batch.column(0).slice(w.first, len(sizes)))
                words += int(sizes.sum())
                if words >= SHARD:
                    yield flush(parts, keys)
                    parts, keys, words = [], [], 0
                    give_back()
        if parts:
            yield flush(parts, keys)

    return run


def blocks(benchmark: DataFrame, window: int) -> Iterator[Phrases]:
    """The benchmark in blocks of bounded size; one empty block if it has no items."""
    items, size, any_block = [], 0, False
    for item, text in need(benchmark, "item_id", "text").where("item_id IS NOT NULL AND text IS NOT NULL").select(F.col("item_id").cast("string"), "text").toLocalIterator():
        items.append((item, text))
        size += len(text) // 4
        if size >= BLOCK_WORDS:
            any_block = True
            yield Phrases(items, window)
            items, size = [], 0
    if items or not any_block:
        yield Phrases(items, window)


def hits(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, keep_text: bool = False) -> DataFrame:
    """key (the row, with or without its text), n_words, spans ([lo, hi) word numbers, merged) and items (sorted ids as strings)."""
    rest = [c for c in docs.columns if keep_text or c != "text"]
    row = docs.select(F.struct(*[F.col(f"`{c}`") for c in rest]).alias("key"), *([] if keep_text else ["text"]))  # a text that is kept is sent once
    schema = f"key {row.schema['key'].dataType.simpleString()}, n_words bigint, spans array<struct<lo: bigint, hi: bigint>>, items array<string>"
    sent = [docs.sparkSession.sparkContext.broadcast(phrases) for phrases in blocks(benchmark, window)]
    return row.mapInArrow(trimmed(search(sent, keep_text)), schema)


def judged(found: DataFrame) -> DataFrame:
    """Adds n_hit, n_items and contaminated: at least a twentieth of the words are hit."""
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda a, s: a + s["hi"] - s["lo"])
    found = found.withColumn("n_hit", n_hit).withColumn("n_items", F.size("items").cast("long"))
    return found.withColumn("contaminated", (F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words")))


def op6_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = judged(hits(need(documents(spark, sf_dir), "doc_id", "text"), spark.read.parquet(f"{sf_dir}/benchmark.parquet")))
    sha = F.sha2(F.array_join("items", ",").cast("binary"), 256)
    return found.select(F.col("key.doc_id").alias("doc_id"), "n_words", "n_hit", "n_items", sha.alias("items_sha256"), "contaminated")


OP6_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS k, doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS ws FROM benchmark),
p AS (SELECT DISTINCT item_id, least(len(ws), 13) AS l, array_to_string(ws[i : i + 12], ' ') AS phrase
      FROM (SELECT item_id, ws, unnest(range(1, greatest(len(ws) - 12, 1) + 1)) AS i FROM b WHERE len(ws) > 0)),
l AS (SELECT DISTINCT l FROM p),
g AS (SELECT k, i, l, array_to_string(ws[i : i + l - 1], ' ') AS phrase
      FROM (SELECT k, ws, l, unnest(range(1, len(ws) - l + 2)) AS i FROM d, l WHERE len(ws) >= l)),
h AS (SELECT g.k, g.i, p.l, p.item_id FROM g JOIN p USING (l, phrase)),
n AS (SELECT k, count(DISTINCT w) AS n_hit FROM (SELECT k, unnest(range(i, i + l)) AS w FROM (SELECT DISTINCT k, i, l FROM h)) GROUP BY k),
m AS (SELECT k, count(*) AS n_items, string_agg(s, ',' ORDER BY s) AS ids FROM (SELECT DISTINCT k, item_id::VARCHAR AS s FROM h) GROUP BY k)
SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(ws) AS contaminated
FROM d LEFT JOIN n USING (k) LEFT JOIN m USING (k)
"""
