"""Token ids in wavelet-matrix shards.

``encode`` orders documents by id (null ids first), encodes whole texts and packs about ``SHARD`` ids at a time, always whole
documents, into one compressed file body: a header, the documents' ids and lengths, and the wavelet matrix of the token ids.  A
``TokenShard`` answers from that body alone: the id at a position, how often a token occurs, and where.  ``write`` stores the bodies as
a Parquet table (part, seq, sizes, body), one row a shard, so a write is committed as a whole and survives lost executors.

Null and empty texts are encoded as the end id alone.  Repeated ids follow each other in undefined order.
"""

from __future__ import annotations

import itertools
import json
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import HELD, documents, fresh_path, need, trimmed
from .wavelet import WaveletMatrix
from .words import pieces, raw

TOKENIZER = "byte_bpe_50k.json"
END = 0
SHARD = 2_000_000
BYTES = 2 << 20
CACHE = 250_000
JOINED = 256
# Kinds of bytes: white space, letters, digits, other ASCII, apostrophe, bytes of other characters.
_BLANK, _LETTER, _DIGIT, _OTHER, _QUOTE, _WIDE = range(6)
_KIND = np.full(256, _OTHER, np.uint8)
_KIND[[0x20, 9, 10, 11, 12, 13, 0x1C, 0x1D, 0x1E, 0x1F]] = _BLANK
_KIND[65:91] = _KIND[97:123] = _LETTER
_KIND[48:58] = _DIGIT
_KIND[0x27] = _QUOTE
_KIND[128:] = _WIDE
#: Whether a text may be cut between bytes of two kinds: the tokenizer's own pattern always ends a piece there.
_APART = np.zeros((8, 8), bool)
_APART[[_LETTER, _DIGIT, _OTHER, _QUOTE, _WIDE], _BLANK] = True
_APART[_LETTER, [_DIGIT, _OTHER, _QUOTE]] = _APART[_DIGIT, [_LETTER, _OTHER, _QUOTE]] = _APART[_OTHER, [_LETTER, _DIGIT]] = True
_APART = _APART.reshape(-1)


def cuts(data: np.ndarray) -> np.ndarray:
    """A flag for each byte of UTF-8: the text may be cut before it without changing its ids."""
    kind = _KIND[data]
    lead = np.flatnonzero(data[:-1] == 0xC3)  # letters of Latin-1
    lead = lead[(data[lead + 1] != 0x97) & (data[lead + 1] != 0xB7)]
    kind[lead] = kind[lead + 1] = _LETTER
    flags = np.zeros(len(data), bool)
    flags[1:] = _APART[(kind[:-1] << 3) | kind[1:]]
    wide = np.flatnonzero(flags[1:] & (kind[:-1] == _WIDE)) + 1
    if len(wide):  # white space beyond ASCII is one run with the white space that follows
        c = data[wide - 1].astype(np.uint32) | (data[wide - 2].astype(np.uint32) << 8)
        c3 = c | (data[np.maximum(wide - 3, 0)].astype(np.uint32) << 16)
        last = c3 & 0xFF
        general = (c3 >> 8 == 0xE280) & (((last >= 0x80) & (last <= 0x8A)) | (last == 0xA8) | (last == 0xA9) | (last == 0xAF))
        flags[wide[(c == 0xC285) | (c == 0xC2A0) | (c3 == 0xE19A80) | general | (c3 == 0xE2819F) | (c3 == 0xE38080)]] = False
    return flags


class Memory:
    """Ids of pieces: a number for each piece, and the ids of all of them end to end."""

    def __init__(self, kind):
        self.known: dict[bytes, int] = {}
        self.flat, self.at, self.used = np.zeros(1 << 16, kind), np.zeros(1 << 14, np.int64), 0

    def add(self, pieces: list[bytes], ids: np.ndarray, sizes: np.ndarray) -> None:
        first = len(self.known)
        while self.used + len(ids) > len(self.flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        while first + len(pieces) + 1 > len(self.at):
            self.at = np.concatenate([self.at, np.zeros_like(self.at)])
        self.flat[self.used : self.used + len(ids)] = ids
        self.at[first + 1 : first + 1 + len(pieces)] = self.used + np.cumsum(sizes)
        self.used += len(ids)
        self.known.update(zip(pieces, range(first, first + len(pieces)), strict=True))

    def ids(self, number: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of these pieces end to end, and how many each has."""
        first, sizes = self.at[number], self.at[number + 1] - self.at[number]
        ends = np.cumsum(sizes)
        return self.flat[np.repeat(first - (ends - sizes), sizes) + np.arange(ends[-1] if len(ends) else 0)], sizes


class Encoder:
    """The tokenizer over whole Arrow batches: distinct pieces are encoded once and remembered, ids are gathered by position.

    The memory is bounded: it has two generations, and the older one is dropped when the newer is full.  A tokenizer of another make than
    byte-level pieces without normaliser, and any text that holds one of its added tokens, is encoded text by text.
    """

    def __init__(self, path: str, remember: int = CACHE):
        from tokenizers import Tokenizer

        self.remember = remember
        self.tokenizer = Tokenizer.from_file(path)
        size = self.tokenizer.get_vocab_size()
        self.kind = np.uint16 if size <= 1 << 16 else np.uint32
        state = json.loads(self.tokenizer.to_str())
        before = state.get("pre_tokenizer") or {}
        self.by_pieces = state.get("normalizer") is None and before.get("type") == "ByteLevel" and not before.get("add_prefix_space") and before.get("use_regex", True)
        self.added = [t["content"].encode() for t in state.get("added_tokens") or []]
        self.width = np.zeros(size, np.int64)  # bytes of an id: one character of the vocabulary stands for one byte
        for token, i in self.tokenizer.get_vocab().items():
            self.width[i] = len(token)
        self.new, self.old = Memory(self.kind), Memory(self.kind)

    def learn(self, missing: list[bytes]) -> None:
        """Pieces that begin with a space are encoded side by side, as they stand in texts; the widths of the ids tell where one ends."""
        apart = [p[0] == 32 and p[1:2].isalpha() for p in missing]
        spaced = list(itertools.compress(missing, apart))
        joined = [b"".join(spaced[i : i + JOINED]) for i in range(0, len(spaced), JOINED)]
        rest = [p for p, a in zip(missing, apart, strict=True) if not a]
        found = [e.ids for e in self.tokenizer.encode_batch_fast([p.decode() for p in joined + rest], add_special_tokens=False)]
        ids = np.fromiter(itertools.chain.from_iterable(found), self.kind, sum(map(len, found)))
        pieces = spaced + rest
        ends = np.searchsorted(np.cumsum(self.width[ids]), np.cumsum(np.fromiter(map(len, pieces), np.int64, len(pieces)))) + 1
        self.new.add(pieces, ids, np.diff(ends, prepend=0))

    def numbers(self, pieces: list[bytes]) -> np.ndarray:
        """The number of each distinct piece in the newer memory."""
        if len(self.new.known) > self.remember:
            self.old, self.new = self.new, Memory(self.kind)
        found = list(map(self.new.known.get, pieces))
        if None in found:
            missing = [p for p, f in zip(pieces, found, strict=True) if f is None]
            before = list(map(self.old.known.get, missing))
            again = [p for p, f in zip(missing, before, strict=True) if f is not None]
            if again:
                self.new.add(again, *self.old.ids(np.array([f for f in before if f is not None], np.int64)))
                missing = [p for p, f in zip(missing, before, strict=True) if f is None]
            self.learn(missing)
            found = list(map(self.new.known.__getitem__, pieces))
        return np.array(found, np.int64)

    def whole(self, text: bytes) -> np.ndarray:
        return np.array(self.tokenizer.encode(text.decode(), add_special_tokens=False).ids, self.kind)

    def encode(self, data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The ids of texts data[at[i]:at[i + 1]], end to end with ``END`` after each, and how many each has."""
        low, body = int(at[0]), data[at[0] : at[-1]].tobytes()
        if not self.by_pieces or any(t in body for t in self.added):
            odd = [not self.by_pieces or any(t in body[a - low : b - low] for t in self.added) for a, b in itertools.pairwise(at.tolist())]
            out = [(np.append(w := self.whole(body[at[i] - low : at[i + 1] - low]), self.kind(END)), [len(w) + 1]) if odd[i] else self.pieced(data, at[i : i + 2]) for i in range(len(odd))]
            return np.concatenate([o[0] for o in out]), np.concatenate([o[1] for o in out])
        return self.pieced(data, at)

    def pieced(self, data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        text = data[at[0] : at[-1]]
        bounds = at - at[0]
        flags = cuts(text)
        flags[bounds[:-1][bounds[1:] > bounds[:-1]]] = True
        starts = np.flatnonzero(flags)
        edges = np.append(starts, len(text))
        pieces = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(starts), [None, pa.py_buffer(edges), pa.py_buffer(np.ascontiguousarray(text))]).dictionary_encode()
        number = self.numbers(pieces.dictionary.to_pylist())
        ids, sizes = self.new.ids(number[pieces.indices.to_numpy()])
        upto = np.append(0, np.cumsum(sizes))[np.searchsorted(starts, bounds)]
        return np.insert(ids, upto[1:], END), np.diff(upto) + 1


ENCODERS = "encoders"
_encoders: dict[tuple[str, int], Encoder] = HELD.setdefault(ENCODERS, {})


def encoder(name: str, remember: int = CACHE) -> Encoder:
    """One encoder a Python worker: tasks that reuse the worker reuse its cache, until one of another kind comes."""
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    if (name, remember) not in _encoders:
        from triplegrid._tokenizer_assets import path

        _encoders[name, remember] = Encoder(path(name), remember)
    return _encoders[name, remember]


class TokenShard:
    """One shard, read from its compressed body."""

    MAGIC = b"TGWM1\0\0\0"

    def __init__(self, doc_ids: np.ndarray, known: np.ndarray, lengths: np.ndarray, matrix: WaveletMatrix):
        self.doc_ids, self.known, self.lengths, self.matrix = doc_ids, known, lengths, matrix
        self.bounds = np.concatenate([[0], np.cumsum(lengths)])

    @classmethod
    def of(cls, doc_ids: list, lengths: list[int], ids: np.ndarray) -> TokenShard:
        known = np.array([d is not None for d in doc_ids], bool)
        bits = max(1, int(ids.max(initial=0)).bit_length())
        return cls(np.array([d or 0 for d in doc_ids], np.int64), known, np.array(lengths, np.int64), WaveletMatrix.build(ids, bits))

    def to_bytes(self) -> bytes:
        head = zstandard.compress(self.doc_ids.tobytes() + self.lengths.tobytes() + self.known.tobytes())
        return self.MAGIC + struct.pack("<QQ", len(self.doc_ids), len(head)) + head + self.matrix.to_bytes()

    @classmethod
    def from_bytes(cls, body: bytes) -> TokenShard:
        view = memoryview(body)
        if view[:8] != cls.MAGIC:
            raise ValueError("not a token shard")
        n, size = struct.unpack_from("<QQ", view, 8)
        head = zstandard.decompress(view[24 : 24 + size])
        return cls(np.frombuffer(head, np.int64, n), np.frombuffer(head, bool, n, 16 * n), np.frombuffer(head, np.int64, n, 8 * n), WaveletMatrix.from_bytes(view[24 + size :]))

    def ids(self, k: int) -> np.ndarray:
        """The ids of the k-th document."""
        return self.matrix.access(np.arange(self.bounds[k], self.bounds[k + 1]))

    def token(self, position: np.ndarray) -> np.ndarray:
        return self.matrix.access(position)

    def count(self, token: int) -> int:
        return int(self.matrix.count(np.array([token]))[0])

    def find(self, token: int) -> np.ndarray:
        """All positions of a token, ascending."""
        return self.matrix.select(token, np.arange(self.count(token)))


def packed(name: str, remember: int = CACHE):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc, part = encoder(name, remember), TaskContext.get().partitionId()
        ids, lengths, parts, size, seq = [], [], [], 0, 0

        def flush() -> pa.RecordBatch:
            all_ids = np.concatenate(parts)
            body = TokenShard.of(ids, lengths, all_ids).to_bytes()
            row = [[part], [seq], [len(ids)], [len(all_ids)], [body]]
            kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.binary()]
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(row, kinds, strict=True)], names=["part", "seq", "n_docs", "n_tokens", "body"])

        for batch in batches:
            (data, at), doc_ids = raw(batch.column(1)), batch.column(0).to_pylist()
            for a, b in pieces(at, BYTES):
                found, sizes = enc.encode(data, at[a : b + 1])
                upto = np.append(0, np.cumsum(sizes))
                while a < b:
                    done = len(upto) - 1 - (b - a)
                    take = min(b - a, int(np.searchsorted(upto, upto[done] + SHARD - size)) - done)
                    take = max(take, 1)
                    ids += doc_ids[a : a + take]
                    lengths += sizes[done : done + take].tolist()
                    parts.append(found[upto[done] : upto[done + take]])
                    size, a = size + int(upto[done + take] - upto[done]), a + take
                    if size >= SHARD:
                        yield flush()
                        ids, lengths, parts, size, seq = [], [], [], 0, seq + 1
        if ids:
            yield flush()

    return run


def encode(docs: DataFrame, name: str = TOKENIZER, remember: int = CACHE) -> DataFrame:
    """One row a shard, in ascending id order by (part, seq); ``remember`` bounds the pieces a worker keeps, not what it encodes."""
    ordered = need(docs, "doc_id", "text").select(F.col("doc_id").cast("long"), "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id")
    return ordered.mapInArrow(trimmed(packed(name, remember), ENCODERS), "part int, seq int, n_docs long, n_tokens long, body binary")


def write(docs: DataFrame, path: str, name: str = TOKENIZER, remember: int = CACHE) -> None:
    encode(docs, name, remember).write.parquet(path)


def unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for start, body in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            shard = TokenShard.from_bytes(body.as_buffer())
            ids = memoryview(shard.matrix.decode(np.uint32).astype("<u4")).cast("B")
            at = shard.bounds
            crc = [zlib.crc32(ids[4 * a : 4 * b]) for a, b in zip(at[:-1], at[1:], strict=True)]
            yield pa.RecordBatch.from_arrays(
                [pa.array(shard.doc_ids, pa.int64(), mask=~shard.known), pa.array(at[:-1] + start, pa.int64()), pa.array(shard.lengths, pa.int64()), pa.array(crc, pa.int64())],
                names=["doc_id", "start", "n_tokens", "ids_crc32"],
            )


def read(spark: SparkSession, path: str) -> DataFrame:
    """Per document, from the shard bodies: doc_id, start, n_tokens, ids_crc32."""
    table = spark.read.schema("part int, seq int, n_docs long, n_tokens long, body binary").parquet(path)
    before = lambda by: F.coalesce(F.sum("n_tokens").over(by.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    parts = table.groupBy("part").agg(F.sum("n_tokens").alias("n_tokens"))  # one row for each task that wrote
    parts = parts.select("part", before(Window.orderBy("part")).alias("first"))
    inside = table.select("part", "seq", before(Window.partitionBy("part").orderBy("seq")).alias("later"))
    starts = inside.join(parts, "part").select("part", "seq", (F.col("first") + F.col("later")).alias("start"))
    return table.select("part", "seq", "body").join(starts, ["part", "seq"]).select("start", "body").mapInArrow(trimmed(unpacked), "doc_id long, start long, n_tokens long, ids_crc32 long")


def shards(spark: SparkSession, docs: DataFrame, name: str = TOKENIZER, remember: int = CACHE) -> DataFrame:
    path = fresh_path(spark, "tokens")
    write(docs, path, name, remember)
    return read(spark, path)


def op2_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shards(spark, documents(spark, sf_dir))
