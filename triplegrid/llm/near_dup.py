"""Near-duplicate detection: MinHash bands find candidates, odd sketches sift them, full shingle sets confirm them.

1. One pass over the texts gives each document the size and a 128-bit key of its shingle set, ``BANDS`` band keys and an odd sketch: each
   member of a MinHash sample (the shingles whose hash lies below a threshold, which halves as sets outgrow ``SAMPLES``) flips
   one of ``BITS`` bits, so the bits in which two sketches differ tell how many samples differ.
2. Rows with equal sets are one class, a node of the graph; only its sketch and the smallest id of its rows go on.
3. Each bucket of a band links its members to its hub, the member that shares most buckets with others: linear in the rows,
   whatever the size of the bucket.  Sketches drop unlike pairs, full sets confirm the rest, components follow.
4. What is left are buckets of three or more whose members still lie in different components.  There, all pairs across components
   are sifted by sketch in blocks of ``BLOCK`` x ``BLOCK``.  A block gives its pairs if they are fewer than the components they connect, else a
   spanning forest of them; buckets with such a block are gone through once more when the forest's links are confirmed and
   merged.  So every pair that shares a bucket was either tested or is connected already.

A pair at the threshold misses every bucket with probability (1 - 0.8^ROWS)^BANDS, about 1e-7.  Texts without words link
with nothing.  A null id links with nothing and is its own group (component_id null, kept).  Each row is a document of its own, also
where an id repeats: equal texts of one id get equal answers, unlike texts of one id may lie in different groups, and both rows are kept
if their id is the smallest of each.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, materialise, need, trimmed
from .components import components
from .squeeze import release
from .words import mix, words_of

BANDS, ROWS = 40, 5
BITS, SAMPLES = 2048, 1024
BLOCK = 1024
ROWS_AT_ONCE = 512
SIGMAS = 6.0
FILTER = 1 << 26
_random = np.random.Generator(np.random.PCG64(20))
_A = _random.integers(0, 2**63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_B = _random.integers(0, 2**63, BANDS * ROWS, dtype=np.uint64)


def shingle_sets(column: pa.Array, words: int) -> Iterator[np.ndarray]:
    """The sorted distinct shingle hashes of each text, in order."""
    for w in words_of(column):
        h = w.hashes
        grams = np.zeros(len(h), np.uint64)
        for k in range(words):
            grams[: max(0, len(h) - words + 1)] = grams[: max(0, len(h) - words + 1)] * np.uint64(0x9E3779B97F4A7C15) + h[k : k + max(0, len(h) - words + 1)]
        grams = mix(grams)
        for a, b in zip(w.bounds[:-1], w.bounds[1:], strict=True):
            if b - a >= words:
                yield np.unique(grams[a : b - words + 1])
            elif b > a:  # the whole text is one shingle; the length keeps it apart from longer ones
                whole = np.uint64(b - a)
                for x in h[a:b]:
                    whole = whole * np.uint64(0x9E3779B97F4A7C15) + x
                yield mix(np.array([whole], np.uint64))
            else:
                yield np.zeros(0, np.uint64)


def samples(s: np.ndarray) -> np.ndarray:
    """The MinHash samples of a set."""
    least = np.full(len(_A), np.iinfo(np.uint64).max, np.uint64)
    for i in range(0, len(s), 512):
        part = s[i : i + 512, None] * _A
        part += _B
        np.minimum(least, part.min(0), out=least)
    return least


def level_of(n: int) -> int:
    """How often the sample of a set of n shingles is halved."""
    return ((max(n, 1) - 1) // SAMPLES).bit_length()


def odd_sketch(s: np.ndarray, level: int) -> np.ndarray:
    kept = s[: np.searchsorted(s, np.uint64(1 << (64 - level)))] if level else s
    bits = (kept * np.uint64(0xD6E8FEB86659FD93)) >> np.uint64(64 - BITS.bit_length() + 1)
    return np.packbits((np.bincount(bits.astype(np.int64), minlength=BITS) & 1).astype(np.uint8)).view(np.int64)


MARKS_DDL = "doc_id long, n long, k1 long, k2 long, bands array<bigint>, level int, sketch array<bigint>, halved array<bigint>"
_LONGS = pa.list_(pa.int64())
_MARKS = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("k1", pa.int64()), ("k2", pa.int64()), ("bands", _LONGS), ("level", pa.int32()), ("sketch", _LONGS), ("halved", _LONGS)])


def key_of(s: np.ndarray) -> int:
    return int(s.sum(dtype=np.uint64).view(np.int64))


def other_key_of(s: np.ndarray) -> int:
    return int(mix(s).sum(dtype=np.uint64).view(np.int64))


def marked(s: np.ndarray, percent: int) -> tuple:
    """n, key, bands, level, sketch, and the sketch one level on if a similar set may be sampled there."""
    if not len(s):
        return 0, 0, 0, None, 0, None, None
    keys = mix(samples(s) + np.arange(len(_A), dtype=np.uint64)).reshape(BANDS, ROWS)
    band = np.arange(BANDS, dtype=np.uint64)
    for j in range(ROWS):
        band = mix(band * np.uint64(31) + keys[:, j])
    level = level_of(len(s))
    beyond = level_of(len(s) * 100 // percent + 1) > level
    return len(s), key_of(s), other_key_of(s), band.view(np.int64), level, odd_sketch(s, level), odd_sketch(s, level + 1) if beyond else None


def signed(words: int, percent: int):
    def run(batches):
        np.seterr(over="ignore")
        for batch in batches:
            for i in range(0, len(batch), ROWS_AT_ONCE):
                part = batch.slice(i, ROWS_AT_ONCE)
                rows = [marked(s, percent) for s in shingle_sets(part.column(1), words)]
                ids = part.column(0).cast(pa.int64())
                yield pa.RecordBatch.from_arrays([ids, *[pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _MARKS.types[1:], strict=True)]], schema=_MARKS)
                del rows
            release()

    return run


def set_arrays(words: int):
    def run(batches):
        np.seterr(over="ignore")
        for batch in batches:
            for i in range(0, len(batch), ROWS_AT_ONCE):
                part = batch.slice(i, ROWS_AT_ONCE)
                sets = list(shingle_sets(part.column(1), words))
                keys = [pa.array([k(s) for s in sets], pa.int64()) for k in (len, key_of, other_key_of)]
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), *keys, pa.array([s.view(np.int64) for s in sets], _LONGS)], names=["id", "n", "k1", "k2", "set"])
                del sets
            release()

    return run


def alike(u: Column, v: Column, percent: int) -> Column:
    """Whether the odd sketches of two classes (structs n, level, sketch, halved) allow the threshold.

    Sketches of whole sets never differ in more bits than the sets differ in shingles, so there the test loses no pair; sampled ones get
    ``SIGMAS`` standard deviations of room.
    """
    level = F.greatest(u["level"], v["level"])
    at = lambda x: F.when(x["level"] == level, x["sketch"]).otherwise(x["halved"])
    differ = F.aggregate(F.zip_with(at(u), at(v), lambda a, b: F.bit_count(a.bitwiseXOR(b)).cast("int")), F.lit(0), lambda s, x: s + x)
    seen = -BITS / 2 * F.log(F.greatest(1 - 2 * differ / BITS, F.lit(1e-9)))
    allowed = (100 - percent) / (100 + percent) * (u["n"] + v["n"]) / F.pow(F.lit(2.0), level)
    most = allowed + SIGMAS * (0.5 + (2 / BITS) ** 0.5 * allowed + F.sqrt(allowed))
    fits = F.when(level == 0, (100 + percent) * differ <= (100 - percent) * (u["n"] + v["n"])).otherwise(seen <= most)
    return (100 * F.least(u["n"], v["n"]) >= percent * F.greatest(u["n"], v["n"])) & fits


def sketches(classes: DataFrame, name: str) -> DataFrame:
    return classes.select(F.col("node").alias(name), F.struct("n", "level", "sketch", "halved").alias(f"s{name}"))


def maybe_in(rows: DataFrame, of: str, ids: DataFrame) -> DataFrame:
    """``rows`` with ``_maybe``: true where the id in column ``of`` is in ``ids``, and perhaps for a few more.

    A bitmap of ``FILTER`` hash values, 8 MB at most whatever the data, is broadcast instead of shuffling the rows.  The joins that follow are exact.
    """
    slot = lambda c: F.pmod(F.xxhash64(c), F.lit(FILTER)) + 1
    bits = ids.groupBy(F.bitmap_bucket_number(slot("id")).alias("_k")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(slot("id"))).alias("_bits"))
    at = F.bitmap_bit_position(slot(of))
    byte = F.conv(F.hex(F.expr("substring(_bits, cast(_at div 8 + 1 AS int), 1)")), 16, 10).cast("int")
    near = rows.withColumn("_at", at).join(F.broadcast(bits), F.bitmap_bucket_number(slot(of)) == F.col("_k"), "left")
    hit = F.coalesce(byte.bitwiseAND(F.pow(F.lit(2), F.col("_at") % 8).cast("int")) > 0, F.lit(False))
    return near.withColumn("_maybe", hit).drop("_at", "_k", "_bits")


def confirmed(pairs: DataFrame, classes: DataFrame, docs: DataFrame, words: int, percent: int) -> DataFrame:
    """Pairs (u, v) of class nodes whose full sets reach the threshold."""
    near = pairs.join(sketches(classes, "u"), "u").join(sketches(classes, "v"), "v").where(alike(F.col("su"), F.col("sv"), percent))
    near = materialise(near.select("u", "v"), "near")
    nodes = near.select(F.col("u").alias("node")).unionByName(near.select(F.col("v").alias("node"))).distinct()
    wanted = materialise(classes.select("node", "id", "n", "k1", "k2").join(nodes, "node"), "wanted")
    texts = maybe_in(need(docs, "doc_id", "text").withColumn("doc_id", F.col("doc_id").cast("long")), "doc_id", wanted.select("id")).where("_maybe").drop("_maybe")
    sets = texts.mapInArrow(trimmed(set_arrays(words)), "id long, n long, k1 long, k2 long, set array<bigint>").join(wanted, ["id", "n", "k1", "k2"]).select("node", "set")
    sets = materialise(sets, "sets").dropDuplicates(["node"])
    both = near.join(sets.select(F.col("node").alias("u"), F.col("set").alias("a")), "u").join(sets.select(F.col("node").alias("v"), F.col("set").alias("b")), "v")
    both = both.select("u", "v", F.size("a").alias("na"), F.size("b").alias("nb"), F.size(F.array_intersect("a", "b")).alias("x"))
    return both.where(100 * F.col("x") >= percent * (F.col("na") + F.col("nb") - F.col("x"))).select("u", "v")


def forest(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Numbers of pairs (a, b) that connect all that the pairs connect, without a cycle: every root hangs itself under its least neighbour."""
    names, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    root, live, kept = np.arange(len(names)), np.arange(len(a)), []
    while True:
        ra, rb = root[ends[: len(a)][live]], root[ends[len(a) :][live]]
        apart = ra != rb
        live, low, high = live[apart], np.minimum(ra, rb)[apart], np.maximum(ra, rb)[apart]
        if not len(live):
            return np.concatenate([*kept, np.zeros(0, np.int64)])
        order = np.lexsort((low, high))
        own, first = np.unique(high[order], return_index=True)
        kept.append(live[order[first]])
        parent = np.arange(len(names))
        parent[own] = low[order[first]]
        while (parent[parent] != parent).any():
            parent = parent[parent]
        root = parent[root]


def block_pairs(percent: int, sparse: bool):
    """Pairs of one block whose components differ and whose sketches allow the threshold.  ``sparse``: where they are more than the components
    they connect, a spanning forest of them, and a row that names the bucket in ``again``."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        sides = []
        for k in (0, 1):
            x = pdf[pdf.side == k]
            bands = np.stack(x.bands.to_numpy()) if len(x) else np.zeros((0, BANDS), np.int64)
            sides.append((x.node.to_numpy(), x.component.to_numpy(), x.n.to_numpy(np.int64), x.level.to_numpy(), x.sketch.to_numpy(), x.halved.to_numpy(), bands))
        out, bucket = [], pdf.bucket.iloc[0]
        for level in sorted(set(sides[0][3]) | set(sides[1][3])):
            a, b = ([c[(s[3] == level) | ((s[3] == level - 1) & np.array([h is not None for h in s[5]], bool))] for c in s] for s in sides)
            if not len(a[0]) or not len(b[0]):
                continue
            sa, sb = (np.stack([x if of == level else y for of, x, y in zip(s[3], s[4], s[5], strict=True)]).view(np.uint64) for s in (a, b))
            for i in range(0, len(a[0]), 16):
                own = slice(i, i + 16)
                differ = np.zeros((len(sa[own]), len(sb)), np.int32)
                for w in range(sa.shape[1]):
                    differ += np.bitwise_count(sa[own, None, w] ^ sb[None, :, w])
                na, nb = a[2][own, None], b[2][None, :]
                if level:
                    seen = -BITS / 2 * np.log(np.maximum(1 - 2 * differ / BITS, 1e-9))
                    allowed = (100 - percent) / (100 + percent) * (na + nb) * 0.5**level
                    fit = seen <= allowed + SIGMAS * (0.5 + (2 / BITS) ** 0.5 * allowed + np.sqrt(allowed))
                else:
                    fit = (100 + percent) * differ <= (100 - percent) * (na + nb)
                fit &= (100 * np.minimum(na, nb) >= percent * np.maximum(na, nb)) & (np.maximum(a[3][own, None], b[3][None, :]) == level)
                x, y = np.nonzero(fit & (a[1][own, None] != b[1][None, :]))
                x = x + i
                common = a[6][x] == b[6][y]
                first = a[6][x, common.argmax(1)] == bucket if len(x) else np.zeros(0, bool)  # a pair is told by the first bucket it shares
                x, y = x[first], y[first]
                out.append((a[0][x], b[0][y], a[1][x], b[1][y]))
        u, v, cu, cv = (np.concatenate([*o, np.zeros(0, np.int64)]) for o in (zip(*out, strict=True) if out else [()] * 4))
        again = None
        if sparse and len(u) > len(np.unique(np.concatenate([cu, cv]))):
            kept, again = forest(cu, cv), bucket
            u, v = u[kept], v[kept]
        found = pd.DataFrame({"u": np.minimum(u, v), "v": np.maximum(u, v)}, dtype="Int64").drop_duplicates()
        found["again"] = pd.array([None] * len(found), "Int64")
        release()
        if again is not None:
            found = pd.concat([found, pd.DataFrame({"u": [None], "v": [None], "again": [again]}, dtype="Int64")])
        return found

    return run


def left_over(members: DataFrame, comps: DataFrame, classes: DataFrame, percent: int, sparse: bool) -> DataFrame:
    """Candidate pairs across components within buckets of three or more, as ``block_pairs`` gives them."""
    m = members.where("size > 2").join(comps, "node", "left").select("bucket", "node", F.coalesce("component", "node").alias("component"))
    by = m.groupBy("bucket", "component").agg(F.count("*").alias("c"))
    main = by.groupBy("bucket").agg(F.max(F.struct("c", "component")).alias("top"), F.sum("c").alias("all")).where(F.col("top.c") < F.col("all"))
    m = m.join(main.select("bucket", F.col("top.component").alias("main"), (F.col("all") - F.col("top.c")).alias("rest"), "all"), "bucket")
    m = m.join(classes.select("node", "n", "level", "sketch", "halved", "bands"), "node")
    n_a, n_b = F.ceil(F.col("rest") / BLOCK).cast("int"), F.ceil(F.col("all") / BLOCK).cast("int")
    spread = lambda n: F.explode(F.sequence(F.lit(0), n - 1))
    own = lambda n: F.pmod(F.xxhash64("node"), n).cast("int")
    own_columns = ["bucket", "node", "component", "n", "level", "sketch", "halved", "bands"]
    a = m.where("component <> main").select(*own_columns, own(n_a).alias("ba"), spread(n_b).alias("bb"), F.lit(0).alias("side"))
    b = m.select(*own_columns, spread(n_a).alias("ba"), own(n_b).alias("bb"), F.lit(1).alias("side"))
    return a.unionByName(b).groupBy("bucket", "ba", "bb").applyInPandas(block_pairs(percent, sparse), "u long, v long, again long")


def joined(comps: DataFrame, links: DataFrame) -> DataFrame:
    """The components (node, component) of ``comps`` and further links (u, v)."""
    end = lambda x: links.join(comps.select(F.col("node").alias(x), F.col("component").alias(f"c{x}")), x, "left").select("u", "v", F.coalesce(f"c{x}", x).alias(f"c{x}"))
    across = end("u").join(end("v"), ["u", "v"]).select(F.col("cu").alias("u"), F.col("cv").alias("v"))
    merged = materialise(components(across), "components").select(F.col("id").alias("node"), "component")
    moved = comps.join(merged.select(F.col("node").alias("component"), F.col("component").alias("root")), "component", "left").select("node", F.coalesce("root", "component").alias("component"))
    return materialise(moved.unionByName(merged.join(comps, "node", "left_anti")), "components")


def groups(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row for each row of ``docs``."""
    pair = need(docs, "doc_id", "text")
    marks = materialise(pair.mapInArrow(trimmed(signed(words, percent)), MARKS_DDL), "marks")
    key = ["n", "k1", "k2"]
    named = marks.where("n > 0 AND doc_id IS NOT NULL").groupBy(*key).agg(F.min("doc_id").alias("id"), *[F.min(c).alias(c) for c in ("bands", "level", "sketch", "halved")])
    classes = materialise(named.withColumn("node", F.monotonically_increasing_id()), "classes")
    banded = classes.select("node", F.explode("bands").alias("bucket"))
    shared = banded.groupBy("bucket").agg(F.count("*").alias("size")).where("size > 1")
    members = materialise(banded.join(shared, "bucket"), "members")
    degree = members.groupBy("node").agg(F.sum(F.col("size") - 1).alias("degree"))
    hub = members.join(degree, "node").groupBy("bucket").agg(F.max(F.struct("degree", "node")).alias("hub"))
    pairs = members.join(hub.select("bucket", F.col("hub.node").alias("h")), "bucket").where("node <> h").select(F.least("node", "h").alias("u"), F.greatest("node", "h").alias("v")).distinct()
    pairs = materialise(pairs, "pairs")
    comps = materialise(components(confirmed(pairs, classes, docs, words, percent)).select(F.col("id").alias("node"), "component"), "components")
    some = materialise(left_over(members, comps, classes, percent, sparse=True), "rest")
    tested = some.where("u IS NOT NULL").select("u", "v").distinct().join(pairs, ["u", "v"], "left_anti")
    comps = joined(comps, confirmed(tested, classes, docs, words, percent))
    again = some.where("again IS NOT NULL").select(F.col("again").alias("bucket")).distinct()
    if not again.isEmpty():
        rest = left_over(members.join(again, "bucket", "left_semi"), comps, classes, percent, sparse=False).select("u", "v").distinct()
        rest = rest.join(pairs, ["u", "v"], "left_anti").join(tested, ["u", "v"], "left_anti")
        comps = joined(comps, confirmed(rest, classes, docs, words, percent))
    placed = classes.select("node", "id", *key).join(comps, "node", "left").withColumn("component", F.coalesce("component", "node"))
    least = placed.groupBy("component").agg(F.min("id").alias("root"))
    rooted = placed.join(least, "component").select(*key, "root")
    out = marks.select("doc_id", *key).join(rooted, key, "left")
    root = F.when(F.col("doc_id").isNotNull(), F.coalesce("root", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), root.alias("component_id"), F.col("doc_id").eqNullSafe(root).alias("kept"), F.col("k1").alias("set_key"))


def with_set_key(words: int):
    def run(batches):
        np.seterr(over="ignore")
        for batch in batches:
            keys = [key_of(x) for x in shingle_sets(batch.column(1), words)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(keys, pa.int64())], names=["row", "set_key"])

    return run


def representatives(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """The rows of ``docs`` that stand for their groups.  Rows without an id all stay; of rows that repeat an id and a set one stays, whichever.

    Most rows stay, so only the others' ids are looked for: texts whose id is surely not among them are not shuffled.
    """
    told = materialise(groups(docs, words, percent).where("doc_id IS NOT NULL").select("doc_id", "set_key", "kept"), "told")
    by = told.groupBy(F.col("doc_id").alias("id")).agg((F.count("*") > 1).alias("repeats"), F.max("kept").alias("stays"))
    odd = materialise(by.where("repeats OR NOT stays"), "odd")
    row = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("doc_id").cast("long").alias("_id"))
    row = maybe_in(row, "_id", odd.select("id"))
    plain = row.where("_id IS NULL OR NOT _maybe").select("row.*")
    looked_up = row.where("_id IS NOT NULL AND _maybe").select("row", "_id")
    passed = looked_up.join(odd.select(F.col("id").alias("_id")), "_id", "left_anti").select("row.*")
    several = odd.where("repeats AND stays").select(F.col("id").alias("_id"))
    if several.isEmpty():
        return plain.unionByName(passed)
    keyed = looked_up.join(several, "_id", "left_semi").select("row", F.col("row.text").alias("text")).mapInArrow(trimmed(with_set_key(words)), f"row {row.schema['row'].dataType.simpleString()}, set_key long")
    kept = told.where("kept").select(F.col("doc_id").alias("_id"), "set_key").distinct()
    chosen = keyed.withColumn("_id", F.col("row.doc_id").cast("long")).join(kept, ["_id", "set_key"], "left_semi").dropDuplicates(["_id", "set_key"])
    return plain.unionByName(passed).unionByName(chosen.select("row.*"))


def op9_near_dup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return groups(documents(spark, sf_dir), words=2).drop("set_key")
