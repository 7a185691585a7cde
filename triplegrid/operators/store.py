"""The store: triples clustered by their four-dimensional key into zones, with a catalogue that prunes files.

The key is predicate, subject, object and ``o_post``, the number of the object in the subgraph of the predicate (-1 if it has none); ``o_label`` is
its prefix label.  So a transitive query is a range of the last dimension, pushed to the scan like any other.  A zone is a range in each dimension,
made by splitting the fullest zone at the median of its next dimension, on a bounded sample; so popular terms get as many zones as they
need and every zone holds about the same number of triples.  Each zone is one folder of one or more Parquet files; a box reads the
folders whose bounds it overlaps, and Parquet statistics prune within them.  A ``planned`` store knows its zones from the start and writes each
when a box first overlaps it.
"""

from __future__ import annotations

import json
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .checkpoints import materialise
from .patterns import Box, Range

DIMENSIONS = ("p", "s", "o", "o_post")
KINDS = {"p": "string", "s": "string", "o": "string", "o_post": "bigint"}
SCHEMA = "s string, p string, o string, o_kind string, o_post bigint, o_label string"
SAMPLE = 100_000
FILE_ROWS = 4_000_000
FEW = 20_000


@dataclass(frozen=True)
class Zone:
    """Bounds [lo, hi) by dimension, None for open."""

    lo: tuple
    hi: tuple

    def overlaps(self, box: Box) -> bool:
        for d, lo, hi in zip(DIMENSIONS, self.lo, self.hi, strict=True):
            r = box.ranges.get(d)
            if r and ((hi is not None and r.lo is not None and r.lo >= hi) or (lo is not None and r.hi is not None and r.hi < lo)):
                return False
        return True


@dataclass
class Splits:
    """The binary tree of splits: (dimension, cut, low child, high child) or the number of a zone."""

    root: object = 0
    zones: list[Zone] = field(default_factory=lambda: [Zone((None,) * 4, (None,) * 4)])

    def zone_of(self, at=None) -> Column:
        """The zone of a triple: one comparison a level of the tree."""
        at = self.root if at is None else at
        if isinstance(at, int):
            return F.lit(at)
        d, cut, low, high = at
        return F.when(F.col(DIMENSIONS[d]) < cut, self.zone_of(low)).otherwise(self.zone_of(high))

    def among(self, zones: set[int], at=None) -> Column | bool:
        """Whether a triple lies in one of ``zones``: comparisons only at cuts that part these from others."""
        at = self.root if at is None else at
        if isinstance(at, int):
            return at in zones
        d, cut, low, high = at
        below, above = self.among(zones, low), self.among(zones, high)
        if isinstance(below, bool) and below is above:
            return below
        return F.when(F.col(DIMENSIONS[d]) < cut, below).otherwise(above)

    def hull(self, zones: set[int], dimensions: tuple[str, ...] = DIMENSIONS) -> Column:
        """Whether a triple lies in the smallest box that holds ``zones``; a null lies above all cuts, as in ``zone_of``."""
        out = F.lit(True)
        for k, d in enumerate(DIMENSIONS):
            if d not in dimensions:
                continue
            lows, highs = [self.zones[z].lo[k] for z in zones], [self.zones[z].hi[k] for z in zones]
            if None not in lows:
                out = out & F.coalesce(F.col(d) >= min(lows), F.lit(True))
            if None not in highs:
                out = out & (F.col(d) < max(highs))
        return out

    def zones_of_box(self, at=None) -> Column:
        """The zones that a row's box overlaps (columns ``{d}_lo`` and ``{d}_hi``, both inclusive, null for open), as an array."""
        at = self.root if at is None else at
        if isinstance(at, int):
            return F.array(F.lit(at))
        d, cut, low, high = at
        name, none = DIMENSIONS[d], F.expr("cast(array() AS array<int>)")
        below = F.col(f"{name}_lo").isNull() | (F.col(f"{name}_lo") < cut)
        above = F.col(f"{name}_hi").isNull() | (F.col(f"{name}_hi") >= cut)
        return F.concat(F.when(below, self.zones_of_box(low)).otherwise(none), F.when(above, self.zones_of_box(high)).otherwise(none))


def keyed(triples: DataFrame, labels: DataFrame | None = None, plabels: DataFrame | None = None) -> DataFrame:
    """The stored tuple: each triple with the number and the prefix label of its object in the subgraph of its predicate.

    Only triples of labelled predicates are joined with labels; the others have none and are not shuffled, nor are those of predicates with few labels,
    which may share one object by millions.
    """
    frames = [(f, c, n) for f, c, n in ((labels, "post", "o_post"), (plabels, "label", "o_label")) if f is not None]
    sizes: dict[str, int] = {}
    for f, _, _ in frames:
        for r in f.groupBy("p").count().collect():
            sizes[r.p] = max(sizes.get(r.p, 0), r["count"])
    known = sorted(sizes)
    kinds = {"o_post": "bigint", "o_label": "string"}
    with_none = lambda f, names: f.select("s", "p", "o", "o_kind", *[F.col(n) if n in f.columns else F.lit(None).cast(kinds[n]).alias(n) for n in names])
    if known:
        of_known = F.coalesce(F.col("p").isin(known), F.lit(False))
        out = with_none(triples.where(~of_known), kinds)
        for few, group in ((True, [p for p in known if sizes[p] <= FEW]), (False, [p for p in known if sizes[p] > FEW])):
            found = triples.where(F.col("p").isin(group)) if group else None
            for frame, column, name in frames if group else ():
                one = (frame if "kind" not in frame.columns else frame.where("kind = 'own'")).where(F.col("p").isin(group))
                one = one.groupBy("p", F.col("node").alias("o")).agg(F.min(column).alias(name))
                found = found.join(F.broadcast(one) if few else one, ["p", "o"], "left")
            out = out.unionByName(with_none(found, kinds)) if group else out
    else:
        out = with_none(triples, kinds)
    return out.withColumn("o_post", F.coalesce("o_post", F.lit(-1).cast("bigint")))


def ranked(points: pa.Table) -> tuple[list[list], list[np.ndarray]]:
    """Of each column the distinct values in order, and for each row the place of its value; a null comes after all."""
    names, codes = [], []
    for column in points.columns:
        column = column.combine_chunks().dictionary_encode()
        column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
        order = pc.sort_indices(column.dictionary).to_numpy()
        place = np.empty(len(order) + 1, dtype=np.int64)
        place[order], place[-1] = np.arange(len(order)), len(order)
        names.append(column.dictionary.take(pa.array(order)).to_pylist())
        codes.append(place[column.indices.fill_null(len(order)).to_numpy()])
    return names, codes


def split_zones(triples: DataFrame, n: int, total: int, sample: int = SAMPLE) -> Splits:
    """``n`` zones at most.  The sample is the triples of smallest hash, so reruns agree."""
    share = min(1.0, sample / max(1, total))
    drawn = triples.where(F.pmod(F.xxhash64("s", "p", "o"), F.lit(2**32)) < int(share * 2**32))
    names, codes = ranked(drawn.select(*DIMENSIONS).repartition(1).limit(2 * sample).toArrow())
    open_ = (None,) * len(DIMENSIONS)
    tree: dict[int, tuple] = {}
    heap, done, fresh = [(np.arange(len(codes[0])), open_, open_, 0, 0)], [], 1
    while heap and len(heap) + len(done) < n:
        k = max(range(len(heap)), key=lambda i: len(heap[i][0]))
        inside, lo, hi, turn, name = heap.pop(k)
        for step in range(len(DIMENSIONS)):
            d = (turn + step) % len(DIMENSIONS)
            here = codes[d][inside]
            at = min(int(np.partition(here, len(here) // 2)[len(here) // 2]), len(names[d]) - 1) if len(here) else 0
            if len(here) and at > here.min():
                cut, low, high = names[d][at], inside[here < at], inside[here >= at]
                tree[name] = (d, cut, fresh, fresh + 1)
                heap.append((low, lo, hi[:d] + (cut,) + hi[d + 1 :], d + 1, fresh))
                heap.append((high, lo[:d] + (cut,) + lo[d + 1 :], hi, d + 1, fresh + 1))
                fresh += 2
                break
        else:
            done.append((inside, lo, hi, turn, name))
    leaves = [*done, *heap]
    number = {x[4]: k for k, x in enumerate(leaves)}

    def at(name):
        if name in number:
            return number[name]
        d, cut, low, high = tree[name]
        return (d, cut, at(low), at(high))

    return Splits(at(0), [Zone(lo, hi) for _, lo, hi, _, _ in leaves])


def once(rows: DataFrame) -> DataFrame:
    """The same rows, whose columns are made before later conditions test them: no condition is pushed below a column that counts rows."""
    return rows.withColumn("_row", F.monotonically_increasing_id()).where("_row >= 0")


class Store:
    """Layouts: ``zone`` (this module), ``predicate`` (a folder a predicate), ``three_sort`` (three copies, each sorted its own way), ``none``."""

    def __init__(self, spark: SparkSession, root: str, layout: str, splits: Splits | None = None):
        self.spark, self.root, self.layout, self.splits = spark, root, layout, splits or Splits()
        self.rows: DataFrame | None = None  # of a planned store
        self.total, self.filled = 0, set()

    @classmethod
    def planned(cls, triples: DataFrame, root: str, total: int, n_zones: int = 16, labels: DataFrame | None = None, plabels: DataFrame | None = None) -> Store:
        """Zones of the keyed triples, none of them written yet; there are ``total`` triples at most."""
        spark, rows = triples.sparkSession, keyed(triples, labels, plabels)
        store = cls(spark, root, "zone", split_zones(rows, n_zones, total))
        store.rows, store.total = rows, total
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(root)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).mkdirs(path)
        return store

    def fill(self, *boxes: Box) -> Store:
        """Writes the zones that ``boxes`` overlap, all without one, as far as they are not there yet.

        Only bounds of predicates are pushed to the scan, where they drop whole mappings: each term is made once, before it is compared with the others.
        """
        if self.rows is not None:
            todo = {k for k, z in enumerate(self.splits.zones) if k not in self.filled and (not boxes or any(map(z.overlaps, boxes)))}
            if todo:
                rows = self.rows
                if len(todo) < len(self.splits.zones):
                    rows = once(rows.where(self.splits.hull(todo, ("p",)))).where(self.splits.hull(todo)).where(self.splits.among(todo)).drop("_row")
                self._write(rows.withColumn("zone", self.splits.zone_of()), self.total, len(todo))
                self.filled |= todo
        return self

    def _write(self, rows: DataFrame, total: int, zones: int) -> None:
        salt = F.pmod(F.xxhash64("s"), F.lit(max(1, -(-total // max(1, len(self.splits.zones)) // FILE_ROWS))))
        dealt = rows.repartition(max(1, min(zones * 4, 10_000)), "zone", salt)
        dealt.sortWithinPartitions("zone", *DIMENSIONS).write.mode("append").partitionBy("zone").parquet(self.root)

    @classmethod
    def build(cls, triples: DataFrame, root: str, layout: str = "zone", n_zones: int = 16, labels: DataFrame | None = None, plabels: DataFrame | None = None) -> Store:
        """Writes the keyed triples.  A folder that holds many rows is written by several tasks, dealt by a hash of the subject."""
        spark, rows = triples.sparkSession, materialise(keyed(triples, labels, plabels))  # counted, sampled and dealt: made once
        total = rows.count()
        if layout == "zone":
            store = cls(spark, root, layout, split_zones(rows, n_zones, total))
            store._write(rows.withColumn("zone", store.splits.zone_of()), total, len(store.splits.zones))
            return store
        salt = F.pmod(F.xxhash64("s"), F.lit(max(1, -(-total // FILE_ROWS))))
        if layout == "predicate":
            rows.withColumn("pp", F.col("p")).repartition("pp", salt).sortWithinPartitions("pp", "s", "o").write.partitionBy("pp").parquet(root)
        elif layout == "three_sort":
            for order in ("spo", "pos", "osp"):
                rows.repartitionByRange(*order).sortWithinPartitions(*order).write.parquet(f"{root}/{order}")
        else:
            rows.write.parquet(root)
        return cls(spark, root, layout)

    def folders(self, box: Box) -> list[str]:
        """The folders a box has to read."""
        if self.layout == "zone":
            there = [k for k, z in enumerate(self.splits.zones) if z.overlaps(box)]
            return [f"{self.root}/zone={k}" for k in there if self._exists(f"{self.root}/zone={k}")]
        if self.layout == "predicate" and "p" in box.ranges and box.ranges["p"].lo is not None and box.ranges["p"].lo == box.ranges["p"].hi:
            return [f for f in [f"{self.root}/pp={box.ranges['p'].lo}"] if self._exists(f)]
        if self.layout == "three_sort":
            return [f"{self.root}/{'spo' if 's' in box.ranges else 'osp' if 'o' in box.ranges and 'p' not in box.ranges else 'pos'}"]
        return [self.root]

    def _exists(self, path: str) -> bool:
        p = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(p)

    def read(self, box: Box | None = None) -> DataFrame:
        box = box or Box()
        return self.read_any([box]).where(box.test())

    def read_any(self, boxes: list[Box]) -> DataFrame:
        """What is in the folders that any of the boxes overlaps, read once."""
        self.fill(*boxes)
        folders = sorted({f for b in boxes for f in self.folders(b)})
        if not folders:
            return self.spark.createDataFrame([], SCHEMA)
        return self.spark.read.schema(SCHEMA).parquet(*folders)

    def catalogue(self) -> DataFrame:
        """One row a zone: its bounds as text, and how many triples it holds."""
        bounds = [(k, json.dumps(z.lo), json.dumps(z.hi)) for k, z in enumerate(self.splits.zones)]
        rows = self.spark.read.parquet(self.root) if self.rows is None else self.rows.withColumn("zone", self.splits.zone_of())
        held = rows.groupBy("zone").agg(F.count("*").alias("n"))
        return self.spark.createDataFrame(bounds, "zone int, lo string, hi string").join(held, "zone", "left").select("zone", "lo", "hi", F.coalesce("n", F.lit(0)).alias("n"))

    def lookup(self, labels: DataFrame, p: str, node: str) -> list[tuple[int, int]]:
        """The intervals of one node of a predicate's subgraph."""
        return [(i.lo, i.hi) for r in labels.where((F.col("p") == p) & (F.col("node") == node)).select("ivals").limit(1).collect() for i in r.ivals]

    def reachable(self, labels: DataFrame, p: str, node: str, include_self: bool = False) -> DataFrame:
        """Objects that ``node`` reaches over ``p``: one box of the key an interval, read from the zones they overlap."""
        boxes = [Box({"p": Range(p, p), "o_post": Range(lo, hi)}) for lo, hi in self.lookup(labels, p, node)]
        if not boxes:
            return self.spark.createDataFrame([], "o string")
        ranges = self.spark.createDataFrame([(b.ranges["o_post"].lo, b.ranges["o_post"].hi) for b in boxes], "lo bigint, hi bigint")
        rows = self.read_any(boxes).where(F.col("p") == p)
        if len(boxes) == 1:
            rows = rows.where(boxes[0].test())
        else:
            from .joins import range_join

            low, high = min(b.ranges["o_post"].lo for b in boxes), max(b.ranges["o_post"].hi for b in boxes)
            rows = range_join(rows.where(F.col("o_post").between(low, high)), ranges, "o_post", "lo", "hi")
        out = rows.select("o").distinct()
        return out if include_self else out.where(F.col("o") != node)


def virtual_instances(store: Store, sc_labels: DataFrame, cls: str) -> DataFrame:
    """Members of a class and of all classes below it, without stored inference: ranges over the stored number of the object.

    ``sc_labels`` are labels of the classes from general to special, under the predicate ``type``; the classes below lie in the intervals of ``cls``.
    A class without a label is matched by its name.
    """
    from .joins import range_join

    ranges = sc_labels.where((F.col("p") == "type") & (F.col("node") == cls)).select(F.explode("ivals").alias("i")).select("i.lo", "i.hi")
    bounds = ranges.agg(F.min("lo"), F.max("hi")).first()
    if bounds[0] is None:
        return store.read(Box({"p": Range("type", "type"), "o": Range(cls, cls)})).select("s").distinct()
    rows = store.read(Box({"p": Range("type", "type"), "o_post": Range(*bounds)}))
    return range_join(rows, ranges, "o_post", "lo", "hi").select("s").distinct()
