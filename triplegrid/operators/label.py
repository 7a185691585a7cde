"""Labels of predicate subgraphs: interval and prefix schemes, and reachability by range instead of by rounds.

Edges are (p, src, dst).  ``interval`` and ``prefix`` label all predicates at once.  Predicates of at most ``LOCAL_MAX`` edges are labelled
in one task each.  A larger one falls into its weakly connected parts: parts of at most ``LOCAL_MAX`` edges are labelled many a task, in bins, and the
numbers of a bin follow those of the bins before it; larger parts are labelled by the level-wise DataFrame plans of ``interval_distributed`` and
``prefix_distributed``.  The edge count decides, so no large part reaches a single task; all ways honour the choice of the tree and of compression
and tell the same reachability.
Cycles are condensed first: members of one component share a label and reach each other.
"""

from __future__ import annotations

import gc
from collections import defaultdict

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.labels import code, code_column, merge_intervals, prefixes
from .checkpoints import materialise
from .joins import range_join

LOCAL_MAX = 200_000
BIN = 50_000
CHUNK = 2_000_000
SPAN = 1 << 16
UNFOLD_CAP = 100_000
PUSHED = 200
LABELS = "p string, node string, comp string, cyclic boolean, post bigint, ivals array<struct<lo: bigint, hi: bigint>>, depth int, tree_parent string"
PLABELS = "p string, node string, comp string, cyclic boolean, label string, kind string"


class TooManyPaths(RuntimeError):
    """Unfolding would make more labels than the cap."""


class Graph:
    """One predicate's condensed graph, for the in-task path."""

    def __init__(self, edges: list[tuple[str, str]], orient: str):
        self.children: dict[str, set[str]] = defaultdict(set)
        self.loops: set[str] = set()
        nodes: set[str] = set()
        for a, b in edges:
            a, b = (a, b) if orient == "up" else (b, a)
            nodes |= {a, b}
            if a == b:
                self.loops.add(a)
            else:
                self.children[a].add(b)
        entered = dict.fromkeys(nodes, 0)
        for ks in self.children.values():
            for k in ks:
                entered[k] += 1
        ready = [n for n, e in entered.items() if not e]
        for n in ready:  # a node without an edge in lies on no cycle, nor does one that only such nodes lead to
            for k in self.children.get(n, ()):
                entered[k] -= 1
                if not entered[k]:
                    ready.append(k)
        if len(ready) == len(nodes):
            self.comp = {n: n for n in nodes}
            self.members: dict[str, list[str]] = {n: [n] for n in sorted(nodes)}
            self.down = {n: sorted(self.children.get(n, ())) for n in self.members}
        else:
            self.comp = self._components(sorted(nodes))
            self.members = defaultdict(list)
            for n in sorted(nodes):
                self.members[self.comp[n]].append(n)
            self.down = {c: sorted({self.comp[k] for m in ms for k in self.children[m]} - {c}) for c, ms in self.members.items()}
        self.parents: dict[str, list[str]] = defaultdict(list)
        for c in sorted(self.down):
            for k in self.down[c]:
                self.parents[k].append(c)
        self.order = self._topological()

    def cyclic(self, node: str) -> bool:
        return len(self.members[self.comp[node]]) > 1 or node in self.loops

    def _components(self, nodes: list[str]) -> dict[str, str]:
        """Strongly connected components with an explicit stack; a component is named by its smallest member."""
        index, low, stack, on, comp = {}, {}, [], set(), {}
        for root in nodes:
            if root in index:
                continue
            work = [(root, iter(sorted(self.children[root])))]
            index[root] = low[root] = len(index)
            stack.append(root)
            on.add(root)
            while work:
                node, rest = work[-1]
                for k in rest:
                    if k not in index:
                        index[k] = low[k] = len(index)
                        stack.append(k)
                        on.add(k)
                        work.append((k, iter(sorted(self.children[k]))))
                        break
                    if k in on:
                        low[node] = min(low[node], index[k])
                else:
                    work.pop()
                    if work:
                        low[work[-1][0]] = min(low[work[-1][0]], low[node])
                    if low[node] == index[node]:
                        group = []
                        while True:
                            x = stack.pop()
                            on.discard(x)
                            group.append(x)
                            if x == node:
                                break
                        for x in group:
                            comp[x] = min(group)
        return comp

    def _topological(self) -> list[str]:
        left = {c: len(self.parents[c]) for c in self.down}
        ready = sorted((c for c, n in left.items() if not n), reverse=True)
        out = []
        while ready:
            c = ready.pop()
            out.append(c)
            for k in self.down[c]:
                left[k] -= 1
                if not left[k]:
                    ready.append(k)
        return out

    def spanning(self, rule: str) -> tuple[dict[str, str | None], dict[str, int]]:
        """One parent a component: the first by name, the deepest, or the one that reaches most."""
        depth: dict[str, int] = {}
        for c in self.order:
            depth[c] = 1 + max((depth[q] for q in self.parents[c]), default=-1)
        reach: dict[str, set[str]] = {}
        if rule == "max_reach":
            for c in reversed(self.order):
                reach[c] = set().union(*[reach[k] | {k} for k in self.down[c]])
        key = {"first": lambda q: q, "deepest": lambda q: (-depth[q], q), "max_reach": lambda q: (-len(reach[q]), q)}[rule]
        return {c: min(self.parents[c], key=key, default=None) for c in self.order}, depth


def _tree(g: Graph, rule: str) -> tuple[dict[str, str | None], dict[str, int], dict[str, list[str]]]:
    parent, depth = g.spanning(rule)
    kids: dict[str, list[str]] = defaultdict(list)
    for c in sorted(g.order):
        if parent[c] is not None:
            kids[parent[c]].append(c)
    return parent, depth, kids


def label_intervals(edges: list[tuple[str, str]], orient: str = "up", tree: str = "first", compress: bool = True) -> list[tuple]:
    """(node, comp, cyclic, post, intervals, depth, tree_parent) for every node."""
    g = Graph(edges, orient)
    parent, depth, kids = _tree(g, tree)
    post, low, n = {}, {}, 0
    for root in sorted(c for c in g.order if parent[c] is None):
        work = [(root, iter(kids[root]))]
        low[root] = n + 1
        while work:
            node, rest = work[-1]
            k = next(rest, None)
            if k is None:
                work.pop()
                n += 1
                post[node] = n
            else:
                low[k] = n + 1
                work.append((k, iter(kids[k])))
    ivals: dict[str, list[tuple[int, int]]] = {}
    for c in reversed(g.order):
        every = [(low[c], post[c])] + [i for k in g.down[c] for i in ivals[k]]
        ivals[c] = merge_intervals(every) if compress else sorted(set(every))
    return [(m, c, g.cyclic(m), post[c], ivals[c], depth[c], parent[c]) for c in g.order for m in g.members[c]]


def forest_intervals(src: pa.Array, dst: pa.Array, orient: str = "up") -> dict[str, pa.Array] | None:
    """The columns of ``label_intervals`` with compression, for edges that make a forest: whole levels at a time.  None if some node has two parents or lies on a cycle.

    In a forest every choice of the tree is the same and the numbers below a node are one range.
    """
    top, below = (src, dst) if orient == "up" else (dst, src)
    both = pa.concat_arrays([top, below]).dictionary_encode()
    order = pc.sort_indices(both.dictionary).to_numpy()
    place, n = np.empty(len(order), dtype=np.int64), len(order)
    place[order] = np.arange(n)
    codes = place[both.indices.to_numpy()]
    edges = np.unique(codes[: len(top)] * n + codes[len(top) :])
    a, b = edges // n, edges % n
    parent = np.full(n, -1)
    parent[b] = a
    if (parent >= 0).sum() < len(b):
        return None
    first = np.searchsorted(a, np.arange(n))
    kids = np.searchsorted(a, np.arange(n), "right") - first
    levels, level = [], np.flatnonzero(parent < 0)
    while len(level):
        levels.append(level)
        many = kids[level]
        level = b[np.repeat(first[level] - (np.cumsum(many) - many), many) + np.arange(many.sum())]
    if sum(map(len, levels)) < n:  # what hangs on a cycle is never reached from a root
        return None
    size, depth, low = np.ones(n, dtype=np.int64), np.empty(n, dtype=np.int32), np.empty(n, dtype=np.int64)
    for x in reversed(levels[1:]):
        np.add.at(size, parent[x], size[x])
    so_far = np.cumsum(size[b]) - size[b]
    before = np.zeros(n, dtype=np.int64)
    before[b] = so_far - so_far[first[a]]
    for d, x in enumerate(levels):
        depth[x], low[x] = d, low[parent[x]] + before[x] if d else 1 + np.cumsum(size[x]) - size[x]
    names, post = both.dictionary.take(pa.array(order)), low + size - 1
    spans = pa.StructArray.from_arrays([pa.array(low), pa.array(post)], names=["lo", "hi"])
    return {
        "node": names, "comp": names, "cyclic": pa.array(np.zeros(n, dtype=bool)), "post": pa.array(post), "ivals": pa.ListArray.from_arrays(np.arange(n + 1, dtype=np.int32), spans),
        "depth": pa.array(depth), "tree_parent": names.take(pa.array(parent, mask=parent < 0)),
    }


def dag_posts(src: pa.Array, dst: pa.Array, orient: str = "up", tree: str = "first") -> dict[str, pa.Array] | None:
    """(comp, parent, depth, start, post) of every node of an acyclic graph, numbered as ``label_intervals`` does, from arrays: whole levels at a time.  None on a cycle.

    The memory is that of the edges: what a node reaches is not told.
    """
    top, below = (src, dst) if orient == "up" else (dst, src)
    both = pa.concat_arrays([top, below]).dictionary_encode()
    order = pc.sort_indices(both.dictionary).to_numpy()
    place, n = np.empty(len(order), dtype=np.int64), len(order)
    place[order] = np.arange(n)
    codes = place[both.indices.to_numpy()]
    edges = np.unique(codes[: len(top)] * n + codes[len(top) :])
    a, b = edges // n, edges % n
    first = np.searchsorted(a, np.arange(n + 1))
    left, depth, levels = np.bincount(b, minlength=n), np.zeros(n, dtype=np.int64), []
    level = np.flatnonzero(left == 0)
    while len(level):  # who has lost all parents is one level below the last of them
        depth[level] = len(levels)
        levels.append(level)
        many = first[level + 1] - first[level]
        met = b[np.repeat(first[level] - (np.cumsum(many) - many), many) + np.arange(many.sum())]
        np.subtract.at(left, met, 1)
        level = np.unique(met[left[met] == 0])
    if sum(map(len, levels)) < n:
        return None
    by = np.lexsort((a, -depth[a], b) if tree == "deepest" else (a, b))
    child, at = np.unique(b[by], return_index=True)
    parent = np.full(n, -1)
    parent[child] = a[by][at]
    size, start = np.ones(n, dtype=np.int64), np.empty(n, dtype=np.int64)
    for x in reversed(levels[1:]):
        np.add.at(size, parent[x], size[x])
    kids = child[np.argsort(parent[child], kind="stable")]
    so_far = np.cumsum(size[kids]) - size[kids]
    before = np.zeros(n, dtype=np.int64)
    before[kids] = so_far - so_far[np.searchsorted(parent[kids], parent[kids])]
    for d, x in enumerate(levels):
        start[x] = start[parent[x]] + before[x] if d else 1 + np.cumsum(size[x]) - size[x]
    names = both.dictionary.take(pa.array(order))
    return {"comp": names, "parent": names.take(pa.array(parent, mask=parent < 0)), "depth": pa.array(depth.astype(np.int32)), "start": pa.array(start), "post": pa.array(start + size - 1)}


def label_prefixes(edges: list[tuple[str, str]], orient: str = "up", mode: str = "graft", cap: int = UNFOLD_CAP) -> list[tuple]:
    """(node, comp, cyclic, label, kind): ``own`` labels of a node, and under graft the ``root`` labels its reach covers."""
    g = Graph(edges, orient)
    out = []
    if mode == "unfold":
        paths: dict[str, int] = {}
        for c in g.order:
            paths[c] = max(1, sum(paths[q] for q in g.parents[c]))
        if sum(paths.values()) > cap:
            raise TooManyPaths(f"{sum(paths.values())} labels, cap {cap}")
        labels: dict[str, list[str]] = defaultdict(list)
        for i, c in enumerate(sorted(c for c in g.order if not g.parents[c])):
            labels[c] = [code(i)]
        for c in g.order:
            for i, k in enumerate(g.down[c]):
                labels[k] += [x + code(i) for x in labels[c]]
        for c in g.order:
            out += [(m, c, g.cyclic(m), x, kind) for m in g.members[c] for kind, xs in (("own", labels[c]), ("root", [min(labels[c])])) for x in xs]
        return out
    parent, _, kids = _tree(g, "first")
    label: dict[str, str] = {}
    for i, root in enumerate(sorted(c for c in g.order if parent[c] is None)):
        label[root] = code(i)
    for c in g.order:  # parents precede children, so a label is there when it is needed
        for i, k in enumerate(kids[c]):
            label[k] = label[c] + code(i)
    roots: dict[str, set[str]] = {}
    for c in reversed(g.order):
        every = {label[c]}.union(*[roots[k] for k in g.down[c]])
        kept: set[str] = set()
        for x in sorted(every):  # a prefix covers its extensions and sorts before them
            if not any(x.startswith(y) for y in kept):
                kept.add(x)
        roots[c] = kept
    for c in g.order:
        for m in g.members[c]:
            out.append((m, c, g.cyclic(m), label[c], "own"))
            out += [(m, c, g.cyclic(m), x, "root") for x in sorted(roots[c])]
    return out


_SPANS = pa.list_(pa.struct([("lo", pa.int64()), ("hi", pa.int64())]))
_ARROW = {"cyclic": pa.bool_(), "post": pa.int64(), "ivals": _SPANS, "depth": pa.int32()}


def _grouped(edges: DataFrame, run, schema: str, *by: str, quick=None) -> DataFrame:
    """Labels of each group of ``edges``: a predicate, or a predicate and the columns ``by``, which follow the labels.

    ``quick`` makes the columns from those of a group, or returns None for a group that ``run`` has to label.
    """
    names = [c.split(" ")[0] for c in schema.replace("struct<lo: bigint, hi: bigint>", "struct").split(", ")]

    def one(pdf: pd.DataFrame) -> pd.DataFrame:
        p, more = pdf.p.iloc[0], tuple(pdf[c].iloc[0] for c in by)
        gc.disable()  # many small tuples and no cycles among them
        try:
            rows = [(p, *r, *more) for r in run(sorted(set(zip(pdf.src, pdf.dst, strict=True))))]
            return pd.DataFrame(rows, columns=[*names, *by])
        finally:
            gc.enable()

    to = pa.schema([(c, _ARROW.get(c, pa.string())) for c in names] + [(c, pa.int64()) for c in by])

    def swift(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        found = quick(*(pa.concat_arrays(table.column(c).chunks) for c in ("src", "dst")))
        if found is None:
            return pa.Table.from_pandas(one(table.to_pandas()), schema=to, preserve_index=False)
        n = len(found["node"])
        same = {c: pa.repeat(pa.scalar(table.column(c)[0].as_py(), to.field(c).type), n) for c in ("p", *by)}
        return pa.Table.from_arrays([(same | found)[c].cast(to.field(c).type) for c in to.names], schema=to)

    groups = edges.where("src IS NOT NULL AND dst IS NOT NULL").groupBy("p", *by)
    out = schema + "".join(f", {c} bigint" for c in by)
    return groups.applyInArrow(swift, out) if quick else groups.applyInPandas(one, out)


def merged_spans(row: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``merge_intervals`` for many rows at once: (row, lo, hi) without overlaps, in order."""
    by = np.lexsort((lo, row))
    row, lo, hi = row[by], lo[by], hi[by]
    wide = int(hi.max(initial=0)) + 2
    so_far = np.maximum.accumulate(row * wide + hi) - row * wide  # rows come one after the other, so no row sees the one before
    new = np.ones(len(row), dtype=bool)
    new[1:] = (row[1:] != row[:-1]) | (lo[1:] > so_far[:-1] + 1)
    last = np.append(new[1:], True)[: len(row)]
    return row[new], lo[new], so_far[last]


def _merge(batches):
    """Batches of (comp, mine), each list of spans merged."""
    for batch in batches:
        spans, n = batch.column(1), len(batch)
        many, flat = pc.list_value_length(spans).to_numpy(zero_copy_only=False), spans.flatten()
        row, lo, hi = merged_spans(np.repeat(np.arange(n), many), *(flat.field(c).to_numpy() for c in ("lo", "hi")))
        ends = np.append(0, np.cumsum(np.bincount(row, minlength=n))).astype(np.int32)
        out = pa.ListArray.from_arrays(ends, pa.StructArray.from_arrays([pa.array(lo), pa.array(hi)], names=["lo", "hi"]))
        yield pa.RecordBatch.from_arrays([batch.column(0), out], names=["comp", "ivals"])


def _united(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct numbers of a and b, and for each the smallest one that edges (a, b) connect it with."""
    names, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    a, b, top = at[: len(a)], at[len(a) :], np.arange(len(names))
    while len(a):
        x, y = top[a], top[b]
        apart = x != y
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(top, np.maximum(x, y), np.minimum(x, y))
        while True:
            up = top[top]
            if np.array_equal(up, top):
                break
            top = up
    return names, names[top]


def _stars(size: int | None):
    def run(batches):
        held, rows = [], 0

        def flush():
            ends = [np.concatenate([x.column(c).to_numpy() for x in held]) for c in (0, 1)]
            return pa.RecordBatch.from_arrays([pa.array(v, pa.int64()) for v in _united(*ends)], names=["node", "part"])

        for batch in batches:
            held.append(batch)
            rows += len(batch)
            if size and rows >= size:
                yield flush()
                held, rows = [], 0
        if held:
            yield flush()

    return run


def weak_parts(pairs: DataFrame, tasks: int | None = None) -> DataFrame:
    """(node, part), one row a node, of the weakly connected parts of ``pairs`` (a, b), two numbers an edge.

    Every task joins up what its own edges connect, ``CHUNK`` edges at a time; parts that share a node are edges of a smaller graph, which is
    treated alike by at most half as many tasks.
    """
    tasks = tasks or max(2, pairs.rdd.getNumPartitions())
    star = materialise(pairs.mapInArrow(_stars(CHUNK if tasks > 1 else None), "node bigint, part bigint"))
    met = star.groupBy("node").agg(F.min("part").alias("a"), F.collect_set("part").alias("all")).where(F.size("all") > 1)
    met = materialise(met.select("a", F.explode("all").alias("b")).where("a <> b").distinct())
    left = met.count()
    if not left:
        return star.distinct()
    fewer = min(tasks // 2, -(-left // CHUNK))
    above = weak_parts(met.repartition(max(1, fewer)), max(1, fewer)).select(F.col("node").alias("part"), F.col("part").alias("top"))
    return star.join(above, "part", "left").select("node", F.coalesce("top", "part").alias("part")).distinct()


def _binned(edges: DataFrame, local_max: int) -> tuple[DataFrame, DataFrame]:
    """The edges of one predicate's parts of at most ``local_max`` edges, each part in one bin, and those of the other parts.

    Nodes are told apart by 64-bit hashes: two that agree would only put their parts into one bin.
    """
    edges = materialise(edges.where("src IS NOT NULL AND dst IS NOT NULL").select("p", "src", "dst").distinct())
    part = weak_parts(edges.select(F.xxhash64("src").alias("a"), F.xxhash64("dst").alias("b")))
    own = edges.withColumn("node", F.xxhash64("src")).join(part, "node").drop("node")
    own = materialise(own)
    large = materialise(own.groupBy("part").count().where(F.col("count") > local_max).select("part"))
    bins = max(1, -(-own.count() // BIN))
    small = own.join(large, "part", "left_anti").select("p", "src", "dst", F.pmod(F.xxhash64("part"), F.lit(bins)).alias("bin"))
    return small, own.join(large, "part", "left_semi").select("src", "dst")


def _before(counts: DataFrame) -> DataFrame:
    """(bin, by, n): the sum of n over the bins before it; one row a bin, so a single task is enough."""
    by = Window.orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    return counts.select("bin", F.coalesce(F.sum("n").over(by), F.lit(0)).cast("bigint").alias("by"), "n")


def _moved(frame: DataFrame, by) -> DataFrame:
    ivals = F.transform("ivals", lambda i: F.struct((i["lo"] + by).alias("lo"), (i["hi"] + by).alias("hi")))
    return frame.withColumn("post", F.col("post") + by).withColumn("ivals", ivals)


def _interval_parts(edges: DataFrame, p: str, run, quick, local_max: int, *how) -> DataFrame:
    small, large = _binned(edges, local_max)
    labels = materialise(_grouped(small, run, LABELS, "bin", quick=quick))
    first = materialise(_before(labels.groupBy("bin").agg(F.max("post").alias("n"))))
    names = [c for c in labels.columns if c != "bin"]
    out = _moved(labels.join(F.broadcast(first), "bin"), F.col("by")).select(names)
    if large.isEmpty():
        return out
    above = first.agg(F.max(F.col("by") + F.col("n"))).first()[0] or 0
    return out.unionByName(_moved(interval_distributed(large, p, *how, arrays=CHUNK), F.lit(above)).select(names))


def _prefix_parts(edges: DataFrame, p: str, run, local_max: int, orient: str) -> DataFrame:
    """A label begins with the code of its root, which counts the roots of the bins before as well."""
    small, large = _binned(edges, local_max)
    width = F.ascii("label") - 96
    ordinal = F.conv(F.substring("label", F.lit(2), width), 36, 10).cast("bigint")
    labels = materialise(_grouped(small, run, PLABELS, "bin"))
    first = materialise(_before(labels.groupBy("bin").agg((F.max(ordinal) + 1).alias("n"))))
    moved = lambda f, by: f.withColumn("label", F.concat(code_column(ordinal + by), F.substring("label", width + 2, F.length("label"))))
    names = [c for c in labels.columns if c != "bin"]
    out = moved(labels.join(F.broadcast(first), "bin"), F.col("by")).select(names)
    if large.isEmpty():
        return out
    above = first.agg(F.max(F.col("by") + F.col("n"))).first()[0] or 0
    return out.unionByName(moved(prefix_distributed(large, p, orient), F.lit(above)).select(names))


def interval(edges: DataFrame, orient: str = "up", tree: str = "first", compress: bool = True, local_max: int = LOCAL_MAX) -> DataFrame:
    """Interval labels of each predicate in ``edges`` (p, src, dst): in one task a predicate up to ``local_max`` edges, else by parts; all by levels if it is 0."""
    sizes = edges.groupBy("p").count().select("p", (F.col("count") > local_max).alias("big")).collect()
    big = [r.p for r in sizes if r.big]
    run = lambda e: [(n, c, cy, po, [{"lo": a, "hi": b} for a, b in iv], d, t) for n, c, cy, po, iv, d, t in label_intervals(e, orient, tree, compress)]
    quick = (lambda src, dst: forest_intervals(src, dst, orient)) if compress else None
    found = [_grouped(edges.where(~F.col("p").isin(big)) if big else edges, run, LABELS, quick=quick)] if len(big) < max(1, len(sizes)) else []
    for p in big:
        of_p = edges.where(F.col("p") == p)
        if local_max:
            found.append(_interval_parts(of_p, p, run, quick, local_max, orient, tree, compress))
        else:
            found.append(interval_distributed(of_p.select("src", "dst"), p, orient, tree, compress))
    return levels_of(found)


def prefix(edges: DataFrame, orient: str = "up", mode: str = "graft", cap: int = UNFOLD_CAP, local_max: int = LOCAL_MAX) -> DataFrame:
    """Prefix labels of each predicate: in one task a predicate up to ``local_max`` edges, else by parts.  Unfolding is for small graphs: its
    ``cap`` holds in all ways, large predicates are unfolded by levels, and grafting is the exact way beyond it."""
    big = [r.p for r in edges.groupBy("p").count().where(F.col("count") > local_max).select("p").collect()]
    run = lambda e: label_prefixes(e, orient, mode, cap)
    out = _grouped(edges.where(~F.col("p").isin(big)) if big else edges, run, PLABELS)
    for p in big:
        of_p = edges.where(F.col("p") == p)
        if local_max and mode != "unfold":
            out = out.unionByName(_prefix_parts(of_p, p, run, local_max, orient))
        else:
            out = out.unionByName(prefix_distributed(of_p.select("src", "dst"), p, orient, mode, cap))
    return out


def first_above(edges: DataFrame) -> DataFrame:
    """(node, c): the first node, in order of hashes, that reaches it, itself included; rounds go on until nothing changes.

    Besides its edges a node follows its present answer to that one's answer, so a long path takes about the logarithm of its length, not one round a hop.
    """
    nodes = edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    now = materialise(nodes.select("node", F.struct(F.xxhash64("node").alias("h"), F.col("node").alias("n")).alias("c")))
    while True:
        pushed = edges.join(now, edges.src == now.node).groupBy("dst").agg(F.min("c").alias("m"))
        jump = now.select(F.col("node").alias("via"), F.col("c").alias("j"))
        new = now.join(pushed, now.node == pushed.dst, "left").join(jump, F.col("c.n") == F.col("via"))
        new = materialise(new.select("node", F.least("c", "j", F.coalesce("m", "c")).alias("c"), F.col("c").alias("old")))
        now = new.select("node", "c")
        if new.where("c <> old").isEmpty():
            return now


def components(edges: DataFrame) -> DataFrame:
    """(node, comp) of the strongly connected components of (src, dst): trim, colour forwards, then backwards within a colour."""
    left = materialise(edges.where("src <> dst").distinct())
    nodes = materialise(edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct())
    done = None
    while True:
        while True:  # nodes without an edge in or out are alone
            kept = left.join(left.select(F.col("dst").alias("src")).distinct(), "src", "left_semi").join(left.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst")
            kept, before = materialise(kept), left.count()
            left = kept
            if kept.count() == before:
                break
        if left.isEmpty():
            break
        colour = first_above(left)
        own = left.join(colour.select(F.col("node").alias("src"), F.col("c").alias("cs")), "src").join(colour.select(F.col("node").alias("dst"), F.col("c").alias("cd")), "dst").where("cs = cd")
        back = first_above(materialise(own.select(F.col("dst").alias("src"), F.col("src").alias("dst"))))  # the first of a colour is the one it is named by
        found = materialise(colour.where("node = c.n").unionByName(back.join(colour, ["node", "c"], "left_semi").select("node", "c")).distinct())
        found = materialise(found.join(found.groupBy("c").agg(F.min("node").alias("comp")), "c").select("node", "comp"))
        done = found if done is None else done.unionByName(found)
        gone = found.select("node")
        left = materialise(left.join(gone.withColumnRenamed("node", "src"), "src", "left_anti").join(gone.withColumnRenamed("node", "dst"), "dst", "left_anti").select("src", "dst"))
    alone = nodes if done is None else nodes.join(done, "node", "left_anti")
    alone = alone.select("node", F.col("node").alias("comp"))
    return alone if done is None else done.unionByName(alone)


def condensed(edges: DataFrame, orient: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(node, comp, cyclic), the distinct edges (a, b) between components, and (comp, depth): the longest path from a source."""
    e = edges if orient == "up" else edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
    e = materialise(e.where("src IS NOT NULL AND dst IS NOT NULL").distinct())
    comp = materialise(components(e))
    sizes = comp.groupBy("comp").agg((F.count("*") > 1).alias("big"))
    loops = e.where("src = dst").select(F.col("src").alias("node")).distinct().withColumn("loop", F.lit(True))
    nodes = comp.join(sizes, "comp").join(loops, "node", "left").select("node", "comp", (F.col("big") | F.coalesce("loop", F.lit(False))).alias("cyclic"))
    dag = e.join(comp.select(F.col("node").alias("src"), F.col("comp").alias("a")), "src").join(comp.select(F.col("node").alias("dst"), F.col("comp").alias("b")), "dst")
    dag = materialise(dag.where("a <> b").select("a", "b").distinct())
    depth = materialise(comp.select("comp").distinct().withColumn("depth", F.lit(0)))
    while True:
        pushed = dag.join(depth, dag.a == depth.comp).groupBy("b").agg((F.max("depth") + 1).alias("d"))
        new = materialise(depth.join(pushed, depth.comp == pushed.b, "left").select("comp", F.greatest("depth", F.coalesce("d", "depth")).alias("depth"), F.col("depth").alias("old")))
        depth = new.select("comp", "depth")
        if new.where("depth <> old").isEmpty():
            return materialise(nodes), dag, depth


def spanning_tree(dag: DataFrame, depth: DataFrame, rule: str) -> DataFrame:
    """(comp, parent, depth): the parent is the first by name, the deepest, or the one that reaches most; roots have none."""
    own = dag.join(depth.select(F.col("comp").alias("a"), F.col("depth").alias("d")), "a")
    if rule == "max_reach":
        closed, _ = iterative(dag.select(F.col("a").alias("src"), F.col("b").alias("dst")))
        reach = closed.groupBy(F.col("below").alias("a")).agg(F.count("*").alias("n"))
        own = own.join(reach, "a")
    key = {"first": F.lit(0), "deepest": -F.col("d"), "max_reach": -F.col("n") if rule == "max_reach" else F.lit(0)}[rule]
    chosen = own.groupBy("b").agg(F.min(F.struct(key.alias("k"), "a")).alias("m"))
    return materialise(depth.join(chosen, F.col("comp") == F.col("b"), "left").select("comp", F.col("m.a").alias("parent"), "depth"))


def levels_of(frames: list[DataFrame]) -> DataFrame:
    """All levels as one frame: each was written once, by its own round."""
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def sums_before(rows: DataFrame, size: str, name: str) -> DataFrame:
    """Adds the sum of ``size`` over all rows that come before in order of ``name``, without one task for all: ranges, their sums, and sums within."""
    dealt = materialise(rows.repartitionByRange(name).withColumn("_part", F.spark_partition_id()))
    parts = dealt.groupBy("_part").agg(F.sum(size).alias("_s"))  # one row a partition
    first = parts.select("_part", F.coalesce(F.sum("_s").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_first"))
    within = Window.partitionBy("_part").orderBy(name).rowsBetween(Window.unboundedPreceding, -1)
    return dealt.join(first, "_part").withColumn("before", F.col("_first") + F.coalesce(F.sum(size).over(within), F.lit(0))).drop("_part", "_first")


def posts_by_levels(edges: DataFrame, orient: str, tree: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(node, comp, cyclic), the edges (a, b) between components, and (comp, parent, depth, start, post): numbered by DataFrame rounds, as many as the graph is deep."""
    nodes, dag, depth = condensed(edges, orient)
    trunk = spanning_tree(dag, depth, tree)
    top = trunk.agg(F.max("depth")).first()[0] or 0
    # path depth: children are always deeper than their parents, so levels go bottom-up
    sized: list[DataFrame] = []
    for d in range(top, -1, -1):
        level = trunk.where(F.col("depth") == d)
        if sized:
            below = levels_of(sized).where("parent IS NOT NULL").groupBy(F.col("parent").alias("q")).agg(F.sum("size").alias("s"))
            level = level.join(below, F.col("comp") == F.col("q"), "left").select("comp", "parent", "depth", (F.coalesce("s", F.lit(0)) + 1).alias("size"))
        else:
            level = level.withColumn("size", F.lit(1).cast("bigint"))
        sized.append(materialise(level.select("comp", "parent", "depth", F.col("size").cast("bigint").alias("size"))))
    every = levels_of(sized)
    siblings = Window.partitionBy("parent").orderBy("comp").rowsBetween(Window.unboundedPreceding, -1)
    children = every.where("parent IS NOT NULL").withColumn("before", F.coalesce(F.sum("size").over(siblings), F.lit(0)))
    offset = materialise(sums_before(every.where("parent IS NULL"), "size", "comp").select("comp", "parent", "depth", "size", "before").unionByName(children.select("comp", "parent", "depth", "size", "before")))
    placed: list[DataFrame] = []
    for d in range(top + 1):
        level = offset.where(F.col("depth") == d)
        roots = level.where("parent IS NULL").select("comp", "parent", "depth", "size", (F.col("before") + 1).alias("start"))
        if placed:
            up = levels_of(placed).select(F.col("comp").alias("q"), F.col("start").alias("qs"))
            roots = roots.unionByName(level.join(up, F.col("parent") == F.col("q")).select("comp", "parent", "depth", "size", (F.col("qs") + F.col("before")).alias("start")))
        placed.append(materialise(roots))
    own = levels_of(placed).select("comp", "parent", "depth", "start", (F.col("start") + F.col("size") - 1).alias("post"))
    return nodes, dag, own


def posts_by_arrays(edges: DataFrame, orient: str, tree: str) -> tuple[DataFrame, DataFrame, DataFrame] | None:
    """The same from one task, which holds two numbers an edge; None if the graph has a cycle."""
    to = pa.schema([("comp", pa.string()), ("parent", pa.string()), ("depth", pa.int32()), ("start", pa.int64()), ("post", pa.int64())])

    def run(table: pa.Table) -> pa.Table:
        table = table.combine_chunks()
        found = dag_posts(*(pa.concat_arrays(table.column(c).chunks) for c in ("src", "dst")), orient, tree)
        return to.empty_table() if found is None else pa.Table.from_arrays([found[c].cast(to.field(c).type) for c in to.names], schema=to)

    edges = edges.where("src IS NOT NULL AND dst IS NOT NULL")
    own = materialise(edges.select("src", "dst", F.lit(0).alias("all")).groupBy("all").applyInArrow(run, "comp string, parent string, depth int, start bigint, post bigint"))
    if own.isEmpty():
        return None
    a, b = ("src", "dst") if orient == "up" else ("dst", "src")
    nodes = own.select(F.col("comp").alias("node"), "comp", F.lit(False).alias("cyclic"))
    return nodes, materialise(edges.select(F.col(a).alias("a"), F.col(b).alias("b")).distinct()), own


def interval_distributed(edges: DataFrame, p: str, orient: str = "up", tree: str = "first", compress: bool = True, arrays: int = 0) -> DataFrame:
    """The interval labels of one predicate by DataFrame rounds: as many as the graph is deep, each with one or two shuffles and one write of its level.

    Up to ``arrays`` edges without a cycle are numbered in one task; what each node reaches is told by rounds in any case.
    """
    found = posts_by_arrays(edges, orient, tree) if arrays and tree != "max_reach" and edges.count() <= arrays else None
    nodes, dag, own = found or posts_by_levels(edges, orient, tree)
    at = own.select("comp", "depth")
    dag = dag.join(at.select(F.col("comp").alias("a"), F.col("depth").alias("da")), "a").join(at.select(F.col("comp").alias("b"), F.col("depth").alias("db")), "b")
    dag = materialise(dag.select("a", "b", "da", "db"))
    meets: dict[int, list[int]] = {}
    for d, e in dag.select("da", "db").distinct().collect():
        meets.setdefault(d, []).append(e)
    top = own.agg(F.max("depth")).first()[0] or 0
    known: dict[int, DataFrame] = {}
    for d in range(top, -1, -1):
        every = own.where(F.col("depth") == d).select("comp", F.array(F.struct(F.col("start").alias("lo"), F.col("post").alias("hi"))).alias("ivals"))
        if d in meets:
            below = levels_of([known[e] for e in sorted(meets[d])]).withColumnRenamed("comp", "b")
            every = every.unionByName(dag.where(F.col("da") == d).select("a", "b").join(below, "b").select(F.col("a").alias("comp"), "ivals"))
        mine = every.groupBy("comp").agg(F.flatten(F.collect_list("ivals")).alias("mine"))
        spans = "array<struct<lo: bigint, hi: bigint>>"
        known[d] = materialise(mine.mapInArrow(_merge, f"comp string, ivals {spans}") if compress else mine.select("comp", F.array_sort(F.array_distinct("mine")).alias("ivals")))
    out = nodes.join(own.select("comp", "post", "depth", F.col("parent").alias("tree_parent")), "comp").join(levels_of(list(known.values())), "comp")
    return out.select(F.lit(p).alias("p"), "node", "comp", "cyclic", "post", "ivals", F.col("depth").cast("int"), "tree_parent")


def prefix_distributed(edges: DataFrame, p: str, orient: str = "up", mode: str = "graft", cap: int = UNFOLD_CAP) -> DataFrame:
    """The prefix labels of one predicate by DataFrame rounds, a level at a time; siblings are numbered by sums over ranges where they are roots."""
    nodes, dag, depth = condensed(edges, orient)
    top = depth.agg(F.max("depth")).first()[0] or 0
    unfold = mode == "unfold"
    if unfold:  # every edge is one of the tree; a node has a label for each path
        kept = dag.join(depth.select(F.col("comp").alias("b"), "depth"), "b").select(F.col("b").alias("comp"), F.col("a").alias("parent"), "depth")
        sources = depth.where("depth = 0").select("comp", F.lit(None).cast("string").alias("parent"), "depth")
        trunk = sources.unionByName(kept)
    else:
        trunk = spanning_tree(dag, depth, "first")
    by = Window.partitionBy("parent").orderBy("comp")
    children = trunk.where("parent IS NOT NULL").withColumn("i", F.row_number().over(by) - 1)
    roots = sums_before(trunk.where("parent IS NULL").withColumn("one", F.lit(1)), "one", "comp").withColumn("i", F.col("before"))
    coded = materialise(roots.select("comp", "parent", "depth", code_column(F.col("i")).alias("code")).unionByName(children.select("comp", "parent", "depth", code_column(F.col("i")).alias("code"))))
    labelled: list[DataFrame] = []
    total = 0
    for d in range(top + 1):
        level = coded.where(F.col("depth") == d)
        now = level.where("parent IS NULL").select("comp", F.col("code").alias("label"))
        if labelled:
            up = levels_of(labelled).select(F.col("comp").alias("q"), F.col("label").alias("ql"))
            now = now.unionByName(level.join(up, F.col("parent") == F.col("q")).select("comp", F.concat("ql", "code").alias("label")))
        labelled.append(materialise(now))
        if unfold:
            total += labelled[-1].count()
            if total > cap:
                raise TooManyPaths(f"{total} labels, cap {cap}")
    own = levels_of(labelled)
    if unfold:
        reach = own.groupBy("comp").agg(F.min("label").alias("x"))
    else:
        known: list[DataFrame] = []
        for d in range(top, -1, -1):  # a node covers its own label and what its children cover, without what a shorter one covers
            every = own.join(depth.where(F.col("depth") == d), "comp").select("comp", F.col("label").alias("x"))
            if known:
                here = every.select(F.col("comp").alias("a")).distinct()
                every = every.unionByName(dag.join(here, "a").join(levels_of(known), F.col("b") == F.col("comp")).select(F.col("a").alias("comp"), "x").distinct())
            shorter = every.select("comp", "x", F.explode(F.slice(prefixes(F.col("x")), 1, F.greatest(F.size(prefixes(F.col("x"))) - 1, F.lit(0)))).alias("y"))
            covered = shorter.join(every.select("comp", F.col("x").alias("y")), ["comp", "y"], "left_semi").select("comp", "x").distinct()
            known.append(materialise(every.distinct().join(covered, ["comp", "x"], "left_anti")))
        reach = levels_of(known)
    rows = own.select("comp", F.col("label"), F.lit("own").alias("kind")).unionByName(reach.select("comp", F.col("x").alias("label"), F.lit("root").alias("kind")))
    return nodes.join(rows, "comp").select(F.lit(p).alias("p"), "node", "comp", "cyclic", "label", "kind")


def closure_interval(labels: DataFrame, orient: str = "up", include_self: bool = False, apart: bool = False) -> DataFrame:
    """(p, below, above): every reachability pair, from interval labels alone.

    ``apart`` tells that no two intervals of a node overlap, as in compressed labels.  Then each number in them is one pair, or one for each member of a
    component, so numbers are looked up as they are and no pair is found twice.
    """
    if apart:
        named = labels.select("p", "post", F.col("node").alias("b"))
        spans = labels.select("p", F.col("node").alias("a"), "cyclic", F.explode("ivals").alias("i")).select("p", "a", "cyclic", F.col("i.lo").alias("lo"), F.col("i.hi").alias("hi"))
        spans = spans.select("p", "a", "cyclic", F.explode(F.sequence("lo", "hi", F.lit(SPAN))).alias("lo"), "hi")
        met = spans.select("p", "a", "cyclic", F.explode(F.sequence("lo", F.least("hi", F.col("lo") + (SPAN - 1)))).alias("post"))
        return _directed(met.join(named, ["p", "post"]), orient, include_self, distinct=False)
    points = labels.select("p", F.col("node").alias("b"), "post", F.col("comp").alias("cb"))
    ranges = labels.select(F.col("p").alias("p2"), F.col("node").alias("a"), F.col("comp").alias("ca"), "cyclic", F.explode("ivals").alias("i"))
    ranges = ranges.select("p2", "a", "ca", "cyclic", F.col("i.lo").alias("lo"), F.col("i.hi").alias("hi"))
    # posts of different predicates overlap: shift each predicate's numbers apart by keeping p in the pair test
    pairs = range_join(points, ranges, "post", "lo", "hi").where("p = p2")
    return _directed(pairs, orient, include_self)


def closure_prefix(labels: DataFrame, orient: str = "up", include_self: bool = False) -> DataFrame:
    """The same from prefix labels: a node is reached when a prefix of its label is a root of the other's reach."""
    own = labels.where("kind = 'own'").select("p", F.col("node").alias("b"), F.col("comp").alias("cb"), F.explode(prefixes(F.col("label"))).alias("x"))
    roots = labels.where("kind = 'root'").select("p", F.col("node").alias("a"), F.col("comp").alias("ca"), "cyclic", F.col("label").alias("x"))
    return _directed(own.join(roots, ["p", "x"]).distinct(), orient, include_self)


def _directed(pairs: DataFrame, orient: str, include_self: bool, distinct: bool = True) -> DataFrame:
    if not include_self:
        pairs = pairs.where("a <> b OR cyclic")
    below, above = ("a", "b") if orient == "up" else ("b", "a")
    out = pairs.select("p", F.col(below).alias("below"), F.col(above).alias("above"))
    return out.distinct() if distinct else out


def lookup(labels: DataFrame, nodes: DataFrame) -> DataFrame:
    """``nodes`` (p, node) with their labels; a node without one is left out.  The smaller side is sent to the other by the planner's own rule."""
    return nodes.join(labels, ["p", "node"])


def is_above(labels: DataFrame, pairs: DataFrame, orient: str = "up") -> DataFrame:
    """``pairs`` (p, a, b) with ``yes``: whether b is above a, by one containment test of interval labels; a node is above itself on a cycle only."""
    spans = labels.select("p", F.col("node").alias("a" if orient == "up" else "b"), "ivals", "cyclic")
    points = labels.select("p", F.col("node").alias("b" if orient == "up" else "a"), "post")
    both = pairs.join(spans, ["p", spans.columns[1]], "left").join(points, ["p", points.columns[1]], "left")
    inside = F.exists("ivals", lambda i: (F.col("post") >= i["lo"]) & (F.col("post") <= i["hi"]))
    return both.select("p", "a", "b", F.coalesce(inside & ((F.col("a") != F.col("b")) | F.col("cyclic")), F.lit(False)).alias("yes"))


def upper_bounds(plabels: DataFrame) -> DataFrame:
    """(p, label, upper): the label at which a subtree's range ends: the next sibling's, else the parent's next sibling's, and so on; null is open.

    Every label looks up the next sibling of each of its prefixes; the longest prefix that has one decides.
    """
    own = plabels.where("kind = 'own'").select("p", "label").distinct().withColumn("up", prefixes(F.col("label")))
    by = Window.partitionBy("p", "parent").orderBy("label")
    sibling = own.withColumn("parent", F.when(F.size("up") > 1, F.get("up", F.size("up") - 2)).otherwise("")).withColumn("next", F.lead("label").over(by)).where("next IS NOT NULL")
    steps = own.select("p", "label", F.explode("up").alias("x")).join(sibling.select("p", F.col("label").alias("x"), "next"), ["p", "x"])
    found = steps.groupBy("p", "label").agg(F.max(F.struct(F.length("x").alias("n"), "next")).alias("m"))
    return own.select("p", "label").join(found, ["p", "label"], "left").select("p", "label", F.col("m.next").alias("upper"))


def refresh(edges: DataFrame, labels: DataFrame, added: DataFrame | None = None, removed: DataFrame | None = None, orient: str = "up", tree: str = "first") -> tuple[DataFrame, DataFrame]:
    """Edges and interval labels after a change (p, src, dst): only the weakly connected parts that it touches are labelled again.

    A part that is labelled again gets numbers above all others of its predicate, so labels of untouched parts stay as they are.
    """
    empty = edges.limit(0)
    added, removed = (x if x is not None else empty for x in (added, removed))
    after = materialise(edges.join(removed, ["p", "src", "dst"], "left_anti").unionByName(added).distinct())
    touched = added.unionByName(removed).select("p", F.explode(F.array("src", "dst")).alias("node")).distinct()
    touched = materialise(touched)
    both = materialise(edges.unionByName(added).select("p", F.col("src").alias("a"), F.col("dst").alias("b")).unionByName(edges.unionByName(added).select("p", F.col("dst").alias("a"), F.col("src").alias("b"))).distinct())
    reached = front = touched
    while True:  # spreads from the change alone, never over parts that it does not touch
        step = both.join(front.select("p", F.col("node").alias("a")), ["p", "a"]).select("p", F.col("b").alias("node")).distinct()
        front = materialise(step.join(reached, ["p", "node"], "left_anti"))
        if front.isEmpty():
            break
        reached = materialise(reached.unionByName(front))
    part = after.join(reached.withColumnRenamed("node", "src"), ["p", "src"], "left_semi")
    kept = labels.join(reached, ["p", "node"], "left_anti")
    top = kept.groupBy("p").agg(F.max("post").alias("top"))
    new = interval(part, orient, tree).join(top, "p", "left").withColumn("by", F.coalesce("top", F.lit(0)))
    moved = F.transform("ivals", lambda i: F.struct((i["lo"] + F.col("by")).alias("lo"), (i["hi"] + F.col("by")).alias("hi")))
    new = new.withColumn("post", F.col("post") + F.col("by")).withColumn("ivals", moved).select(labels.columns)
    return after, materialise(kept.unionByName(new))


def reachable_by_range(plabels: DataFrame, nodes: list[str], include_self: bool = False) -> DataFrame:
    """Nodes whose own label lies in a label range of one of the given nodes.

    Up to ``PUSHED`` ranges go to the scan as comparisons; more are joined with the prefixes of the labels.
    """
    roots = plabels.where((F.col("kind") == "root") & F.col("node").isin(nodes)).select(F.col("label").alias("x")).distinct()
    looked_up = roots.limit(PUSHED + 1).collect()
    own = plabels.where("kind = 'own'")
    if len(looked_up) > PUSHED:
        out = own.select("node", F.explode(prefixes(F.col("label"))).alias("x")).join(roots, "x", "left_semi")
    else:
        test = F.lit(False)
        for (x,) in looked_up:
            test = test | ((F.col("label") >= x) & (F.col("label") < x + "~"))
        out = own.where(test)
    return (out if include_self else out.where(~F.col("node").isin(nodes))).select("node").distinct()


def iterative(edges: DataFrame, mode: str = "semi_naive", rounds: int = 500) -> tuple[DataFrame, list[int]]:
    """The baseline: closure (below, above) by chasing pointers; rows found in each round."""
    e = materialise(edges.select(F.col("src").alias("below"), F.col("dst").alias("above")).distinct())
    total, delta, found = e, e, []
    for _ in range(rounds):
        left = {"naive": total, "semi_naive": delta, "doubling": total}[mode]
        right = total if mode == "doubling" else e
        step = left.select("below", F.col("above").alias("via")).join(right.select(F.col("below").alias("via"), "above"), "via").select("below", "above").distinct()
        new = materialise(step.join(total, ["below", "above"], "left_anti"))
        n = new.count()
        found.append(n)
        if not n:
            return total, found
        total, delta = materialise(total.unionByName(new)), new
    raise RuntimeError(f"no closure in {rounds} rounds")

