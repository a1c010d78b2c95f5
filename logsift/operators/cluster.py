"""Hierarchical clustering of a dissimilarity table (i, j, d)."""

from __future__ import annotations

import os
import tempfile
from collections.abc import Sequence
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.components import components, forest
from ..plans.scratch import stored

METHODS = ("average", "complete", "single", "ward")
#: Bytes of a task's matrix that are held in memory (11,585 items); a larger one is in a file of its own, slower but whole.
HELD = 1 << 29
MERGES = "step int, left_id long, right_id long, height double, size int"
MERGES_ARROW = pa.schema([("method", pa.string()), ("step", pa.int32()), ("left_id", pa.int64()), ("right_id", pa.int64()), ("height", pa.float64()), ("size", pa.int32())])


class Triangle:
    """Dissimilarities of n items, each pair once: half a square matrix, row after row, which clustering changes in place. Beyond HELD bytes the numbers are in a file without a name, gone with the task."""

    def __init__(self, n: int):
        k = np.arange(n, dtype=np.int64)
        self.n, self.first, size = n, k * (k - 1) // 2, n * (n - 1) // 2
        if 8 * size > HELD:
            with tempfile.TemporaryFile(dir=os.environ.get("SPARK_LOCAL_DIRS", tempfile.gettempdir()).split(",")[0]) as f:
                self.values = np.asarray(np.memmap(f, float, "w+", shape=size))
        else:
            self.values = np.empty(size)
        self.values.fill(np.inf)

    @classmethod
    def of(cls, square: np.ndarray) -> Triangle:
        out = cls(len(square))
        for k, mine in out.rows():
            mine[:] = square[k, :k]
        return out

    def rows(self):
        """(k, dissimilarities of item k and those before it)."""
        for k in range(1, self.n):
            yield k, self.values[self.first[k] : self.first[k] + k]

    def places(self, a, b) -> np.ndarray:
        return self.first[np.maximum(a, b)] + np.minimum(a, b)

    def put(self, a, b, value) -> None:
        self.values[self.places(a, b)] = value

    def row(self, k: int, others: np.ndarray, own: float = 0.0) -> np.ndarray:
        """Of item k and others; own stands for k itself."""
        out = self.values.take(self.places(k, others), mode="clip")
        out[others == k] = own
        return out


def merges_of(ids: np.ndarray, d: np.ndarray | Triangle, method: str) -> pd.DataFrame:
    """Merges in the order of time. A cluster is named by its smallest item. Ward works on squared dissimilarities and reports roots. A Triangle is used up.

    What an item was nearest to may be gone; no linkage brings a merged cluster nearer than both its parts were, so the old dissimilarity is a bound until the item comes up, and only then is it looked at again.
    """
    d = d if isinstance(d, Triangle) else Triangle.of(d)
    n = d.n
    if method == "ward":
        np.square(d.values, out=d.values)
    size, rows, stale, out = np.ones(n), np.arange(n), np.zeros(n, bool), []
    nearest, least = np.zeros(n, np.int64), np.full(n, np.inf)  # least: inf for those that are gone
    for k, x in d.rows():
        nearest[k] = x.argmin()
        least[k] = x[nearest[k]]
        closer = np.flatnonzero(x < least[:k])
        nearest[closer], least[closer] = k, x[closer]
    for step in range(n - 1):
        a = int(least.argmin())
        while stale[a]:
            x = d.row(a, rows, np.inf)
            k = x.argmin()
            nearest[a], least[a], stale[a] = rows[k], x[k], False
            a = int(least.argmin())
        a, b, h = (a, int(nearest[a]), least[a]) if least[a] < np.inf else (int(rows[0]), int(rows[1]), np.inf)
        a, b = min(a, b), max(a, b)
        rows = rows[rows != b]
        others = rows[rows != a]
        x, y = d.row(a, others), d.row(b, others)
        if method == "single":
            new = np.minimum(x, y)
        elif method == "complete":
            new = np.maximum(x, y)
        elif method == "average":
            new = (size[a] * x + size[b] * y) / (size[a] + size[b])
        else:
            s = size[others]
            new = ((size[a] + s) * x + (size[b] + s) * y - s * h) / (size[a] + size[b] + s)
        out.append((step + 1, int(ids[a]), int(ids[b]), float(np.sqrt(h) if method == "ward" else h), int(size[a] + size[b])))
        size[a] += size[b]
        d.put(a, others, new)
        if method == "single":
            nearest[nearest == b] = a  # as near as before
        else:
            stale |= (nearest == a) | (nearest == b)
        closer = new < least[others]
        nearest[others[closer]], least[others[closer]], stale[others[closer]] = a, new[closer], False
        least[[a, b]], stale[[a, b]] = np.inf, False
        if len(others):
            k = new.argmin()
            nearest[a], least[a] = others[k], new[k]
    return pd.DataFrame(out, columns=["step", "left_id", "right_id", "height", "size"])


def splits_of(ids: np.ndarray, d: np.ndarray | Triangle) -> pd.DataFrame:
    """Divisive: the cluster of largest diameter is split by a splinter group that grows while items are nearer to it. Rows as merges, last split first, so heights are diameters.

    Each item's sum and maximum within its cluster go on from split to split: what the splinter takes is known when it is whole, and a maximum that was to an item that left is a bound until it is the largest
    of the widest cluster; only then is it looked for again.
    """
    d = d if isinstance(d, Triangle) else Triangle.of(d)
    # (items, their sums, their maxima, whether that is a bound only) of each open cluster, and its diameter or a bound of it
    open_, width, out = [], [], []

    def add(c, sums, most, bound):
        if len(c) > 1:
            width.append(most.max())
            open_.append((c, sums, most, bound))

    sums, most = np.zeros(d.n), np.zeros(d.n)
    for k, x in d.rows():
        sums[k], most[k] = x.sum(), x.max()
        sums[:k] += x
        np.maximum(most[:k], x, out=most[:k])
    add(np.arange(d.n), sums, most, np.zeros(d.n, bool))
    while open_:
        at = int(np.argmax(width))
        c, sums, most, bound = open_[at]
        k = int(most.argmax())
        while bound[k]:
            most[k], bound[k] = d.row(c[k], c).max(), False
            k = int(most.argmax())
        if most[k] < width[at]:
            width[at] = most[k]
            continue
        open_.pop(at)
        height = width.pop(at)
        sums = sums if height else np.zeros(len(c))  # without what subtraction left over
        first = int(sums.argmax())
        splinter = np.zeros(len(c), bool)
        splinter[first] = True
        to = d.row(c[first], c)
        far, size = to, 1
        while len(c) - size > 1:
            gain = np.where(splinter, -np.inf, (sums - to) / (len(c) - size - 1) - to / size)
            k = int(gain.argmax())
            if gain[k] <= 0:
                break
            splinter[k] = True
            row = d.row(c[k], c)
            to, far, size = to + row, np.maximum(far, row), size + 1
        rest = ~splinter
        left = (c[rest], (sums - to)[rest], most[rest], (bound | (most <= far))[rest])
        parts = sorted([left, (c[splinter], to[splinter], far[splinter], np.zeros(size, bool))], key=lambda x: x[0][0])  # items ascend
        out.append((int(ids[parts[0][0][0]]), int(ids[parts[1][0][0]]), float(height), len(c)))
        for x in parts:
            add(*x)
    out.reverse()
    return pd.DataFrame([(k + 1, *x) for k, x in enumerate(out)], columns=["step", "left_id", "right_id", "height", "size"])


def position_in(ids: np.ndarray):
    """Ids, which ascend, to positions; by a table where they lie close together."""
    if not len(ids) or int(ids[-1]) - int(ids[0]) > 64 * len(ids):
        return lambda x: np.searchsorted(ids, x)
    table = np.zeros(int(ids[-1] - ids[0]) + 1, np.int64)
    table[ids - ids[0]] = np.arange(len(ids))
    return lambda x: table[x - ids[0]]


def _one_task(d: DataFrame, make, keys: list[str]) -> DataFrame:
    """The matrix in one task for each of keys (named methods), of any number of items. Each task reads the stored pairs in batches into its Triangle, so pairs are neither copied for each method, nor shuffled, nor all held."""
    d = d if hasattr(d, "_stored_at") else stored(d.select("i", "j", "d"), "matrix")
    named = sorted(r[0] for r in d.select("i").union(d.select("j")).distinct().collect())  # a number an item

    def of(key: str):
        def run(batches):
            ids = np.array(named, np.int64)
            m, of = Triangle(len(ids)), position_in(ids)
            for batch in batches:
                i, j, v = (batch[k].to_numpy(zero_copy_only=False) for k in ("i", "j", "d"))
                m.put(of(i), of(j), v)
            if len(ids):
                got = make(ids, m, key)
                got.insert(0, "method", key)
                yield pa.RecordBatch.from_pandas(got, MERGES_ARROW, preserve_index=False)

        return run

    return reduce(DataFrame.union, [d.select("i", "j", "d").coalesce(1).mapInArrow(of(k), "method string, " + MERGES) for k in keys])


def agnes(d: DataFrame, method: str = "average") -> DataFrame:
    return _one_task(d, merges_of, [method]).drop("method")


def diana(d: DataFrame) -> DataFrame:
    return _one_task(d, lambda ids, m, _: splits_of(ids, m), ["diana"]).drop("method")


def all_methods(d: DataFrame, methods: Sequence[str] = (*METHODS, "diana")) -> DataFrame:
    """method and merges of the four linkages and the divisive way, or of those that are named."""
    return _one_task(d, lambda ids, m, k: splits_of(ids, m) if k == "diana" else merges_of(ids, m, k), list(methods))


def coefficient(merges: DataFrame) -> DataFrame:
    """One minus the mean, over items, of the height of an item's first merge over that of the last one: 1 means a clear structure.

    An item is named in its first merge only as the right side, or as a left side that was not named before; the smallest step that names it is its first.
    """
    by, merges = ["method"] if "method" in merges.columns else [], stored(merges, "merges")  # read twice, made once
    named = merges.select(*by, "step", "height", F.explode(F.array("left_id", "right_id")).alias("id"))
    first = named.groupBy(*by, "id").agg(F.min_by("height", "step").alias("h"))
    top = merges.groupBy(*by).agg(F.max("height").alias("top"))
    joined = first.join(F.broadcast(top), by) if by else first.crossJoin(F.broadcast(top))
    return joined.groupBy(*by).agg((1 - F.avg(F.coalesce(F.try_divide(F.col("h"), F.col("top")), F.lit(0.0)))).alias("coefficient"))


def _leaf_order(steps: pd.DataFrame) -> list[tuple[int, float | None]]:
    """(item, height at which it joins what stands before it) in the order of the tree's leaves."""
    groups: dict[int, list] = {}
    for r in steps.sort_values("step").itertuples():
        a = groups.pop(r.left_id, [(r.left_id, None)])
        b = groups.pop(r.right_id, [(r.right_id, None)])
        groups[min(r.left_id, r.right_id)] = a + [(b[0][0], float(r.height))] + b[1:]
    return [x for g in groups.values() for x in g]


def banner(merges: DataFrame) -> DataFrame:
    """pos, seq_id, height: bars of a banner plot in leaf order (height null for the first)."""

    def run(pdf):
        return pd.DataFrame([(k, i, h) for k, (i, h) in enumerate(_leaf_order(pdf))], columns=["pos", "seq_id", "height"]).astype({"height": float})

    return merges.groupBy().applyInPandas(run, "pos int, seq_id long, height double")


def cut(merges: DataFrame, k: int | None = None, height: float | None = None) -> DataFrame:
    """seq_id, group_id (from 1). By number of groups, by height, or (neither) at the largest gap between heights."""

    def run(pdf):
        order, h = _leaf_order(pdf), np.sort(pdf["height"].to_numpy())
        if k is not None:  # the k - 1 highest joins, ties from the left
            breaks = set(sorted(range(1, len(order)), key=lambda p: (-order[p][1], p))[: k - 1])
        else:
            limit = height if height is not None else (h[np.diff(h).argmax()] if len(h) > 1 else np.inf)
            breaks = {p for p in range(1, len(order)) if order[p][1] > limit}
        out, g = [], 1
        for p, (i, _) in enumerate(order):
            g += p in breaks
            out.append((i, g))
        return pd.DataFrame(out, columns=["seq_id", "group_id"])

    return merges.groupBy().applyInPandas(run, "seq_id long, group_id long")


def compare(d: DataFrame, methods: Sequence[str] = (*METHODS, "diana")) -> DataFrame:
    """method, coefficient of all five methods, or of those that are named."""
    return coefficient(all_methods(d, methods))


def minimum_spanning_tree(d: DataFrame, rounds: int = 40) -> DataFrame:
    """i, j, d: the tree whose edges, in order, are the merges of single linkage. Each round every component takes its nearest edge; only edges between components go on."""
    edges = stored(d.select("i", "j", "d"), "mst")
    tree, part = None, None
    for _ in range(rounds):
        if part is None:
            e = edges.select("i", "j", "d", F.col("i").alias("ci"), F.col("j").alias("cj"))
        else:
            e = edges.join(part.toDF("i", "ci"), "i", "left").join(part.toDF("j", "cj"), "j", "left").select("i", "j", "d", F.coalesce("ci", "i").alias("ci"), F.coalesce("cj", "j").alias("cj"))
        e = e.where("ci <> cj")
        key = F.struct("d", "i", "j")
        ends = e.select(F.explode(F.array("ci", "cj")).alias("c"), "d", "i", "j")
        best = stored(ends.groupBy("c").agg(F.min(key).alias("m")).select("m.*").distinct(), "mst_best")
        if best.isEmpty():
            break
        tree = best if tree is None else tree.union(best)
        part = stored(components(tree.select(F.col("i").alias("a"), F.col("j").alias("b"))), "mst_part")
    return (tree if tree is not None else edges.limit(0)).select("i", "j", "d")


def single_groups(d: DataFrame, height: float) -> DataFrame:
    """seq_id, group_id of a single-linkage cut at any size of table: components of pairs up to that height."""
    nodes = d.select(F.explode(F.array("i", "j")).alias("seq_id")).distinct()
    part = components(forest(d.where(F.col("d") <= height).select(F.col("i").alias("a"), F.col("j").alias("b"))))
    got = nodes.join(part, nodes["seq_id"] == part["id"], "left").select("seq_id", F.coalesce("component", "seq_id").alias("root"))
    return got.select("seq_id", F.dense_rank().over(Window.orderBy("root")).cast("long").alias("group_id"))


def power_iteration(d: DataFrame, k: int, iters: int = 20) -> DataFrame:
    """seq_id, group_id by power iteration on similarities exp(-d / mean d): for tables beyond one node."""
    from pyspark.ml.clustering import PowerIterationClustering

    mean = d.agg(F.avg("d")).first()[0] or 1.0
    edges = d.select(F.col("i").alias("src"), F.col("j").alias("dst"), F.exp(-F.col("d") / mean).alias("weight"))
    got = PowerIterationClustering(k=k, maxIter=iters, weightCol="weight").assignClusters(edges)
    return got.select(F.col("id").alias("seq_id"), F.col("cluster").cast("long").alias("group_id"))
