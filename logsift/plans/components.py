"""Connected components of a graph given as an edge table."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import stored


#: Up to this many edges (3 MB) are joined up on the driver at once; more go in rounds.
DRIVER_EDGES = 200_000


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """edges: a, b (longs). id, component: the smallest id reachable from each id that has an edge.

    Few edges are joined up on the driver, since a round costs several shuffles, however small. For more, it alternates two steps until nothing moves: each node's larger neighbours, then its smaller ones, are tied to the smallest of them. The number of
    rounds grows with the logarithm of the graph's width; each one's edges are stored in the shared folder, and only a count and a sum come to the driver.
    """
    now = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    seen = _mark(now)
    if seen[0] <= DRIVER_EDGES:
        return _joined_up(now)
    for k in range(rounds):
        both = now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m"))
        large = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        small = large.groupBy("u").agg(F.min("v").alias("m"))
        tied = large.join(small, "u")
        now = stored(tied.select("u", F.col("m").alias("v")).union(tied.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))).distinct(), f"edges{k}")
        mark = _mark(now)
        if mark == seen:
            break
        seen = mark
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    pairs = now.groupBy("u").agg(F.min("v").alias("component")).select(F.col("u").alias("id"), "component")
    return pairs.union(pairs.select(F.col("component").alias("id"), "component").distinct())


def forest(edges: DataFrame) -> DataFrame:
    """Of edges a, b (longs), those of a task that join what its edges before them have not: the same components from at most a row a node and task."""

    def run(batches):
        root: dict[int, int] = {}

        def top(x: int) -> int:
            while (up := root.setdefault(x, x)) != x:
                root[x] = x = root[up]
            return x

        for batch in batches:
            out = []
            for a, b in zip(batch["a"].to_pylist(), batch["b"].to_pylist()):
                x, y = top(a), top(b)
                if x != y:
                    root[max(x, y)] = min(x, y)
                    out.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([x[k] for x in out], pa.int64()) for k in (0, 1)], ["a", "b"])

    return edges.select(F.col("a").cast("long"), F.col("b").cast("long")).where("a is not null and b is not null").mapInArrow(run, "a long, b long")


def _joined_up(edges: DataFrame) -> DataFrame:
    got, root = edges.select("u", "v").toArrow(), {}

    def top(x: int) -> int:
        while (up := root.setdefault(x, x)) != x:
            root[x] = x = root[up]
        return x

    for u, v in zip(got["u"].to_pylist(), got["v"].to_pylist()):
        x, y = top(u), top(v)
        if x != y:
            root[max(x, y)] = min(x, y)
    ids = list(root)
    table = pa.table({"id": pa.array(ids, pa.int64()), "component": pa.array([top(x) for x in ids], pa.int64())})
    return stored(edges.sparkSession.createDataFrame(table), "joined")


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
