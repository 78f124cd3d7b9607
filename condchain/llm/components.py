"""Distributed connected components by alternating large and small stars."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from condchain.llm.common import Kept

FEW_EDGES = 300_000  # a graph of so many edges takes some 30 MB in one task


def connected_components(edges: DataFrame, a: str = "a", b: str = "b", rounds: int = 60, few: int = 0) -> DataFrame:
    """(node, component) of every node that has an edge; component: its smallest node.

    A round joins each node's edges with the smallest neighbour (an aggregate, so a hub
    with any number of edges is combined before the shuffle) and is written to the shared
    folder; no node's edges are gathered in one place. Loops, nulls and repeated edges are
    dropped. No edges give an empty result. With ``few``, a graph of at most so many distinct
    edges, which is counted first, is solved in one task instead; the result is the same. Nodes must be long then.
    """
    first = edges.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b)))
    kept = Kept(first.select(F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi")).distinct())
    mark = _mark(kept.df)
    if mark[0] <= few:
        return kept.df.coalesce(1).mapInArrow(_union_find, "node long, component long")
    for _ in range(rounds):
        if not mark[0]:
            break
        new = Kept(_small_star(_large_star(kept.df)))
        kept.drop()
        kept, old, mark = new, mark, _mark(new.df)
        if old == mark:
            break
    else:
        raise RuntimeError("components did not settle")
    e = kept.df
    # Settled edges are stars: every node but the centre has one edge, to the centre.
    return e.select(F.col("hi").alias("node"), F.col("lo").alias("component")).union(e.select("lo", "lo").distinct())


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("lo", "hi").cast("decimal(38,0)"))).first())


def _large_star(e: DataFrame) -> DataFrame:
    """Every larger neighbour of a node is tied to the smallest of its neighbours and itself."""
    both = e.select(F.col("lo").alias("u"), F.col("hi").alias("v")).union(e.select("hi", "lo"))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.where("v > u").join(least, "u").select(F.col("m").alias("lo"), F.col("v").alias("hi")).distinct()


def _small_star(e: DataFrame) -> DataFrame:
    """Every smaller neighbour of a node, and itself, is tied to the smallest of them."""
    least = e.groupBy("hi").agg(F.min("lo").alias("m"))
    rest = e.join(least, "hi").where("lo > m").select(F.col("m").alias("lo"), F.col("lo").alias("hi"))
    return rest.union(least.select("m", "hi")).distinct()


def _union_find(batches):
    parent: dict[int, int] = {}

    def top(x):
        while (up := parent.setdefault(x, x)) != x:
            parent[x] = x = parent[up]
        return x

    for batch in batches:
        for x, y in zip(*(c.to_pylist() for c in batch.columns)):
            x, y = top(x), top(y)
            parent[max(x, y)] = min(x, y)
    nodes = list(parent)
    yield pa.RecordBatch.from_pydict({"node": pa.array(nodes, pa.int64()), "component": pa.array([top(x) for x in nodes], pa.int64())})
