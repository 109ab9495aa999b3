"""Connected components by alternating large-star and small-star joins.

Up to `FEW` links (1.6 MB, whatever the input) are joined on the driver instead: the star rounds of so few cost far more in
the files and tasks of their exchanges than in their rows. The result is the same."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import checkpointed

FEW = 100_000


class Forest:
    """Links seen so far by one task, as (node, smallest node known to be linked with it)."""

    def __init__(self):
        self.parent: dict[int, int] = {}

    def root(self, x: int) -> int:
        top = x
        while self.parent.setdefault(top, top) != top:
            top = self.parent[top]
        while self.parent[x] != top:
            self.parent[x], x = top, self.parent[x]
        return top

    def link(self, a: int, b: int) -> None:
        a, b = self.root(a), self.root(b)
        if a != b:
            self.parent[max(a, b)] = min(a, b)

    def edges(self) -> pa.RecordBatch:
        nodes = [n for n in self.parent if self.root(n) != n]
        roots = [self.root(n) for n in nodes]
        self.parent = {}
        return pa.RecordBatch.from_arrays([pa.array(nodes, pa.int64()), pa.array(roots, pa.int64())], names=["a", "b"])


def checksum(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def joined(edges: pa.Table) -> pa.Table:
    """(node, component) of links (a, b)."""
    found = Forest()
    for a, b in zip(edges["a"].to_pylist(), edges["b"].to_pylist()):
        found.link(a, b)
    nodes = list(found.parent)
    return pa.table({"node": pa.array(nodes, pa.int64()), "component": pa.array(map(found.root, nodes), pa.int64())})


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """edges (a, b) of longs, which are read twice -> (node, component), for every node with an edge; component is its smallest node."""
    now = edges.select(F.col("a").cast("long").alias("a"), F.col("b").cast("long").alias("b")).where("a <> b")
    if now.count() <= FEW:
        return F.broadcast(edges.sparkSession.createDataFrame(joined(now.toArrow())))
    now = checkpointed(now.distinct())
    known = checksum(now)
    for _ in range(max_rounds):
        if not known[0]:
            break
        both = now.union(now.select("b", "a").toDF("a", "b"))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("low"))
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("low").alias("b"))
        down = large.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct()
        least = down.groupBy("a").agg(F.min("b").alias("low"))
        small = down.join(least, "a").where("b <> low").select(F.col("b").alias("a"), F.col("low").alias("b"))
        now = checkpointed(small.union(least.select("a", F.col("low").alias("b"))).distinct())
        then, known = known, checksum(now)
        if known == then:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(
        now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
    )
