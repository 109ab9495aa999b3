"""Approximate nearest neighbours by NN-descent, queried by greedy graph search.

Equal vectors are one node that keeps the `k + 1` smallest of its ids, so a crowd of copies neither fills neighbour lists
nor hides other vectors; answers are expanded to ids exactly. The graph starts from `trees` random-projection leaves:
every node meets all nodes of its leaf (leaves are of bounded size, their number grows). Each round then joins every node
with its neighbours' neighbours, both directions: lists of a node (its best, and at most as many that have it as
neighbour, best first) are shipped with their vectors to one group, scored in numpy, and merged to the `degree` best.
Search starts at a query's own node, or at `entries` fixed nodes for vectors that aren't in the graph, and walks:
each round a query expands the not yet expanded among its `beam` best; it stops when none is left.

Scores are cosines in double precision on the original vectors. Defined cases: null, zero and non-finite vectors take no
part, nor do rows with a null id; vectors of another length than the commonest are left out; a repeated id is one
candidate; ties go to the smaller id; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import partial

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import checkpointed

NODE = "node long, vector binary, ids array<long>"
EDGE = "node long, other long, score double"


def usable(rows: DataFrame, id_col: str, vector_col: str) -> DataFrame:
    """(id, v array<double>) of the rows that take part."""
    rows = rows.select(F.col(id_col).cast("long").alias("id"), F.col(vector_col).cast("array<double>").alias("v"))
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return rows.where(F.col("id").isNotNull() & F.col("v").isNotNull() & (F.size("v") > 0) & fine & F.exists("v", lambda x: x != 0))


def nodes_of(rows: DataFrame, keep: int) -> DataFrame:
    """(node, vector, ids, short): one per distinct vector, node its smallest id, with its `keep` smallest ids; short is the
    unit vector in single precision, for finding only."""
    length = rows.groupBy(F.size("v").alias("n")).agg(F.count("*").alias("c")).orderBy(F.desc("c"), "n").first()
    if length is not None:
        rows = rows.where(F.size("v") == length["n"])

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            vectors = np.stack([np.asarray(v, dtype=np.float64) for v in batch.column(1).to_pylist()]) + 0.0 if len(batch) else []
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([v.tobytes() for v in vectors], pa.binary())], names=["id", "vector"])

    # smallest ids level by level: no group holds more than some thousand ids, however many copies a vector has
    parts = max(1, -(-(rows.count()) // 1024))
    flat = checkpointed(rows.mapInArrow(packed, "id long, vector binary").withColumn("part", F.pmod(F.xxhash64("id"), F.lit(parts))))
    whole = flat.groupBy("vector", "part").agg(F.slice(F.array_sort(F.collect_set("id")), 1, keep).alias("ids"))
    while parts > 1:
        parts = -(-parts // 64)
        merged = whole.groupBy("vector", F.pmod("part", F.lit(parts)).alias("part"))
        whole = merged.agg(F.slice(F.array_sort(F.array_distinct(F.flatten(F.collect_list("ids")))), 1, keep).alias("ids"))
    whole = whole.select(F.col("ids")[0].alias("node"), "vector", "ids")

    def shortened(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            units = unit_rows(batch.column(1).to_pylist(), "<f8").astype("<f4") if len(batch) else []
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([v.tobytes() for v in units], pa.binary())], names=["node", "vector", "ids", "short"])

    return whole.mapInArrow(shortened, NODE + ", short binary")


def unit_rows(blobs: list[bytes], kind: str = "<f4") -> np.ndarray:
    vectors = np.frombuffer(b"".join(blobs), dtype=kind).reshape(len(blobs), -1)
    return vectors / np.maximum(np.linalg.norm(vectors, axis=1, keepdims=True), np.finfo(kind).tiny)


def best_edges(edges: DataFrame, degree: int) -> DataFrame:
    """(node, others array<struct<score, other>>): the best of each node, larger scores and smaller ids first."""
    entry = F.struct((-F.col("score")).alias("far"), "other")
    top = edges.groupBy("node").agg(F.slice(F.array_sort(F.collect_set(entry)), 1, degree).alias("others"))
    return top


def leaf_edges(nodes: DataFrame, total: int, trees: int, leaf: int, degree: int, seed: int) -> DataFrame:
    """Edges within leaves: recursive halving of the nodes by random projections, as bits of a code; cells of code are cut to `leaf` nodes by order."""
    depth = max(0, int(np.ceil(np.log2(max(1, total / leaf)))))

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not len(batch):
                continue
            unit = unit_rows(batch.column(1).to_pylist())
            for tree in range(trees):
                planes = np.random.default_rng(seed + tree).standard_normal((unit.shape[1], max(1, depth)))
                bits = (unit @ planes[:, :depth] > 0) @ (1 << np.arange(depth, dtype=np.int64)) + (tree << 48)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(bits.astype(np.int64))], names=["node", "short", "cell"])

    cells = checkpointed(nodes.select("node", "short").mapInArrow(code, "node long, short binary, cell long"))
    sizes = cells.groupBy("cell").agg(F.ceil(F.count("*") / (2 * leaf)).alias("parts"))
    parts = cells.join(sizes, "cell").withColumn("slot", F.pmod(F.xxhash64("node"), F.col("parts")))

    def pairs(part: pd.DataFrame) -> pd.DataFrame:
        ids, unit = part["node"].to_numpy(), unit_rows(part["short"].tolist())
        return top_pairs(ids, unit, ids, unit, -(-degree // 2))

    return parts.groupBy("cell", "slot").applyInPandas(pairs, EDGE)


def top_pairs(a: np.ndarray, of_a: np.ndarray, b: np.ndarray, of_b: np.ndarray, degree: int) -> pd.DataFrame:
    """The `degree` best of b for each of a, itself left out."""
    score = of_a @ of_b.T
    score[a[:, None] == b[None, :]] = -np.inf
    take = min(degree, len(b))
    best = np.argpartition(-score, take - 1, axis=1)[:, :take] if take < len(b) else np.tile(np.arange(len(b)), (len(a), 1))
    value = np.take_along_axis(score, best, axis=1)
    out = pd.DataFrame({"node": np.repeat(a, best.shape[1]), "other": b[best].ravel(), "score": value.ravel()})
    return out[np.isfinite(out["score"])]


def descent_round(nodes: DataFrame, graph: DataFrame, degree: int) -> DataFrame:
    """Edges of graph and those found among neighbours of neighbours."""
    forward = graph.select("node", F.posexplode("others").alias("rank", "o")).select("node", F.col("o.other").alias("other"), "rank", F.col("o.far").alias("far"))
    ahead = forward.select("node", "other")
    # whom a node is neighbour of: best first, as many as its own list may hold
    entry = F.struct("far", F.col("node").alias("other"))
    salted = forward.groupBy(F.col("other"), F.pmod(F.xxhash64("node"), F.lit(16))).agg(F.slice(F.array_sort(F.collect_list(entry)), 1, degree).alias("some"))
    behind = salted.groupBy(F.col("other").alias("node")).agg(F.slice(F.array_sort(F.flatten(F.collect_list("some"))), 1, degree).alias("some"))
    behind = behind.select("node", F.explode("some").alias("o")).select("node", F.col("o.other").alias("other"))
    around = ahead.union(behind).distinct()
    worst = graph.select(F.col("node").alias("other"), F.element_at("others", -1)["far"].alias("far"), (F.size("others") >= degree).alias("full"))
    members = around.join(nodes.select(F.col("node").alias("other"), "short"), "other").join(worst, "other", "left")
    members = members.select("node", "other", "short", F.when(F.col("full"), -F.col("far")).alias("bar"))
    dealt = members.repartition("node").sortWithinPartitions("node")
    found = dealt.mapInArrow(partial(local_join, degree=degree), EDGE).groupBy("node", "other").agg(F.max("score").alias("score"))
    return found.union(forward.select("node", "other", (-F.col("far")).alias("score")))


def trimmed(node: np.ndarray, other: np.ndarray, score: np.ndarray, degree: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of edges, the best `degree` of each node, each once: a hub leaves a task with no more."""
    order = np.lexsort((other, -score, node))
    node, other, score = node[order], other[order], score[order]
    if not len(node):
        return node, other, score
    same = (node[1:] == node[:-1]) & (other[1:] == other[:-1])  # equal pairs have equal scores, so they are neighbours
    once = np.concatenate(([True], ~same))
    node, other, score = node[once], other[once], score[once]
    begins = np.flatnonzero(np.concatenate(([True], node[1:] != node[:-1])))
    rank = np.arange(len(node)) - np.repeat(begins, np.diff(np.append(begins, len(node))))
    return node[rank < degree], other[rank < degree], score[rank < degree]


def local_join(batches: Iterator[pa.RecordBatch], degree: int) -> Iterator[pa.RecordBatch]:
    """Rows (node, other, short, bar) sorted by node: the best edges between the others of a node that pass the first one's bar."""

    def scored(table: pa.Table) -> pa.RecordBatch:
        node, other = (table.column(c).to_numpy() for c in ("node", "other"))
        bar = table.column("bar").fill_null(-np.inf).to_numpy()
        unit = unit_rows(table.column("short").to_pylist())
        begins = np.flatnonzero(np.concatenate(([True], node[1:] != node[:-1])))
        sizes = np.diff(np.append(begins, len(node)))
        out: tuple[list, ...] = ([], [], [])
        for at in range(0, len(begins), 256):
            size = sizes[at : at + 256]
            place = begins[at : at + 256, None] + np.arange(size.max())
            there = np.arange(size.max()) < size[:, None]
            place = np.where(there, place, 0)
            part = unit[place]
            score = part @ part.transpose(0, 2, 1)
            good = there[:, :, None] & there[:, None, :] & (score > bar[place][:, :, None]) & (place[:, :, None] != place[:, None, :])
            g, a, b = np.nonzero(good)
            for column, values in zip(out, trimmed(other[place[g, a]], other[place[g, b]], score[g, a, b].astype(np.float64), degree)):
                column.append(values)
        kept = trimmed(*[np.concatenate(c) for c in out], degree)
        return pa.RecordBatch.from_arrays([pa.array(c) for c in kept], names=["node", "other", "score"])

    held: pa.Table | None = None
    for batch in batches:
        table = pa.Table.from_batches([batch])
        table = table if held is None else pa.concat_tables([held, table])
        node = table.column("node").to_numpy()
        last = int(np.searchsorted(node, node[-1])) if len(node) else 0
        held = table.slice(last)
        if last:
            yield scored(table.slice(0, last).combine_chunks())
    if held is not None and held.num_rows:
        yield scored(held.combine_chunks())


def build(nodes: DataFrame, total: int, degree: int = 40, trees: int = 6, leaf: int = 1024, rounds: int = 5, seed: int = 7) -> DataFrame:
    """(node, others): the neighbour graph."""
    graph = checkpointed(best_edges(leaf_edges(nodes, total, trees, leaf, degree, seed), degree))
    for _ in range(rounds):
        graph = checkpointed(best_edges(descent_round(nodes, graph, degree), degree))
    return graph


def both_ways(graph: DataFrame, degree: int) -> DataFrame:
    """graph with its edges in both directions, the best 1.5 * degree of a node."""
    forward = graph.select("node", F.explode("others").alias("o")).select("node", F.col("o.other").alias("other"), (-F.col("o.far")).alias("score"))
    every = forward.union(forward.select("other", "node", "score")).withColumn("part", F.pmod(F.xxhash64("other"), F.lit(64)))
    entry, keep = F.struct((-F.col("score")).alias("far"), "other"), degree + degree // 2
    some = every.groupBy("node", "part").agg(F.slice(F.array_sort(F.collect_set(entry)), 1, keep).alias("some"))
    return some.groupBy("node").agg(F.slice(F.array_sort(F.flatten(F.collect_list("some"))), 1, keep).alias("others"))


def search(nodes: DataFrame, graph: DataFrame, asked: DataFrame, beam: int = 96, entries: int = 16) -> DataFrame:
    """asked (query, short, start: a node or null) -> (query, node, score): the beam of each query, every node of it expanded."""
    fixed = nodes.orderBy(F.xxhash64("node")).limit(entries).select(F.col("node").alias("entry"))
    first = asked.where("start is not null").select("query", F.col("start").alias("node"))
    rest = asked.where("start is null").select("query").join(F.broadcast(fixed.agg(F.collect_list("entry").alias("e"))), how="inner")
    frontier = first.union(rest.select("query", F.explode("e").alias("node")))

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if len(batch):
                a, b = unit_rows(batch.column(1).to_pylist()), unit_rows(batch.column(3).to_pylist())
                score = pa.array(np.einsum("ij,ij->i", a, b).astype(np.float64))
            else:
                score = pa.array([], pa.float64())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), score], names=["query", "node", "score"])

    vectors = nodes.select("node", F.col("short").alias("of_node"))
    whole = asked.select("query", "short")

    def with_scores(pairs: DataFrame) -> DataFrame:
        both = pairs.join(whole, "query").join(vectors, "node").select("query", "short", "node", "of_node")
        return both.mapInArrow(scored, "query long, node long, score double")

    state = checkpointed(with_scores(frontier.select("query", "node")).withColumn("done", F.lit(False)))
    while state.where("not done").limit(1).count():  # each round expands new nodes, so it ends
        nexts = state.where("not done").select("query", "node").join(graph, "node").select("query", F.explode("others.other").alias("node")).distinct()
        fresh = nexts.join(state.select("query", "node"), ["query", "node"], "left_anti")
        fresh = with_scores(fresh).withColumn("done", F.lit(False))
        entry = F.struct((-F.col("score")).alias("far"), "node", "done")
        seen = state.withColumn("done", F.lit(True)).union(fresh)
        kept = seen.groupBy("query").agg(F.slice(F.array_sort(F.collect_list(entry)), 1, beam).alias("b")).select("query", F.explode("b").alias("o"))
        state = checkpointed(kept.select("query", F.col("o.node").alias("node"), (-F.col("o.far")).alias("score"), F.col("o.done").alias("done")))
    return state.select("query", "node", "score")


def nearest(rows: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", every: int = 50, k: int = 5, **options) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest found of each row whose id `every` divides, itself left out."""
    fine = usable(rows, id_col, vector_col)
    nodes = checkpointed(nodes_of(fine, k + 1))
    total = nodes.count()
    graph = build(nodes, total, **options)
    graph = checkpointed(both_ways(graph, options.get("degree", 40)))
    ids = fine.select("id").where(F.col("id") % every == 0).distinct()
    own = checkpointed(query_nodes(fine, nodes, every))
    asked = own.select(F.col("node").alias("query"), "short", F.col("node").alias("start")).distinct()
    found = search(nodes, graph, asked)
    answer = found.join(nodes.select("node", "ids"), "node").select(F.col("query").alias("of"), F.explode("ids").alias("vec_id"), "node")
    pairs = own.select(F.col("id").alias("query_id"), F.col("node").alias("of"), "vector").join(answer, "of").where("query_id <> vec_id")
    pairs = pairs.join(nodes.select("node", F.col("vector").alias("of_node")), "node")

    def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if len(batch):
                a, b = (np.stack([np.frombuffer(x, dtype=np.float64) for x in batch.column(c).to_pylist()]) for c in ("vector", "of_node"))
                score = np.einsum("ij,ij->i", a, b) / (np.sqrt(np.einsum("ij,ij->i", a, a)) * np.sqrt(np.einsum("ij,ij->i", b, b)))
            else:
                score = np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column("query_id"), batch.column("vec_id"), pa.array(score)], names=["query_id", "vec_id", "score"])

    scores = pairs.select("query_id", "vec_id", "vector", "of_node").mapInArrow(exact, "query_id long, vec_id long, score double")
    entry = F.struct((-F.col("score")).alias("far"), "vec_id")
    best = scores.groupBy("query_id").agg(F.slice(F.array_sort(F.collect_set(entry)), 1, k).alias("best"))
    best = best.join(ids.select(F.col("id").alias("query_id")), "query_id").select("query_id", F.posexplode("best").alias("at", "o"))
    return best.select("query_id", (F.col("at") + 1).cast("int").alias("rank"), F.col("o.vec_id").alias("vec_id"), (-F.col("o.far")).alias("score"))


def query_nodes(fine: DataFrame, nodes: DataFrame, every: int) -> DataFrame:
    """(id, node, vector, short) of the rows asked about."""

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            blobs = [(np.asarray(v, dtype=np.float64) + 0.0).tobytes() for v in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(blobs, pa.binary())], names=["id", "vector"])

    asked = fine.where(F.col("id") % every == 0).mapInArrow(packed, "id long, vector binary").distinct()
    return asked.join(nodes.select("node", "vector", "short"), "vector").select("id", "node", "vector", "short")
