"""Decoders: the cheapest path through a lattice, longest matches, all paths and k best paths.

Ties: fewer words, then the smaller start of the last word, decided at every prefix.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from contextlib import contextmanager
from heapq import nsmallest

import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..session import settled
from .lattice import edges as lattice_edges
from .lattice import fragments_of


def best_path(edges: DataFrame) -> DataFrame:
    """(frag, words), by higher-order functions over a fragment's edges; for fragments of any length.

    The state of each prefix is (cost, words, start of the last word), compared in this order."""
    by_end = edges.groupBy("frag", "e").agg(F.collect_list(F.struct("s", "cost")).alias("into"))
    lists = by_end.groupBy("frag").agg(F.array_sort(F.collect_list(F.struct("e", "into"))).alias("ends"))
    fields = "struct<cost:bigint,words:int,start:int>"

    def reach(state: Column, end: Column) -> Column:
        def way(w: Column) -> Column:
            before = F.element_at(state, w["s"] + 1)
            return F.struct((before["cost"] + w["cost"]).alias("cost"), (before["words"] + 1).alias("words"), w["s"].alias("start")).cast(fields)

        return F.concat(state, F.array(F.array_min(F.transform(end["into"], way))))

    zero = F.struct(F.lit(0).alias("cost"), F.lit(0).alias("words"), F.lit(0).alias("start")).cast(fields)
    return traced(lists.withColumn("state", F.aggregate("ends", F.array(zero), reach)))


def best_path_sql(edges: DataFrame) -> DataFrame:
    """(frag, words) by recursive SQL, for fragments of any length: a row a fragment and level.

    The first level takes the ends up to 64, each further one doubles what is done, so levels grow with the logarithm of
    the longest fragment. The rows are computed here, while the session's limits of recursion are out of the way."""
    spark = edges.sparkSession
    by_end = edges.groupBy("frag", "e").agg(F.collect_list(F.struct("s", "cost")).alias("ins"))
    block = F.greatest(F.lit(1), F.length(F.bin(F.col("e") - 1)) - 5)
    by_block = settled(by_end.groupBy("frag", block.alias("block")).agg(F.array_sort(F.collect_list(F.struct("e", "ins"))).alias("ends")))
    levels = by_block.agg(F.max("block")).first()[0] or 0
    sql = """WITH RECURSIVE reach(frag, block, state) AS (
  SELECT DISTINCT frag, 0, CAST(array(named_struct('cost', 0L, 'words', 0, 'start', 0)) AS array<struct<cost: bigint, words: int, start: int>>) FROM {by_block}
  UNION ALL
  SELECT r.frag, r.block + 1, aggregate(b.ends, r.state, (done, d) -> concat(done, array(array_min(transform(d.ins, w ->
    CAST(named_struct('cost', done[w.s].cost + w.cost, 'words', done[w.s].words + 1, 'start', w.s) AS struct<cost: bigint, words: int, start: int>))))))
  FROM reach r JOIN {by_block} b ON b.frag = r.frag AND b.block = r.block + 1)
SELECT frag, state FROM reach WHERE size(state) = length(frag) + 1"""
    with no_recursion_limits(spark, levels):
        return settled(traced(spark.sql(sql, by_block=by_block)))


@contextmanager
def no_recursion_limits(spark: SparkSession, levels: int) -> Iterator[None]:
    """For jobs run inside, any number of rows and at least so many levels of recursion."""
    keys = ("spark.sql.cteRecursionRowLimit", "spark.sql.cteRecursionLevelLimit")
    before = [spark.conf.get(key) for key in keys]
    try:
        spark.conf.set(keys[0], "-1")
        spark.conf.set(keys[1], str(max(int(before[1]), levels + 2)) if int(before[1]) >= 0 else before[1])
        yield
    finally:
        for key, value in zip(keys, before):
            spark.conf.set(key, value)


def traced(reached: DataFrame) -> DataFrame:
    """(frag, words), back from the state of every prefix (cost, words, start)."""

    def back(done: Column, _: Column) -> Column:
        at = done["at"]
        start = F.element_at("state", at + 1)["start"]
        word = F.array(F.substring("frag", start + 1, at - start))
        return F.when(at > 0, F.struct(start.alias("at"), F.concat(word, done["words"]).alias("words"))).otherwise(done)

    first = F.struct(F.length("frag").alias("at"), F.array().cast("array<string>").alias("words"))
    words = F.aggregate(F.sequence(F.lit(1), F.length("frag")), first, back, lambda done: done["words"])
    return reached.select("frag", words.alias("words"))


class Costs(dict):
    """word -> cost, and by the first letters the lengths of the words that may begin there."""

    HEAD = 4

    def __init__(self, costs: dict[str, int] | Iterator[tuple[str, int]]):
        super().__init__(costs)
        heads: dict[str, set[int]] = {}
        for word in self:
            if len(word) >= self.HEAD:
                heads.setdefault(word[: self.HEAD], set()).add(len(word))
        shared: dict[tuple[int, ...], tuple[int, ...]] = {}
        self.lengths: dict[str, tuple[int, ...]] = {}
        for head, longer in heads.items():
            short = [k for k in range(2, self.HEAD) if head[:k] in self]
            lengths = (1, *short, *sorted(longer))
            self.lengths[head] = shared.setdefault(lengths, lengths)


def cheapest(frag: str, costs: dict[str, int], longest: int, unknown: int) -> list[str]:
    """Words of the cheapest path, in one pass over starts: only lengths are tried that words with the same first letters have."""
    if not isinstance(costs, Costs):
        costs = Costs(costs)
    n, cost_of, lengths_of, head = len(frag), costs.get, costs.lengths.get, Costs.HEAD
    short = tuple(range(1, head))
    cost, words, start = [math.inf] * (n + 1), [0] * (n + 1), [0] * (n + 1)
    cost[0] = 0
    for s in range(n):
        before, more = cost[s], words[s] + 1
        for k in lengths_of(frag[s : s + head], short):
            e = s + k
            if e > n:
                break
            c = cost_of(frag[s:e])
            if c is None:
                if k > 1:
                    continue
                c = unknown
            c += before
            if c < cost[e] or c == cost[e] and more < words[e]:  # of equal ones the smaller start came first
                cost[e], words[e], start[e] = c, more, s
    found, e = [], n
    while e:
        s = start[e]
        found.append(frag[s:e])
        e = s
    return found[::-1]


def k_cheapest(frag: str, costs: dict[str, int], longest: int, unknown: int, k: int) -> list[tuple[int, list[str]]]:
    """The k cheapest paths with their costs; ties as for the cheapest one, then by the ways before the last word."""
    best: list[list[tuple[int, int, int, int]]] = [[(0, 0, 0, 0)]]  # cost, words, start of the last word, rank there
    for e in range(1, len(frag) + 1):
        ways = []
        for s in range(max(0, e - longest), e):
            cost = costs.get(frag[s:e], unknown if e - s == 1 else None)
            if cost is not None:
                ways += [(c + cost, m + 1, s, r) for r, (c, m, _, _) in enumerate(best[s])]
        best.append(nsmallest(k, ways))
    found = []
    for r, way in enumerate(best[-1]):
        words, e = [], len(frag)
        while e:
            _, _, s, r = best[e][r]
            words.append(frag[s:e])
            e = s
        found.append((way[0], words[::-1]))
    return found


def k_best(frags: DataFrame, lexicon: DataFrame, unknown: int, k: int, most_words: int = 5_000_000) -> DataFrame:
    """(frag, rank, words, cost): the k cheapest paths of distinct fragments, or all if they have fewer.

    A lexicon of more than `most_words` words is refused: it doesn't fit a broadcast."""
    sent = checked_lexicon(lexicon, most_words)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        costs, longest = sent.value
        for batch in batches:
            rows = [(t, r, w, c) for t in batch.column(0).to_pylist() for r, (c, w) in enumerate(k_cheapest(t, costs, longest, unknown, k), 1)]
            columns = list(zip(*rows)) or [(), (), (), ()]
            types = [pa.string(), pa.int32(), pa.list_(pa.string()), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], names=["frag", "rank", "words", "cost"])

    return frags.select("frag").mapInArrow(run, "frag string, rank int, words array<string>, cost long")


def register(spark: SparkSession, lexicon: DataFrame, unknown: int, most_words: int = 5_000_000) -> None:
    """Functions of the session: segment(text) -> array<string>, and segment_lines(text) -> rows (tok_no, word) in FROM."""
    sent = checked_lexicon(lexicon, most_words)

    def cut(line: str | None) -> list[str]:
        costs, longest = sent.value
        return [w for frag in fragments_of(line or "") for w in cheapest(frag, costs, longest, unknown)]

    @F.pandas_udf("array<string>")
    def segment(lines: pd.Series) -> pd.Series:
        return lines.map(cut)

    class SegmentLines:
        def eval(self, line: str):
            yield from enumerate(cut(line))

    spark.udf.register("segment", segment)
    spark.udtf.register("segment_lines", F.udtf(SegmentLines, returnType="tok_no int, word string"))


def longest_words(frag: str, words: set[str] | dict, longest: int, backward: bool = False) -> list[str]:
    """Greedy longest match from the left, or from the right."""
    out, at, n = [], (len(frag) if backward else 0), len(frag)
    while (at > 0) if backward else (at < n):
        for k in range(min(longest, at if backward else n - at), 0, -1):
            word = frag[at - k : at] if backward else frag[at : at + k]
            if k == 1 or word in words:
                break
        out.append(word)
        at += -k if backward else k
    return out[::-1] if backward else out


def sent_lexicon(lexicon: DataFrame, most_words: int = 5_000_000):
    """(costs, longest) as a broadcast, if the lexicon has no more words than its checked bound; else None."""
    lexicon = settled(lexicon.select("word", "cost"))
    if lexicon.limit(most_words + 1).count() > most_words:
        return None
    costs = Costs((r["word"], r["cost"]) for r in lexicon.toLocalIterator())
    return lexicon.sparkSession.sparkContext.broadcast((costs, max(map(len, costs), default=1)))


def checked_lexicon(lexicon: DataFrame, most_words: int):
    sent = sent_lexicon(lexicon, most_words)
    if sent is None:
        raise ValueError(f"a lexicon of more than {most_words} words isn't sent to the workers; segmented_fragments joins it")
    return sent


def segmented_fragments(frags: DataFrame, lexicon: DataFrame, unknown: int, method: str = "cheapest", most_words: int = 5_000_000) -> DataFrame:
    """(frag, words) of distinct fragments of any length. method: cheapest, forward or backward.

    A lexicon of more than `most_words` words takes the join path (edges and best_path)."""
    sent = sent_lexicon(lexicon, most_words)
    if sent is None:
        longest = lexicon.agg(F.max(F.length("word"))).first()[0] or 1
        cost = lexicon.sparkSession.range(1).select(F.lit(unknown).cast("long").alias("cost"))
        lattice = lattice_edges(frags, lexicon, longest, cost, broadcast=False)
        return best_path(lattice) if method == "cheapest" else greedy_path(lattice, method == "backward")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        costs, longest = sent.value
        for batch in batches:
            texts = batch.column(0).to_pylist()
            if method == "cheapest":
                words = [cheapest(t, costs, longest, unknown) for t in texts]
            else:
                words = [longest_words(t, costs, longest, method == "backward") for t in texts]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(words, pa.list_(pa.string()))], names=["frag", "words"])

    return frags.select("frag").mapInArrow(run, "frag string, words array<string>")


def greedy_path(edges: DataFrame, backward: bool = False) -> DataFrame:
    """(frag, words) of the longest match from the left or right, by higher-order functions."""
    near, far = ("e", "s") if backward else ("s", "e")
    pick = F.min(far) if backward else F.max(far)
    jumps = edges.groupBy("frag", near).agg(pick.alias("to")).groupBy("frag")
    maps = jumps.agg(F.map_from_entries(F.collect_list(F.struct(near, "to"))).alias("jump"))

    def step(done: Column, _: Column) -> Column:
        at = done["at"]
        to = F.element_at("jump", at)
        low, high = (to, at) if backward else (at, to)
        word = F.array(F.substring("frag", low + 1, high - low))
        words = F.concat(word, done["words"]) if backward else F.concat(done["words"], word)
        left = at > 0 if backward else at < F.length("frag")
        return F.when(left, F.struct(to.alias("at"), words.alias("words"))).otherwise(done)

    start = F.length("frag") if backward else F.lit(0)
    first = F.struct(start.alias("at"), F.array().cast("array<string>").alias("words"))
    words = F.aggregate(F.sequence(F.lit(1), F.length("frag")), first, step, lambda done: done["words"])
    return maps.select("frag", words.alias("words"))


def all_paths(edges: DataFrame, max_len: int = 20) -> DataFrame:
    """(frag, words, cost) of every path of short fragments, by extending paths one word at a time."""
    short = edges.where(F.length("frag") <= max_len)
    paths = short.where("s = 0").select("frag", "e", F.array("word").alias("words"), "cost")
    done = paths.where(F.col("e") == F.length("frag"))
    for _ in range(max_len - 1):
        step = short.select("frag", F.col("s").alias("e"), F.col("e").alias("to"), "word", F.col("cost").alias("more"))
        paths = paths.join(step, ["frag", "e"]).select("frag", F.col("to").alias("e"), F.concat("words", F.array("word")).alias("words"), (F.col("cost") + F.col("more")).alias("cost"))
        done = done.unionByName(paths.where(F.col("e") == F.length("frag")))
    return done.select("frag", "words", "cost")


def probability(words: list[str], counts: dict[str, float], total: int, floor: float = 0.5) -> float:
    return math.prod(max(counts.get(w, 0), floor) / total for w in words)
