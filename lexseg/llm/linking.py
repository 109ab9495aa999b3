"""Links between sets of hashes and the classes they form, without emitting all pairs of a group.

A class is a distinct set under its 64-bit key; copies are one class. Two classes of n and m elements can only reach a
Jaccard similarity of t if they share o = ceil(t (n + m) / (1 + t)) elements. In one global order of the elements, the
first common one then stands among the first n - o + 1 of the one and the first m - o + 1 of the other class. A posting
(key, cls, n, at) says that an element is the at-th (from 0) of its class; two postings of a key are a candidate pair
only if both places fit the two sizes (`may_link`), so texts that are close to a common model but too far from each other
rarely meet. `prefix_links` tests the candidates in rounds, a pair a posting at most in the first two:

1. every class with the most central member (that with the largest share of its postings in lists of several classes) of
   each of its lists; this joins most groups of near copies;
2. in each list, members outside the list's largest component with one of a few random members of it each;
3. in each list, members outside the largest component with members of other components.

A candidate pair that no round tests has both ends in one component, so components are exactly those of all links.
`bucket_links` does the same for lists of another kind (bands), where only small lists are paired and crowded ones are
finished by `prefix_links`. Tests compare whole sets; sets travel only for classes in a candidate pair (a bitmap of fixed
size drops the others early).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .caches import only
from .frames import arrow_batches, checkpointed, release, some
from .graph import Forest, components
from .kernels import shared

BITS = 1 << 26
SEGMENT_BITS = 1 << 17
#: sets(column of texts) -> for each unit with a set: (position of its row, unit in row, sorted distinct hashes).
Sets = Callable[[pa.Array], Iterator[tuple[int, int, np.ndarray]]]


def bit_of(classes: np.ndarray) -> np.ndarray:
    return (classes.astype(np.int64).view(np.uint64) >> np.uint64(64 - 26)).astype(np.int64)


def marked(bits: np.ndarray, cls: int) -> bool:
    """Whether a packed bitmap has the bit of a class."""
    at = (cls & 0xFFFFFFFFFFFFFFFF) >> (64 - 26)
    return bool(bits[at >> 3] >> (7 - (at & 7)) & 1)


def bitmap_of(classes: DataFrame) -> np.ndarray:
    """classes (cls), packed: a bit for the leading bits of each. At most BITS bits reach the driver, whatever the input."""

    def segment(part: pd.DataFrame) -> pd.DataFrame:
        bits = np.zeros(SEGMENT_BITS, dtype=bool)
        bits[bit_of(part["cls"].to_numpy()) % SEGMENT_BITS] = True
        return pd.DataFrame({"segment": part["segment"].iloc[:1], "bits": [np.packbits(bits).tobytes()]})

    lead = F.shiftrightunsigned("cls", 64 - 26)
    first = classes.groupBy(lead.alias("bit")).agg(F.min("cls").alias("cls"))
    parts = first.withColumn("segment", F.expr(f"bit div {SEGMENT_BITS}")).groupBy("segment")
    out = np.zeros(BITS // 8, dtype=np.uint8)
    for row in parts.applyInPandas(segment, "segment long, bits binary").collect():
        at = row["segment"] * SEGMENT_BITS // 8
        out[at : at + SEGMENT_BITS // 8] = np.frombuffer(bytes(row["bits"]), dtype=np.uint8)
    return out


def class_sets(texts: DataFrame, sets: Sets, key: Callable[[np.ndarray], int], wanted: DataFrame) -> DataFrame:
    """(cls, hashes) of the wanted classes and of few others, one row each, from another scan of texts (doc_id, text)."""
    bitmap = texts.sparkSession.sparkContext.broadcast(bitmap_of(wanted))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only(None)
        bits, seen = bitmap.value, set()
        for batch in batches:
            classes, blobs, size = [], [], 0
            for _, _, values in sets(batch.column(1)):
                cls = key(values)
                if cls in seen or not marked(bits, cls):
                    continue
                seen.add(cls)
                if len(seen) > 100_000:
                    seen.clear()
                classes.append(cls)
                blobs.append(values.tobytes())
                size += len(blobs[-1])
                if size > 8_000_000:
                    yield pa.RecordBatch.from_arrays([pa.array(classes, pa.int64()), pa.array(blobs, pa.binary())], names=["cls", "hashes"])
                    classes, blobs, size = [], [], 0
            yield pa.RecordBatch.from_arrays([pa.array(classes, pa.int64()), pa.array(blobs, pa.binary())], names=["cls", "hashes"])

    found = texts.mapInArrow(run, "cls long, hashes binary")
    return checkpointed(found.groupBy("cls").agg(F.first("hashes").alias("hashes")))


def tested(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Of pairs (a, b), a forest of the links among those whose sets reach the similarity."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = Forest()
        for batch in batches:
            for a, b, x, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), batch.column(3)):
                x, y = (np.frombuffer(v.as_buffer(), dtype=np.uint64) for v in (x, y))
                both = shared(x, y)
                if 100 * both >= percent * (len(x) + len(y) - both):
                    found.link(a, b)
            if len(found.parent) > 200_000:
                yield found.edges()
        yield found.edges()

    a = sets.select(F.col("cls").alias("a"), F.col("hashes").alias("of_a"))
    b = sets.select(F.col("cls").alias("b"), F.col("hashes").alias("of_b"))
    with arrow_batches(pairs.sparkSession, 200):
        return checkpointed(pairs.join(a, "a").join(b, "b").select("a", "b", "of_a", "of_b").mapInArrow(run, "a long, b long"))


def overlap(percent: int) -> str:
    """SQL for the elements that classes of n and m must share."""
    return f"(({percent} * (n + m) + {99 + percent}) div {100 + percent})"


def prefix_size(n: int, percent: int) -> int:
    """How many first elements of a class of n can be the first one shared with some linked class."""
    return n - -(-percent * n // 100) + 1


def may_link(percent: int) -> Column:
    """Whether postings (n, at) and (m, bt) of one key can be the first common element of linked classes."""
    o = overlap(percent)
    return F.expr(f"{o} <= least(n - at, m - bt)")


def prefix_links(lists: DataFrame, fetch: Callable[[DataFrame], DataFrame], percent: int, known: DataFrame | None = None) -> DataFrame:
    """lists (key, cls, n, at), each row once -> (cls, component) of every class that is linked with another.

    at < prefix_size(n). fetch: (cls) -> (cls, hashes) of these classes, one row each. known: links (a, b) found before."""
    spark = lists.sparkSession
    several = lists.groupBy("key").agg(F.count("*").alias("size")).where("size > 1")
    lists = checkpointed(lists.join(checkpointed(several), "key"))
    if not some(lists):
        return lists.select("cls", F.col("cls").alias("component"))
    few = f"max(n) - ({percent} * max(n) + 99) div 100 + 1"
    rank = lists.groupBy("cls").agg(F.struct(F.count("*") / F.expr(few), F.sum(F.log2("size")) / F.expr(few)).alias("rank"))
    lists = lists.drop("size")
    pivots = lists.join(rank, "cls").groupBy("key").agg(F.max(F.struct("rank", "cls", "n", "at")).alias("p"))
    pivots = pivots.select("key", F.col("p.cls").alias("b"), F.col("p.n").alias("m"), F.col("p.at").alias("bt"))
    star = lists.join(checkpointed(pivots), "key").where(F.col("cls") != F.col("b")).where(may_link(percent))
    star = checkpointed(star.select(F.least("cls", "b").alias("a"), F.greatest("cls", "b").alias("b")).distinct())
    del several, rank, pivots
    links = tested(star, fetch(ends(star)), percent)
    if known is not None:
        links = checkpointed(links.union(known))
    pairs = checkpointed(random_pairs(with_components(lists, links), may_link(percent)))
    if some(pairs):
        links = checkpointed(links.union(tested(pairs, fetch(ends(pairs)), percent)))
    del pairs, star
    cross = checkpointed(open_pairs(with_components(lists, links), may_link(percent)))
    found = checkpointed(links.union(tested(cross, fetch(ends(cross)), percent))) if some(cross) else links
    del lists, links
    release(spark.sparkContext)
    return components(found).select(F.col("node").alias("cls"), "component")


def with_components(lists: DataFrame, links: DataFrame) -> DataFrame:
    """lists with the component of each class, itself if it has no link."""
    first = components(links).select(F.col("node").alias("cls"), "component")
    return checkpointed(lists.join(first, "cls", "left").select("key", "cls", "n", "at", F.coalesce("component", "cls").alias("component")))


def largest_parts(members: DataFrame) -> DataFrame:
    """(key, top): the largest component of each list of several components."""
    sizes = members.groupBy("key", "component").agg(F.count("*").alias("size"))
    largest = sizes.groupBy("key").agg(F.max(F.struct("size", "component")).alias("top"), F.count("*").alias("parts"))
    return largest.where("parts > 1").select("key", F.col("top.component").alias("top"))


def random_pairs(members: DataFrame, fits: Column, pivots: int = 16, tries: int = 16) -> DataFrame:
    """Pairs (a, b) of each member outside its lists' largest components and random members of up to `tries` of these."""
    largest = checkpointed(largest_parts(members))
    inside = members.join(largest, "key").where("component = top")
    drawn = [F.min(F.struct(F.xxhash64("cls", F.lit(p)), "cls", "n", "at")) for p in range(pivots)]
    drawn = checkpointed(inside.groupBy("key", "top").agg(F.array(*drawn).alias("drawn")))
    own = F.element_at("drawn", (F.pmod(F.xxhash64("cls", "key"), F.lit(pivots)) + 1).cast("int"))
    met = members.join(drawn, "key").where("component <> top").withColumn("p", own)
    met = met.select("cls", "n", "at", F.col("p.cls").alias("b"), F.col("p.n").alias("m"), F.col("p.at").alias("bt")).where(fits)
    few = W.partitionBy("cls").orderBy(F.xxhash64("cls", "b"), "b")
    met = met.select("cls", "b").distinct().withColumn("turn", F.row_number().over(few)).where(F.col("turn") <= tries)
    return met.select(F.least("cls", "b").alias("a"), F.greatest("cls", "b").alias("b")).distinct()


def ends(pairs: DataFrame) -> DataFrame:
    """The classes (cls) of pairs (a, b)."""
    return pairs.select(F.explode(F.array("a", "b")).alias("cls")).distinct()


def open_pairs(members: DataFrame, fits: Column) -> DataFrame:
    """members (key, cls, n, at, component) -> pairs (a, b) of a list in different components that fit, each once."""
    open_lists = members.join(checkpointed(largest_parts(members)), "key")
    fewer = open_lists.where("component <> top").select("key", F.col("cls").alias("x"), F.col("n").alias("m"), F.col("at").alias("bt"), F.col("component").alias("other"))
    cross = open_lists.join(fewer, "key").where("component <> other and (component = top or cls < x)").where(fits)
    return cross.select(F.least("cls", "x").alias("a"), F.greatest("cls", "x").alias("b")).distinct()


def spelled(sets: DataFrame) -> DataFrame:
    """(cls, hashes) -> (key, cls, n), a row for each element."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for cls, blob in zip(batch.column(0).to_pylist(), batch.column(1)):
                keys = np.frombuffer(blob.as_buffer(), dtype=np.int64)
                for at in range(0, len(keys), 100_000):
                    part = keys[at : at + 100_000]
                    columns = [pa.array(part), pa.array(np.full(len(part), cls, dtype=np.int64)), pa.array(np.full(len(part), len(keys), dtype=np.int32))]
                    yield pa.RecordBatch.from_arrays(columns, names=["key", "cls", "n"])

    return sets.select("cls", "hashes").mapInArrow(run, "key long, cls long, n int")


def rarest_first(elements: DataFrame, percent: int) -> DataFrame:
    """(key, cls, n) of all elements of some classes -> postings (key, cls, n, at) of their prefixes, rarest elements first."""
    often = elements.groupBy("key").agg(F.count("*").alias("df")).where("df > 1")
    graded = elements.join(often, "key", "left").withColumn("df", F.coalesce("df", F.lit(1)))
    at = F.row_number().over(W.partitionBy("cls").orderBy("df", "key")) - 1
    placed = graded.withColumn("at", at).where(F.expr(f"at <= n - ({percent} * n + 99) div 100"))
    return placed.select("key", "cls", "n", F.col("at").cast("int").alias("at"))


def bucket_links(lists: DataFrame, fetch: Callable[[DataFrame], DataFrame], percent: int, crowd: int = 2) -> DataFrame:
    """lists (key, cls, n) of buckets, each row once -> (cls, component) of every class that is linked with another.

    In buckets of up to `crowd` classes all pairs are tested that their sizes allow. In larger ones every class is tested
    with one pivot, the bucket's member in most crowded buckets; classes of crowded buckets that still are in several
    components are finished by an exact prefix join among themselves."""
    spark = lists.sparkSession
    near = F.expr(f"100 * least(n, m) >= {percent} * greatest(n, m)")
    sizes = lists.groupBy("key").agg(F.count("*").alias("size")).where("size > 1")
    lists = checkpointed(lists.join(checkpointed(sizes), "key").select("key", "cls", "n", (F.col("size") > crowd).alias("crowded")))
    small, big = lists.where("not crowded"), lists.where("crowded").select("key", "cls", "n")
    other = small.select("key", F.col("cls").alias("b"), F.col("n").alias("m"))
    pairs = small.join(other, "key").where("cls < b").where(near).select(F.col("cls").alias("a"), "b").distinct()
    rank = big.groupBy("cls").agg(F.count("*").alias("rank"))
    pivots = big.join(rank, "cls").groupBy("key").agg(F.max(F.struct("rank", "cls", "n")).alias("p"))
    pivots = pivots.select("key", F.col("p.cls").alias("b"), F.col("p.n").alias("m"))
    star = big.join(pivots, "key").where(F.col("cls") != F.col("b")).where(near).groupBy(F.col("cls").alias("a"), "b").agg(F.count("*").alias("n_keys"))
    star = star.groupBy("a").agg(F.max(F.struct("n_keys", "b")).alias("most")).select(F.least("a", "most.b").alias("a"), F.greatest("a", "most.b").alias("b"))
    pairs = checkpointed(pairs.union(star).distinct())
    del sizes, rank, pivots, star, small, other
    links = tested(pairs, fetch(ends(pairs)), percent)
    first = components(links).select(F.col("node").alias("cls"), "component")

    members = big.join(first, "cls", "left").select("key", "cls", F.coalesce("component", "cls").alias("component"))
    split = members.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("key")
    rest = checkpointed(members.join(split, "key").select("cls").distinct())
    if not some(rest):
        return first
    sets = checkpointed(fetch(rest).join(rest, "cls"))
    del lists, big, members, split, rest, pairs
    release(spark.sparkContext)
    more = prefix_links(checkpointed(rarest_first(spelled(sets), percent)), lambda asked: sets.join(asked, "cls"), percent, links)
    return more.where("component is not null").unionByName(first.join(more.select("cls"), "cls", "left_anti")).distinct()
