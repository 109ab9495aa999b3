"""N-gram Jaccard join by T-occurrence search in the manner of DivideSkip.

A document of n distinct shingles can only link with one that holds T = ceil(t n) of them. Its lists are divided: of the
n inverted lists, the T - 1 longest are never merged; the n - T + 1 shortest are, so that a partner is met in one of them
at least. Short lists are merged by Spark's sort on the shingle; the long ones are skipped and replaced by binary probes
of the shingles in the candidate's sorted set, which count the whole overlap exactly. A short list carries the place of
its shingle in the document's order, which rules out partners whose size asks for more shared shingles than are left.

List lengths: document frequencies of all shingles are counted over all documents, in 32-bit hash classes, and the
frequent ones graded in a table of fixed size; any grading gives right results, a good one keeps long lists out. Lists of
graded shingles are dealt out in parts by class, so that no task holds a whole long list.
linking.py tests the pairs of the short lists without emitting all pairs of a list.

Defined cases: null or empty text has no shingle and links with nothing, its component is its own id; fewer than 5 words
are one shingle; repeated texts (and rows) are one class; a repeated doc_id gives a row each time; an empty table gives
no rows; other columns, of whatever name, are ignored (`one_of_each` returns them). Sets are held as 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .caches import only
from .frames import arrow_batches, checkpointed, doc_texts, release
from .kernels import BLANK, counted, distinct, groups, set_key, unit_grams, unit_words
from .linking import class_sets, prefix_links, prefix_size

GRADES, MOST_GRADED = 1 << 24, 1 << 20
PARTS = 64


def doc_sets(column: pa.Array) -> Iterator[tuple[int, int, np.ndarray]]:
    for row, data, units, _ in groups(column):
        words, at = unit_words(data, units, BLANK)
        for i, values in enumerate(unit_grams(words, at)):
            if len(values):
                yield row + i, 0, distinct(values)


def frequent(texts: DataFrame, least: int, buckets: int) -> DataFrame:
    """(bucket, value, n): 32-bit hash classes of shingles that `least` documents or more hold, most frequent first kept."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only(None)
        held, size = [], 0

        def packed() -> pa.RecordBatch:
            values, n = counted(np.concatenate(held))
            ends = np.searchsorted(values, (np.arange(buckets + 1, dtype=np.uint64) << np.uint64(32)) // np.uint64(buckets))
            once, rows = n == 1, []
            for b in range(buckets):
                part, own = values[ends[b] : ends[b + 1]], once[ends[b] : ends[b + 1]]
                rows.append((part[own].tobytes(), part[~own].tobytes(), n[ends[b] : ends[b + 1]][~own].astype("<u4").tobytes()))
            columns = [pa.array(range(buckets), pa.int32())] + [pa.array(c, pa.binary()) for c in zip(*rows)]
            return pa.RecordBatch.from_arrays(columns, names=["bucket", "once", "more", "times"])

        for batch in batches:
            for _, _, values in doc_sets(batch.column(1)):
                held.append((values >> np.uint64(32)).astype(np.uint32))
                size += len(values)
                if size > 2_000_000:
                    yield packed()
                    held, size = [], 0
        if held:
            yield packed()

    def merge(part: pd.DataFrame) -> pd.DataFrame:
        def joined(name: str) -> np.ndarray:
            return np.frombuffer(b"".join(part[name]), dtype="<u4")

        once, more = joined("once"), joined("more")
        values, n = counted(np.concatenate((once, more)))
        np.add.at(n, np.searchsorted(values, more), joined("times").astype(np.int64) - 1)
        keep = np.flatnonzero(n >= least)
        keep = keep[np.argsort(-n[keep], kind="stable")][: MOST_GRADED // buckets + 1]
        return pd.DataFrame({"value": values[keep].astype(np.int64), "n": n[keep]})

    tallied = texts.mapInArrow(count, "bucket int, once binary, more binary, times binary")
    return tallied.groupBy("bucket").applyInPandas(merge, "value long, n long")


def graded(texts: DataFrame, least: int = 8) -> np.ndarray:
    """Grade of each 24-bit hash class: 0, or a logarithm of the document frequency. Fixed size, about 2^20 entries set."""
    size = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = int(min(1 << 16, max(32, size // 24_000_000)))
    table = np.zeros(GRADES, dtype=np.uint8)
    rows = frequent(texts, least, buckets).toPandas()
    level = np.minimum(255, np.log2(rows["n"].to_numpy(dtype=float)) * 8).astype(np.uint8)
    np.maximum.at(table, rows["value"].to_numpy(dtype=np.int64) >> 8, level)
    release(texts.sparkSession.sparkContext)
    return table


def postings(texts: DataFrame, grades: np.ndarray, percent: int) -> DataFrame:
    """(key, cls, n, at, part): each class's short lists, part 0 or, for graded shingles, 1 to PARTS by class; and a row
    (doc_id, cls, n, 0, -1) for each document, cls null for an empty set."""
    places = np.flatnonzero(grades)
    sent = texts.sparkSession.sparkContext.broadcast((places.astype(np.uint32), grades[places]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only(None)
        table, seen = np.zeros(GRADES, dtype=np.uint8), set()
        table[sent.value[0]] = sent.value[1]
        for batch in batches:
            keys, places, parts, classes, sizes = [], [], [], [], []
            own, counts = [None] * len(batch), np.zeros(len(batch), dtype=np.int32)
            for row, _, values in doc_sets(batch.column(1)):
                cls, n = set_key(values), len(values)
                own[row], counts[row] = cls, n
                if cls in seen:
                    continue
                seen.add(cls)
                if len(seen) > 100_000:
                    seen.clear()
                few = prefix_size(n, percent)
                grade = table[(values >> np.uint64(40)).astype(np.int64)]
                short = np.argsort(grade, kind="stable")[:few]
                keys.append(values[short])
                places.append(np.arange(few, dtype=np.int32))
                parts.append(np.where(grade[short] > 0, 1 + cls % PARTS, 0).astype(np.int32))
                classes.append(cls)
                sizes.append(n)
            lengths = [len(k) for k in keys]
            columns = [
                pa.array(np.concatenate(keys).view(np.int64) if keys else np.zeros(0, dtype=np.int64)),
                pa.array(np.repeat(np.array(classes, dtype=np.int64), lengths)),
                pa.array(np.repeat(np.array(sizes, dtype=np.int32), lengths)),
                *[pa.array(np.concatenate(c) if c else np.zeros(0, dtype=np.int32)) for c in (places, parts)],
            ]
            names, none = ["key", "cls", "n", "at", "part"], np.zeros(len(batch), dtype=np.int32)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(own, pa.int64()), pa.array(counts), pa.array(none), pa.array(none - 1)], names=names)
            whole = pa.RecordBatch.from_arrays(columns, names=names)
            for at in range(0, whole.num_rows, 100_000):
                yield whole.slice(at, 100_000)

    return texts.mapInArrow(run, "key long, cls long, n int, at int, part int")


def merged(rows: DataFrame) -> DataFrame:
    """postings, without repeats and without the lists of one class; only whole lists (part 0) can be told to be such."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: pa.Table | None = None

        def kept(table: pa.Table) -> pa.RecordBatch:
            key, cls, part = (table.column(c).fill_null(0).to_numpy() for c in ("key", "cls", "part"))
            begins = np.concatenate(([True], (key[1:] != key[:-1]) | (part[1:] != part[:-1])))
            new = begins | np.concatenate(([True], cls[1:] != cls[:-1]))
            group = np.cumsum(begins) - 1
            keep = (part < 0) | (new & ((part > 0) | (np.bincount(group, weights=new)[group] > 1)))
            return table.filter(pa.array(keep)).combine_chunks()

        for batch in batches:
            table = pa.Table.from_batches([batch])
            table = table if held is None else pa.concat_tables([held, table])
            if not table.num_rows:
                continue
            key, part = (table.column(c).to_numpy() for c in ("key", "part"))
            last = int(np.flatnonzero(np.concatenate(([True], (key[1:] != key[:-1]) | (part[1:] != part[:-1]))))[-1])
            if part[-1] != 0:
                last = table.num_rows  # parts and documents stream through
            held = table.slice(last)
            if last:
                yield from kept(table.slice(0, last)).to_batches()
        if held is not None and held.num_rows:
            yield from kept(held).to_batches()

    doc_id = F.when(F.col("part") < 0, F.xxhash64("key", "cls")).otherwise(F.lit(0))
    dealt = rows.withColumn("spread", doc_id).repartition("key", "part", "spread").drop("spread")
    return dealt.sortWithinPartitions("part", "key", "cls").mapInArrow(run, "key long, cls long, n int, at int, part int")


def doc_components(docs: DataFrame, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row; component_id is the smallest doc_id that links reach."""
    texts = doc_texts(docs)
    with arrow_batches(docs.sparkSession, 500):
        found = checkpointed(merged(postings(texts, graded(texts), percent)))
        lists = found.where("part >= 0").select("key", "cls", "n", "at").distinct()
        linked = prefix_links(lists, lambda wanted: class_sets(texts, doc_sets, set_key, wanted), percent)
    classes = found.where("part < 0").select(F.col("key").alias("doc_id"), "cls", F.col("n").cast("long").alias("n_shingles"))
    classes = checkpointed(classes.join(linked, "cls", "left").withColumn("component", F.coalesce("component", "cls")))
    lowest = classes.where("component is not null").groupBy("component").agg(F.min("doc_id").alias("low"))
    out = classes.join(checkpointed(lowest), "component", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("low", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame, percent: int = 80) -> DataFrame:
    """The rows of docs, with all their columns, without all but one of each group of linked documents.

    The smallest doc_id stays, once if its text is repeated under it; rows without an id or without words always stay.
    An id names one document: where one of its texts goes, all go."""
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns])
    docs = docs.select(row.alias("row"), F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    found = checkpointed(doc_components(docs, percent))
    gone = found.where("n_shingles > 0 and doc_id <> component_id").select("doc_id").distinct()
    again = found.where("n_shingles > 0 and doc_id = component_id").groupBy("doc_id").count().where("count > 1").select("doc_id")
    named = gone.select(F.col("doc_id").alias("named"), F.lit(True).alias("gone")).union(again.select("doc_id", F.lit(False)))
    flags = docs.join(checkpointed(named), F.col("doc_id") == F.col("named"), "left").where("gone is null or not gone")
    repeated = flags.where("named is not null").groupBy("named", "text").agg(F.first("row").alias("row"))
    return flags.where("named is null").select("row.*").union(repeated.select("row.*"))
