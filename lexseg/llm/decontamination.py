"""Benchmark decontamination by size-partitioned MinHash containment search.

Items are partitioned by their number q of distinct 5-word shingles, in powers of two. Each partition has its own sketch
size and its own index: an item's sketch is its s smallest MinHash values (bottom-k), where s = h - ceil(0.8 h) + 1 for
the partition's largest size h. A document that holds 80 % of an item's shingles lacks fewer of them than the sketch has,
so it must hold one of the sketch; recall is exact whatever the document's length, where symmetric MinHash bands would
need thousands of functions (a Jaccard of 0.002 between an item and a long document). A document probes only partitions
whose smallest item it is large enough to hold. Candidates are verified by exact shingle containment over the whole document.

Items go to the executors in blocks of a checked size (`block_chars` characters); a larger benchmark takes more blocks,
each one scan. Documents are never shuffled.

Defined cases: null or empty texts and items match nothing; an item of fewer than 5 words is one shingle, matched where
its words stand consecutively; an item or a document without an id is matched like any other and has a null in its place;
repeated rows give repeated pairs; empty tables give no rows; other columns of either table, of whatever name, are
ignored (`clean_documents` returns those of the documents).
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .caches import only
from .frames import doc_texts
from .kernels import SHINGLE, grams, shared
from .words import plain_words, word_hashes

PAIRS = "doc_id long, item_id long, item_shingles long, shared_shingles long, containment double, size_class int"


class Partition:
    """Sketches of the items of one size class: of low to high distinct shingles."""

    def __init__(self, size_class: int, percent: int):
        self.size_class, low, high = size_class, 1 << size_class, (2 << size_class) - 1
        self.need = -(-percent * low // 100)
        self.size = high - -(-percent * high // 100) + 1
        self.sketch: dict[int, list[int]] = defaultdict(list)

    def add(self, place: int, values: np.ndarray) -> None:
        for value in values[: self.size].tolist():
            self.sketch[value].append(place)


class ItemIndex:
    """One block of items, by partitions of their sizes; probed with whole documents."""

    def __init__(self, items: list[tuple[int | None, str]], percent: int):
        self.percent, self.sets, self.lengths = percent, [], set()
        self.partitions: dict[int, Partition] = {}
        for item_id, text in items:
            words = plain_words(text)
            values = np.unique(grams(word_hashes(words)))
            if not len(values):
                continue
            self.lengths.add(min(SHINGLE, len(words)))
            size_class = len(values).bit_length() - 1
            if size_class not in self.partitions:
                self.partitions[size_class] = Partition(size_class, percent)
            self.partitions[size_class].add(len(self.sets), values)
            self.sets.append((item_id, values, size_class))
        self.seen = np.zeros(1 << 20, dtype=bool)
        for partition in self.partitions.values():
            for value in partition.sketch:
                self.seen[value >> 44] = True

    def matches(self, text: str) -> list[tuple[int | None, int, int, float, int]]:
        hashes = word_hashes(plain_words(text))
        if not len(hashes) or not self.sets:
            return []
        found = [grams(hashes, n) for n in sorted(self.lengths) if len(hashes) >= n]
        if not found:
            return []
        values = np.concatenate(found) if len(found) > 1 else found[0]
        near = values[self.seen[values >> np.uint64(44)]].tolist()
        if not near:
            return []
        values, out = np.unique(values), []
        candidates = {i for p in self.partitions.values() if len(values) >= p.need for v in near for i in p.sketch.get(v, ())}
        for i in sorted(candidates):
            item_id, own, size_class = self.sets[i]
            n = shared(own, values)
            if 100 * n >= self.percent * len(own):
                out.append((item_id, len(own), n, n / len(own), size_class))
        return out


def item_blocks(items: DataFrame, percent: int, block_chars: int) -> Iterator[ItemIndex]:
    texts = items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("text is not null")
    chars = texts.agg(F.sum(F.length("text") + 64)).first()[0] or 0
    blocks = -(-chars // block_chars)
    for b in range(blocks):
        rows = texts.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == b).collect()
        yield ItemIndex([(r["item_id"], r["text"]) for r in rows], percent)


def contained_items(docs: DataFrame, items: DataFrame, percent: int = 80, block_chars: int = 16_000_000) -> DataFrame:
    """(doc_id, item_id, item_shingles, shared_shingles, containment, size_class) of every pair over the threshold."""
    spark, texts, out = docs.sparkSession, doc_texts(docs), None
    for block in item_blocks(items, percent, block_chars):
        index = spark.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], index=index) -> Iterator[pa.RecordBatch]:
            only("words")
            for batch in batches:
                rows = [
                    (doc_id, *match)
                    for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1))
                    for match in index.value.matches(text.as_py())
                ]
                columns = list(zip(*rows)) if rows else [()] * 6
                types = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.int32())
                names = ["doc_id", "item_id", "item_shingles", "shared_shingles", "containment", "size_class"]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], names)

        part = texts.mapInArrow(run, PAIRS)
        out = part if out is None else out.unionByName(part)
    return spark.createDataFrame([], PAIRS) if out is None else out


def clean_documents(docs: DataFrame, items: DataFrame, percent: int = 80, block_chars: int = 16_000_000) -> DataFrame:
    """The rows of docs, with all their columns, that hold no item."""
    at = docs.columns.index("text")
    for block in item_blocks(items, percent, block_chars):
        index = docs.sparkSession.sparkContext.broadcast(block)

        def run(batches: Iterator[pa.RecordBatch], index=index) -> Iterator[pa.RecordBatch]:
            only("words")
            for batch in batches:
                keep = [not (text.is_valid and index.value.matches(text.as_py())) for text in batch.column(at)]
                yield batch.filter(pa.array(keep, pa.bool_()))

        docs = docs.mapInArrow(run, docs.schema)
    return docs
