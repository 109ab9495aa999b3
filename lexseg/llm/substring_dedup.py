"""Substring dedup of paragraphs by MinHash banding.

Paragraphs are the lines of at least half a passage (`PASSAGE` words); a text shorter than a passage is one paragraph.
`tune_bands` chooses rows and bands so that two paragraphs of the threshold's Jaccard similarity (5-word shingles) collide
with at least the asked probability, for the fewest hash functions. Paragraphs that collide are joined and verified by
exact Jaccard; crowded buckets, which hold texts near a common model, are finished by an exact prefix join instead of
all their pairs (linking.py). Classes of linked paragraphs are the clusters; in each cluster the first paragraph
(smallest doc_id, then place) stays and the others are marked for removal. Pieces sampled from the words of the whole
text that are equal elsewhere are reported, too, so that a passage of `PASSAGE` words is found wherever it begins and
wherever lines break; a piece has a row for each line it touches. Pieces are equal if the 64-bit hashes of their 24 words
are; no further test is needed. Shorter lines (headings, notices) are no passages and are only reported as parts of pieces.

Defined cases: null and empty texts and texts without words give no rows; paragraphs of fewer than 5 words are one
shingle; repeated rows are copies of one another; a null doc_id is left out; empty tables give no rows; other columns,
of whatever name, are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import arrow_batches, checkpointed, doc_texts
from .kernels import PLAIN, SHINGLE, distinct, grams, groups, mixed, set_key, unit_words
from .linking import bucket_links, class_sets
from .suffix_dedup import window_low

#: Words of a passage that is found inside other paragraphs.
PASSAGE = 48


@lru_cache
def seeds(n: int) -> np.ndarray:
    return mixed(np.arange(1, n + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


def tune_bands(similarity: float = 0.8, recall: float = 0.999, chance: float = 0.1) -> tuple[int, int]:
    """(rows, bands): the fewest bands with at least this recall at this similarity and at most this chance at a quarter of it."""
    found = []
    for rows in range(1, 17):
        bands = math.ceil(math.log(1 - recall) / math.log(1 - similarity**rows))
        if 1 - (1 - (similarity / 4) ** rows) ** bands <= chance:
            found.append((bands, rows))
    bands, rows = min(found)
    return rows, bands


def paragraphs(at: np.ndarray, first: np.ndarray, passage: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """First word, end, row and line of each paragraph. at: where each line's words begin; first: the first line of each row."""
    begin, row_size, size = at[first], np.diff(at[first]), np.diff(at)
    owner = np.repeat(np.arange(len(first) - 1), np.diff(first))
    short = np.flatnonzero((row_size > 0) & (row_size < passage))
    lines = np.flatnonzero((size >= passage // 2) & (row_size[owner] >= passage))
    start, end = np.concatenate((begin[short], at[lines])), np.concatenate((begin[short + 1], at[lines + 1]))
    row = np.concatenate((short, owner[lines]))
    return start, end, row, np.concatenate((np.zeros(len(short), dtype=np.int64), lines - first[owner[lines]]))


def shingle_sets(words: np.ndarray, start: np.ndarray, end: np.ndarray) -> Iterator[np.ndarray]:
    every = grams(words) if len(words) >= SHINGLE else words[:0]
    for a, b in zip(start.tolist(), end.tolist()):
        yield distinct(every[a : b - SHINGLE + 1] if b - a >= SHINGLE else grams(words[a:b]))


def line_sets(column: pa.Array, passage: int = PASSAGE) -> Iterator[tuple[int, int, np.ndarray]]:
    for row, data, units, first in groups(column, lines=True):
        words, at = unit_words(data, units, PLAIN)
        start, end, own, line = paragraphs(at, first, passage)
        for r, k, values in zip(own.tolist(), line.tolist(), shingle_sets(words, start, end)):
            yield row + r, k, values


def band_keys(values: np.ndarray, rows: int, bands: int) -> np.ndarray:
    """One key a band from the MinHash of a sorted set."""
    low = np.empty(rows * bands, dtype=np.uint64)
    for at in range(0, len(values), 4096):
        part = (values[at : at + 4096, None] * seeds(rows * bands)) ^ (values[at : at + 4096, None] >> np.uint64(29))
        least = (part * np.uint64(0xD6E8FEB86659FD93)).min(axis=0)
        low = least if not at else np.minimum(low, least)
    out = np.arange(bands, dtype=np.uint64)
    for part in low.reshape(bands, rows).T:
        out = mixed(out * np.uint64(0x100000001B3) + part)
    return out


def banded(texts: DataFrame, rows: int, bands: int, percent: int) -> DataFrame:
    """(key, cls, n) of the lines' classes; a task sends a class once while it remembers it."""
    alike = next(n for n in range(1, 101) if 100 * n >= percent * (n + 1) or n == 100)  # the least that is like a set of one element more

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        for batch in batches:
            keys, classes, sizes = [], [], []

            def packed() -> pa.RecordBatch:
                key = np.concatenate(keys).view(np.int64) if keys else np.zeros(0, dtype=np.int64)
                columns = [pa.array(key), pa.array(np.repeat(np.array(classes, dtype=np.int64), bands)), pa.array(np.repeat(np.array(sizes, dtype=np.int32), bands))]
                return pa.RecordBatch.from_arrays(columns, names=["key", "cls", "n"])

            for _, _, values in line_sets(batch.column(1)):
                cls = set_key(values)
                if cls in seen:
                    continue
                seen.add(cls)
                if len(seen) > 200_000:
                    seen.clear()
                if len(values) < alike:  # too few to be similar without being equal
                    continue
                keys.append(band_keys(values, rows, bands))
                classes.append(cls)
                sizes.append(len(values))
                if len(keys) > 20_000:
                    yield packed()
                    keys, classes, sizes = [], [], []
            yield packed()

    return texts.mapInArrow(run, "key long, cls long, n int")


def sampled_pieces(words: np.ndarray, rows: np.ndarray, half: int) -> tuple[np.ndarray, np.ndarray]:
    """Place and hash of pieces of `half` words: the lowest of each `half` neighbouring ones of a row, leftmost of equals.

    rows has where each row's words begin, one entry more than rows."""
    if len(words) < 2 * half - 1:
        return np.zeros(0, dtype=np.int64), words[:0]
    own = grams(words, half)
    low_bits = np.uint64((1 << max(24, len(own).bit_length())) - 1)
    low = window_low((own & ~low_bits) | np.arange(len(own), dtype=np.uint64), half)
    end = np.repeat(rows[1:], np.diff(rows))[: len(low)]  # where the row of each window's first word ends
    place = (low[np.arange(len(low)) + 2 * half - 1 <= end] & low_bits).astype(np.int64)
    place = place[np.concatenate(([True], place[1:] != place[:-1]))] if len(place) else place
    return place, own[place]


def touched(place: np.ndarray, half: int, unit_of_word: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """First unit of each piece; for pieces over several units, these and the words in each; where each piece's begin."""
    of = unit_of_word[place[:, None] + np.arange(half)]
    new = np.ones(of.shape, dtype=bool)
    new[:, 1:] = of[:, 1:] != of[:, :-1]
    n, times = np.diff(np.append(np.flatnonzero(new), new.size)), new.sum(axis=1)
    several = np.repeat(times > 1, times)
    return of[:, 0], of[new][several], n[several], np.concatenate(([0], np.cumsum(np.where(times > 1, times, 0))))


def line_classes(texts: DataFrame, passage: int = PASSAGE) -> DataFrame:
    """(doc_id, paragraph, piece, n_words, cls, parts): every paragraph (piece 0), and sampled pieces of the texts.

    A piece is half a passage long. Of each half passage of neighbouring pieces the one with the smallest hash is taken,
    so that equal passages of `passage` words share one, whatever stands around them. Its number is the place of its
    first word in the text, from 1; parts has the paragraphs and its words in each
    if it touches several."""
    half = passage // 2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy()
            for row, data, units, first in groups(batch.column(1), lines=True):
                words, at = unit_words(data, units, PLAIN)
                owner = np.repeat(np.arange(len(first) - 1), np.diff(first))
                start, end, own, line = paragraphs(at, first, passage)
                sets = [set_key(values) for values in shingle_sets(words, start, end)]
                place, hashes = sampled_pieces(words, at[first], half)
                at_unit, unit, n, begin = touched(place, half, np.repeat(np.arange(len(owner), dtype=np.int32), np.diff(at)))
                of = owner[at_unit]
                row_of = np.concatenate((own, of))
                piece = np.concatenate((np.zeros(len(start), dtype=np.int64), place - at[first][of] + 1))
                n_words = np.concatenate((end - start, np.full(len(place), half)))
                classes = np.concatenate((np.array(sets, dtype=np.int64), hashes.view(np.int64)))
                parts = [pa.array((unit - first[owner[unit]]).astype(np.int32)), pa.array(n.astype(np.int32))]
                offsets = np.concatenate((np.zeros(len(start), dtype=np.int64), begin)).astype(np.int32)
                parts = pa.ListArray.from_arrays(pa.array(offsets), pa.StructArray.from_arrays(parts, ["paragraph", "n_words"]))
                columns = (ids[row + row_of], np.concatenate((line, at_unit - first[of])), piece, n_words, classes)
                types = (pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int64())
                names = ["doc_id", "paragraph", "piece", "n_words", "cls", "parts"]
                yield pa.RecordBatch.from_arrays([*[pa.array(c).cast(t) for c, t in zip(columns, types)], parts], names)

    return texts.mapInArrow(run, "doc_id long, paragraph int, piece int, n_words int, cls long, parts array<struct<paragraph: int, n_words: int>>")


def repeated_paragraphs(docs: DataFrame, percent: int = 80, recall: float = 0.999) -> DataFrame:
    """(doc_id, paragraph, piece, n_words, cluster_id, removed) of every paragraph or piece that has a like one elsewhere.

    piece 0 is the whole paragraph; of others, n_words counts those in this paragraph. cluster_id names the cluster; removed is false for its first member."""
    texts = doc_texts(docs).where("doc_id is not null")
    rows, bands = tune_bands(percent / 100, recall)
    with arrow_batches(docs.sparkSession, 1000):
        keys = checkpointed(banded(texts, rows, bands, percent))
        several = checkpointed(keys.groupBy("key").agg(F.min("cls").alias("low"), F.max("cls").alias("high")).where("low <> high").select("key"))
        shared = [checkpointed(keys.join(several, "key").distinct())]
        del keys, several
        linked = bucket_links(shared.pop(), lambda wanted: class_sets(texts, line_sets, set_key, wanted), percent)
        found = checkpointed(line_classes(texts))
    place = F.struct("doc_id", "paragraph", "piece")
    found = found.join(linked, "cls", "left").withColumn("cluster_id", F.coalesce("component", "cls"))
    sizes = found.groupBy("cluster_id").agg(F.min(place).alias("first"), F.max(place).alias("last")).where("first <> last")
    out = found.join(checkpointed(sizes.select("cluster_id", "first")), "cluster_id")
    one = F.array(F.struct("paragraph", "n_words"))
    out = out.withColumns({"removed": F.col("first") != place, "part": F.explode(F.when(F.size("parts") > 0, F.col("parts")).otherwise(one))})
    return out.select("doc_id", "part.paragraph", "piece", "part.n_words", "cluster_id", "removed")
