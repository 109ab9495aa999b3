"""Runs of words by the hash of their text: the training segmentation of a text, and its restoration in cut lines.

A closed run stays closed, so every run that a pass may take consists of words as they came: one lookup of all runs of
1..order words serves all passes, which are then made line by line. Hashes only narrow the lookup; texts are compared.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .contested import distinct, powers

LINE = ["doc_id", "line_no"]


def runs_of(lists: pa.Array, order: int) -> Iterator[tuple[int, np.ndarray, np.ndarray, np.ndarray, list[str]]]:
    """For each number of words: it, where such runs begin, the keys of their texts, each word's number, the words."""
    flat = lists.flatten()
    if not len(flat):
        return
    ids, known, hashes, size, _ = distinct(flat)
    line = np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy(zero_copy_only=False))
    shift, one = powers(int(size.max()))[size][ids], hashes[ids]
    whole = one
    with np.errstate(over="ignore"):
        for k in range(1, min(order, len(ids)) + 1):
            n = len(ids) - k + 1
            if k > 1:
                whole = whole[:n] * shift[k - 1 :] + one[k - 1 :]
            at = np.flatnonzero(line[:n] == line[k - 1 :])
            yield k, at, whole[at].astype(np.int64), ids, known


def phrase_ways(lines: DataFrame, order: int) -> DataFrame:
    """(key, seg): the most frequent segmentation of each text of up to `order` words; then fewer words, then the smaller string."""

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            same = None
            for k, at, keys, ids, known in runs_of(batch.column(0), order):
                code = ids.astype(np.int64) if same is None else same[: len(ids) - k + 1] * len(known) + ids[k - 1 :]
                same = np.unique(code, return_inverse=True)[1]
                of, first, n = np.unique(same[at], return_index=True, return_counts=True)
                rows = ids[at[first][:, None] + np.arange(k)].tolist()
                segs = pa.array([" ".join([known[w] for w in row]) for row in rows], pa.string())
                yield pa.RecordBatch.from_arrays([pa.array(keys[first]), segs, pa.array(n.astype(np.int64))], names=["key", "seg", "n"])

    found = lines.where(F.size("words") > 0).select("words").mapInArrow(counted, "key long, seg string, n long").repartition("key")
    freq = found.groupBy("key", "seg").agg(F.sum("n").alias("freq"))
    rank = F.struct((-F.col("freq")).alias("f"), F.size(F.split("seg", " ")).alias("n_words"), "seg")
    best = freq.groupBy("key", F.expr("replace(seg, ' ', '')").alias("text")).agg(F.min(rank).alias("b"))
    return best.select("key", F.col("b.seg").alias("seg"))


def ways_of(best: DataFrame) -> DataFrame:
    """(key, seg) of a phrase table (text, seg)."""

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                ids, _, hashes, _, _ = distinct(batch.column(0))
                yield pa.RecordBatch.from_arrays([pa.array(hashes[ids].astype(np.int64)), batch.column(1)], names=["key", "seg"])

    return best.where("text <> ''").select("text", "seg").mapInArrow(keyed, "key long, seg string")


def restored(lines: DataFrame, ways: DataFrame, order: int) -> DataFrame:
    """(doc_id, line_no, words) of lines (settled ones: they are read twice) in the segmentation that `ways` have."""

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(2)
            size = lists.value_lengths().to_numpy(zero_copy_only=False)
            line, first = np.repeat(np.arange(len(lists)), size), np.repeat(np.cumsum(size) - size, size)
            docs, numbers = (batch.column(c).to_numpy(zero_copy_only=False) for c in (0, 1))
            for k, at, keys, _, _ in runs_of(lists, order):
                columns = [docs[line[at]], numbers[line[at]], (at - first[at]).astype(np.int32), np.full(len(at), k, dtype=np.int32), keys]
                yield pa.RecordBatch.from_arrays(list(map(pa.array, columns)), names=[*LINE, "at", "k", "key"])

    def settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cut = [restored_line(w, h, order) if h else w for w, h in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist())]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(cut, pa.list_(pa.string()))], names=[*LINE, "words"])

    types = {f.name: f.dataType.simpleString() for f in lines.schema}
    line = ", ".join(f"{c} {types[c]}" for c in LINE)
    lines = lines.where("words is not null").select(*LINE, "words")
    runs = lines.mapInArrow(keyed, f"{line}, at int, k int, key long")
    met = runs.join(ways, "key").where("k > 1 or instr(seg, ' ') > 0")  # a word as it is closes nothing: the last pass
    hits = met.groupBy(*LINE).agg(F.collect_list(F.struct("at", "k", "seg")).alias("hits"))
    return lines.join(hits, LINE, "left").select(*LINE, "words", "hits").mapInArrow(settle, f"{line}, words array<string>")


def restored_line(words: list[str], hits: list[dict], order: int) -> list[str]:
    """Passes over runs of order..1 words, leftmost first; a run that has a hit is closed."""
    by: dict[int, list] = {}
    for h in hits:
        by.setdefault(h["k"], []).append((h["at"], h["seg"]))
    free, put = [True] * len(words), {}
    for k in range(order, 0, -1):
        for at, seg in sorted(by.get(k, ())):
            if all(free[at : at + k]) and seg.replace(" ", "") == "".join(words[at : at + k]):
                free[at : at + k] = [False] * k
                put[at] = seg.split(" "), k
    out, at = [], 0
    while at < len(words):
        cut, k = put.get(at, ([words[at]], 1))
        out += cut
        at += k
    return out
