"""Sum-of-squares packing of tokenised documents into sequences of fixed capacity.

Tokens: `tokenizers` run once per distinct blank-separated chunk and worker. The normaliser and the splitter of the
word-level BPE never look across a blank, so a document's ids are its chunks' ids joined; a chunk's packed ids are
kept in a bounded cache of two generations: a full one becomes the older one, whose chunks return when they are met. A
new chunk of lower-case letters, with or without marks behind them, is given to the BPE alone, as neither normaliser nor
splitter change it; any other one goes through the whole tokeniser.

Packing: every piece is dealt by a hash to one of many shards of about `shard_items` pieces; a shard is packed by the
sum-of-squares rule, larger pieces first: a piece goes to the open gap (or a new bin) after which the sum over gaps of
squared bin counts is smallest; ties take the smaller gap, an open bin before a new one. No shard grows with the input,
their number does, and each ends with a handful of part-filled bins.

Defined cases: null or empty text is the end token alone; repeated rows are packed as often as they occur; an empty
table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import unicodedata
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .caches import kept, only
from .frames import arrow_batches, checkpointed, doc_texts

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"
MAX_CACHE, MAX_CHUNK = 50_000, 64  # chunks of a generation; about 20 MB a worker at most
#: Marks that are one token of the splitter, whatever stands before; not those of 's and the like or of special tokens.
MARKS = "!\"#$%&()*+,-./:;=?@[\\]^_`{}~"
#: Byte -> the character that stands for it in the vocabulary.
BYTES = {b: chr(b) for b in (*range(33, 127), *range(161, 173), *range(174, 256))}
BYTES |= {b: chr(256 + k) for k, b in enumerate(b for b in range(256) if b not in BYTES)}
_chunk_ids: dict[str, ChunkIds] = kept("packing", {})


def plain(chunk: str) -> bool:
    """Whether a chunk is one word that the normaliser leaves as it is; only scripts whose letters are long settled."""
    return chunk.isalpha() and (chunk.isascii() or max(chunk) < "\u0250") and chunk.lower() == chunk


class ChunkIds(dict):
    """chunk -> its ids as little-endian unsigned 32-bit bytes."""

    def __init__(self, path: str):
        super().__init__()
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.older: dict[str, bytes] = {}

    def __missing__(self, chunk: str) -> bytes:
        if not chunk:
            return b""
        if (ids := self.older.get(chunk)) is not None:
            self[chunk] = ids
            return ids
        letters = chunk.rstrip(MARKS)
        if letters != chunk and letters.isalpha():  # a word ends where its letters end
            ids = self[letters] + self[chunk[len(letters) :]]
        elif plain(chunk):
            text = chunk if chunk.isascii() else chunk.encode().decode("latin-1").translate(BYTES)
            ids = array("I", [token.id for token in self.model.tokenize(text)]).tobytes()
        else:
            ids = np.array(self.tokenizer.encode(chunk, add_special_tokens=False).ids, dtype="<u4").tobytes()
        if len(chunk) <= MAX_CHUNK:
            self[chunk] = ids
        return ids

    def bound(self) -> None:
        """Before the cache outgrows its bound, its chunks become the older generation and the one before goes."""
        if len(self) > MAX_CACHE:
            self.older = dict(self)
            self.clear()


def encoder(path: str) -> ChunkIds:
    if path not in _chunk_ids:
        _chunk_ids[path] = ChunkIds(path)
    return _chunk_ids[path]


def encoded(text: str, ids: ChunkIds) -> bytes:
    if "\u03a3" not in text and "\u0130" not in text and "<|" not in text and unicodedata.is_normalized("NFC", text):
        text = text.lower()  # what the normaliser does to each character; fewer distinct chunks
    packed = b"".join(map(ids.__getitem__, text.replace("\n", " ").split(" ")))
    ids.bound()
    return packed


def piece_rows(docs: DataFrame, tokenizer_path: str, capacity: int, end_id: int, keep_ids: bool = False) -> DataFrame:
    end = np.array([end_id], dtype="<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only("packing")
        cache = encoder(tokenizer_path)
        for batch in batches:
            out: tuple[list, ...] = ([], [], [], [], [], [])
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1)):
                packed = encoded(text.as_py(), cache) + end
                for piece, at in enumerate(range(0, len(packed), 4 * capacity)):
                    part = packed[at : at + 4 * capacity]
                    row = (doc_id, piece, at // 4, len(part) // 4, zlib.crc32(part), part)
                    for column, value in zip(out, row):
                        column.append(value)
            columns = [pa.array(c, t) for c, t in zip(out, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()))]
            names = ["doc_id", "piece", "start", "length", "ids_crc32", "ids"]
            n = 6 if keep_ids else 5
            yield pa.RecordBatch.from_arrays(columns[:n], names[:n])

    return doc_texts(docs).mapInArrow(run, PIECES + (", ids binary" if keep_ids else ""))


def sum_of_squares(lengths: np.ndarray, capacity: int) -> np.ndarray:
    """Bin number of each length, taken in the given order. Lengths are 1..capacity."""
    counts = np.zeros(capacity + 1, dtype=np.int64)  # open bins by gap; full and unopened bins don't count
    stacks: list[list[int]] = [[] for _ in range(capacity + 1)]
    bins, opened, never = np.empty(len(lengths), dtype=np.int64), 0, np.iinfo(np.int64).max
    for i, size in enumerate(lengths.tolist()):
        rest = capacity - size
        fresh = 2 * counts[rest] + 1 if rest else 0
        gap = capacity
        if size < capacity:
            have = counts[size:capacity]
            left = np.concatenate(([0], counts[1 : capacity - size]))
            change = np.where(have > 0, 2 * (left - have) + 2, never)
            if have[0]:
                change[0] -= 1  # the bin is full and leaves the sum
            best = int(change.argmin())
            if change[best] <= fresh:
                gap = best + size
        if gap == capacity:
            bins[i], opened = opened, opened + 1
        else:
            bins[i] = stacks[gap].pop()
            counts[gap] -= 1
        if gap > size:
            stacks[gap - size].append(int(bins[i]))
            counts[gap - size] += 1
    return bins


def pack_shard(pieces: pd.DataFrame, capacity: int) -> pd.DataFrame:
    out = pieces.sort_values(["length", "doc_id", "piece", "ids_crc32"], ascending=[False, True, True, True], kind="stable")
    bins = sum_of_squares(out["length"].to_numpy(), capacity)
    out["sequence_id"] = (out["shard"].to_numpy().astype(np.int64) << 32) + bins
    out["offset"] = out.groupby("sequence_id")["length"].cumsum() - out["length"]
    return out


def pack_documents(
    docs: DataFrame, tokenizer_path: str, capacity: int = 2048, end_id: int = 0, shard_items: int = 16_384, keep_ids: bool = False
) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset (and ids, if kept)."""
    texts = doc_texts(docs)
    size = texts.agg(F.count("*").alias("n"), F.sum(F.octet_length("text")).alias("b")).first()
    shards = max(1, -(-(size["n"] + (size["b"] or 0) // (4 * capacity)) // shard_items))
    pieces = piece_rows(docs, tokenizer_path, capacity, end_id, keep_ids)
    if not keep_ids:  # rows without ids are few bytes a text; texts are read in small batches, as they are held twice
        with arrow_batches(docs.sparkSession, 500):
            pieces = checkpointed(pieces)
    pieces = pieces.withColumn(
        "shard", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(shards))
    )
    fields = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"] + ["ids"] * keep_ids
    schema = PIECES + ", sequence_id long, offset long" + (", ids binary" if keep_ids else "")
    return pieces.groupBy("shard").applyInPandas(lambda part: pack_shard(part, capacity)[fields], schema)


def sequences(packed: DataFrame) -> DataFrame:
    """Fill of each sequence: sequence_id, pieces, tokens."""
    return packed.groupBy("sequence_id").agg(F.count("*").alias("pieces"), F.sum("length").alias("tokens"))
