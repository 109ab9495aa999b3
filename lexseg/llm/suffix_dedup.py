"""Exact removal of repeated byte strings by a sparse suffix array.

Every string of `width` bytes picks the same one of its suffixes wherever it stands: the one whose first `gram` bytes hash
lowest (leftmost of equals). Only those sampled suffixes, about one in 85, are sorted. Two equal strings then have
sampled suffixes that agree on their leading token, the `gram` bytes, and with the bytes before them agree on the whole.

1. A string of `width` bytes around a sampled suffix holds all of one of its two sides: the (width + gram) / 2 bytes that
   end with the leading token, or the as many that begin with it. Both sides of all sampled suffixes are counted over all
   documents; suffixes of which neither side is met twice leave. A bitmap of bounded size says which stay.
2. The others travel with their surroundings (`width - gram` bytes before, `width` after); equal surroundings are
   counted in each task before they travel, so copies cost a task one row. They are written once and read from there.
3. Sampled splitters range-partition the suffixes by leading token (repartitionByRange), which never parts equal
   tokens, so that no comparison crosses a bucket's edge; buckets are sorted and their strings around each sampled
   suffix compared, column by column. A token with more than `most` surroundings never meets in a task: its strings are
   compared by a distributed aggregation instead.
4. Each repeat gives an interval; a document's intervals are joined with its text and removed.

Strings are compared by 64-bit polynomial hashes within a token of equal bytes, surroundings by 128-bit hashes.

Defined cases: null text is empty; texts shorter than `width` bytes are kept whole; repeated rows repeat all their
strings; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .frames import checkpointed, doc_texts, release, written
from .kernels import counted, groups, mixed
from .linking import bitmap_of
from .linking import marked as has_bit

SEGMENT = 1 << 18
_BYTES = mixed(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
_BASE = np.uint64(0x9E3779B97F4A7C17)
_FACTORS = [np.uint64(pow(0x9E3779B97F4A7C17, 2 * k + 1, 1 << 64)) for k in range(8)]
RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
OCCURRENCE = "ctx binary, doc_id long, text_key long, pos long"


def gram_hashes(data: np.ndarray, gram: int) -> np.ndarray:
    """Hash of the `gram` bytes from each position on; gram is a power of two."""
    out, step = _BYTES[data], 1
    for factor in _FACTORS[: gram.bit_length() - 1]:
        out = out[: len(out) - step] * factor + out[step:]
        step *= 2
    return mixed(out)


def window_low(values: np.ndarray, size: int) -> np.ndarray:
    """Smallest of each `size` neighbouring values."""
    step = 1
    while 2 * step <= size:
        values = np.minimum(values[: len(values) - step], values[step:])
        step *= 2
    rest = size - step
    return np.minimum(values[: len(values) - rest], values[rest:]) if rest else values


def sampled(data: np.ndarray, units: np.ndarray, width: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions of the sampled suffixes of all units, and the hash of their leading token."""
    places, hashes, low_bits = [], [], np.uint64((1 << 20) - 1)
    for at in range(0, max(0, len(data) - width + 1), SEGMENT):
        to = min(len(data) - width + 1, at + SEGMENT)  # strings that begin in at..to-1
        value = gram_hashes(data[at : to + width - 1], gram)
        ranked = (value & ~low_bits) | np.arange(len(value), dtype=np.uint64)
        low = (window_low(ranked, width - gram + 1) & low_bits).astype(np.int64)
        fits = np.ones(to - at + 1, dtype=np.int64)
        ends = units[1:]
        # a string that begins less than width before a unit's end would cross it
        first = np.clip(np.maximum(ends - width + 1, units[:-1]) - at, 0, to - at)
        last = np.clip(ends - at, 0, to - at)
        cover = np.zeros(to - at + 1, dtype=np.int64)
        np.add.at(cover, first, 1)
        np.add.at(cover, last, -1)
        fits = np.cumsum(cover)[: to - at] == 0
        mine = low[fits]
        if len(mine):
            mine = mine[np.concatenate(([True], mine[1:] != mine[:-1]))]
            places.append(mine + at)
            hashes.append(value[mine])
    if not places:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.uint64)
    place, value = np.concatenate(places), np.concatenate(hashes)
    new = np.concatenate(([True], place[1:] != place[:-1]))
    return place[new], value[new]


def side_hashes(data: np.ndarray, units: np.ndarray, place: np.ndarray, width: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the two sides of the suffixes at these places, a column each, and whether a text has that side."""
    half = (width - gram) // 2
    owner = np.searchsorted(units, place, "right") - 1
    hashes, there = np.zeros((len(place), 2), dtype=np.uint64), np.zeros((len(place), 2), dtype=bool)
    for side, (begin, size) in enumerate(((place - half, half + gram), (place, width - half))):
        there[:, side] = (begin >= units[owner]) & (begin + size <= units[owner + 1])
        rows = np.flatnonzero(there[:, side])
        for at in range(0, len(rows), 8192):
            part = rows[at : at + 8192]
            whole = np.zeros((len(part), -(-size // 8) * 8), dtype=np.uint8)
            whole[:, :size] = np.lib.stride_tricks.sliding_window_view(data, size)[begin[part]]
            words = whole.view("<u8").astype(np.uint64)
            keys = np.arange(side * 1024 + 1, side * 1024 + 1 + words.shape[1], dtype=np.uint64) * _BASE
            hashes[part, side] = mixed(mixed(words + mixed(keys)).sum(axis=1, dtype=np.uint64))
    return hashes, there


def has(bits: np.ndarray, values: np.ndarray) -> np.ndarray:
    """Whether a packed bitmap has the bits of these hashes' leading bits."""
    at = (values >> np.uint64(64 - (8 * len(bits)).bit_length() + 1)).astype(np.int64)
    return (bits[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).astype(bool)


def repeated_sides(texts: DataFrame, width: int, gram: int, buckets: int, bits: int) -> np.ndarray:
    """Packed bitmap, over the leading `bits` bits of side hashes, of those that occur more than once."""
    shift, own_bits = np.uint64(65 - buckets.bit_length()), (1 << bits) // buckets

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0

        def packed() -> pa.RecordBatch:
            values, n = counted(np.concatenate(held))
            edges = np.searchsorted(values >> shift, np.arange(buckets + 1, dtype=np.uint64))
            blobs, more = [], []
            for b in range(buckets):
                part, times = values[edges[b] : edges[b + 1]], n[edges[b] : edges[b + 1]]
                blobs.append(part[times == 1].tobytes())
                more.append(part[times > 1].tobytes())
            return pa.RecordBatch.from_arrays(
                [pa.array(range(buckets), pa.int32()), pa.array(blobs, pa.binary()), pa.array(more, pa.binary())], names=["bucket", "once", "more"]
            )

        for batch in batches:
            for _, data, units, _ in groups(batch.column(1)):
                place, _ = sampled(data, units, width, gram)
                hashes, there = side_hashes(data, units, place, width, gram)
                held.append(hashes[there])
                size += len(held[-1])
                if size > 2_000_000:
                    yield packed()
                    held, size = [], 0
        if size:
            yield packed()

    def merge(part: pd.DataFrame) -> pd.DataFrame:
        once = np.frombuffer(b"".join(part["once"]), dtype="<u8")
        more = np.frombuffer(b"".join(part["more"]), dtype="<u8")
        values, n = counted(np.concatenate((once, more, more)))
        marks = np.zeros(own_bits, dtype=bool)
        marks[((values[n > 1] >> np.uint64(64 - bits)) % np.uint64(own_bits)).astype(np.int64)] = True
        return pd.DataFrame({"bucket": part["bucket"].iloc[:1], "bits": [np.packbits(marks).tobytes()]})

    tallied = texts.mapInArrow(count, "bucket int, once binary, more binary").groupBy("bucket").applyInPandas(merge, "bucket int, bits binary")
    out = np.zeros((1 << bits) // 8, dtype=np.uint8)
    for row in tallied.toLocalIterator():
        at = row["bucket"] * own_bits // 8
        out[at : at + own_bits // 8] = np.frombuffer(bytes(row["bits"]), dtype=np.uint8)
    release(texts.sparkSession.sparkContext)
    return out


def text_key(text: bytes) -> int:
    return int(np.uint64(xxhash.xxh3_64_intdigest(text)).astype(np.int64))


def sampled_rows(batches: Iterator[pa.RecordBatch], bits: np.ndarray, width: int, gram: int) -> Iterator[tuple]:
    """(doc_id, bytes of a group of texts, start and end of the text, place of the suffix, ctx, before, after) where the bitmap has one of its sides."""
    for batch in batches:
        ids = batch.column(0).to_pylist()
        for row, data, units, _ in groups(batch.column(1)):
            place, _ = sampled(data, units, width, gram)
            hashes, there = side_hashes(data, units, place, width, gram)
            place = place[(has(bits, hashes) & there).any(axis=1)]
            owner = np.searchsorted(units, place, "right") - 1
            raw = data.tobytes()
            for p, o, a, b in zip(place.tolist(), owner.tolist(), units[owner].tolist(), units[owner + 1].tolist()):
                before, after = raw[max(a, p - width + gram) : p], raw[p : min(b, p + width)]
                name = xxhash.xxh3_128_digest(bytes([len(before)]) + before + after)
                yield ids[row + o], raw, a, b, p, name, before, after


def surroundings(texts: DataFrame, bitmap, width: int, gram: int) -> DataFrame:
    """(ctx, before, after, n): how often a task met each, in parts of bounded size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met: dict[bytes, list] = {}

        def packed() -> Iterator[pa.RecordBatch]:
            rows = list(met.items())
            met.clear()
            for at in range(0, len(rows), 10_000):
                part = rows[at : at + 10_000]
                arrays = [pa.array([k for k, _ in part], pa.binary())] + [pa.array([v[i] for _, v in part], t) for i, t in ((1, pa.binary()), (2, pa.binary()), (0, pa.int64()))]
                yield pa.RecordBatch.from_arrays(arrays, names=["ctx", "before", "after", "n"])

        for _, _, _, _, _, name, before, after in sampled_rows(batches, bitmap.value, width, gram):
            if name in met:
                met[name][0] += 1
            else:
                met[name] = [1, before, after]
                if len(met) >= 100_000:
                    yield from packed()
        yield from packed()

    return texts.mapInArrow(run, "ctx binary, before binary, after binary, n long")


def occurrences(texts: DataFrame, bitmap, width: int, gram: int) -> DataFrame:
    """(ctx, doc_id, text_key, pos)"""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, last, key = [], None, 0

        def packed() -> pa.RecordBatch:
            columns = list(zip(*rows)) if rows else [()] * 4
            rows.clear()
            types = (pa.binary(), pa.int64(), pa.int64(), pa.int64())
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], names=["ctx", "doc_id", "text_key", "pos"])

        for doc_id, raw, a, b, p, name, _, _ in sampled_rows(batches, bitmap.value, width, gram):
            if last != (id(raw), a):
                last, key, held = (id(raw), a), text_key(raw[a:b]), raw  # noqa: F841  held keeps the id from being used again
            rows.append((name, doc_id, key, p - a))
            if len(rows) >= 20_000:
                yield packed()
        yield packed()

    return texts.mapInArrow(run, OCCURRENCE)


def string_hashes(before: list[bytes], after: list[bytes], width: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of the string that begins l bytes before each suffix, a column for each l, and whether it is there."""
    far = width - gram
    matrix = np.zeros((len(before), far + width), dtype=np.uint8)
    for i, (b, a) in enumerate(zip(before, after)):
        matrix[i, far - len(b) : far] = np.frombuffer(b, dtype=np.uint8)
        matrix[i, far : far + len(a)] = np.frombuffer(a, dtype=np.uint8)
    up = np.cumprod(np.full(far + width, _BASE, dtype=np.uint64), dtype=np.uint64)
    total = np.zeros((len(before), far + width + 1), dtype=np.uint64)
    np.cumsum(_BYTES[matrix] * up, axis=1, dtype=np.uint64, out=total[:, 1:])
    back = np.arange(far + 1)
    hashes = total[:, far - back + width] - total[:, far - back]
    there = (back <= np.array([len(b) for b in before])[:, None]) & (width - back <= np.array([len(a) for a in after])[:, None])
    return hashes, there


def repeats(hashes: np.ndarray, there: np.ndarray) -> np.ndarray:
    """Where a column holds the same string twice or more."""
    out = np.zeros(there.shape, dtype=bool)
    for column in range(there.shape[1]):
        rows = np.flatnonzero(there[:, column])
        if len(rows) > 1:
            own = hashes[rows, column]
            order = np.argsort(own, kind="stable")
            same = own[order][1:] == own[order][:-1]
            out[rows[order], column] = np.concatenate(([False], same)) | np.concatenate((same, [False]))
    return out


def extents(every: DataFrame, width: int, gram: int, most: int, chunk: int = 4096) -> DataFrame:
    """every (ctx, before, after, n) -> (ctx, back, ahead): how far what repeats reaches to both sides of the suffix."""
    token = F.xxhash64(F.substring("after", 1, gram))
    met = every.groupBy(token.alias("token")).agg(F.count("*").alias("rows")).where(F.col("rows") > most).select("token")
    crowds = [r["token"] for r in met.collect()]  # at most 1 / most of the rows
    if not crowds:
        return local_extents(every, width, gram, most, chunk)
    crowded = token.isin(crowds)
    whole = every.where(crowded).groupBy("ctx").agg(F.first("before").alias("before"), F.first("after").alias("after"), F.sum("n").alias("n"))
    return local_extents(every.where(~crowded), width, gram, most, chunk).union(spread_extents(whole, width, gram))


def local_extents(every: DataFrame, width: int, gram: int, most: int, chunk: int) -> DataFrame:
    """(ctx, back, ahead) where no token has more than `most` rows: buckets by leading token, sorted, compared token by token."""

    def compared(rows: list[list]) -> pa.RecordBatch:
        hashes, there = string_hashes([r[1] for r in rows], [r[2] for r in rows], width, gram)
        again = repeats(hashes, there) | (there & (np.array([r[3] for r in rows]) > 1)[:, None])
        some = np.flatnonzero(again.any(axis=1))
        back = again.shape[1] - 1 - again[some, ::-1].argmax(axis=1)
        ahead = width - again[some].argmax(axis=1)
        columns = [pa.array([rows[i][0] for i in some.tolist()], pa.binary()), pa.array(back.astype(np.int32)), pa.array(ahead.astype(np.int32))]
        return pa.RecordBatch.from_arrays(columns, names=["ctx", "back", "ahead"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list] = []  # distinct surroundings: whole tokens but for the last
        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns)):
                if held and row[0] == held[-1][0]:
                    held[-1][3] += row[3]
                    continue
                if len(held) >= chunk and row[2][:gram] != held[-1][2][:gram]:
                    yield compared(held)
                    held = []
                held.append(list(row))
        if held:
            yield compared(held)

    rows = every.select("ctx", "before", "after", "n").repartitionByRange(F.substring("after", 1, gram))
    return rows.sortWithinPartitions("after", "ctx").mapInArrow(run, "ctx binary, back int, ahead int")


def spread_extents(distinct: DataFrame, width: int, gram: int) -> DataFrame:
    """As local_extents, a row for each string: for tokens with too many surroundings for one task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, len(batch), 1024):
                part = batch.slice(at, 1024)
                ctx, before, after, n = (c.to_pylist() for c in part.columns)
                hashes, there = string_hashes(before, after, width, gram)
                rows, columns = np.nonzero(there)
                arrays = [
                    pa.array([ctx[r] for r in rows.tolist()], pa.binary()), pa.array(columns, pa.int32()),
                    pa.array(hashes[rows, columns].view(np.int64)), pa.array(np.array(n, dtype=np.int64)[rows]),
                ]
                yield pa.RecordBatch.from_arrays(arrays, names=["ctx", "back", "string", "n"])

    strings = distinct.select("ctx", "before", "after", "n").mapInArrow(run, "ctx binary, back int, string long, n long")
    seen = strings.groupBy("back", "string").agg(F.sum("n").alias("times")).where("times > 1")
    found = strings.join(seen, ["back", "string"], "left_semi")
    return found.groupBy("ctx").agg(F.max("back").alias("back"), (F.lit(width) - F.min("back")).cast("int").alias("ahead"))


def kept_bytes(text: bytes, starts: np.ndarray, ends: np.ndarray) -> tuple[bytes, int, int]:
    """What is left of text, how many bytes go, and in how many runs."""
    change = np.zeros(len(text) + 1, dtype=np.int64)
    np.add.at(change, starts, 1)
    np.add.at(change, ends, -1)
    gone = np.cumsum(change)[: len(text)] > 0
    runs = int(np.count_nonzero(gone[1:] & ~gone[:-1])) + int(len(gone) > 0 and gone[0])
    return np.frombuffer(text, dtype=np.uint8)[~gone].tobytes(), int(gone.sum()), runs


def repeated_intervals(texts: DataFrame, width: int, gram: int, most: int, chunk: int) -> DataFrame:
    """(doc_id, text_key, starts, ends) of the texts with repeats: byte intervals, not merged."""
    size = texts.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = 512
    while buckets < min(1 << 20, size // 1_000_000_000):
        buckets *= 2
    bits = min(29, max(26, (size // 16).bit_length()))  # 8 to 64 MB
    bitmap = texts.sparkSession.sparkContext.broadcast(repeated_sides(texts, width, gram, buckets, bits))
    with written(surroundings(texts, bitmap, width, gram)) as every:
        found = checkpointed(extents(every, width, gram, most, chunk))
    places = occurrences(texts, bitmap, width, gram).join(found, "ctx")
    interval = F.struct((F.col("pos") - F.col("back")).alias("a"), (F.col("pos") + F.col("ahead")).alias("b"))
    each = places.groupBy("doc_id", "text_key").agg(F.collect_set(interval).alias("intervals"))
    return each.select("doc_id", "text_key", F.col("intervals.a").alias("starts"), F.col("intervals.b").alias("ends"))


def without_repeats(docs: DataFrame, width: int = 200, gram: int = 32, most: int = 50_000, chunk: int = 4096, keep_text: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) of every row, and kept (binary) if asked."""
    texts = doc_texts(docs)
    marks = checkpointed(repeated_intervals(texts, width, gram, most, chunk))
    bitmap = texts.sparkSession.sparkContext.broadcast(bitmap_of(marks.select(F.col("text_key").alias("cls"))))
    schema = RESULT + (", kept binary" if keep_text else "")

    def result(rows: list[tuple]) -> pa.RecordBatch:
        columns = list(zip(*rows)) if rows else [()] * 6
        types = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary())
        names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"]
        n = 5 + keep_text
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns[:n], types)], names[:n])

    def row(doc_id: int, text: bytes, starts=(), ends=()) -> tuple:
        kept, gone, runs = kept_bytes(text, np.array(starts, dtype=np.int64), np.array(ends, dtype=np.int64)) if len(starts) else (text, 0, 0)
        return doc_id, len(text), gone, runs, hashlib.sha256(kept).hexdigest(), kept

    def split(marked: bool):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                ids, keys, texts_, out = batch.column(0).to_pylist(), [], [], []
                for doc_id, text in zip(ids, batch.column(1)):
                    data = text.as_buffer().to_pybytes()
                    key = text_key(data)
                    if has_bit(bitmap.value, key) is not marked:
                        continue
                    if marked:
                        keys.append((doc_id, key))
                        texts_.append(data)
                    else:
                        out.append(row(doc_id, data))
                if marked:
                    columns = list(zip(*keys)) if keys else [(), ()]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int64()), pa.array(texts_, pa.binary())], names=["doc_id", "text_key", "data"]
                    )
                else:
                    yield result(out)

        return run

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, _, data, starts, ends = (batch.column(c) for c in ("doc_id", "text_key", "data", "starts", "ends"))
            yield result([row(i, t.as_py(), s or (), e or ()) for i, t, s, e in zip(ids.to_pylist(), data, starts.to_pylist(), ends.to_pylist())])

    clean = texts.mapInArrow(split(False), schema)
    marked = texts.mapInArrow(split(True), "doc_id long, text_key long, data binary")
    same = marked["doc_id"].eqNullSafe(marks["doc_id"]) & (marked["text_key"] == marks["text_key"])
    joined = marked.join(marks, same, "left").select(marked["doc_id"], marked["text_key"], "data", "starts", "ends")
    return clean.unionByName(joined.mapInArrow(cut, schema))
