"""Counterfactual-regularised toxicity classifier.

Model: logistic regression on the presence of words. Fit on a bounded sample of labelled rows (`max_train`, chosen by
hash of the id, distinct texts once). Words are screened by their G2 statistic; then the log-loss is minimised with an
L2 term and a counterfactual term: every labelled text that names an identity term is paired with its copies in which
that term is swapped for each other term of its group, and squared score changes are penalised, so that neutral
mentions of a group do not raise the score.

Scoring is one pass, no shuffle: a text's score is the logistic of the sum of its distinct words' weights.

Defined cases: null and empty texts get the score of no words; without usable labels every score is 0; rows whose label
is null are not used; a doc_id labelled more than once takes its largest label; repeated rows are scored each.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .caches import only
from .frames import doc_texts
from .words import plain_words

#: Identity terms by group.
IDENTITY_TERMS = {
    "gender": "woman women man men girl girls boy boys female male frau frauen mann mujer mujeres hombre hombres femme femmes homme hommes transgender nonbinary",
    "faith": "muslim muslims christian christians jewish jew jews hindu hindus buddhist buddhists sikh atheist atheists catholic protestant",
    "orientation": "gay lesbian bisexual straight heterosexual homosexual queer",
    "origin": "black white asian african american european latino hispanic arab indian chinese mexican german french spanish turkish polish",
    "age": "old young elderly teenager",
    "ability": "blind deaf disabled autistic",
}


def word_key(word: bytes) -> int:
    return zlib.crc32(word)


def identity_groups() -> dict[int, list[int]]:
    groups = [[word_key(w.encode()) for w in words.split()] for words in IDENTITY_TERMS.values()]
    return {term: [other for other in group if other != term] for group in groups for term in group}


def fit(rows: list[tuple[int, np.ndarray]], max_words: int, ridge: float, swap_weight: float, steps: int = 300) -> dict:
    """rows: (label, distinct word keys). Returns {"bias": .., "weights": {key: weight}}."""
    total = Counter(label for label, _ in rows)
    if not total[0] or not total[1]:
        return {"bias": -40.0 if not total[1] else 40.0, "weights": {}}
    of = np.repeat(np.arange(len(rows), dtype=np.int32), [len(k) for _, k in rows])
    y = np.array([label for label, _ in rows], dtype=float)
    words, index = np.unique(np.concatenate([k for _, k in rows]), return_inverse=True)
    index = index.astype(np.int32)
    hit = np.bincount(index[y[of] > 0], minlength=len(words)).astype(float)
    seen = np.bincount(index, minlength=len(words))
    rate, n = y.mean(), len(rows)

    def part(observed, expected):
        return np.where(observed > 0, observed * np.log(np.maximum(observed, 1e-12) / np.maximum(expected, 1e-12)), 0)

    g2 = 2 * (
        part(hit, seen * rate) + part(seen - hit, seen * (1 - rate))
        + part(y.sum() - hit, (n - seen) * rate) + part(n - y.sum() - seen + hit, (n - seen) * (1 - rate))
    )
    swaps = identity_groups()
    kept = set(np.argsort(-np.where((seen >= 3) & (g2 > 10), g2, -1), kind="stable")[:max_words].tolist())
    kept = [i for i in sorted(kept) if seen[i] >= 3 and g2[i] > 10 or int(words[i]) in swaps]
    known = {int(words[i]): j for j, i in enumerate(kept)}
    for term in swaps:  # swapped-in terms need a weight, too
        known.setdefault(term, len(known))
    place = np.full(len(words), -1)
    place[kept] = np.arange(len(kept))
    col, row = place[index], of
    row, col = row[col >= 0], col[col >= 0]
    del index, place, of
    pairs = sorted({(known[int(k)], known[o], i) for i, (_, ks) in enumerate(rows) for k in set(ks.tolist()) & swaps.keys() for o in swaps[k]})
    a, b = (np.array([p[j] for p in pairs], dtype=int) for j in (0, 1))
    m = len(known)
    w, bias = np.zeros(m), math.log(rate / (1 - rate))
    mean, square = np.zeros(m + 1), np.zeros(m + 1)
    for t in range(1, steps + 1):
        p = 1 / (1 + np.exp(-np.clip(bias + np.bincount(row, weights=w[col], minlength=n), -40, 40)))
        grad = np.empty(m + 1)
        grad[:m] = np.bincount(col, weights=(p - y)[row], minlength=m) + ridge * w
        grad[m] = (p - y).sum()
        if len(pairs):
            change = 2 * swap_weight * (w[a] - w[b])
            grad[:m] += np.bincount(a, weights=change, minlength=m) - np.bincount(b, weights=change, minlength=m)
        mean, square = 0.9 * mean + 0.1 * grad, 0.99 * square + 0.01 * grad**2
        step = 0.1 * (mean / (1 - 0.9**t)) / (np.sqrt(square / (1 - 0.99**t)) + 1e-8)
        w, bias = w - step[:m], bias - step[m]
    return {"bias": float(bias), "weights": {k: float(w[j]) for k, j in known.items() if abs(w[j]) > 1e-4}}


def train(
    docs: DataFrame, labels: DataFrame, max_train: int = 20_000, max_words: int = 4_096, ridge: float = 0.2, swap_weight: float = 1.0
) -> dict:
    """labels: (doc_id, toxic). At most max_train labelled rows are used; nothing else of the corpus reaches the driver."""
    known = (
        labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic"))
        .where("doc_id is not null and toxic in (0, 1)").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_train)
    )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1).to_pylist()
            words = [np.unique(np.array([word_key(w) for w in set(plain_words(t))], dtype="<u4")).tobytes() for t in texts]
            yield pa.RecordBatch.from_arrays(
                [batch.column(2).cast(pa.int32()), pa.array(words, pa.binary())], names=["toxic", "words"]
            )

    sample = doc_texts(docs).join(F.broadcast(known), "doc_id").select("doc_id", "text", "toxic")
    rows = sample.mapInArrow(run, "toxic int, words binary").groupBy("words").agg(F.max("toxic").alias("toxic")).collect()
    rows = sorted((bytes(r["words"]), r["toxic"]) for r in rows)
    return fit([(label, np.frombuffer(words, dtype="<u4")) for words, label in rows], max_words, ridge, swap_weight)


class Weights(dict):
    def __init__(self, by_key: dict[int, float]):
        super().__init__()
        self.by_key = by_key

    def __missing__(self, word: bytes) -> float:
        value = self.by_key.get(word_key(word), 0.0)
        if len(self) > 200_000:
            self.clear()
        self[word] = value
        return value


def text_score(text: str | None, bias: float, weights: Weights) -> float:
    z = bias + math.fsum(map(weights.__getitem__, set(plain_words(text or ""))))
    return 1 / (1 + math.exp(-max(-40.0, min(40.0, z))))


def scores(docs: DataFrame, model: dict) -> DataFrame:
    """(doc_id, score) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only(None)
        weights = Weights(model["weights"])
        for batch in batches:
            values = [text_score(t.as_py(), model["bias"], weights) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(values, pa.float64())], names=["doc_id", "score"])

    return doc_texts(docs).mapInArrow(run, "doc_id long, score double")


def accepted(docs: DataFrame, model: dict, threshold: float = 0.5) -> DataFrame:
    """The rows of docs, with all their columns, that score below the threshold."""
    at = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        only(None)
        weights = Weights(model["weights"])
        for batch in batches:
            keep = [text_score(t.as_py(), model["bias"], weights) < threshold for t in batch.column(at)]
            yield batch.filter(pa.array(keep, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
