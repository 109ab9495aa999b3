"""Language identification of whole, possibly mixed texts.

Training counts, over all usable rows, character 1- to 3-grams of words per language (hashed into a fixed number of
buckets) and letters per language and script. A word's script range narrows its candidate languages to those that write
at least `script_share` of their letters in it; among these its score is the log-likelihood of its n-grams. Viterbi with
a switching penalty labels the words; runs of one label are the spans. The predicted language is the one with most
letters; the score is its share of letters times its mean posterior there.

Most texts hold one language: if no stretch of words gains more than one penalty by leaving the best single language,
the single-label path is optimal and is taken without the recursion; the test is exact.

Defined cases: null texts and texts without letters are `und` with score 0; without training rows every text is `und`;
rows with a null language don't train; ties take the smaller language name; repeated rows are labelled each.
"""

from __future__ import annotations

import re
from bisect import bisect_right
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .kernels import mixed

BUCKETS = 1 << 15
ALNUM = re.compile(r"[^\W\d_]+")
#: First code point of each block of letters, and its script.
SCRIPT_STARTS = [
    (0x0, "latin"), (0x370, "greek"), (0x400, "cyrillic"), (0x530, "armenian"), (0x590, "hebrew"), (0x600, "arabic"),
    (0x900, "devanagari"), (0x980, "indic"), (0xE00, "thai"), (0xE80, "other"), (0x10A0, "georgian"), (0x1100, "hangul"),
    (0x1200, "other"), (0x1E00, "latin"), (0x1F00, "greek"), (0x2000, "latin"), (0x3040, "kana"), (0x3130, "hangul"),
    (0x31F0, "kana"), (0x3400, "han"), (0xA000, "other"), (0xAC00, "hangul"), (0xD7B0, "other"), (0xF900, "han"),
    (0xFB00, "latin"), (0xFB1D, "hebrew"), (0xFB50, "arabic"), (0xFF00, "latin"), (0xFF66, "kana"), (0x10000, "other"), (0x20000, "han"),
]
_STARTS = [start for start, _ in SCRIPT_STARTS]


def letter_words(text: str) -> list[str]:
    """Maximal runs of letters; the pattern also takes number signs such as ½, which the rare second step cuts out."""
    words = ALNUM.findall(text.lower())
    if all(map(str.isalpha, words)):
        return words
    return [w for word in words for w in "".join([c if c.isalpha() else " " for c in word]).split()]


def script_of(word: str) -> str:
    return SCRIPT_STARTS[bisect_right(_STARTS, ord(word[0])) - 1][1]


def gram_buckets(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of the 1- to 3-grams of all words, their ends marked, and the number of the word each comes from."""
    sizes = np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 2
    codes = np.frombuffer("".join([f"^{w}$" for w in words]).encode("utf-32-le", "surrogatepass"), dtype="<u4").astype(np.uint64)
    of = np.repeat(np.arange(len(words)), sizes)
    value, buckets, owners = np.zeros(len(codes), dtype=np.uint64), [], []
    with np.errstate(over="ignore"):
        for n in range(1, 4):
            value = value[: len(codes) - n + 1] * np.uint64(0x100000001B3) + codes[n - 1 :] + np.uint64(n)
            whole = of[: len(codes) - n + 1] == of[n - 1 :]
            buckets.append((mixed(value[whole]) % np.uint64(BUCKETS)).astype(np.int64))
            owners.append(of[: len(codes) - n + 1][whole])
    return np.concatenate(buckets), np.concatenate(owners)


def training_counts(rows: DataFrame) -> DataFrame:
    """rows (text, lang) -> (lang, feature, n): n-gram buckets, and letters by script as 's:<script>'. Partial sums per task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        grams: dict[str, np.ndarray] = defaultdict(lambda: np.zeros(BUCKETS, dtype=np.int64))
        scripts: Counter = Counter()
        for batch in batches:
            words: dict[str, Counter] = defaultdict(Counter)
            for text, lang in zip(batch.column(0), batch.column(1).to_pylist()):
                words[lang].update(letter_words(text.as_py()))
            for lang, seen in words.items():
                if seen:
                    buckets, owners = gram_buckets(list(seen))
                    times = np.fromiter(seen.values(), dtype=float, count=len(seen))[owners]
                    grams[lang] += np.bincount(buckets, weights=times, minlength=BUCKETS).astype(np.int64)
                for w, n in seen.items():
                    scripts[lang, script_of(w)] += n * len(w)
        out = [(lang, str(b), n) for lang, counts in grams.items() for b, n in enumerate(counts.tolist()) if n]
        out += [(lang, f"s:{script}", n) for (lang, script), n in scripts.items()]
        columns = list(zip(*out)) if out else [(), (), ()]
        yield pa.RecordBatch.from_arrays(
            [pa.array(columns[0], pa.string()), pa.array(columns[1], pa.string()), pa.array(columns[2], pa.int64())],
            names=["lang", "feature", "n"],
        )

    return rows.mapInArrow(run, "lang string, feature string, n long").groupBy("lang", "feature").agg(F.sum("n").alias("n"))


def train(docs: DataFrame, script_share: float = 0.02, smooth: float = 0.5) -> dict:
    """docs: (text, lang) training rows. The model has languages x buckets numbers, whatever the corpus size."""
    rows = docs.select(F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    counts = training_counts(rows.where("text is not null and lang is not null")).collect()
    langs = sorted({r["lang"] for r in counts})
    place = {lang: i for i, lang in enumerate(langs)}
    grams, scripts = np.full((BUCKETS, len(langs)), smooth), defaultdict(lambda: np.zeros(len(langs)))
    for r in counts:
        if r["feature"].startswith("s:"):
            scripts[r["feature"][2:]][place[r["lang"]]] += r["n"]
        else:
            grams[int(r["feature"]), place[r["lang"]]] += r["n"]
    letters = sum(scripts.values(), np.zeros(len(langs)))
    allowed = {s: v >= script_share * np.maximum(letters, 1) for s, v in scripts.items()}
    logs = np.log(grams / grams.sum(axis=0)) if langs else grams
    return {"langs": langs, "logs": (logs / 2).astype(np.float32), "allowed": {s: a for s, a in allowed.items() if a.any()}}


class WordScores:
    """Scores of words in each language, relative to the best: 0 throughout for unknown scripts. Kept, up to a number of words."""

    def __init__(self, model: dict, most: int = 400_000):
        self.model, self.size, self.most = model, len(model["langs"]), most
        self.place: dict[str, int] = {}
        self.rows = np.zeros((0, self.size), dtype=np.float32)
        self.scripts = {s: np.where(a, 0.0, -1e9) for s, a in model["allowed"].items()}

    def learn(self, texts: list[list[str]]) -> None:
        """Make room for all words of these texts."""
        if len(self.place) > self.most:
            self.place, self.rows = {}, self.rows[:0]
        new = list(set().union(*texts) - self.place.keys())
        if not new:
            return
        buckets, owners = gram_buckets(new)
        logs = self.model["logs"]
        score = np.stack([np.bincount(owners, weights=logs[buckets, k], minlength=len(new)) for k in range(self.size)], axis=1)
        nowhere = np.full(self.size, np.nan)
        score += np.array([self.scripts.get(script_of(w), nowhere) for w in new])
        score = np.nan_to_num(np.maximum(score - score.max(axis=1, keepdims=True), -40), nan=0.0).astype(np.float32)
        self.place.update(zip(new, range(len(self.rows), len(self.rows) + len(new))))
        self.rows = np.concatenate([self.rows, score])

    def of(self, words: list[str]) -> np.ndarray:
        return self.rows[np.fromiter(map(self.place.__getitem__, words), dtype=np.int64, count=len(words))]


def best_labels(score: np.ndarray, penalty: float) -> np.ndarray:
    """Viterbi labels of words x languages scores; a change of label costs the penalty."""
    best = int(score.sum(axis=0).argmax())
    if score.shape[1] == 1:
        return np.zeros(len(score), dtype=int)
    other = score.copy()
    other[:, best] = -np.inf
    run = np.cumsum(other.max(axis=1) - score[:, best], dtype=float)
    if (run - np.minimum(np.minimum.accumulate(np.concatenate(([0.0], run[:-1]))), run)).max() <= penalty:
        return np.full(len(score), best)
    came, now = [], score[0].tolist()
    for row in score[1:].tolist():  # the best label before each word, and which labels are entered from it
        high = max(now)
        top = now.index(high)
        high -= penalty
        came.append((top, [x < high for x in now]))
        now = [(x if x >= high else high) + s for x, s in zip(now, row)]
    label = now.index(max(now))
    labels = [label]
    for top, entered in reversed(came):
        if entered[label]:
            label = top
        labels.append(label)
    return np.array(labels[::-1])


def labelled(texts: list[str | None], scores: WordScores, penalty: float) -> Iterator[tuple[list[str], np.ndarray, np.ndarray] | None]:
    """(words, scores, labels) of each text, None where there is nothing to label."""
    for start in range(0, len(texts), 256):
        found = [letter_words(t or "") for t in texts[start : start + 256]]
        if scores.size:
            scores.learn(found)
        for words in found:
            rows = scores.of(words) if words and scores.size else None
            yield None if rows is None else (words, rows, best_labels(rows, penalty))


def predicted(found: tuple | None, langs: list[str]) -> tuple[str, float]:
    if found is None:
        return "und", 0.0
    words, rows, labels = found
    size = np.fromiter(map(len, words), dtype=float, count=len(words))
    letters = np.bincount(labels, weights=size, minlength=len(langs))
    top = int(letters.argmax())
    mine = labels == top
    odds = np.exp(rows[mine])
    sure = float((size[mine] * odds[:, top] / odds.sum(axis=1)).sum() / letters[top])
    return langs[top], min(1.0, float(letters[top] / letters.sum()) * sure)


def predictions(docs: DataFrame, model: dict, penalty: float = 15.0) -> DataFrame:
    """(doc_id, lang_pred, score) of every row of docs (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scores = WordScores(model)
        for batch in batches:
            out = [predicted(found, model["langs"]) for found in labelled(batch.column(1).to_pylist(), scores, penalty)]
            langs, values = zip(*out) if out else ((), ())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(langs, pa.string()), pa.array(values, pa.float64())], names=["doc_id", "lang_pred", "score"]
            )

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, lang_pred string, score double")


def spans(docs: DataFrame, model: dict, penalty: float = 15.0) -> DataFrame:
    """(doc_id, span, first_word, n_words, lang) of every maximal run of one label, in words of the text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scores = WordScores(model)
        for batch in batches:
            out = []
            for doc_id, found in zip(batch.column(0).to_pylist(), labelled(batch.column(1).to_pylist(), scores, penalty)):
                if found is not None:
                    labels = found[2]
                    starts = np.concatenate(([0], np.flatnonzero(np.diff(labels)) + 1, [len(labels)])).tolist()
                    out += [(doc_id, k, a, b - a, model["langs"][labels[a]]) for k, (a, b) in enumerate(zip(starts, starts[1:]))]
            columns = list(zip(*out)) if out else [()] * 5
            types = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.string())
            names = ["doc_id", "span", "first_word", "n_words", "lang"]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], names)

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, "doc_id long, span int, first_word long, n_words long, lang string")
