"""Recall, precision, F and recall on words in and out of the training vocabulary, by exact spans."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .repair import merged_words

KEY = ["doc_id", "line_no", "c_start", "c_end"]


def ratio(a: Column, b: Column) -> Column:
    return F.when(b > 0, a / b)


def judged(gold: DataFrame, system: DataFrame, train_words: DataFrame) -> DataFrame:
    """Spans (doc_id, line_no, c_start, c_end, word) of gold and system -> one row each with in_gold, in_sys, known."""
    both = gold.select(*KEY, F.col("word"), F.lit(1).alias("in_gold")).join(system.select(*KEY, F.lit(1).alias("in_sys")), KEY, "full")
    vocabulary = train_words.select("word", F.lit(1).alias("known")).distinct()
    return both.join(vocabulary, "word", "left").select(*KEY, *[F.coalesce(c, F.lit(0)).alias(c) for c in ("in_gold", "in_sys", "known")])


def totals(*by: str):
    hit = F.col("in_gold") * F.col("in_sys")
    return [
        F.sum("in_gold").alias("n_gold"), F.sum("in_sys").alias("n_sys"), F.sum(hit).alias("n_hit"),
        F.sum(F.col("in_gold") * (1 - F.col("known"))).alias("n_oov"), F.sum(hit * (1 - F.col("known"))).alias("hit_oov"),
    ]


def measures(counted: DataFrame) -> DataFrame:
    recall, precision = ratio(F.col("n_hit"), F.col("n_gold")), ratio(F.col("n_hit"), F.col("n_sys"))
    return counted.withColumns(
        {
            "recall": recall, "precision": precision, "f": ratio(2 * recall * precision, recall + precision),
            "r_oov": ratio(F.col("hit_oov"), F.col("n_oov")), "r_iv": ratio(F.col("n_hit") - F.col("hit_oov"), F.col("n_gold") - F.col("n_oov")),
            "oov_rate": ratio(F.col("n_oov"), F.col("n_gold")),
        }
    )


def score(gold: DataFrame, system: DataFrame, train_words: DataFrame) -> DataFrame:
    return measures(judged(gold, system, train_words).agg(*totals()))


def cuts_of(words: list[str], settings: dict[int, set[str]]) -> dict[tuple[int, ...], list[str]]:
    """By settings that agree: the words after merging the runs of a setting's letters."""
    widest = set().union(*settings.values())
    fits = [w in widest for w in words]
    if not any(a and b for a, b in zip(fits, fits[1:])):
        return {tuple(settings): words}
    ways: dict[tuple[str, ...], list[int]] = {}
    for k, letters in settings.items():
        ways.setdefault(tuple(merged_words(words, letters)), []).append(k)
    return {tuple(ks): list(cut) for cut, ks in ways.items()}


def score_lines(gold: DataFrame, systems: dict[int, DataFrame], train_words: DataFrame, merged: dict[int, set[str]] | None = None) -> DataFrame:
    """(setting, all measures) of lines (doc_id, line_no, words) of gold and of the systems, a row a setting.

    merged: by setting, the letters whose runs the one system's lines have merged before they are scored. Gold words and
    hits are counted by word, so that only distinct words meet the vocabulary."""
    settings = list(merged or systems)
    parts = gold.where(F.size("words") > 0).select("doc_id", "line_no", F.lit(-1).alias("k"), "words")
    for k, lines in systems.items():
        parts = parts.unionByName(lines.select("doc_id", "line_no", F.lit(k).alias("k"), "words"))
    joined = parts.groupBy("doc_id", "line_no").agg(F.collect_list(F.struct("k", "words")).alias("ways"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            of_gold, of_hits, n_sys = Counter(), {}, Counter()
            for ways in batch.column(0).to_pylist():
                cuts = {w["k"]: w["words"] for w in ways}
                right = cuts.pop(-1, [])
                of_gold.update(right)
                starts, at = {}, 0
                for w in right:
                    starts[at] = w
                    at += len(w)
                by = {(k,): cut for k, cut in cuts.items()} if merged is None else cuts_of(next(iter(cuts.values()), []), merged)
                for ks, cut in by.items():
                    n_sys[ks] += len(cut)
                    at, hits = 0, []
                    for w in cut:
                        if starts.get(at) == w:
                            hits.append(w)
                        at += len(w)
                    of_hits.setdefault(ks, Counter()).update(hits)
            rows = [(-1, w, n) for w, n in of_gold.items()]
            rows += [(k, None, n) for ks, n in n_sys.items() for k in ks]
            rows += [(k, w, n) for ks, found in of_hits.items() for w, n in found.items() for k in ks]
            columns = list(zip(*rows)) or [(), (), ()]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, (pa.int32(), pa.string(), pa.int64()))], names=["setting", "word", "n"])

    by_word = joined.select("ways").mapInArrow(count, "setting int, word string, n long").groupBy("setting", "word").agg(F.sum("n").alias("n"))
    vocabulary = train_words.select("word", F.lit(1).alias("known")).distinct()
    n, is_word = F.col("n"), F.col("word").isNotNull()
    sums = by_word.join(vocabulary, "word", "left").groupBy("setting").agg(
        F.sum(F.when(is_word, n).otherwise(0)).alias("words"),
        F.sum(F.when(is_word & F.col("known").isNull(), n).otherwise(0)).alias("new"),
        F.sum(F.when(is_word, 0).otherwise(n)).alias("all"),
    )
    found = {r["setting"]: r for r in sums.collect()}
    none = {"words": 0, "new": 0, "all": 0}
    g = found.get(-1, none)
    rows = [(k, g["words"], y["all"], y["words"], g["new"], y["new"]) for k in settings for y in [found.get(k, none)]]
    return measures(gold.sparkSession.createDataFrame(rows, "setting int, n_gold long, n_sys long, n_hit long, n_oov long, hit_oov long"))


def score_by(gold: DataFrame, system: DataFrame, train_words: DataFrame, strata: DataFrame, *by: str) -> DataFrame:
    """Scores for every combination of the strata's columns and their totals; strata has one row a doc_id."""
    rows = judged(gold, system, train_words).join(strata, "doc_id", "left")
    return measures(rows.rollup(*by).agg(*totals()))


def crossing(gold: DataFrame, system: DataFrame) -> DataFrame:
    """Pairs of a gold and a system span that overlap and neither holds the other: an overlap range join within lines."""
    g = gold.select("doc_id", "line_no", F.col("c_start").alias("gs"), F.col("c_end").alias("ge"), F.col("word").alias("gold_word"))
    s = system.select("doc_id", "line_no", F.col("c_start").alias("ss"), F.col("c_end").alias("se"), F.col("word").alias("sys_word"))
    pairs = g.join(s, (g["doc_id"] == s["doc_id"]) & (g["line_no"] == s["line_no"]) & (F.col("gs") < F.col("se")) & (F.col("ss") < F.col("ge")))
    inside = ((F.col("gs") <= F.col("ss")) & (F.col("se") <= F.col("ge"))) | ((F.col("ss") <= F.col("gs")) & (F.col("ge") <= F.col("se")))
    return pairs.where(~inside).select(g["doc_id"], g["line_no"], "gs", "ge", "ss", "se", "gold_word", "sys_word")
