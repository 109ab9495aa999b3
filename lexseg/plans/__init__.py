"""Whole runs: a model from training text, segmentation by steps, ladders of steps and dictionaries, tuning."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import core_dev, sentences, spans, tokens, train_test, unspaced
from ..operators import decode, lattice, lexicon, newwords, phrases, repair, scoring
from ..session import settled
from ..sources import corpus

#: Options of the two corpora: phrase order, recognised names split.
OPTIONS = {"de": {"order": 4, "split_family": True}, "en": {"order": 3, "split_family": False}}
#: The ladders' rows, steps and dictionary.
LADDERS = {
    "de": [((1,), "train"), ((1,), "width"), ((1,), "full"), ((1, 2), "full"), ((1, 2, 3), "full"), ((1, 2, 3, 4), "full")],
    "en": [((1,), "train"), ((1,), "full"), ((1, 2), "full"), ((1, 2, 3), "full"), ((1, 2, 3, 4), "full")],
}


@dataclass
class Model:
    lexicons: dict[str, DataFrame]  # (word, n, origin, freq, cost) by dictionary
    total: int
    stats: DataFrame
    suffixes: DataFrame
    ways: DataFrame  # (key, seg) of training texts, by operators/phrases.py
    order: int

    @property
    def unknown(self) -> int:
        """Cost of a character that is no word."""
        return round(1e6 * (math.log(self.total) - math.log(lexicon.FLOOR))) if self.total else 0


#: Rules whose words are whole fragments of prose in any script; runs of digits and letters are not.
RULES = ("before_marker", "enumerations", "after_title", "by_context", "places")


def learn(
    train_lines: DataFrame, test_lines: DataFrame | None, order: int, width: bool = True, suffix_options: dict | None = None,
    rules: tuple[str, ...] = RULES, split: bool = True,
) -> Model:
    """All models of training lines (words); dictionaries train, width and full (with what `rules` recognise in test lines).

    split: recognised names are split into family and given name."""
    counts = settled(lexicon.word_counts(tokens(train_lines)).withColumn("origin", F.lit("train")))
    total = lexicon.total_of(counts)
    n = total.first()["total"] or 0
    dictionaries = {"train": counts}
    dictionaries["width"] = lexicon.width_variants(counts, "case") if width else counts
    if test_lines is not None:
        text = unspaced(test_lines).select(F.col("line").alias("text"))
        found = [newwords.charset_runs(text, "0-9"), newwords.all_rules(text, rules, split)]
        dictionaries["full"] = lexicon.add_words(dictionaries["width"], newwords.recognise(found), "recognised")
    stats = lexicon.char_stats(counts)
    ways = phrases.phrase_ways(train_lines, order)
    costed = {k: lexicon.with_cost(v, total) for k, v in dictionaries.items()}
    return Model(costed, n, stats, lexicon.suffixes(stats, **(suffix_options or {})), ways, order)


def base_lines(lines: DataFrame, model: Model, dictionary: str = "full", method: str = "cheapest") -> DataFrame:
    """Unspaced lines (doc_id, line_no, line) -> (doc_id, line_no, words); each distinct fragment is decoded once."""
    frags = lattice.fragments(lines)
    decoded = decode.segmented_fragments(lattice.distinct_fragments(frags), model.lexicons[dictionary], model.unknown, method)
    parts = frags.join(decoded, "frag").groupBy("doc_id", "line_no")
    ordered = F.array_sort(F.collect_list(F.struct("frag_no", "words")))
    return parts.agg(F.flatten(F.transform(ordered, lambda f: f["words"])).alias("words"))


def base_segment(lines: DataFrame, model: Model, dictionary: str = "full", method: str = "cheapest") -> DataFrame:
    """base_lines as tokens."""
    return tokens(base_lines(lines, model, dictionary, method))


def later_lines(lines: DataFrame, model: Model, steps: tuple[int, ...], threshold: float = 0.85) -> DataFrame:
    """(doc_id, line_no, words) of lines of words after further steps."""
    letters = repair.inword_letters(model.stats, [threshold])[0] if 2 in steps else None
    suffixes = {r["ch"] for r in model.suffixes.collect()} if 3 in steps else None
    if letters is not None or suffixes is not None:
        lines = repair.repaired_lines(lines, letters, suffixes)
    return phrases.restored(settled(lines), model.ways, model.order) if 4 in steps else lines


def segment(lines: DataFrame, model: Model, steps: tuple[int, ...] = (1, 2, 3, 4), dictionary: str = "full", **options) -> DataFrame:
    """Unspaced lines -> tokens after any prefix of the steps."""
    return tokens(later_lines(base_lines(lines, model, dictionary), model, steps, **options))


def splits(spark: SparkSession, sf_dir: str, lang: str, unseen_only: bool = False) -> tuple[DataFrame, DataFrame]:
    """Training and test lines; unseen_only: without test lines that training has, too."""
    train, test = (sentences(d) for d in train_test(corpus(spark, sf_dir, lang)))
    if unseen_only:
        test = test.join(train.select("raw").distinct(), "raw", "left_anti").select(*train.columns)
    return train, test


def ladder(spark: SparkSession, sf_dir: str, lang: str, unseen_only: bool = False) -> DataFrame:
    """(row, steps, dictionary, and all measures): one row per setting."""
    train, test = splits(spark, sf_dir, lang, unseen_only)
    options = OPTIONS[lang]
    return ladder_of(train, test, LADDERS[lang], options["order"], lang == "de", options["split_family"])


def ladder_of(train: DataFrame, test: DataFrame, rows: list, order: int, width: bool, split: bool) -> DataFrame:
    """The ladder of any training and test lines. Each step's tokens are settled once and are the next step's input."""
    model = learn(train, test, order, width=width, split=split)
    if sum(4 in steps for steps, _ in rows) > 1:
        model.ways = settled(model.ways)
    words = model.lexicons["train"].where("origin = 'train'").select("word")
    done: dict[tuple, DataFrame] = {}
    for steps, dictionary in rows:
        for n in range(1, len(steps) + 1):
            if (dictionary, steps[:n]) not in done:
                made = base_lines(unspaced(test), model, dictionary) if n == 1 else later_lines(done[dictionary, steps[: n - 1]], model, steps[n - 1 : n])
                done[dictionary, steps[:n]] = settled(made)
    counted = scoring.score_lines(test, {k: done[dictionary, steps] for k, (steps, dictionary) in enumerate(rows, 1)}, words)
    names = [(k, "-".join(map(str, steps)), dictionary) for k, (steps, dictionary) in enumerate(rows, 1)]
    named = counted.sparkSession.createDataFrame(names, "setting int, steps string, dictionary string")
    return counted.join(named, "setting").withColumn("row", F.col("setting")).select(*counted.columns[1:], "row", "steps", "dictionary")


def matching(spark: SparkSession, sf_dir: str, lang: str, method: str = "forward") -> DataFrame:
    """Measures of longest matching with the training words."""
    train, test = splits(spark, sf_dir, lang)
    model = learn(train, None, 1, width=False)
    system = spans(base_segment(unspaced(test), model, "train", method))
    return scoring.score(spans(tokens(test)), system, model.lexicons["train"].select("word"))


def deltas(scores: DataFrame) -> DataFrame:
    """Differences of each ladder row from the one before."""
    order = W.orderBy("row")
    return scores.select("row", *[(F.col(c) - F.lag(c).over(order)).alias(f"d_{c}") for c in ("recall", "precision", "f", "r_oov", "r_iv")])


GRID = [0.5, 0.6, 0.7, 0.75, 0.8, 0.85, 0.9, 0.95, 0.99]


def threshold_sweep(spark: SparkSession, sf_dir: str, lang: str, grid: list[float] | None = None) -> DataFrame:
    """(threshold, measures) on the development third, learnt from the other two thirds; one pass scores all thresholds."""
    core, dev = (sentences(d) for d in core_dev(train_test(corpus(spark, sf_dir, lang))[0]))
    model = learn(core, dev, 1, width=False)
    known, grid = model.lexicons["train"].select("word"), grid or GRID
    settings = dict(enumerate(repair.inword_letters(model.stats, grid)))
    scores = scoring.score_lines(dev, {0: base_lines(unspaced(dev), model, "full")}, known, settings)
    named = scores.sparkSession.createDataFrame(list(enumerate(grid)), "setting int, threshold double")
    return scores.join(named, "setting").select(*scores.columns[1:], "threshold")


def best_threshold(sweep: DataFrame) -> float:
    return sweep.orderBy(F.desc("f"), "threshold").first()["threshold"]
