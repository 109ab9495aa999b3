"""Models learnt from segmented text: word counts and costs, character statistics, suffixes, phrases."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

FLOOR = 0.5


def word_counts(toks: DataFrame) -> DataFrame:
    """(word, n)"""
    return toks.groupBy("word").agg(F.count("*").alias("n"))


def with_cost(lexicon: DataFrame, total: DataFrame, floor: float = FLOOR) -> DataFrame:
    """Adds freq and cost = micro-nats of total / freq, a whole number, so that sums are exact in any order.

    total: one row (total). Words without a training count get the floor."""
    freq = F.greatest(F.coalesce(F.col("n").cast("double"), F.lit(0.0)), F.lit(floor))
    costed = lexicon.crossJoin(F.broadcast(total.select("total"))).withColumn("freq", freq)
    return costed.withColumn("cost", F.round(1e6 * (F.ln("total") - F.ln("freq"))).cast("long")).drop("total")


def total_of(counts: DataFrame) -> DataFrame:
    return counts.agg(F.sum("n").alias("total"))


def add_words(lexicon: DataFrame, words: DataFrame, origin: str) -> DataFrame:
    """lexicon (word, n, origin) and those of words (word) that it lacks, with count 0."""
    new = words.select("word").distinct().join(lexicon.select("word"), "word", "left_anti")
    return lexicon.unionByName(new.select("word", F.lit(0).cast("long").alias("n"), F.lit(origin).alias("origin")))


#: Double-byte digits and letters and the single-byte ones.
WIDE = "".join(map(chr, [*range(0xFF10, 0xFF1A), *range(0xFF21, 0xFF3B), *range(0xFF41, 0xFF5B)]))
NARROW = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz"


def width_variants(lexicon: DataFrame, mapping: str = "width", derived_freq: str = "half") -> DataFrame:
    """lexicon and copies of its words: single-byte ones of double-byte ones, or lower-case and capitalised ones.

    derived_freq: 'half' counts copies as unseen, 'inherit' gives them their originals' counts."""
    if mapping == "width":
        copies = [F.translate("word", WIDE, NARROW)]
    else:
        first = F.upper(F.substring("word", 1, 1))
        first = F.when(F.length(first) == 1, first).otherwise(F.substring("word", 1, 1))  # not for letters whose capital is two
        copies = [F.lower("word"), F.concat(first, F.expr("substring(word, 2)"))]
    rows = lexicon.select(F.explode(F.array(*copies)).alias("word"), "n")
    new = rows.groupBy("word").agg(F.sum("n").alias("n")).join(lexicon.select("word"), "word", "left_anti")
    n = F.col("n") if derived_freq == "inherit" else F.lit(0).cast("long")
    return lexicon.unionByName(new.select("word", n.alias("n"), F.lit(mapping).alias("origin")))


def char_stats(counts: DataFrame) -> DataFrame:
    """(ch, n_all, n_in, n_alone, n_last, p_inword), from word counts and not from tokens."""
    size = F.length("word")
    chars = counts.select("n", size.alias("size"), F.posexplode(F.split("word", "")).alias("at", "ch")).where("ch <> ''")
    many = F.col("size") >= 2
    stats = chars.groupBy("ch").agg(
        F.sum("n").alias("n_all"),
        F.sum(F.when(many, F.col("n")).otherwise(0)).alias("n_in"),
        F.sum(F.when(~many, F.col("n")).otherwise(0)).alias("n_alone"),
        F.sum(F.when(many & (F.col("at") == F.col("size") - 1), F.col("n")).otherwise(0)).alias("n_last"),
    )
    return stats.withColumn("p_inword", F.col("n_in") / F.col("n_all"))


def suffixes(stats: DataFrame, top_k: int = 6, min_rate: float = 0.4, min_n: int = 50) -> DataFrame:
    """(ch, n_last): the most frequent last characters among those that often are; 145 or 113 suit ideographs."""
    often = stats.where((F.col("n_in") >= min_n) & (F.col("n_last") / F.col("n_in") >= min_rate) & F.col("ch").rlike(r"^\p{L}$"))
    return often.orderBy(F.desc("n_last"), "ch").limit(top_k).select("ch", "n_last")


def word_ngrams(lines: DataFrame, order: int) -> DataFrame:
    """(text, seg, n_words): every run of 1..order words of each line, seg joined by '/'-separated words."""

    def of(k: int) -> Column:
        last = F.size("words") - k
        runs = F.transform(F.sequence(F.lit(0), last), lambda at: F.slice("words", at + 1, k))
        return F.when(last >= 0, runs).otherwise(F.array().cast("array<array<string>>"))

    runs = lines.select(F.explode(F.flatten(F.array(*[of(k) for k in range(1, order + 1)]))).alias("seg"))
    return runs.select(F.array_join("seg", "").alias("text"), F.array_join("seg", " ").alias("seg"), F.size("seg").alias("n_words"))


def phrase_table(lines: DataFrame, order: int = 4) -> DataFrame:
    """(text, seg, n_words, freq)"""
    return word_ngrams(lines, order).groupBy("text", "seg", "n_words").agg(F.count("*").alias("freq"))


def phrase_best(phrases: DataFrame) -> DataFrame:
    """(text, seg, freq, n_words): the most frequent segmentation of a text; then fewer words, then the smaller string."""
    rank = F.struct((-F.col("freq")).alias("f"), "n_words", "seg")
    best = phrases.groupBy("text").agg(F.min(rank).alias("b"))
    return best.select("text", F.col("b.seg").alias("seg"), (-F.col("b.f")).alias("freq"), F.col("b.n_words").alias("n_words"))


def top_words(counts: DataFrame, k: int) -> DataFrame:
    ranked = counts.withColumn("rank", F.row_number().over(W.orderBy(F.desc("n"), "word")))
    return ranked.orderBy(F.desc("n"), "word").limit(k)
