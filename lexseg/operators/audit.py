"""Audits: inconsistent segmentations in and across corpora, and where output and reference part."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .lexicon import word_ngrams


def segmentations(lines: DataFrame, max_words: int = 6) -> DataFrame:
    """(text, seg, n): how often each text of up to max_words words is cut in each way."""
    return word_ngrams(lines, max_words).groupBy("text", "seg").agg(F.count("*").alias("n"))


def at_cap(lines: DataFrame, max_words: int = 6) -> DataFrame:
    """(size, n_texts, at_cap): texts cut in several ways, by the words of their longest way."""
    ways = word_ngrams(lines, max_words).groupBy("text", "seg").agg(F.max("n_words").alias("size"))
    several = ways.groupBy("text").agg(F.max("size").cast("int").alias("size"), F.count("*").alias("ways")).where("ways > 1")
    return several.groupBy("size").agg(F.count("*").alias("n_texts")).withColumn("at_cap", F.col("size") == max_words)


def inner(seg: str):
    """Inner boundaries of a segmentation, as offsets in its text."""
    words = F.split(F.col(seg), " ")
    sums = F.aggregate(words, F.array(F.lit(0)), lambda done, w: F.concat(done, F.array(F.element_at(done, -1) + F.length(w))))
    return F.slice(sums, 2, F.size(words) - 1)


def no_shared_boundary(pairs: DataFrame) -> DataFrame:
    return pairs.where(~F.arrays_overlap(inner("seg_a"), inner("seg_b")))


def inconsistent(counts: DataFrame) -> DataFrame:
    """(text, seg, n) of the shortest texts cut in two or more ways: two of their ways share no inner boundary."""
    several = counts.groupBy("text").agg(F.count("*").alias("ways")).where("ways > 1").select("text")
    open_ = counts.join(several, "text")
    pairs = open_.select("text", F.col("seg").alias("seg_a")).join(open_.select("text", F.col("seg").alias("seg_b")), "text").where("seg_a < seg_b")
    return open_.join(no_shared_boundary(pairs).select("text").distinct(), "text", "left_semi").select("text", "seg", "n")


def summary(found: DataFrame) -> DataFrame:
    return found.agg(F.count_distinct("text").alias("n_unique"), F.coalesce(F.sum("n"), F.lit(0)).alias("n_total"))


def cross(train: DataFrame, test: DataFrame, rule: str = "novel") -> DataFrame:
    """(text, train_seg, train_n, test_seg, test_n): texts cut otherwise in test than in training, shortest ones.

    rule 'novel': a test way that training never has; 'any_pair': two ways that differ; 'disjoint': no way in common."""
    a = train.select("text", F.col("seg").alias("seg_a"), F.col("n").alias("train_n"))
    b = test.select("text", F.col("seg").alias("seg_b"), F.col("n").alias("test_n"))
    if rule != "any_pair":
        new = test.join(train.select("text", "seg"), ["text", "seg"], "left_anti")
        if rule == "disjoint":
            new = new.join(test.join(train.select("text", "seg"), ["text", "seg"], "left_semi").select("text"), "text", "left_anti")
        b = new.select("text", F.col("seg").alias("seg_b"), F.col("n").alias("test_n"))
    pairs = no_shared_boundary(a.join(b, "text").where("seg_a <> seg_b"))
    return pairs.select("text", F.col("seg_a").alias("train_seg"), "train_n", F.col("seg_b").alias("test_seg"), "test_n")


def cross_constant(train: DataFrame, test: DataFrame) -> DataFrame:
    """As cross, of texts that training cuts in one way only."""
    once = train.groupBy("text").agg(F.count("*").alias("ways")).where("ways = 1").select("text")
    return cross(train.join(once, "text"), test)


def disagreements(gold: DataFrame, system: DataFrame) -> DataFrame:
    """(doc_id, line_no, c_start, c_end, n_gold, n_sys): stretches between common boundaries that hold more than one common word.

    gold and system are spans of the same lines."""
    g = gold.select("doc_id", "line_no", F.col("c_end").alias("at"), F.lit(1).alias("g"))
    s = system.select("doc_id", "line_no", F.col("c_end").alias("at"), F.lit(1).alias("s"))
    ends = g.join(s, ["doc_id", "line_no", "at"], "full").fillna(0, ["g", "s"])
    line = W.partitionBy("doc_id", "line_no").orderBy("at")
    closed = F.col("g") * F.col("s")
    before = F.coalesce(F.sum(closed).over(line.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    parts = ends.withColumn("part", before).groupBy("doc_id", "line_no", "part")
    found = parts.agg(F.max("at").alias("c_end"), F.sum("g").alias("n_gold"), F.sum("s").alias("n_sys"))
    found = found.withColumn("c_start", F.coalesce(F.lag("c_end").over(W.partitionBy("doc_id", "line_no").orderBy("part")), F.lit(0)))
    return found.where("n_gold > 1 or n_sys > 1").select("doc_id", "line_no", "c_start", "c_end", "n_gold", "n_sys")


def with_text(stretches: DataFrame, unspaced: DataFrame) -> DataFrame:
    text = F.expr("substring(line, c_start + 1, c_end - c_start)")
    return stretches.join(unspaced, ["doc_id", "line_no"]).withColumn("text", text).drop("line")


def explained(stretches: DataFrame, crossed: DataFrame) -> DataFrame:
    """One row: stretches, those whose text is among the cross-corpus inconsistencies, and their share."""
    keys = crossed.select("text", F.lit(1).alias("hit")).distinct()
    marked = stretches.join(keys, "text", "left")
    out = marked.agg(F.count("*").alias("n_all"), F.count_distinct("text").alias("n_unique"), F.count("hit").alias("n_explained"))
    return out.withColumn("share", F.when(F.col("n_all") > 0, F.col("n_explained") / F.col("n_all")))


def new_word_share(stretches: DataFrame, gold: DataFrame, train_words: DataFrame) -> DataFrame:
    """One row: stretches that are one new gold word, and those that hold a new gold word, and their shares."""
    key = ["doc_id", "line_no"]
    new = gold.join(train_words.select("word").distinct(), "word", "left_anti").select(*key, F.col("c_start").alias("ws"), F.col("c_end").alias("we"))
    near = stretches.join(new, [*[stretches[k] == new[k] for k in key], F.col("ws") >= F.col("c_start"), F.col("we") <= F.col("c_end")], "left")
    each = near.groupBy(*[stretches[k] for k in key], "c_start", "c_end", "n_gold").agg(F.count("ws").alias("new"))
    out = each.agg(
        F.count("*").alias("n_all"),
        F.coalesce(F.sum(((F.col("n_gold") == 1) & (F.col("new") == 1)).cast("long")), F.lit(0)).alias("n_new"),
        F.coalesce(F.sum((F.col("new") > 0).cast("long")), F.lit(0)).alias("n_involved"),
    )
    return out.withColumns({"new_share": F.when(F.col("n_all") > 0, F.col("n_new") / F.col("n_all")), "involved_share": F.when(F.col("n_all") > 0, F.col("n_involved") / F.col("n_all"))})
