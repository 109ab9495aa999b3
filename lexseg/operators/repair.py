"""Repairs of a segmentation: merging single characters, attaching suffixes, restoring the training segmentation.

All take and give tokens or lines whose words, joined, stay the unspaced line.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..session import settled
from .phrases import restored, ways_of

LINE = ["doc_id", "line_no"]


def regrouped(toks: DataFrame, island: str) -> DataFrame:
    """tokens with one word per island of neighbouring tokens."""
    joined = toks.groupBy(*LINE, island).agg(
        F.min("tok_no").alias("at"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("tok_no", "word"))), lambda t: t["word"]), "").alias("word")
    )
    order = W.partitionBy(*LINE).orderBy("at")
    return joined.select(*LINE, (F.row_number().over(order) - 1).alias("tok_no"), "word")


def merge_singles(
    toks: DataFrame, stats: DataFrame, threshold: float = 0.85, mode: str = "sub_runs", unit_class: str = r"^\p{L}$", unseen_inword: float | None = None
) -> DataFrame:
    """Runs of two or more single characters whose in-word probabilities are over the threshold become one word.

    mode 'sub_runs': the maximal runs of qualifying characters; 'all_or_none': a run of singles merges only if all qualify."""
    single = (F.length("word") == 1) & F.col("word").rlike(unit_class)
    probs = F.broadcast(stats.select(F.col("ch").alias("word"), "p_inword"))
    known = toks.join(probs, "word", "left").withColumn("single", single)
    inword = F.coalesce(F.col("p_inword"), F.lit(unseen_inword).cast("double"))
    known = known.withColumn("fits", F.col("single") & F.coalesce(inword > threshold, F.lit(False)))
    order = W.partitionBy(*LINE).orderBy("tok_no")
    flag = "fits" if mode == "sub_runs" else "single"
    starts = ~(F.col(flag) & F.coalesce(F.lag(flag).over(order), F.lit(False)))
    runs = known.withColumn("run", F.sum(starts.cast("int")).over(order))
    if mode != "sub_runs":
        whole = W.partitionBy(*LINE, "run")
        runs = runs.withColumn("run", F.when(F.min("fits").over(whole), F.struct("run", F.lit(-1).alias("t"))).otherwise(F.struct("run", F.col("tok_no").alias("t"))))
    return regrouped(runs, "run")


def attach_suffixes(toks: DataFrame, suffixes: DataFrame, min_len: int = 2) -> DataFrame:
    """A suffix character joins the word before it, if that has min_len characters; further suffixes join the joined word.

    Closed form of the left fold: the head is the last token that is no suffix; all suffixes after it join it if it is
    long enough, none if not (a lone suffix is too short to be joined). With no head before them, suffixes stay."""
    known = toks.join(F.broadcast(suffixes.select(F.col("ch").alias("word"), F.lit(True).alias("suffix"))), "word", "left")
    order = W.partitionBy(*LINE).orderBy("tok_no")
    head = F.when(F.col("suffix").isNull(), F.struct("tok_no", F.length("word").alias("size")))
    known = known.withColumn("head", F.last(head, ignorenulls=True).over(order.rowsBetween(W.unboundedPreceding, 0)))
    joins = F.col("suffix").isNotNull() & F.coalesce(F.col("head.size") >= min_len, F.lit(False))
    return regrouped(known.withColumn("island", F.when(joins, F.col("head.tok_no")).otherwise(F.col("tok_no"))), "island")


def inword_letters(stats: DataFrame, thresholds: list[float], unit_class: str = r"^\p{L}$") -> list[set[str]]:
    """By threshold, the characters that merge_singles merges; at most as many as there are characters."""
    known = stats.where(F.col("p_inword").isNotNull() & F.col("ch").rlike(unit_class)).select("ch", "p_inword").collect()
    return [{r["ch"] for r in known if r["p_inword"] > threshold} for threshold in thresholds]


def merged_words(words: list[str], letters: set[str]) -> list[str]:
    """merge_singles of one line."""
    out, open_ = [], False
    for w in words:
        fits = w in letters
        if fits and open_:
            out[-1] += w
        else:
            out.append(w)
        open_ = fits
    return out


def attached_words(words: list[str], suffixes: set[str], min_len: int = 2) -> list[str]:
    """attach_suffixes of one line."""
    out, size = [], 0
    for w in words:
        if w in suffixes and size >= min_len:
            out[-1] += w
        else:
            out.append(w)
        if w not in suffixes:
            size = len(w)
    return out


def repaired_lines(lines: DataFrame, letters: set[str] | None, suffixes: set[str] | None) -> DataFrame:
    """(doc_id, line_no, words) with single letters merged and suffixes attached, each where it is given."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cut = batch.column(2).to_pylist()
            cut = cut if letters is None else [merged_words(w, letters) for w in cut]
            cut = cut if suffixes is None else [attached_words(w, suffixes) for w in cut]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(cut, pa.list_(pa.string()))], names=[*LINE, "words"])

    types = {f.name: f.dataType.simpleString() for f in lines.schema}
    return lines.select(*LINE, "words").mapInArrow(run, f"doc_id {types['doc_id']}, line_no {types['line_no']}, words array<string>")


def lines_of(toks: DataFrame) -> DataFrame:
    """(doc_id, line_no, words)"""
    ordered = F.array_sort(F.collect_list(F.struct("tok_no", "word")))
    return toks.groupBy(*LINE).agg(F.transform(ordered, lambda t: t["word"]).alias("words"))


def make_consistent(lines: DataFrame, best: DataFrame, order: int = 4, lock: bool = True) -> DataFrame:
    """(doc_id, line_no, words): runs of order..1 words whose text the phrase table segments otherwise take its segmentation.

    lock: a run whose text is found, changed or not, is closed to shorter runs; else each pass sees all words. Leftmost
    runs first, without overlap."""
    if lock:
        return restored(settled(lines.select(*LINE, "words")), ways_of(best), order)
    lines = lines.select(*LINE, "words").withColumn("open", F.transform("words", lambda _: F.lit(True)))
    table = best.select("text", F.split("seg", " ").alias("seg"))
    for k in range(order, 0, -1):
        lines = one_order(lines, table, k)
    return lines.select(*LINE, "words")


def one_order(lines: DataFrame, table: DataFrame, k: int) -> DataFrame:
    """One pass over runs of k words, none closed: token rows look their run up once and are put together again, lines are read once."""
    last = F.size("words") - k

    def token(at: Column) -> Column:
        run = F.slice("words", at + 1, k)
        free = (at <= last) & F.forall(F.slice("open", at + 1, k), lambda o: o)
        return F.struct(
            at.alias("at"), F.element_at("words", at + 1).alias("word"), F.element_at("open", at + 1).alias("open"),
            F.when(free, F.array_join(run, "")).alias("text"), F.when(free, F.array_join(run, " ")).alias("now"),
        )

    filled = F.when(F.size("words") > 0, F.transform(F.sequence(F.lit(0), F.size("words") - 1), token))
    rows = lines.select(*LINE, F.explode_outer(filled).alias("t")).select(*LINE, "t.*")
    found = table.select(F.col("text").alias("key"), F.array_join("seg", " ").alias("way"), "seg")
    same = (F.col("text") == F.col("key")) & (F.col("way") != F.col("now"))
    met = rows.join(found, same, "left").where("at is not null or text is null")
    whole = met.groupBy(*LINE).agg(F.array_sort(F.collect_list(F.when(F.col("at").isNotNull(), F.struct("at", "word", "open", "seg")))).alias("toks"))

    def take(done: Column, t: Column) -> Column:
        hit = t["seg"].isNotNull()
        words = F.when(hit, t["seg"]).otherwise(F.array(t["word"]))
        open_ = F.when(hit, F.transform(t["seg"], lambda _: F.lit(True))).otherwise(F.array(t["open"]))
        to = t["at"] + F.when(hit, k).otherwise(1)
        taken = F.struct(to.alias("next"), F.concat(done["words"], words).alias("words"), F.concat(done["open"], open_).alias("open"))
        return F.when(t["at"] >= done["next"], taken).otherwise(done)

    start = F.struct(F.lit(0).alias("next"), F.array().cast("array<string>").alias("words"), F.array().cast("array<boolean>").alias("open"))
    after = F.aggregate("toks", start, take, lambda done: F.struct(done["words"].alias("words"), done["open"].alias("open")))
    return whole.withColumn("after", after).select(*LINE, "after.words", "after.open")
