"""Tokeniser and line functions: sentences, tokens, spans, splits."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

#: Letter runs, digit runs, every other visible character.
TOKEN = r"\p{L}+|[0-9]+|[^\p{L}0-9\s]"


def sentences(docs: DataFrame, lower: bool = False) -> DataFrame:
    """(doc_id, line_no, raw, words) of each line; a null text has no line, an empty line an empty array."""
    text = F.lower("text") if lower else F.col("text")
    lines = docs.where(F.col("text").isNotNull()).select("doc_id", F.posexplode(F.split(text, "\n")).alias("line_no", "raw"))
    return lines.select("doc_id", "line_no", "raw", F.regexp_extract_all("raw", F.lit(TOKEN), F.lit(0)).alias("words"))


def tokens(lines: DataFrame) -> DataFrame:
    """(doc_id, line_no, tok_no, word) of lines with words."""
    return lines.select("doc_id", "line_no", F.posexplode("words").alias("tok_no", "word"))


def spans(toks: DataFrame) -> DataFrame:
    """tokens with c_start and c_end on the unspaced line."""
    line = W.partitionBy("doc_id", "line_no").orderBy("tok_no").rowsBetween(W.unboundedPreceding, 0)
    ended = toks.withColumn("c_end", F.sum(F.length("word")).over(line).cast("int"))
    return ended.withColumn("c_start", (F.col("c_end") - F.length("word")).cast("int"))


def unspaced(lines: DataFrame) -> DataFrame:
    return lines.select("doc_id", "line_no", F.array_join("words", "").alias("line"))


def is_test() -> Column:
    return F.pmod("doc_id", F.lit(10)) >= 8


def train_test(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    return docs.where(~is_test()), docs.where(is_test())


def core_dev(train: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Two thirds to learn from, one third to choose parameters with."""
    third = F.pmod("doc_id", F.lit(3))
    return train.where(third < 2), train.where(third == 2)
