"""Readers and writers of corpora, models and segmented text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def corpus(spark: SparkSession, sf_dir: str, lang: str) -> DataFrame:
    """(doc_id, text) of one language; filter and columns reach the scan."""
    return table(spark, sf_dir, "documents").where(F.col("lang") == lang).select("doc_id", "text")


def html_text(pages: DataFrame) -> DataFrame:
    """(page_id, text): scripts, styles, comments, tags and entities removed."""
    bare = F.regexp_replace("html", r"(?is)<script.*?</script>|<style.*?</style>|<!--.*?-->|<[^>]*>|&[a-z#0-9]+;", " ")
    return pages.select("page_id", bare.alias("text"))


def write_segmented(segmented: DataFrame, path: str, separator: str = " ", numbered: bool = False) -> None:
    """One line of text per line, words joined by a separator; numbered: after its doc_id, line_no and tabs."""
    line = F.array_join("words", separator)
    value = F.concat_ws("\t", "doc_id", "line_no", line) if numbered else line
    segmented.select(value.alias("value")).write.mode("overwrite").text(path)


def read_segmented(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """(doc_id, line_no, words) of numbered segmented text."""
    parts = text_lines(spark, path).select(F.split("line", "\t", 3).alias("p"))
    return parts.select(F.col("p")[0].cast("long").alias("doc_id"), F.col("p")[1].cast("int").alias("line_no"), F.split(F.col("p")[2], separator).alias("words"))


def text_lines(spark: SparkSession, path: str) -> DataFrame:
    """(line) of text files."""
    return spark.read.option("lineSep", "\n").text(path).select(F.col("value").alias("line"))


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int, path: str) -> None:
    """A table bucketed and sorted by key: tables of the same buckets join on it without a shuffle."""
    df.write.bucketBy(buckets, key).sortBy(key).mode("overwrite").option("path", path).saveAsTable(name)


def write_lexicon(lexicon: DataFrame, path: str) -> None:
    lexicon.write.mode("overwrite").partitionBy("corpus").parquet(path)


def read_lexicon(spark: SparkSession, path: str, corpus_name: str | None = None) -> DataFrame:
    lexicon = spark.read.parquet(path)
    return lexicon if corpus_name is None else lexicon.where(F.col("corpus") == corpus_name)
