"""Lattice of dictionary words over the fragments of unspaced lines.

A fragment is a maximal run of letters, of digits, or one other character. Words of prose are of one of these kinds, so
no word crosses a fragment's edge and the best path of a line is that of its fragments, one after the other.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

FRAGMENT = r"\p{L}+|[0-9]+|[^\p{L}0-9]"


def fragments(unspaced: DataFrame) -> DataFrame:
    """(doc_id, line_no, frag_no, frag) of unspaced lines."""
    found = F.regexp_extract_all("line", F.lit(FRAGMENT), F.lit(0))
    return unspaced.select("doc_id", "line_no", F.posexplode(found).alias("frag_no", "frag"))


def fragments_of(line: str) -> list[str]:
    """The fragments of one line, as the pattern cuts them."""
    out: list[str] = []
    kind = None
    for c in line:
        now = "letter" if c.isalpha() else "digit" if "0" <= c <= "9" else None
        if now and now == kind:
            out[-1] += c
        else:
            out.append(c)
        kind = now
    return out


def distinct_fragments(frags: DataFrame) -> DataFrame:
    return frags.select("frag").distinct()


def edges(frags: DataFrame, lexicon: DataFrame, max_len: int, unknown_cost: DataFrame, broadcast: bool = True) -> DataFrame:
    """(frag, s, e, word, cost): all dictionary words at all places of distinct fragments, and single characters.

    unknown_cost: one row (cost), that of a character that isn't a word."""
    starts = frags.select("frag", F.explode(F.sequence(F.lit(0), F.length("frag") - 1)).alias("s"))
    longest = F.least(F.lit(max_len), F.length("frag") - F.col("s"))
    places = starts.select("frag", "s", F.explode(F.sequence(F.lit(1), longest)).alias("k"))
    places = places.select("frag", "s", (F.col("s") + F.col("k")).alias("e"), F.expr("substring(frag, s + 1, k)").alias("word"))
    words = lexicon.select("word", "cost")
    probed = places.join(F.broadcast(words) if broadcast else words, "word", "left")
    probed = probed.where(F.col("cost").isNotNull() | (F.col("e") - F.col("s") == 1))
    probed = probed.crossJoin(F.broadcast(unknown_cost.select(F.col("cost").alias("unknown"))))
    return probed.select("frag", "s", "e", "word", F.coalesce("cost", "unknown").alias("cost"))
