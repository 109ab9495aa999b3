"""License scans by an exact set-similarity join of text blocks with license templates, in DataFrame functions only.

Tokens are ordered globally by the number of documents that hold them, rarest first, ties by token. A template of k
tokens at containment t needs ceil(t k) of them in a block, so its k - ceil(t k) + 1 rarest tokens are its prefix: a
block without one can't match (prefix filter). A block with fewer distinct words than needed can't (length filter); nor
can one whose tokens after the first common one are too few (positional filter). What is left is counted exactly.
Blocks are lines, and windows over the words of a whole text of several lines, so that a notice may be wrapped. Windows,
also those of longer lines, have `block_words` words, or twice those of the longest template if that is more, and overlap
by half: a run of words up to half a window long, and one more, lies in one window. Templates are a parameter and a part of the plan, so nothing is shuffled but the counts of template tokens.

Base labels are phrases found word by word anywhere in the text.

Defined cases: null and empty texts have no words and no labels; repeated rows give a row each; an empty table gives no
rows; other columns are ignored; of several matching templates a block has a pair with each, and `matches` names the one
with the largest containment, then the most tokens, then the smallest label.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .frames import doc_texts

#: Phrases of the base labels.
PHRASES = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}
#: Wording of license notices, by label.
TEMPLATES = [
    ("apache-2.0", "licensed under the apache license version 2 0"),
    ("bsd", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("cc-by-nc", "licensed under cc by nc 4 0"),
    ("cc0", "dedicated to the public domain under cc0 1 0 universal"),
    ("gpl-notice", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation"),
    ("gpl-3.0", "this work is licensed under the gnu general public license version 3"),
    ("mit", "released under the mit license"),
    ("mit-text", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("mpl-2.0", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("proprietary", "all rights reserved"),
]
NOT_WORDS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


def spaced(text: Column) -> Column:
    """The words with one blank between; A-Z in lower case."""
    return F.trim(F.regexp_replace(F.lower(text), NOT_WORDS, " "))


def strings(values: list[str]) -> Column:
    return F.array(*[F.lit(v) for v in values])


def blanks(text: Column) -> Column:
    return F.length(text) - F.length(F.replace(text, F.lit(" "), F.lit("")))


def token_order(docs: DataFrame, templates: list[tuple[str, str]]) -> list[str]:
    """Template tokens, rarest in the corpus first; as many rows reach the driver as the templates have tokens."""
    tokens = sorted({w for _, text in templates for w in text.split()})
    held = docs.select(F.explode(F.array_intersect(strings(tokens), F.split("body", " "))).alias("token"))
    n = {r["token"]: r["n"] for r in held.groupBy("token").agg(F.count("*").alias("n")).collect()}
    return sorted(tokens, key=lambda w: (n.get(w, 0), w))


def block_pairs(words: Column, order: list[str], templates: list[tuple[str, str]], percent: int, block_words: int) -> Column:
    """array<array<struct<label, share, size>>>: every template over the threshold, by block of these words."""
    half = block_words // 2
    blocks = F.when(F.size(words) <= block_words, F.array(words)).otherwise(
        F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(words) - half), F.lit(half)), lambda at: F.slice(words, at, block_words))
    )
    rank = {w: i for i, w in enumerate(order)}

    def every(block: Column) -> Column:
        known = F.array_intersect(strings(order), block)  # in global order
        found = []
        for label, text in templates:
            own = sorted(set(text.split()), key=rank.__getitem__)
            need = -(-percent * len(own) // 100)
            prefix, mine = own[: len(own) - need + 1], strings(own)
            common = F.array_intersect(mine, known)
            first = F.element_at(common, 1)
            room = 1 + F.least(F.lit(len(own)) - F.array_position(mine, first), F.size(known) - F.array_position(known, first))
            passes = F.arrays_overlap(known, strings(prefix)) & (F.size(known) >= need) & (room >= need)
            share = F.size(common) / F.lit(float(len(own)))
            hit = F.struct(F.lit(label).alias("label"), share.alias("share"), F.lit(len(own)).alias("size"))
            found.append(F.when(passes & (F.size(common) >= need), hit))
        return F.array_compact(F.array(*found))

    return F.filter(F.transform(blocks, every), lambda pairs: F.size(pairs) > 0)


def best(pairs: Column) -> Column:
    """Of a block's pairs, the one with the largest (share, size), then the smallest label."""
    top = F.array_max(F.transform(pairs, lambda m: F.struct(m["share"], m["size"])))
    return F.array_min(F.filter(pairs, lambda m: F.struct(m["share"], m["size"]) == top))


def scanned(
    docs: DataFrame, templates: list[tuple[str, str]] | None = None, percent: int = 80, block_words: int = 64
) -> DataFrame:
    """Per row: doc_id, n_words, places of each phrase (n_base, first_word, last_word), base_labels, labels, score, pairs, matches.

    pairs has every template of each block over the threshold, matches the best one of each block."""
    templates = TEMPLATES if templates is None else templates
    docs = doc_texts(docs).withColumn("body", spaced(F.col("text")))
    order = token_order(docs, templates)
    rank = {w: i for i, w in enumerate(order)}
    prefixes = set()
    for _, text in templates:
        own = sorted(set(text.split()), key=rank.__getitem__)
        prefixes |= set(own[: len(own) - -(-percent * len(own) // 100) + 1])
    body, around = F.col("body"), F.concat(F.lit(" "), F.col("body"), F.lit(" "))

    counts, firsts, lasts, base = [], [], [], []
    for phrase, label in PHRASES.items():
        has = F.contains(around, F.lit(f" {phrase} "))
        counts.append(F.when(has, F.regexp_count(around, F.lit(f"(?<= )(?={phrase} )"))).otherwise(0))
        before = F.left(around, F.instr(around, f" {phrase} "))
        firsts.append(F.when(has, blanks(before) - 1))
        back = F.instr(F.reverse(around), f" {phrase[::-1]} ")
        lasts.append(F.when(has, blanks(F.left(around, F.length(around) - back - len(phrase))) - 1))
        base.append(F.when(has, F.lit(label)))
    likely = F.rlike(body, F.lit("(?<![^ ])(?:" + "|".join(sorted(prefixes)) + ")(?![^ ])"))
    block_words = max([block_words, *[2 * len(text.split()) for _, text in templates]])
    lines = F.transform(F.split(F.col("text"), "\n"), lambda line: F.split(spaced(line), " "))
    whole = F.when(F.contains(F.col("text"), F.lit("\n")), F.array(F.split(body, " "))).otherwise(F.array().cast("array<array<string>>"))
    found = F.flatten(F.transform(F.concat(lines, whole), lambda words: block_pairs(words, order, templates, percent, block_words)))
    empty = "array<array<struct<label:string,share:double,size:int>>>"
    return docs.select(
        "doc_id",
        F.when(body == "", 0).otherwise(blanks(body) + 1).cast("long").alias("n_words"),
        sum(counts[1:], counts[0]).cast("long").alias("n_base"),
        F.least(*firsts).cast("long").alias("first_word"),
        F.greatest(*lasts).cast("long").alias("last_word"),
        F.array_sort(F.array_compact(F.array(*base))).alias("base_labels"),
        F.when(likely, found).otherwise(F.array()).cast(empty).alias("found"),
    ).withColumns({"pairs": F.flatten("found"), "matches": F.transform("found", best)}).drop("found").withColumns(
        {
            "labels": F.array_sort(F.array_union("base_labels", F.transform("pairs", lambda m: m["label"]))),
            "score": F.coalesce(F.array_max(F.transform("pairs", lambda m: m["share"])), F.lit(0.0)),
        }
    )


def license_digest(docs: DataFrame) -> DataFrame:
    return scanned(docs).select(
        "doc_id", "n_words", "n_base", "first_word", "last_word",
        F.array_join("base_labels", ",").alias("base_labels"), F.array_join("labels", ",").alias("labels"), "score",
    )
