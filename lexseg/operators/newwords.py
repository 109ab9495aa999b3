"""Rule-based recognition of words that a lexicon lacks: numbers and the like, personal names, places.

All rules read (text) columns of any frame and give (word) rows, or all columns of matches with a `word`.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Digits and letters in both widths, numerals, point, percent, ordinal and year marks.
CHARSET = r"0-9０-９a-zA-Zａ-ｚＡ-Ｚ零一二三四五六七八九十百千万亿．·点分之第年％%"
#: Fixed values: (test, pattern, replacement): a run with a magnitude or ordinal mark loses its year mark.
POST_RULES = [(r"[十百千万亿第].*年$", r"年$", "")]
#: Fixed values, short lists: markers after names, titles before them, surnames, neighbours, place designators.
MARKERS = ["男", "回族", "满族"]
TITLES = ["总统", "总理", "教授", "记者", "作家", "校长"]
SURNAMES = ["欧阳", "司马", "王", "李", "张", "刘", "陈", "杨", "赵", "周"]
BEFORE, AFTER = ["是", "和", "由"], ["写", "在", "，"]
DESIGNATORS = ["省", "市", "县", "镇", "村", "乡", "街"]


def found(df: DataFrame, pattern: str, group: int = 1) -> DataFrame:
    return df.withColumn("word", F.explode(F.regexp_extract_all("text", F.lit(pattern), F.lit(group))))


def alternatives(words: list[str]) -> str:
    """Longer ones first."""
    return "|".join(sorted(map(escaped, words), key=lambda w: (-len(w), w)))


def escaped(word: str) -> str:
    return "".join("\\" + c if c in r"\.[]{}()*+-?^$|" else c for c in word)


def charset_runs(df: DataFrame, charset: str = CHARSET, least: int = 1) -> DataFrame:
    """Maximal runs of a character set, of `least` characters or more."""
    return found(df, f"([{charset}]+)").where(F.length("word") >= least)


def post_rules(df: DataFrame, rules: list[tuple[str, str, str]] | None = None) -> DataFrame:
    word = F.col("word")
    for test, pattern, replacement in POST_RULES if rules is None else rules:
        word = F.when(word.rlike(test), F.regexp_replace(word, pattern, replacement)).otherwise(word)
    return df.withColumn("word", word)


def before_marker(df: DataFrame, markers: list[str] | None = None, name: str = r"\p{IsHan}{2,4}") -> DataFrame:
    """Names right before a bracketed marker."""
    return found(df, rf"({name})(?=[(（](?:{alternatives(MARKERS if markers is None else markers)})[)）])")


def enumerations(df: DataFrame, separator: str = "、", item: str = r"\p{IsHan}{2,4}", least: int = 3) -> DataFrame:
    """Names in lists of `least` items or more between separators."""
    sep = escaped(separator)
    lists = df.withColumn("list", F.explode(F.regexp_extract_all("text", F.lit(rf"((?:{item})(?:{sep}(?:{item})){{{least - 1},}})"), F.lit(1))))
    return lists.withColumn("word", F.explode(F.split("list", sep))).drop("list")


def after_title(df: DataFrame, titles: list[str] | None = None, name: str = r"\p{IsHan}{2,3}(?:·\p{IsHan}{2,6})*") -> DataFrame:
    return found(df, rf"(?:{alternatives(TITLES if titles is None else titles)})({name})")


def by_context(
    df: DataFrame, surnames: list[str] | None = None, before: list[str] | None = None, after: list[str] | None = None, rest: str = r"\p{IsHan}{1,2}"
) -> DataFrame:
    """Names that begin with a surname between neighbours that names hardly hold."""
    b, s, a = (alternatives(d if v is None else v) for v, d in ((before, BEFORE), (surnames, SURNAMES), (after, AFTER)))
    return found(df, rf"(?<={b})((?:{s}){rest})(?={a})")


def split_family(names: DataFrame, surnames: DataFrame, enabled: bool = True, foreign: DataFrame | None = None) -> DataFrame:
    """(word, family, given): the longer of the surnames (surname) that a name begins with is split off.

    Names among the foreign ones (word) stay whole; names of one word stay, with a null family."""
    if not enabled:
        return names.select("word", F.lit(None).cast("string").alias("family"), F.col("word").alias("given"))
    sizes = surnames.select("surname").distinct()
    heads = names.select("word").distinct().select("word", F.explode(F.sequence(F.lit(1), F.greatest(F.length("word") - 1, F.lit(1)))).alias("k"))
    hits = heads.join(sizes, F.expr("substring(word, 1, k)") == F.col("surname")).where(F.length("word") > F.col("k"))
    best = hits.groupBy("word").agg(F.max(F.struct("k", "surname")).alias("b")).select("word", F.col("b.surname").alias("family"))
    if foreign is not None:
        best = best.join(foreign.select("word"), "word", "left_anti")
    out = names.select("word").join(best, "word", "left")
    return out.select("word", "family", F.expr("substring(word, coalesce(length(family), 0) + 1)").alias("given"))


def places(df: DataFrame, designators: list[str] | None = None, most: int = 3) -> DataFrame:
    """Up to `most` characters between two designators, with the closing one; the end of one place may begin the next."""
    marks = alternatives(DESIGNATORS if designators is None else designators)
    return found(df, rf"(?<=(?:{marks}))((?:(?!{marks})[^\s\p{{P}}]){{1,{most}}}(?:{marks}))")


def recognise(frames: list[DataFrame]) -> DataFrame:
    """(word), distinct, of all rules' results."""
    return reduce(DataFrame.union, [f.select("word") for f in frames]).where("word <> ''").distinct()


#: The rules by name; each takes a frame with (text).
RULES = {
    "numbers": lambda df: post_rules(charset_runs(df, least=2)),
    "before_marker": before_marker,
    "enumerations": enumerations,
    "after_title": after_title,
    "by_context": by_context,
    "places": places,
}
NAMES = ("before_marker", "enumerations", "after_title", "by_context")


def all_rules(df: DataFrame, rules: tuple[str, ...] = tuple(RULES), split: bool = True, surnames: list[str] | None = None) -> DataFrame:
    """(rule, word), distinct, of the named rules over a frame (text).

    split: names of two or three characters that begin with a surname are given as family and given name instead."""
    found_ = reduce(DataFrame.union, [RULES[r](df.select("text")).select(F.lit(r).alias("rule"), "word") for r in rules]).where("word <> ''").distinct()
    if not split:
        return found_
    known = SURNAMES if surnames is None else surnames
    named = F.col("rule").isin(*NAMES) & (F.length("word") <= 3)
    family = F.lit(None).cast("string")
    for size in sorted({len(s) for s in known}):  # the longer surname counts
        head = F.substring("word", 1, size)
        family = F.when(head.isin([s for s in known if len(s) == size]) & (F.length("word") > size), head).otherwise(family)
    parts = F.when(named & family.isNotNull(), F.array(family, F.expr("substring(word, 1 + length(family))"))).otherwise(F.array("word"))
    halves = found_.withColumn("family", family).select("rule", F.explode(parts).alias("word"))
    return halves.distinct()


def score_rules(found_: DataFrame, truth: DataFrame) -> DataFrame:
    """(rule, n_found, n_true, n_hit, precision, recall) of (rule, word) rows against truth (rule, word)."""
    f = found_.select("rule", "word").distinct().withColumn("f", F.lit(1))
    t = truth.select("rule", "word").distinct().withColumn("t", F.lit(1))
    both = f.join(t, ["rule", "word"], "full").groupBy("rule")
    out = both.agg(F.count("f").alias("n_found"), F.count("t").alias("n_true"), F.sum(F.coalesce(F.col("f") * F.col("t"), F.lit(0))).alias("n_hit"))
    return out.withColumns({"precision": F.when(F.col("n_found") > 0, F.col("n_hit") / F.col("n_found")), "recall": F.when(F.col("n_true") > 0, F.col("n_hit") / F.col("n_true"))})
