"""Rendered notices in ideographs with known words: names, titles, markers, lists and places from the customers' keys."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.newwords import SURNAMES, TITLES

#: Fixed values, our own: characters of given names and of places.
GIVEN = "明华伟芳敏静丽强磊军洋勇艳杰娟涛超霞平兰"
PLACE = "大小东西南北江河山林石泉"


def pick(values: list[str], key: Column) -> Column:
    return F.element_at(F.array(*[F.lit(v) for v in values]), (F.pmod(key, F.lit(len(values))) + 1).cast("int"))


def notices(customers: DataFrame, split: bool = True) -> DataFrame:
    """(doc_id, line_no, raw, words): a line a customer, in five patterns. split: family and given names are words of their own."""
    key = F.col("c_custkey").cast("long")
    k = F.expr("c_custkey div 5").cast("long")  # the five patterns have the same values

    def name(n: int) -> Column:
        given = F.concat(pick(list(GIVEN), k * 3 + n * 7), F.when(F.pmod(k, F.lit(3)) > 0, pick(list(GIVEN), F.floor(k / 7) + n)).otherwise(""))
        family = pick(SURNAMES, F.floor(k / 3) + n)
        return F.array(family, given) if split else F.array(F.concat(family, given))

    def words(*values: str) -> Column:
        return F.array(*[F.lit(v) for v in values])

    def place(n: int, mark: str) -> Column:
        return F.array(F.concat(pick(list(PLACE), k + n), pick(list(PLACE), F.floor(k / 12) * 5 + n), F.lit(mark)))

    patterns = [
        F.concat(F.array(pick(TITLES, k)), name(0), words("，", "今天", "在", "学校", "讲话", "。")),
        F.concat(words("新", "代表", "，"), name(0), words("（", "男", "）", "，", "到", "会", "。")),
        F.concat(words("参加", "的", "人", "有", "："), name(0), words("、"), name(1), words("、"), name(2), words("。")),
        F.concat(words("这", "本", "书", "是"), name(0), words("写", "的", "。")),
        F.concat(words("他们", "在"), place(0, "省"), place(1, "市"), place(2, "镇"), words("开", "会", "。")),
    ]
    line = F.element_at(F.array(*patterns), (F.pmod(key, F.lit(5)) + 1).cast("int"))
    made = customers.select(key.alias("doc_id"), F.lit(0).alias("line_no"), line.alias("words"))
    return made.select("doc_id", "line_no", F.array_join("words", " ").alias("raw"), "words")


def truth(lines: DataFrame) -> DataFrame:
    """(rule, word) of the words that each rule should find in lines of whole names."""
    at = F.pmod("doc_id", F.lit(5))
    after = [("after_title", 0, [2]), ("before_marker", 1, [4]), ("enumerations", 2, [6, 8, 10]), ("by_context", 3, [5]), ("places", 4, [4, 5])]
    rows = F.array(*[F.struct(F.lit(rule).alias("rule"), F.lit(n).alias("of"), F.lit(p).alias("place")) for rule, n, ps in after for p in ps])
    named = lines.select("words", at.alias("of"), F.explode(rows).alias("r")).where("r.of = of")
    return named.select("r.rule", F.element_at("words", F.col("r.place")).alias("word")).distinct()
