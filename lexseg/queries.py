"""Queries of the methods and the operators around them, and their SQL."""

from __future__ import annotations

from collections.abc import Callable
from contextvars import ContextVar

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import plans
from .functions import sentences, spans, tokens, train_test, unspaced
from .operators import audit, contested, decode, lattice, lexicon, newwords, repair, scoring
from .session import settled
from .sources import corpus, html_text, table
from .sources.notices import notices, truth

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
LANG = "de"
#: The corpus that queries under construction read.
_corpus = ContextVar("corpus", default=LANG)


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def also_in(lang: str, *names: str) -> None:
    """Register these queries for another corpus, as name_lang, with the same SQL over its documents."""

    def bound(f: Query) -> Query:
        def run(spark: SparkSession, d: str) -> DataFrame:
            token = _corpus.set(lang)
            try:
                return f(spark, d)
            finally:
                _corpus.reset(token)

        return run

    for name in names:
        sql = ORACLES.get(name)
        query(f"{name}_{lang}", sql and sql.replace(f"lang = '{LANG}'", f"lang = '{lang}'"))(bound(QUERIES[name]))


#: Token rows of the training corpus, as common table expressions.
TOK = rf"""
lines AS (SELECT doc_id, CAST(generate_subscripts(string_split(text, chr(10)), 1) - 1 AS INTEGER) AS line_no,
  unnest(string_split(text, chr(10))) AS raw FROM documents WHERE lang = '{LANG}' AND text IS NOT NULL),
sent AS (SELECT doc_id, line_no, raw, regexp_extract_all(raw, '\p{{L}}+|[0-9]+|[^\p{{L}}0-9\s]') AS words FROM lines),
tok AS (SELECT doc_id, line_no, CAST(generate_subscripts(words, 1) - 1 AS INTEGER) AS tok_no, unnest(words) AS word FROM sent),
train AS (SELECT * FROM tok WHERE doc_id % 10 < 8),
test AS (SELECT * FROM tok WHERE doc_id % 10 >= 8),
cnt AS (SELECT word, count(*) AS n FROM train GROUP BY word),
tot AS (SELECT CAST(sum(n) AS BIGINT) AS total FROM cnt)"""
SPANS = """SELECT doc_id, line_no, tok_no, CAST(sum(length(word)) OVER l - length(word) AS INTEGER) AS c_start,
  CAST(sum(length(word)) OVER l AS INTEGER) AS c_end, word FROM {0} WINDOW l AS (PARTITION BY doc_id, line_no ORDER BY tok_no)"""
#: A segmentation that SQL can make: known words whole, others cut into characters.
SHATTERED = """
pieces AS (SELECT t.doc_id, t.line_no, t.tok_no, CASE WHEN c.word IS NULL THEN string_split(t.word, '') ELSE [t.word] END AS parts
  FROM test t LEFT JOIN cnt c USING (word)),
flat AS (SELECT doc_id, line_no, tok_no, generate_subscripts(parts, 1) AS k, unnest(parts) AS word FROM pieces),
shat AS (SELECT doc_id, line_no, CAST(row_number() OVER (PARTITION BY doc_id, line_no ORDER BY tok_no, k) - 1 AS INTEGER) AS tok_no, word FROM flat)"""
CHARS = """
chars AS (SELECT n, length(word) AS size, generate_subscripts(string_split(word, ''), 1) AS pos, unnest(string_split(word, '')) AS ch FROM cnt),
stat AS (SELECT ch, CAST(sum(n) AS BIGINT) AS n_all, CAST(sum(CASE WHEN size >= 2 THEN n ELSE 0 END) AS BIGINT) AS n_in,
  CAST(sum(CASE WHEN size < 2 THEN n ELSE 0 END) AS BIGINT) AS n_alone,
  CAST(sum(CASE WHEN size >= 2 AND pos = size THEN n ELSE 0 END) AS BIGINT) AS n_last FROM chars GROUP BY ch)"""
SUFFIX = r"""suf AS (SELECT ch, n_last FROM stat WHERE n_in >= 50 AND n_last / n_in >= 0.4 AND regexp_matches(ch, '^\p{L}$')
  ORDER BY n_last DESC, ch LIMIT 6)"""


def grams(source: str, order: int) -> str:
    """SQL for all runs of 1..order words of the lines of a table of (words)."""
    return " UNION ALL ".join(
        f"SELECT array_to_string(list_slice(words, i, i + {k - 1}), '') AS text, array_to_string(list_slice(words, i, i + {k - 1}), ' ') AS seg, {k} AS n_words"
        f" FROM (SELECT words, unnest(range(1, len(words) - {k - 2})) AS i FROM {source})"
        for k in range(1, order + 1)
    )


def corpus_lines(spark: SparkSession, d: str, lang: str | None = None) -> tuple[DataFrame, DataFrame]:
    train, test = train_test(corpus(spark, d, lang or _corpus.get()))
    return sentences(train), sentences(test)


def counts(spark: SparkSession, d: str) -> DataFrame:
    return lexicon.word_counts(tokens(corpus_lines(spark, d)[0]))


def with_origin(c: DataFrame) -> DataFrame:
    return c.withColumn("origin", F.lit("train"))


def shattered(spark: SparkSession, d: str) -> DataFrame:
    known = counts(spark, d).select("word", F.lit(True).alias("known"))
    test = tokens(corpus_lines(spark, d)[1]).join(known, "word", "left")
    parts = F.when(F.col("known"), F.array("word")).otherwise(F.split("word", ""))
    flat = test.select("doc_id", "line_no", "tok_no", F.posexplode(parts).alias("k", "word")).where("word <> ''")
    at = F.row_number().over(W.partitionBy("doc_id", "line_no").orderBy("tok_no", "k")) - 1
    return flat.select("doc_id", "line_no", at.alias("tok_no"), "word")


@query("tokens_de", f"WITH {TOK} {SPANS.format('tok')}")
def tokens_de(spark, d):
    return spans(tokens(sentences(corpus(spark, d, LANG)))).select("doc_id", "line_no", "tok_no", "c_start", "c_end", "word")


@query("sentence_rebuild", f"WITH {TOK} SELECT doc_id, line_no, array_to_string(words, '') AS line FROM sent WHERE len(words) > 0")
def sentence_rebuild(spark, d):
    rebuilt = repair.lines_of(tokens(sentences(corpus(spark, d, LANG))))
    return rebuilt.select("doc_id", "line_no", F.array_join("words", "").alias("line"))


@query("word_counts", f"WITH {TOK} SELECT word, n FROM cnt")
def word_counts(spark, d):
    return counts(spark, d)


COST = "CAST(round(1e6 * (ln(total) - ln(greatest(CAST(n AS DOUBLE), 0.5)))) AS BIGINT)"


@query("word_cost", f"WITH {TOK} SELECT word, n, greatest(CAST(n AS DOUBLE), 0.5) AS freq, {COST} AS cost FROM cnt, tot")
def word_cost(spark, d):
    c = counts(spark, d)
    return lexicon.with_cost(c, lexicon.total_of(c)).select("word", "n", "freq", "cost")


WIDTH = """copies AS (SELECT unnest([lower(word), CASE WHEN word LIKE 'ß%' THEN word ELSE upper(substr(word, 1, 1)) || substr(word, 2) END]) AS word FROM cnt),
wide AS (SELECT word, n, 'train' AS origin FROM cnt UNION ALL SELECT DISTINCT word, 0, 'case' FROM copies WHERE word NOT IN (SELECT word FROM cnt))"""


@query("lexicon_width", f"WITH {TOK}, {WIDTH} SELECT word, n, origin FROM wide")
def lexicon_width(spark, d):
    return lexicon.width_variants(with_origin(counts(spark, d)), "case").select("word", "n", "origin")


@query(
    "lexicon_full",
    f"""WITH {TOK}, {WIDTH}, runs AS (SELECT DISTINCT unnest(regexp_extract_all(array_to_string(words, ''), '[0-9]+')) AS word FROM sent WHERE doc_id % 10 >= 8)
SELECT word, n, origin FROM wide UNION ALL SELECT word, 0, 'recognised' FROM runs WHERE word NOT IN (SELECT word FROM wide)""",
)
def lexicon_full(spark, d):
    text = unspaced(corpus_lines(spark, d)[1]).select(F.col("line").alias("text"))
    wide = lexicon.width_variants(with_origin(counts(spark, d)), "case")
    return lexicon.add_words(wide, newwords.recognise([newwords.charset_runs(text, "0-9")]), "recognised").select("word", "n", "origin")


@query("char_inword", f"WITH {TOK}, {CHARS} SELECT *, n_in / n_all AS p_inword FROM stat")
def char_inword(spark, d):
    return lexicon.char_stats(counts(spark, d))


@query("char_inword_grid", f"WITH {TOK}, {CHARS} SELECT threshold, count(*) AS n_over FROM stat, (SELECT unnest([0.5, 0.7, 0.85, 0.95]::DOUBLE[]) AS threshold) WHERE n_in / n_all > threshold GROUP BY threshold")
def char_inword_grid(spark, d):
    grid = spark.createDataFrame([(t,) for t in (0.5, 0.7, 0.85, 0.95)], "threshold double")
    over = lexicon.char_stats(counts(spark, d)).crossJoin(F.broadcast(grid)).where("p_inword > threshold")
    return over.groupBy("threshold").agg(F.count("*").alias("n_over"))


@query("suffix_topk", f"WITH {TOK}, {CHARS}, {SUFFIX} SELECT * FROM suf")
def suffix_topk(spark, d):
    return lexicon.suffixes(lexicon.char_stats(counts(spark, d)))


def phrases(order: int):
    def run(spark, d):
        return lexicon.phrase_table(corpus_lines(spark, d)[0], order)

    sql = f"WITH {TOK}, trained AS (SELECT * FROM sent WHERE doc_id % 10 < 8), g AS ({grams('trained', order)}) SELECT text, seg, n_words, count(*) AS freq FROM g GROUP BY ALL"
    query(f"phrase_counts{order}", sql)(run)


phrases(3)
phrases(4)


@query(
    "phrase_best",
    f"""WITH {TOK}, trained AS (SELECT * FROM sent WHERE doc_id % 10 < 8), g AS ({grams('trained', 4)}),
p AS (SELECT text, seg, n_words, count(*) AS freq FROM g GROUP BY ALL)
SELECT text, seg, freq, n_words FROM (SELECT *, row_number() OVER (PARTITION BY text ORDER BY freq DESC, n_words, seg) AS r FROM p) WHERE r = 1""",
)
def phrase_best(spark, d):
    return lexicon.phrase_best(lexicon.phrase_table(corpus_lines(spark, d)[0], 4))


FRAGS = rf"""
frags AS (SELECT DISTINCT unnest(regexp_extract_all(array_to_string(words, ''), '\p{{L}}+|[0-9]+|[^\p{{L}}0-9]')) AS frag FROM sent WHERE doc_id % 10 >= 8),
longest AS (SELECT max(length(word)) AS m FROM cnt),
lex AS (SELECT word, {COST} AS cost FROM cnt, tot),
unk AS (SELECT CAST(round(1e6 * (ln(total) - ln(0.5))) AS BIGINT) AS cost FROM tot),
starts AS (SELECT frag, unnest(range(0, length(frag))) AS s FROM frags),
places AS (SELECT frag, s, unnest(range(1, least((SELECT m FROM longest), length(frag) - s) + 1)) AS k FROM starts),
edge AS (SELECT frag, CAST(s AS INTEGER) AS s, CAST(s + k AS INTEGER) AS e, substr(frag, CAST(s + 1 AS BIGINT), k) AS word, coalesce(lex.cost, unk.cost) AS cost
  FROM places LEFT JOIN lex ON lex.word = substr(frag, CAST(s + 1 AS BIGINT), k), unk WHERE lex.cost IS NOT NULL OR k = 1)"""


def test_edges(spark, d):
    c = settled(counts(spark, d))
    total = lexicon.total_of(c)
    frags = lattice.distinct_fragments(lattice.fragments(unspaced(corpus_lines(spark, d)[1])))
    unknown = total.select(F.round(1e6 * (F.ln("total") - F.ln(F.lit(0.5)))).cast("long").alias("cost"))
    longest = c.agg(F.max(F.length("word"))).first()[0] or 1
    return lattice.edges(frags, lexicon.with_cost(c, total), longest, unknown)


@query("lattice_edges", f"WITH {TOK}, {FRAGS} SELECT frag, s, e, word, cost FROM edge")
def lattice_edges(spark, d):
    return test_edges(spark, d)


def decoded(method: str):
    """(frag, words) of every distinct fragment of the test lines."""

    def run(spark, d):
        train, test = corpus_lines(spark, d)
        model = plans.learn(train, None, 1, width=False)
        frags = lattice.distinct_fragments(lattice.fragments(unspaced(test)))
        return decode.segmented_fragments(frags, model.lexicons["train"], model.unknown, method).select("frag", F.array_join("words", " ").alias("words"))

    return run


query("base_segment")(decoded("cheapest"))  # recursive SQL takes minutes; tests compare it with brute force


@query("base_segment_arrow")
def base_segment_arrow(spark, d):
    train, test = corpus_lines(spark, d)
    model = plans.learn(train, None, 1, width=False)
    return plans.base_segment(unspaced(test), model, "train")


@query(
    "all_paths_small",
    f"""WITH RECURSIVE {TOK}, {FRAGS}, tiny AS (SELECT * FROM edge WHERE length(frag) <= 8),
path AS (SELECT frag, e AS pos, word AS words, cost FROM tiny WHERE s = 0
  UNION ALL SELECT p.frag, t.e, p.words || ' ' || t.word, p.cost + t.cost FROM path p JOIN tiny t ON t.frag = p.frag AND t.s = p.pos)
SELECT frag, words, cost FROM path WHERE pos = length(frag)""",
)
def all_paths_small(spark, d):
    return decode.all_paths(test_edges(spark, d), 8).select("frag", F.array_join("words", " ").alias("words"), "cost")


@query(
    "longest_match",
    f"""WITH RECURSIVE {TOK}, {FRAGS}, jump AS (SELECT frag, s, max(e) AS e FROM edge GROUP BY frag, s),
walk AS (SELECT frag, 0 AS pos, []::VARCHAR[] AS words FROM frags
  UNION ALL SELECT w.frag, j.e, list_append(w.words, substr(w.frag, CAST(j.s + 1 AS BIGINT), CAST(j.e - j.s AS BIGINT))) FROM walk w JOIN jump j ON j.frag = w.frag AND j.s = w.pos)
SELECT frag, array_to_string(words, ' ') AS words FROM walk WHERE pos = length(frag)""",
)
def longest_match(spark, d):
    return decoded("forward")(spark, d)


@query(
    "backward_match",
    f"""WITH RECURSIVE {TOK}, {FRAGS}, jump AS (SELECT frag, e, min(s) AS s FROM edge GROUP BY frag, e),
walk AS (SELECT frag, CAST(length(frag) AS INTEGER) AS pos, []::VARCHAR[] AS words FROM frags
  UNION ALL SELECT w.frag, j.s, list_prepend(substr(w.frag, CAST(j.s + 1 AS BIGINT), CAST(j.e - j.s AS BIGINT)), w.words) FROM walk w JOIN jump j ON j.frag = w.frag AND j.e = w.pos)
SELECT frag, array_to_string(words, ' ') AS words FROM walk WHERE pos = 0""",
)
def backward_match(spark, d):
    return decoded("backward")(spark, d)


@query(
    "merge_singles",
    rf"""WITH {TOK}, {CHARS}, {SHATTERED},
f AS (SELECT s.*, length(word) = 1 AND regexp_matches(word, '^\p{{L}}$') AND coalesce(n_in / n_all > 0.85, false) AS fits FROM shat s LEFT JOIN stat ON ch = word),
r AS (SELECT *, CASE WHEN fits AND lag(fits, 1, false) OVER (PARTITION BY doc_id, line_no ORDER BY tok_no) THEN 0 ELSE 1 END AS starts FROM f),
i AS (SELECT *, sum(starts) OVER (PARTITION BY doc_id, line_no ORDER BY tok_no) AS run FROM r)
SELECT doc_id, line_no, CAST(row_number() OVER (PARTITION BY doc_id, line_no ORDER BY run) - 1 AS INTEGER) AS tok_no, string_agg(word, '' ORDER BY tok_no) AS word
FROM i GROUP BY doc_id, line_no, run""",
)
def merge_singles(spark, d):
    return repair.merge_singles(shattered(spark, d), lexicon.char_stats(counts(spark, d)))


@query(
    "attach_suffixes",
    f"""WITH {TOK}, {CHARS}, {SUFFIX}, {SHATTERED},
m AS (SELECT s.*, suf.ch IS NOT NULL AS suffix FROM shat s LEFT JOIN suf ON ch = word),
h AS (SELECT *, last_value(CASE WHEN suffix THEN NULL ELSE tok_no END IGNORE NULLS) OVER l AS head,
  last_value(CASE WHEN suffix THEN NULL ELSE length(word) END IGNORE NULLS) OVER l AS size FROM m WINDOW l AS (PARTITION BY doc_id, line_no ORDER BY tok_no)),
i AS (SELECT *, CASE WHEN suffix AND coalesce(size >= 2, false) THEN head ELSE tok_no END AS island FROM h)
SELECT doc_id, line_no, CAST(row_number() OVER (PARTITION BY doc_id, line_no ORDER BY min(tok_no)) - 1 AS INTEGER) AS tok_no, string_agg(word, '' ORDER BY tok_no) AS word
FROM i GROUP BY doc_id, line_no, island""",
)
def attach_suffixes(spark, d):
    return repair.attach_suffixes(shattered(spark, d), lexicon.suffixes(lexicon.char_stats(counts(spark, d))))


def consistent(lock: bool):
    def run(spark, d):
        best = lexicon.phrase_best(lexicon.phrase_table(corpus_lines(spark, d)[0], 4))
        lines = repair.make_consistent(repair.lines_of(shattered(spark, d)), best, 4, lock)
        return lines.select("doc_id", "line_no", F.array_join("words", " ").alias("words"))

    return run


def consistent_pass(k: int, lock: bool) -> str:
    """SQL of one pass over runs of k words, from table c{k} to c{k - 1}; leftmost hits first, without overlap."""
    ahead = [f"lead(word, {i}) OVER l" for i in range(1, k)]
    free = " AND ".join(["open", *[f"coalesce(lead(open, {i}) OVER l, false)" for i in range(1, k)]])
    changed = "" if lock else " AND b.seg <> r.now"
    return f"""
r{k} AS MATERIALIZED (SELECT *, CASE WHEN {free} THEN {' || '.join(['word', *ahead])} END AS text, {" || ' ' || ".join(['word', *ahead])} AS now
  FROM c{k} WINDOW l AS (PARTITION BY doc_id, line_no ORDER BY tok_no)),
h{k} AS MATERIALIZED (SELECT r.doc_id, r.line_no, r.tok_no AS pos, b.seg FROM r{k} r JOIN best b ON r.text = b.text{changed}),
s{k} AS (SELECT doc_id, line_no, list_reduce(list([pos] ORDER BY pos), lambda x, y: CASE WHEN y[1] >= x[len(x)] + {k} THEN list_concat(x, y) ELSE x END) AS took FROM h{k} GROUP BY ALL),
u{k} AS MATERIALIZED (SELECT doc_id, line_no, unnest(took) AS pos FROM s{k}),
v{k} AS (SELECT doc_id, line_no, pos + unnest(range(0, {k})) AS tok_no FROM u{k}),
n{k} AS (SELECT doc_id, line_no, tok_no AS a, 0 AS b, word, open FROM c{k} ANTI JOIN v{k} USING (doc_id, line_no, tok_no)
  UNION ALL SELECT doc_id, line_no, pos, generate_subscripts(string_split(seg, ' '), 1), unnest(string_split(seg, ' ')), {'false' if lock else 'true'} FROM h{k} SEMI JOIN u{k} USING (doc_id, line_no, pos)),
c{k - 1} AS MATERIALIZED (SELECT doc_id, line_no, row_number() OVER (PARTITION BY doc_id, line_no ORDER BY a, b) - 1 AS tok_no, word, open FROM n{k})"""


def consistent_sql(lock: bool) -> str:
    passes = ",".join(consistent_pass(k, lock) for k in range(4, 0, -1))
    return f"""WITH {TOK}, {SHATTERED}, trained AS (SELECT * FROM sent WHERE doc_id % 10 < 8), g AS ({grams('trained', 4)}),
p AS (SELECT text, seg, n_words, count(*) AS freq FROM g GROUP BY ALL),
best AS MATERIALIZED (SELECT text, seg FROM (SELECT *, row_number() OVER (PARTITION BY text ORDER BY freq DESC, n_words, seg) AS r FROM p) WHERE r = 1),
c4 AS MATERIALIZED (SELECT doc_id, line_no, tok_no, word, true AS open FROM shat), {passes}
SELECT doc_id, line_no, string_agg(word, ' ' ORDER BY tok_no) AS words FROM c0 GROUP BY doc_id, line_no"""


query("consistency_lock", consistent_sql(True))(consistent(True))
query("consistency_literal", consistent_sql(False))(consistent(False))


def full_pipeline(lang: str):
    def run(spark, d):
        train, test = corpus_lines(spark, d, lang)
        options = plans.OPTIONS[lang]
        model = plans.learn(train, test, options["order"], width=lang == "de", split=options["split_family"])
        return plans.segment(unspaced(test), model)

    return run


query("pipeline_de")(full_pipeline("de"))
query("pipeline_en")(full_pipeline("en"))


@query("charset_runs", "SELECT doc_id, unnest(regexp_extract_all(text, '([0-9.%]{2,})')) AS word FROM documents WHERE text IS NOT NULL")
def charset_runs(spark, d):
    return newwords.charset_runs(table(spark, d, "documents").select("doc_id", "text"), "0-9.%", 2).select("doc_id", "word")


@query(
    "year_rule",
    """WITH r AS (SELECT n_nationkey, CASE WHEN n_nationkey % 2 = 0 THEN '第' ELSE '' END || n_nationkey || CASE WHEN n_nationkey % 3 = 0 THEN '百' ELSE '' END || '年' AS word FROM nation)
SELECT n_nationkey, CASE WHEN regexp_matches(word, '[十百千万亿第].*年$') THEN left(word, length(word) - 1) ELSE word END AS word FROM r""",
)
def year_rule(spark, d):
    key = F.col("n_nationkey")
    text = F.concat(F.when(key % 2 == 0, "第").otherwise(""), key.cast("string"), F.when(key % 3 == 0, "百").otherwise(""), F.lit("年"))
    runs = newwords.charset_runs(table(spark, d, "nation").select("n_nationkey", text.alias("text")))
    return newwords.post_rules(runs).select("n_nationkey", "word")


MARKED = ["BUILDING", "MACHINERY"]


@query("before_marker", "SELECT c_custkey, c_name AS word FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')")
def before_marker(spark, d):
    notices = table(spark, d, "customer").select("c_custkey", F.concat("c_name", F.lit("("), "c_mktsegment", F.lit(")")).alias("text"))
    return newwords.before_marker(notices, MARKED, "[A-Za-z]+#[0-9]+").select("c_custkey", "word")


@query(
    "enumerations",
    """SELECT o_orderkey, word FROM (SELECT l_orderkey AS o_orderkey, p_name AS word, count(*) OVER (PARTITION BY l_orderkey) AS n
FROM lineitem JOIN part ON p_partkey = l_partkey) WHERE n >= 3""",
)
def enumerations(spark, d):
    items = table(spark, d, "lineitem").join(table(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey"))
    lists = items.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.array_join(F.array_sort(F.collect_list("p_name")), "、").alias("text"))
    return newwords.enumerations(lists, item="[a-z]+ [a-z]+").select("o_orderkey", "word")


@query("after_title", "SELECT s_suppkey, s_name AS word FROM supplier")
def after_title(spark, d):
    suppliers = table(spark, d, "supplier").join(table(spark, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    notices = suppliers.select("s_suppkey", F.concat(F.lit("supplier"), "s_name", F.lit("of"), "n_name").alias("text"))
    return newwords.after_title(notices, ["supplier"], "Supplier#[0-9]+").select("s_suppkey", "word")


@query("by_context", "SELECT DISTINCT p_name AS word FROM part WHERE split_part(p_name, ' ', 1) IN ('red', 'small')")
def by_context(spark, d):
    notices = table(spark, d, "part").select(F.concat(F.lit("the"), "p_name", F.lit("says")).alias("text"))
    return newwords.by_context(notices, ["red", "small"], ["the"], ["says"], " [a-z]+").select("word").distinct()


@query("split_family", "SELECT DISTINCT replace(p_name, ' ', '') AS word, split_part(p_name, ' ', 1) AS family, split_part(p_name, ' ', 2) AS given FROM part")
def split_family(spark, d):
    part = table(spark, d, "part")
    names = part.select(F.replace("p_name", F.lit(" "), F.lit("")).alias("word")).distinct()
    return newwords.split_family(names, part.select(F.substring_index("p_name", " ", 1).alias("surname")))


@query(
    "places",
    """SELECT n_nationkey, n_nationkey || '市' AS word FROM nation
UNION ALL SELECT n_nationkey, (n_nationkey * 7) || '镇' FROM nation""",
)
def places(spark, d):
    n = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    text = F.concat("r_name", F.lit("省"), F.col("n_nationkey").cast("string"), F.lit("市"), (F.col("n_nationkey") * 7).cast("string"), F.lit("镇"))
    return newwords.places(n.select("n_nationkey", text.alias("text"))).select("n_nationkey", "word")


@query(
    "recogniser_scores",
    """WITH t AS (SELECT count(DISTINCT s_name) AS n FROM supplier), m AS (SELECT count(DISTINCT c_name) AS n FROM customer WHERE c_mktsegment IN ('BUILDING', 'MACHINERY')),
a AS (SELECT count(DISTINCT c_name) AS n FROM customer)
SELECT 'after_title' AS rule, n AS n_found, n AS n_true, n AS n_hit, 1.0::DOUBLE AS precision, 1.0::DOUBLE AS recall FROM t
UNION ALL SELECT 'before_marker', m.n, a.n, m.n, 1.0, m.n / a.n FROM m, a""",
)
def recogniser_scores(spark, d):
    found = after_title(spark, d).select(F.lit("after_title").alias("rule"), "word").union(before_marker(spark, d).select(F.lit("before_marker"), "word"))
    truth = table(spark, d, "supplier").select(F.lit("after_title").alias("rule"), F.col("s_name").alias("word"))
    truth = truth.union(table(spark, d, "customer").select(F.lit("before_marker"), "c_name"))
    return newwords.score_rules(found, truth)


@query("notice_lines")
def notice_lines(spark, d):
    """The rendered notices with their words, family and given names apart."""
    return notices(table(spark, d, "customer")).select("doc_id", "raw")


def notice_text(spark, d, split: bool) -> tuple[DataFrame, DataFrame]:
    lines = notices(table(spark, d, "customer"), split)
    return lines.where("pmod(doc_id, 10) < 5"), lines.where("pmod(doc_id, 10) >= 5")


@query("recognise_all")
def recognise_all(spark, d):
    """(rule, word) of all rules over the notices' unspaced text; tests compare them with patterns in Python."""
    text = unspaced(notices(table(spark, d, "customer"))).select(F.col("line").alias("text"))
    return newwords.all_rules(text)


@query("rule_scores")
def rule_scores(spark, d):
    """Precision and recall of each rule on notices, where rules also take too much and too little."""
    lines = notices(table(spark, d, "customer"), split=False)
    text = unspaced(lines).select(F.col("line").alias("text"))
    return newwords.score_rules(newwords.all_rules(text, plans.RULES, split=False), truth(lines))


def notice_ladder(split: bool):
    """The ladder on notices: with names split as for corpus P, or whole as for corpus A."""

    def run(spark, d):
        train, test = notice_text(spark, d, split)
        return plans.ladder_of(train, test, plans.LADDERS["en"], 4 if split else 3, False, split)

    return run


query("score_ladder_notices_split")(notice_ladder(True))
query("score_ladder_notices_whole")(notice_ladder(False))


JUDGED = f"""g AS ({SPANS.format('test')}), y AS ({SPANS.format('shat')}),
j AS (SELECT coalesce(g.doc_id, y.doc_id) AS doc_id, CASE WHEN g.doc_id IS NULL THEN 0 ELSE 1 END AS in_gold, CASE WHEN y.doc_id IS NULL THEN 0 ELSE 1 END AS in_sys,
  CASE WHEN c.word IS NULL THEN 0 ELSE 1 END AS known
  FROM g FULL JOIN y ON g.doc_id = y.doc_id AND g.line_no = y.line_no AND g.c_start = y.c_start AND g.c_end = y.c_end LEFT JOIN cnt c ON c.word = g.word)"""
SUMS = """CAST(sum(in_gold) AS BIGINT) AS n_gold, CAST(sum(in_sys) AS BIGINT) AS n_sys, CAST(sum(in_gold * in_sys) AS BIGINT) AS n_hit,
  CAST(sum(in_gold * (1 - known)) AS BIGINT) AS n_oov, CAST(sum(in_gold * in_sys * (1 - known)) AS BIGINT) AS hit_oov"""
RATES = """CASE WHEN n_gold > 0 THEN n_hit / n_gold END AS recall, CASE WHEN n_sys > 0 THEN n_hit / n_sys END AS precision,
  CASE WHEN n_hit > 0 THEN 2 * (n_hit / n_gold) * (n_hit / n_sys) / (n_hit / n_gold + n_hit / n_sys) END AS f,
  CASE WHEN n_oov > 0 THEN hit_oov / n_oov END AS r_oov, CASE WHEN n_gold > n_oov THEN (n_hit - hit_oov) / (n_gold - n_oov) END AS r_iv"""
MEASURED = ["n_gold", "n_sys", "n_hit", "n_oov", "hit_oov", "recall", "precision", "f", "r_oov", "r_iv"]


def gold_and_shattered(spark, d):
    return spans(tokens(corpus_lines(spark, d)[1])), spans(shattered(spark, d))


@query("score_shattered", f"WITH {TOK}, {SHATTERED}, {JUDGED}, s AS (SELECT {SUMS} FROM j) SELECT n_gold, n_sys, n_hit, n_oov, hit_oov, {RATES} FROM s")
def score_shattered(spark, d):
    gold, system = gold_and_shattered(spark, d)
    return scoring.score(gold, system, counts(spark, d)).select(*MEASURED)


@query(
    "score_rollup",
    f"""WITH {TOK}, {SHATTERED}, {JUDGED}, s AS (SELECT source, quality, {SUMS} FROM j LEFT JOIN documents USING (doc_id) LEFT JOIN labels USING (doc_id) GROUP BY ROLLUP (source, quality))
SELECT source, quality, n_gold, n_sys, n_hit, n_oov, hit_oov, {RATES} FROM s""",
)
def score_rollup(spark, d):
    gold, system = gold_and_shattered(spark, d)
    strata = table(spark, d, "documents").select("doc_id", "source").join(table(spark, d, "labels").select("doc_id", "quality"), "doc_id", "left")
    return scoring.score_by(gold, system, counts(spark, d), strata, "source", "quality").select("source", "quality", *MEASURED)


@query(
    "score_by_label",
    f"""WITH {TOK}, {SHATTERED}, {JUDGED}, s AS (SELECT lang, toxic, {SUMS} FROM j JOIN documents USING (doc_id) JOIN labels USING (doc_id) GROUP BY CUBE (lang, toxic))
SELECT lang, toxic, n_gold, n_sys, n_hit, n_oov, hit_oov, {RATES} FROM s""",
)
def score_by_label(spark, d):
    gold, system = gold_and_shattered(spark, d)
    strata = table(spark, d, "documents").select("doc_id", "lang").join(table(spark, d, "labels").select("doc_id", "toxic"), "doc_id")
    rows = scoring.judged(gold, system, counts(spark, d)).join(strata, "doc_id").cube("lang", "toxic").agg(*scoring.totals())
    return scoring.measures(rows).select("lang", "toxic", *MEASURED)


@query("oov_rate", f"WITH {TOK}, o AS (SELECT count(*) AS n_gold, count(*) FILTER (c.word IS NULL) AS n_oov FROM test LEFT JOIN cnt c USING (word)) SELECT n_gold, n_oov, n_oov / n_gold AS oov_rate FROM o")
def oov_rate(spark, d):
    gold = spans(tokens(corpus_lines(spark, d)[1]))
    return scoring.score(gold, gold, counts(spark, d)).select("n_gold", "n_oov", "oov_rate")


query("score_base")(lambda spark, d: base_and_matching(spark, d))
def matched_sql(lang: str, backward: bool) -> str:
    """SQL of the measures of longest matching with the training words, from the left or the right."""
    far = "min(s) AS s, e" if backward else "s, max(e) AS e"
    start, end = ("CAST(length(frag) AS INTEGER)", "pos = 0") if backward else ("0", "pos = length(frag)")
    word = "substr(w.frag, CAST(j.s + 1 AS BIGINT), CAST(j.e - j.s AS BIGINT))"
    step = f"j.s, list_prepend({word}, w.words)" if backward else f"j.e, list_append(w.words, {word})"
    return f"""WITH RECURSIVE {TOK}, {FRAGS}, jump AS (SELECT frag, {far} FROM edge GROUP BY frag, {'e' if backward else 's'}),
walk AS (SELECT frag, {start} AS pos, []::VARCHAR[] AS words FROM frags
  UNION ALL SELECT w.frag, {step} FROM walk w JOIN jump j ON j.frag = w.frag AND j.{'e' if backward else 's'} = w.pos),
cut AS (SELECT doc_id, line_no, regexp_extract_all(array_to_string(words, ''), '\\p{{L}}+|[0-9]+|[^\\p{{L}}0-9]') AS list FROM sent WHERE doc_id % 10 >= 8),
each AS (SELECT doc_id, line_no, generate_subscripts(list, 1) AS at_frag, unnest(list) AS frag FROM cut),
parts AS (SELECT doc_id, line_no, at_frag, generate_subscripts(words, 1) AS k, unnest(words) AS word FROM each JOIN walk USING (frag) WHERE {end}),
shat AS (SELECT doc_id, line_no, row_number() OVER (PARTITION BY doc_id, line_no ORDER BY at_frag, k) AS tok_no, word FROM parts),
{JUDGED}, s AS (SELECT {SUMS} FROM j) SELECT n_gold, n_sys, n_hit, n_oov, hit_oov, {RATES} FROM s""".replace(f"lang = '{LANG}'", f"lang = '{lang}'")


for _name, _lang, _backward in (("score_mm_de", "de", False), ("score_mm_en", "en", False), ("score_mm_backward", "de", True)):
    query(_name, matched_sql(_lang, _backward) if _lang == LANG else None)(  # minutes in SQL on the larger corpus
        lambda spark, d, lang=_lang, method="backward" if _backward else "forward": plans.matching(spark, d, lang, method).select(*MEASURED)
    )
query("score_ladder_p")(lambda spark, d: plans.ladder(spark, d, "de"))
query("score_ladder_a")(lambda spark, d: plans.ladder(spark, d, "en"))
query("score_ladder_p_unseen")(lambda spark, d: plans.ladder(spark, d, "de", unseen_only=True))
query("ladder_deltas")(lambda spark, d: plans.deltas(plans.ladder(spark, d, "de")))
for _lang in ("de", "en", "es"):
    query(f"threshold_sweep_{_lang}")(lambda spark, d, lang=_lang: plans.threshold_sweep(spark, d, lang))


@query("threshold_chosen")
def threshold_chosen(spark, d):
    """The threshold with the best F on the development third of each corpus; of equal ones the smallest."""
    rows = [(lang, plans.best_threshold(plans.threshold_sweep(spark, d, lang))) for lang in ("de", "en")]
    return spark.createDataFrame(rows, "corpus string, threshold double")


def base_and_matching(spark, d):
    """Measures of the base step and of forward matching with the training words, and the difference in F."""
    out = None
    for lang in ("de", "en"):
        train, test = plans.splits(spark, d, lang)
        model = plans.learn(train, None, 1, width=False)
        gold, words = spans(tokens(test)), model.lexicons["train"].select("word")
        base = scoring.score(gold, spans(plans.base_segment(unspaced(test), model, "train")), words)
        greedy = plans.matching(spark, d, lang).select(F.col("f").alias("f_matching"))
        row = base.crossJoin(greedy).select(F.lit(lang).alias("corpus"), *MEASURED, "f_matching", (F.col("f") - F.col("f_matching")).alias("gain"))
        out = row if out is None else out.unionByName(row)
    return out


#: Inner boundaries of a segmentation, as a list.
INNER = "list_transform(range(1, len(string_split({0}, ' '))), lambda i: length(array_to_string(list_slice(string_split({0}, ' '), 1, i), '')))"
NO_SHARED = f"NOT list_has_any({INNER.format('a.seg')}, {INNER.format('b.seg')})"


def ways(part: str, name: str, most: int = 6) -> str:
    return f"l_{name} AS (SELECT * FROM sent WHERE doc_id % 10 {part}), g_{name} AS ({grams(f'l_{name}', most)}), {name} AS MATERIALIZED (SELECT text, seg, count(*) AS n FROM g_{name} GROUP BY text, seg)"


def inconsistent_in(part: str) -> str:
    return f"""WITH {TOK}, {ways(part, 'w')}, many AS (SELECT * FROM w WHERE text IN (SELECT text FROM w GROUP BY text HAVING count(*) > 1))
SELECT text, seg, n FROM many WHERE text IN (SELECT a.text FROM many a JOIN many b ON a.text = b.text AND a.seg < b.seg WHERE {NO_SHARED})"""


@query("inconsistent_train", inconsistent_in("< 8"))
def inconsistent_train(spark, d):
    return audit.inconsistent(*contested.contested(corpus_lines(spark, d)[0]))


@query("inconsistent_test", inconsistent_in(">= 8"))
def inconsistent_test(spark, d):
    return audit.inconsistent(*contested.contested(corpus_lines(spark, d)[1]))


@query("inconsistent_summary", f"WITH i AS ({inconsistent_in('< 8')}) SELECT count(DISTINCT text) AS n_unique, CAST(coalesce(sum(n), 0) AS BIGINT) AS n_total FROM i")
def inconsistent_summary(spark, d):
    return audit.summary(inconsistent_train(spark, d))


CROSSED = f"""{ways('< 8', 'a0')}, {ways('>= 8', 'b0')},
fresh AS MATERIALIZED (SELECT b0.* FROM b0 ANTI JOIN a0 ON a0.text = b0.text AND a0.seg = b0.seg),
meet AS MATERIALIZED (SELECT a0.text, a0.seg AS train_seg, a0.n AS train_n, fresh.seg AS test_seg, fresh.n AS test_n FROM a0 JOIN fresh ON a0.text = fresh.text),
crossed AS MATERIALIZED (SELECT * FROM meet WHERE NOT list_has_any({INNER.format('train_seg')}, {INNER.format('test_seg')}))"""


def both_ways(spark, d):
    return contested.contested(*corpus_lines(spark, d))


@query("inconsistent_cross", f"WITH {TOK}, {CROSSED} SELECT * FROM crossed")
def inconsistent_cross(spark, d):
    return audit.cross(*both_ways(spark, d))


@query("inconsistent_cross_constant", f"WITH {TOK}, {CROSSED} SELECT * FROM crossed WHERE text IN (SELECT text FROM a0 GROUP BY text HAVING count(*) = 1)")
def inconsistent_cross_constant(spark, d):
    return audit.cross_constant(*both_ways(spark, d))


DISAGREE = f"""g AS ({SPANS.format('test')}), y AS ({SPANS.format('shat')}),
ends AS (SELECT coalesce(g.doc_id, y.doc_id) AS doc_id, coalesce(g.line_no, y.line_no) AS line_no, coalesce(g.c_end, y.c_end) AS pos,
  CASE WHEN g.c_end IS NULL THEN 0 ELSE 1 END AS a, CASE WHEN y.c_end IS NULL THEN 0 ELSE 1 END AS b
  FROM g FULL JOIN y ON g.doc_id = y.doc_id AND g.line_no = y.line_no AND g.c_end = y.c_end),
parts AS (SELECT *, coalesce(sum(a * b) OVER (PARTITION BY doc_id, line_no ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS part FROM ends),
stretch0 AS (SELECT doc_id, line_no, part, max(pos) AS c_end, CAST(sum(a) AS BIGINT) AS n_gold, CAST(sum(b) AS BIGINT) AS n_sys FROM parts GROUP BY doc_id, line_no, part),
stretch AS (SELECT * FROM (SELECT doc_id, line_no, coalesce(lag(c_end) OVER (PARTITION BY doc_id, line_no ORDER BY part), 0) AS c_start, c_end, n_gold, n_sys FROM stretch0) WHERE n_gold > 1 OR n_sys > 1)"""


@query("disagreements", f"WITH {TOK}, {SHATTERED}, {DISAGREE} SELECT doc_id, line_no, CAST(c_start AS INTEGER) AS c_start, c_end, n_gold, n_sys FROM stretch")
def disagreements(spark, d):
    return audit.disagreements(*gold_and_shattered(spark, d))


TEXTS = "texts AS (SELECT s.*, substr(array_to_string(words, ''), CAST(c_start + 1 AS BIGINT), CAST(c_end - c_start AS BIGINT)) AS text FROM stretch s JOIN sent USING (doc_id, line_no))"


@query(
    "explained_share",
    f"""WITH {TOK}, {SHATTERED}, {DISAGREE}, {TEXTS}, {CROSSED},
e AS (SELECT count(*) AS n_all, count(DISTINCT text) AS n_unique, count(*) FILTER (text IN (SELECT text FROM crossed)) AS n_explained FROM texts)
SELECT *, CASE WHEN n_all > 0 THEN n_explained / n_all END AS share FROM e""",
)
def explained_share(spark, d):
    stretches = audit.with_text(disagreements(spark, d), unspaced(corpus_lines(spark, d)[1]))
    return audit.explained(stretches, inconsistent_cross(spark, d))


@query(
    "new_word_share",
    f"""WITH {TOK}, {SHATTERED}, {DISAGREE}, fresh AS (SELECT * FROM g WHERE word NOT IN (SELECT word FROM cnt)),
each AS (SELECT s.doc_id, s.line_no, s.c_start, s.c_end, s.n_gold, count(f.c_start) AS new FROM stretch s
  LEFT JOIN fresh f ON f.doc_id = s.doc_id AND f.line_no = s.line_no AND f.c_start >= s.c_start AND f.c_end <= s.c_end GROUP BY ALL),
t AS (SELECT count(*) AS n_all, count(*) FILTER (n_gold = 1 AND new = 1) AS n_new, count(*) FILTER (new > 0) AS n_involved FROM each)
SELECT *, CASE WHEN n_all > 0 THEN n_new / n_all END AS new_share, CASE WHEN n_all > 0 THEN n_involved / n_all END AS involved_share FROM t""",
)
def new_word_share(spark, d):
    gold, system = gold_and_shattered(spark, d)
    return audit.new_word_share(audit.disagreements(gold, system), gold, counts(spark, d))


@query("error_analysis")
def error_analysis(spark, d):
    """Stretches where the full pipeline and the reference part, and the shares due to inconsistency and new words."""
    train, test = corpus_lines(spark, d)
    gold = spans(tokens(test))
    stretches = settled(audit.disagreements(gold, spans(settled(full_pipeline(_corpus.get())(spark, d)))))
    explained = audit.explained(audit.with_text(stretches, unspaced(test)), audit.cross(*contested.contested(train, test)))
    return explained.crossJoin(audit.new_word_share(stretches, gold, counts(spark, d)).drop("n_all"))


also_in("en", "inconsistent_train", "inconsistent_test", "inconsistent_summary", "inconsistent_cross", "inconsistent_cross_constant")
also_in("en", "disagreements", "explained_share", "new_word_share", "error_analysis", "score_shattered", "consistency_lock", "oov_rate")

VOC = f"{TOK}, a AS (SELECT DISTINCT word FROM train), b AS (SELECT DISTINCT word FROM test)"


def vocabularies(spark, d):
    return tuple(tokens(lines).select("word").distinct() for lines in corpus_lines(spark, d))


query("vocab_union", f"WITH {VOC} SELECT * FROM a UNION SELECT * FROM b")(lambda s, d: (lambda a, b: a.union(b).distinct())(*vocabularies(s, d)))
query("vocab_intersect", f"WITH {VOC} SELECT * FROM a INTERSECT SELECT * FROM b")(lambda s, d: (lambda a, b: a.intersect(b))(*vocabularies(s, d)))
query("vocab_except", f"WITH {VOC} SELECT * FROM b EXCEPT SELECT * FROM a")(lambda s, d: (lambda a, b: b.exceptAll(a))(*vocabularies(s, d)))


@query(
    "asof_turns",
    """SELECT conv_id, turn, last_value(CASE WHEN role = 'user' THEN turn END IGNORE NULLS) OVER (PARTITION BY conv_id ORDER BY turn) AS user_turn
FROM conversations QUALIFY role = 'assistant'""",
)
def asof_turns(spark, d):
    """The last user turn before each assistant turn."""
    order = W.partitionBy("conv_id").orderBy("turn").rowsBetween(W.unboundedPreceding, 0)
    asked = F.last(F.when(F.col("role") == "user", F.col("turn")), ignorenulls=True).over(order)
    return table(spark, d, "conversations").withColumn("user_turn", asked).where("role = 'assistant'").select("conv_id", "turn", "user_turn")


@query(
    "overlap_range_join",
    f"""WITH RECURSIVE {TOK}, {SHATTERED}, g AS ({SPANS.format('test')}), y AS (SELECT doc_id, line_no, CAST(c_start + 1 AS INTEGER) AS c_start, CAST(c_end + 1 AS INTEGER) AS c_end, word FROM ({SPANS.format('shat')}))
SELECT g.doc_id, g.line_no, g.c_start AS gs, g.c_end AS ge, y.c_start AS ss, y.c_end AS se, g.word AS gold_word, y.word AS sys_word
FROM g JOIN y ON g.doc_id = y.doc_id AND g.line_no = y.line_no AND g.c_start < y.c_end AND y.c_start < g.c_end
WHERE NOT ((g.c_start <= y.c_start AND y.c_end <= g.c_end) OR (y.c_start <= g.c_start AND g.c_end <= y.c_end))""",
)
def overlap_range_join(spark, d):
    """Crossing spans of gold words and of shattered ones moved by one character."""
    gold, system = gold_and_shattered(spark, d)
    return scoring.crossing(gold, system.withColumns({"c_start": F.col("c_start") + 1, "c_end": F.col("c_end") + 1}))


@query("html_text_words", r"""WITH t AS (SELECT page_id, regexp_replace(html, '(?is)<script.*?</script>|<style.*?</style>|<!--.*?-->|<[^>]*>|&[a-z#0-9]+;', ' ', 'g') AS text FROM pages)
SELECT page_id, CAST(len(regexp_extract_all(text, '\p{L}+')) AS INTEGER) AS n_words FROM t""")
def html_text_words(spark, d):
    text = html_text(table(spark, d, "pages"))
    return text.select("page_id", F.size(F.regexp_extract_all("text", F.lit(r"\p{L}+"), F.lit(0))).alias("n_words"))


@query("json_props", "SELECT event_type, count(*) AS n, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS k FROM events GROUP BY event_type")
def json_props(spark, d):
    k = F.from_json("props", "k long")["k"]
    return table(spark, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.sum(k).alias("k"))


@query("word_entropy", f"WITH {TOK} SELECT count(*) AS types, CAST(sum(n) AS BIGINT) AS tokens, round(-sum(n / total * log2(n / total)), 6) AS bits FROM cnt, tot")
def word_entropy(spark, d):
    c = counts(spark, d)
    p = F.col("n") / F.col("total")
    return c.crossJoin(F.broadcast(lexicon.total_of(c))).agg(F.count("*").alias("types"), F.sum("n").alias("tokens"), F.round(-F.sum(p * F.log2(p)), 6).alias("bits"))


@query("line_length_percentiles", f"WITH {TOK} SELECT quantile_cont(len(words), 0.5) AS p50, quantile_cont(len(words), 0.9) AS p90, CAST(max(len(words)) AS INTEGER) AS longest FROM sent")
def line_length_percentiles(spark, d):
    size = F.size("words")
    return sentences(corpus(spark, d, LANG)).agg(F.percentile(size, F.lit(0.5)).alias("p50"), F.percentile(size, F.lit(0.9)).alias("p90"), F.max(size).alias("longest"))


@query("top_words", f"WITH {TOK} SELECT word, n, CAST(row_number() OVER (ORDER BY n DESC, word) AS INTEGER) AS rank FROM cnt ORDER BY n DESC, word LIMIT 50")
def top_words(spark, d):
    top = counts(spark, d).orderBy(F.desc("n"), "word").limit(50)
    return top.withColumn("rank", F.row_number().over(W.orderBy(F.desc("n"), "word")))


@query("word_ranks", f"WITH {TOK} SELECT word, CAST(dense_rank() OVER (PARTITION BY length(word) ORDER BY n DESC) AS INTEGER) AS dense, CAST(ntile(4) OVER (PARTITION BY length(word) ORDER BY n DESC, word) AS INTEGER) AS quarter FROM cnt")
def word_ranks(spark, d):
    by = W.partitionBy(F.length("word"))
    return counts(spark, d).select("word", F.dense_rank().over(by.orderBy(F.desc("n"))).alias("dense"), F.ntile(4).over(by.orderBy(F.desc("n"), "word")).alias("quarter"))


EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]


@query("pivot_events", "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{t}') AS \"{t}\"" for t in EVENT_TYPES) + " FROM events GROUP BY user_id")
def pivot_events(spark, d):
    return table(spark, d, "events").groupBy("user_id").pivot("event_type", EVENT_TYPES).count().fillna(0)


@query("events_tumbling", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def events_tumbling(spark, d):
    from .streaming import windowed

    return windowed(table(spark, d, "events"), "1 hour")


@query("events_sliding", "SELECT start, event_type, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 30 MINUTE, ts), time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE]) AS start, event_type FROM events) GROUP BY ALL")
def events_sliding(spark, d):
    from .streaming import windowed

    return windowed(table(spark, d, "events"), "1 hour", "30 minutes")


@query(
    "events_session",
    """WITH s AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS fresh FROM events),
i AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS run FROM s)
SELECT user_id, min(ts) AS start, count(*) AS n FROM i GROUP BY user_id, run""",
)
def events_session(spark, d):
    from .streaming import sessions

    return sessions(table(spark, d, "events"), "2 hours")


@query("notices_by_month", "SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n, CAST(sum(datediff('day', o_orderdate, l_shipdate)) AS BIGINT) AS days FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY ALL")
def notices_by_month(spark, d):
    both = table(spark, d, "orders").join(table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"))
    return both.groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count("*").alias("n"), F.sum(F.datediff("l_shipdate", "o_orderdate")).cast("long").alias("days"))


@query("part_names", "WITH p AS (SELECT DISTINCT p_name FROM part) SELECT replace(p_name, ' ', '') AS line, replace(p_name, ' ', '|') AS words FROM p")
def part_names(spark, d):
    """The tiny closed corpus: names without their blank, cut again by their own words."""
    names = table(spark, d, "part").select("p_name").distinct()
    lines = names.select(F.xxhash64("p_name").alias("doc_id"), F.lit(0).alias("line_no"), F.split("p_name", " ").alias("words"))
    model = plans.learn(lines, None, 2, width=False)
    cut = repair.lines_of(plans.base_segment(unspaced(lines), model, "train"))
    return cut.select(F.array_join("words", "").alias("line"), F.array_join("words", "|").alias("words"))


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Measures of the whole pipeline and of the base step on the first corpus."""
    return plans.ladder(spark, d, LANG)
