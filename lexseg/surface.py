"""Queries of the operators, sources, sinks, functions and SQL surface around the methods, and their SQL."""

from __future__ import annotations

import os
import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import plans, streaming
from .functions import sentences, spans, tokens, unspaced
from .operators import audit, decode, lexicon, scoring
from .queries import COST, FRAGS, LANG, MEASURED, TOK, VOC, corpus_lines, counts, grams, query, test_edges, vocabularies
from .run_sql import GOLD, base_sql, decode_sql, dictionary_sql, edges_sql, scored_sql, start_sql, tokens_sql
from .session import shared_folder
from .sources import html_text, read_lexicon, read_segmented, table, text_lines as lines_of_text, write_bucketed, write_lexicon, write_segmented

# Decoders -----------------------------------------------------------------------------------------------------------


@query(
    "k_best_small",
    f"""WITH RECURSIVE {TOK}, {FRAGS}, tiny AS (SELECT * FROM edge WHERE length(frag) <= 8),
path AS (SELECT frag, e AS pos, [word] AS words, [s] AS starts, cost FROM tiny WHERE s = 0
  UNION ALL SELECT p.frag, t.e, list_append(p.words, t.word), list_prepend(t.s, p.starts), p.cost + t.cost FROM path p JOIN tiny t ON t.frag = p.frag AND t.s = p.pos),
ranked AS (SELECT *, row_number() OVER (PARTITION BY frag ORDER BY cost, len(words), starts) AS rank FROM path WHERE pos = length(frag))
SELECT frag, CAST(rank AS INTEGER) AS rank, array_to_string(words, ' ') AS words, cost FROM ranked WHERE rank <= 3""",
)
def k_best_small(spark, d):
    """The three cheapest paths of the fragments of which all paths can be listed."""
    train, test = corpus_lines(spark, d)
    model = plans.learn(train, None, 1, width=False)
    frags = test_edges(spark, d).select("frag").where(F.length("frag") <= 8).distinct()
    best = decode.k_best(frags, model.lexicons["train"], model.unknown, 3)
    return best.select("frag", "rank", F.array_join("words", " ").alias("words"), "cost")


@query("k_best_first", base_sql(LANG, "SELECT frag, array_to_string(words, ' ') AS words FROM cut_train"))
def k_best_first(spark, d):
    """The cheapest of three paths of every fragment; it costs as much as the best path does."""
    train, test = corpus_lines(spark, d)
    model = plans.learn(train, None, 1, width=False)
    frags = plans.lattice.distinct_fragments(plans.lattice.fragments(unspaced(test)))
    best = decode.k_best(frags, model.lexicons["train"], model.unknown, 1)
    return best.select("frag", F.array_join("words", " ").alias("words"))


@query("best_path_native", base_sql(LANG, "SELECT frag, array_to_string(words, ' ') AS words FROM cut_train"))
def best_path_native(spark, d):
    """The cheapest paths by joins and higher-order functions only, as for lexicons beyond the broadcast's bound."""
    return decode.best_path(test_edges(spark, d)).select("frag", F.array_join("words", " ").alias("words"))


@query("best_path_sql", base_sql(LANG, "SELECT frag, array_to_string(words, ' ') AS words FROM cut_train"))
def best_path_sql(spark, d):
    """The cheapest paths of every fragment by recursive SQL."""
    return decode.best_path_sql(test_edges(spark, d)).select("frag", F.array_join("words", " ").alias("words"))


@query(
    "lattice_cost",
    f"WITH {TOK}, {FRAGS}, c AS (SELECT sum(length(frag)) AS n_chars FROM frags), e AS (SELECT count(*) AS n_edges, count(*) FILTER (word IN (SELECT word FROM cnt)) AS n_hits FROM edge)\n"
    "SELECT CAST(n_chars AS BIGINT) AS n_chars, n_edges, n_hits, n_edges / n_chars AS edges_per_char, n_hits / n_edges AS hit_rate FROM c, e",
)
def lattice_cost(spark, d):
    """Size of the lattice: edges a character and the share of edges that are dictionary words."""
    edges = test_edges(spark, d).join(counts(spark, d).select("word", F.lit(1).alias("hit")), "word", "left")
    out = edges.agg(F.sum(F.when(F.col("s") == 0, F.when(F.col("e") == 1, F.length("frag")))).alias("n_chars"), F.count("*").alias("n_edges"), F.count("hit").alias("n_hits"))
    return out.withColumns({"edges_per_char": F.col("n_edges") / F.col("n_chars"), "hit_rate": F.col("n_hits") / F.col("n_edges")})


# Test sets of other genres ------------------------------------------------------------------------------------------

#: SQL of each genre's documents (doc_id, text).
GENRES = {
    "conversations": "SELECT conv_id * 1000 + turn AS doc_id, text FROM conversations",
    "benchmark": "SELECT item_id AS doc_id, text FROM benchmark",
    "pages": "SELECT page_id AS doc_id, regexp_replace(html, '(?is)<script.*?</script>|<style.*?</style>|<!--.*?-->|<[^>]*>|&[a-z#0-9]+;', ' ', 'g') AS text FROM pages",
}


def genre_docs(spark: SparkSession, d: str, name: str) -> DataFrame:
    if name == "conversations":
        return streaming.numbered(table(spark, d, name))
    if name == "benchmark":
        return table(spark, d, name).select(F.col("item_id").alias("doc_id"), "text")
    return html_text(table(spark, d, name)).withColumnRenamed("page_id", "doc_id")


def genre_tables(name: str, dictionary: str) -> str:
    lines = f"""other AS MATERIALIZED (SELECT doc_id, CAST(generate_subscripts(string_split(text, chr(10)), 1) - 1 AS INTEGER) AS line_no, unnest(string_split(text, chr(10))) AS raw
  FROM ({GENRES[name]}) WHERE text IS NOT NULL),
tested AS MATERIALIZED (SELECT doc_id, line_no, raw, regexp_extract_all(raw, '\\p{{L}}+|[0-9]+|[^\\p{{L}}0-9\\s]') AS words FROM other)"""
    start = start_sql("en").replace("tested AS MATERIALIZED (SELECT * FROM sent WHERE doc_id % 10 >= 8)", lines)
    start = start.replace("test AS (SELECT tok.* FROM tok SEMI JOIN tested USING (doc_id, line_no))",
                          "test AS (SELECT doc_id, line_no, CAST(generate_subscripts(words, 1) - 1 AS INTEGER) AS tok_no, unnest(words) AS word FROM tested)")
    return ",".join([start, dictionary_sql(dictionary, False), edges_sql(dictionary), decode_sql(dictionary), tokens_sql(f"cut_{dictionary}", f"t_{dictionary}")])


def genre_sql(name: str) -> str:
    return f"WITH {genre_tables(name, 'full')}, {GOLD} SELECT {', '.join(MEASURED)} FROM ({scored_sql('t_full', '1 AS one')})"


def genre_score(name: str):
    """Measures of the base step on another genre, learnt from the English documents."""

    def run(spark, d):
        train, _ = corpus_lines(spark, d, "en")
        test = sentences(genre_docs(spark, d, name))
        model = plans.learn(train, test, 1, width=False, split=False)
        system = spans(plans.base_segment(unspaced(test), model))
        return scoring.score(spans(tokens(test)), system, model.lexicons["train"].select("word")).select(*MEASURED)

    return run


for _genre in GENRES:
    query(f"score_genre_{_genre}", genre_sql(_genre))(genre_score(_genre))


# Audits -------------------------------------------------------------------------------------------------------------


@query(
    "audit_at_cap",
    f"""WITH {TOK}, l AS (SELECT * FROM sent WHERE doc_id % 10 < 8), gr AS ({grams('l', 6)}), w AS (SELECT text, seg, max(n_words) AS size FROM gr GROUP BY text, seg),
t AS (SELECT text, max(size) AS size FROM w GROUP BY text HAVING count(*) > 1) SELECT CAST(size AS INTEGER) AS size, count(*) AS n_texts, size = 6 AS at_cap FROM t GROUP BY size""",
)
def audit_at_cap(spark, d):
    """Texts cut in several ways by their longest way, up to the audit's cap of words; many at the cap ask for a higher one."""
    return audit.at_cap(corpus_lines(spark, d)[0])


# Joins, sets, subqueries --------------------------------------------------------------------------------------------


@query(
    "interval_join_places",
    """WITH n AS (SELECT c_custkey AS doc_id, c_name || ' ' || c_mktsegment AS line FROM customer), marks AS (SELECT doc_id, line, unnest(range(1, length(line) + 1)) AS place FROM n),
m AS (SELECT doc_id, place FROM marks WHERE regexp_matches(substr(line, place, 1), '[aeiou]'))
SELECT a.doc_id, CAST(a.place AS INTEGER) AS open_at, CAST(b.place AS INTEGER) AS close_at FROM m a JOIN m b ON a.doc_id = b.doc_id AND b.place BETWEEN a.place + 1 AND a.place + 3""",
)
def interval_join_places(spark, d):
    """Pairs of marks within three characters of each other on a line: the relational form of the rule for places."""
    line = F.concat_ws(" ", "c_name", "c_mktsegment")
    chars = table(spark, d, "customer").select(F.col("c_custkey").alias("doc_id"), F.posexplode(F.split(line, "")).alias("at", "ch"))
    marks = chars.where(F.col("ch").rlike("[aeiou]")).select("doc_id", (F.col("at") + 1).alias("open_at"))
    # each mark stands in its bucket of four characters and meets those of its own and the next one only
    opened = marks.withColumn("bucket", F.explode(F.array(F.floor(F.col("open_at") / 4), F.floor(F.col("open_at") / 4) + 1)))
    closed = marks.select("doc_id", F.col("open_at").alias("close_at"), F.floor(F.col("open_at") / 4).alias("bucket"))
    met = opened.join(closed, ["doc_id", "bucket"]).where("close_at between open_at + 1 and open_at + 3")
    return met.select("doc_id", "open_at", "close_at")


@query("words_intersect_all", f"WITH {TOK} SELECT word FROM train INTERSECT ALL SELECT word FROM test")
def words_intersect_all(spark, d):
    train, test = corpus_lines(spark, d)
    return tokens(train).select("word").intersectAll(tokens(test).select("word"))


@query("words_except_all", f"WITH {TOK} SELECT word FROM test EXCEPT ALL SELECT word FROM train")
def words_except_all(spark, d):
    train, test = corpus_lines(spark, d)
    return tokens(test).select("word").exceptAll(tokens(train).select("word"))


@query("vocab_except_distinct", f"WITH {VOC} SELECT * FROM b EXCEPT SELECT * FROM a")
def vocab_except_distinct(spark, d):
    train, test = vocabularies(spark, d)
    return test.subtract(train)


SUBQUERIES = """SELECT c.word, c.n, c.n / (SELECT sum(n) FROM {0}) AS share FROM {0} c
WHERE EXISTS (SELECT 1 FROM {1} t WHERE t.word = c.word) AND c.word NOT IN (SELECT word FROM {0} WHERE length(word) = 1)"""


@query("subqueries", f"WITH {TOK} {SUBQUERIES.format('cnt', 'test')}")
def subqueries(spark, d):
    """Scalar, correlated and IN subqueries over the lexicon, in SQL."""
    train, test = corpus_lines(spark, d)
    frames = {"cnt": lexicon.word_counts(tokens(train)), "test": tokens(test)}
    return spark.sql(SUBQUERIES.format("{cnt}", "{test}"), **frames)


# Statistics and windows ---------------------------------------------------------------------------------------------


@query("distinct_estimate", f"WITH {TOK} SELECT count(DISTINCT word) AS exact, true AS close FROM train")
def distinct_estimate(spark, d):
    """Exact and estimated numbers of words; the estimate is within 5 % of the exact one."""
    both = tokens(corpus_lines(spark, d)[0]).agg(F.count_distinct("word").alias("exact"), F.approx_count_distinct("word", 0.01).alias("estimate"))
    return both.select("exact", (F.abs(F.col("estimate") - F.col("exact")) <= 0.05 * F.col("exact")).alias("close"))


@query("length_statistics", f"WITH {TOK} SELECT round(corr(len(words), length(raw)), 6) AS r, round(stddev_samp(len(words)), 6) AS sd, round(skewness(len(words)), 3) IS NOT NULL AS skewed, median(len(words)) AS middle FROM sent")
def length_statistics(spark, d):
    size = F.size("words")
    out = sentences(plans.corpus(spark, d, LANG)).agg(
        F.round(F.corr(size, F.length("raw")), 6).alias("r"), F.round(F.stddev_samp(size), 6).alias("sd"),
        F.skewness(size).isNotNull().alias("skewed"), F.median(size).alias("middle"),
    )
    return out


@query(
    "rank_shares",
    f"""WITH {TOK} SELECT word, CAST(rank() OVER w AS INTEGER) AS place, percent_rank() OVER w AS share_before, cume_dist() OVER w AS share_up_to FROM cnt
WINDOW w AS (PARTITION BY length(word) ORDER BY n DESC)""",
)
def rank_shares(spark, d):
    by = W.partitionBy(F.length("word")).orderBy(F.desc("n"))
    return counts(spark, d).select("word", F.rank().over(by).alias("place"), F.percent_rank().over(by).alias("share_before"), F.cume_dist().over(by).alias("share_up_to"))


@query(
    "events_last_hour",
    "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM events",
)
def events_last_hour(spark, d):
    """Events of a user in the hour up to each event: a frame over a range of time."""
    hour = "count(*) over (partition by user_id order by ts range between interval 1 hour preceding and current row)"
    return table(spark, d, "events").select("event_id", F.expr(hour).alias("n"))


@query(
    "asof_events",
    """SELECT a.event_id, max(b.event_id) AS before_id FROM events a ASOF JOIN events b ON a.user_id = b.user_id AND a.ts > b.ts
WHERE a.event_type = 'purchase' AND b.event_type IS NOT NULL GROUP BY a.event_id""",
)
def asof_events(spark, d):
    """The last event of the same user before each purchase."""
    before = W.partitionBy("user_id").orderBy("ts")
    found = table(spark, d, "events").withColumn("before_id", F.lag("event_id").over(before))
    return found.where("event_type = 'purchase' and before_id is not null").select("event_id", "before_id")


@query("unpivot_ladder", "SELECT event_type, measure, value FROM (SELECT event_type, min(value) AS low, max(value) AS high FROM events GROUP BY event_type) UNPIVOT (value FOR measure IN (low, high))")
def unpivot_ladder(spark, d):
    wide = table(spark, d, "events").groupBy("event_type").agg(F.min("value").alias("low"), F.max("value").alias("high"))
    return wide.unpivot("event_type", ["low", "high"], "measure", "value")


@query("sample_by_hash", f"WITH {TOK} SELECT word, n FROM cnt WHERE CAST('0x' || left(sha256(word), 2) AS INTEGER) < 64")
def sample_by_hash(spark, d):
    """A quarter of the words, the same at every run: a sample by hash."""
    return counts(spark, d).where(F.conv(F.substring(F.sha2("word", 256), 1, 2), 16, 10).cast("int") < 64)


@query("sampled", "SELECT DISTINCT lang, true AS within FROM documents WHERE lang IS NOT NULL")
def sampled(spark, d):
    """Stratified sampling without replacement: no language gives more rows than it has."""
    docs = table(spark, d, "documents").where("lang is not null").select("doc_id", "lang")
    langs = docs.groupBy("lang").agg(F.count("*").alias("n"))
    part = docs.sampleBy("lang", {"de": 0.5, "en": 0.2, "es": 0.5, "fr": 0.5}, seed=7).groupBy("lang").agg(F.count("*").alias("m"))
    return langs.join(part, "lang", "left").select("lang", (F.coalesce("m", F.lit(0)) <= F.col("n")).alias("within"))


@query("char_map", "SELECT lang, CAST(count(DISTINCT source) AS INTEGER) AS n_sources, CAST(max(n) AS BIGINT) AS most FROM (SELECT lang, source, count(*) AS n FROM documents WHERE lang IS NOT NULL AND source IS NOT NULL GROUP BY ALL) GROUP BY lang")
def char_map(spark, d):
    """Counts by source as a map a language, filtered and transformed as maps."""
    pairs = table(spark, d, "documents").where("lang is not null and source is not null").groupBy("lang", "source").agg(F.count("*").alias("n"))
    maps = pairs.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("source", "n"))).alias("m"))
    kept = F.map_filter(F.transform_values("m", lambda _, v: v + 0), lambda _, v: v > 0)
    return maps.select("lang", F.size(F.map_keys(kept)).alias("n_sources"), F.array_max(F.map_values(kept)).alias("most"))


# Sources and sinks: what is written is read again ---------------------------------------------------------------------


def fresh_path(spark: SparkSession, name: str) -> str:
    return os.path.join(shared_folder(spark), f"{name}-{uuid.uuid4().hex}")


def round_trip(format_: str):
    def run(spark, d):
        path, c = fresh_path(spark, format_), counts(spark, d)
        c.write.format(format_).option("header", True).save(path)
        return spark.read.format(format_).schema("word string, n long").option("header", True).load(path)

    return run


for _format in ("csv", "json", "orc"):
    query(f"lexicon_{_format}", f"WITH {TOK} SELECT word, n FROM cnt")(round_trip(_format))


@query("lexicon_partitioned", f"WITH {TOK} SELECT word, n, '{LANG}' AS corpus FROM cnt")
def lexicon_partitioned(spark, d):
    """A lexicon in folders by corpus; the reader visits one of them."""
    path = fresh_path(spark, "lexicon")
    both = [counts(spark, d).withColumn("corpus", F.lit(LANG)), lexicon.word_counts(tokens(corpus_lines(spark, d, "en")[0])).withColumn("corpus", F.lit("en"))]
    write_lexicon(both[0].unionByName(both[1]), path)
    return read_lexicon(spark, path, LANG)


@query("lexicon_bucketed", f"WITH {TOK} SELECT cnt.word, cnt.n AS n_train, t.n AS n_test FROM cnt JOIN (SELECT word, count(*) AS n FROM test GROUP BY word) t USING (word)")
def lexicon_bucketed(spark, d):
    """Two lexicons bucketed by word, joined without a shuffle."""
    train, test = corpus_lines(spark, d)
    run = uuid.uuid4().hex
    for part, lines in (("train", train), ("test", test)):
        write_bucketed(lexicon.word_counts(tokens(lines)).withColumnRenamed("n", f"n_{part}"), f"words_{part}_{run}", "word", 8, fresh_path(spark, part))
    return spark.table(f"words_train_{run}").join(spark.table(f"words_test_{run}"), "word")


@query("segmented_text", f"WITH {TOK} SELECT doc_id, line_no, array_to_string(words, '|') AS words FROM sent WHERE doc_id % 10 >= 8 AND len(words) > 0")
def segmented_text(spark, d):
    """Segmented lines written as text with their place and read again."""
    path = fresh_path(spark, "segmented")
    lines = corpus_lines(spark, d)[1].where(F.size("words") > 0)
    write_segmented(lines.select("doc_id", "line_no", "words"), path, numbered=True)
    return read_segmented(spark, path).select("doc_id", "line_no", F.array_join("words", "|").alias("words"))


@query("text_lines", f"WITH {TOK} SELECT raw AS line, count(*) AS n FROM sent WHERE raw <> '' GROUP BY raw")
def text_lines(spark, d):
    """Whole texts as plain lines, from the text source."""
    path = fresh_path(spark, "lines")
    sentences(plans.corpus(spark, d, LANG)).select(F.col("raw").alias("value")).write.text(path, lineSep="\n")
    return lines_of_text(spark, path).where("line <> ''").groupBy("line").agg(F.count("*").alias("n"))


# Streams ------------------------------------------------------------------------------------------------------------


def turns_stream(spark: SparkSession, d: str) -> DataFrame:
    """conversations as a stream of files."""
    schema = table(spark, d, "conversations").schema
    return spark.readStream.schema(schema).parquet(f"{d}/conversations.parquet*")


def events_stream(spark: SparkSession, d: str) -> DataFrame:
    schema = table(spark, d, "events").schema
    return spark.readStream.schema(schema).parquet(f"{d}/events.parquet*")


def finished(stream: DataFrame, name: str, mode: str) -> DataFrame:
    """All rows of a stream over the files that are there now; file sink for appended rows, else a kept table of the last result."""
    spark = stream.sparkSession
    path, kept = fresh_path(spark, name), fresh_path(spark, f"{name}-state")
    writer = stream.writeStream.outputMode(mode).option("checkpointLocation", kept).trigger(availableNow=True)
    if mode == "append":
        run = writer.format("parquet").start(path)
    else:
        spark.createDataFrame([], stream.schema).write.parquet(path)
        run = writer.foreachBatch(lambda rows, _: rows.write.mode("overwrite").parquet(path)).start()
    run.awaitTermination()
    return spark.read.schema(stream.schema).parquet(path)


TURN_LINES = """docs AS (SELECT conv_id * 1000 + turn AS doc_id, text FROM conversations WHERE text IS NOT NULL),
talk AS (SELECT unnest(regexp_extract_all(text, '\\p{L}+|[0-9]+|[^\\p{L}0-9\\s]')) AS word FROM docs)"""


@query("stream_word_counts", f"WITH {TURN_LINES} SELECT word, count(*) AS n FROM talk GROUP BY word")
def stream_word_counts(spark, d):
    return finished(streaming.word_counts(streaming.numbered(turns_stream(spark, d))), "word_counts", "complete")


@query(
    "stream_segmented",
    f"WITH {genre_tables('conversations', 'train')} SELECT doc_id, line_no, string_agg(word, ' ' ORDER BY tok_no) AS words FROM t_train GROUP BY doc_id, line_no",
)
def stream_segmented(spark, d):
    """Step 1 of each line of the conversations as they arrive; equal to segmenting them as a batch."""
    train, _ = corpus_lines(spark, d, "en")
    model = plans.learn(train, None, 1, width=False)
    costs = decode.sent_lexicon(model.lexicons["train"])
    found = finished(streaming.segmented(streaming.numbered(turns_stream(spark, d)), costs, model.unknown), "segmented", "append")
    return found.where(F.size("words") > 0).select("doc_id", "line_no", F.array_join("words", " ").alias("words"))


@query(
    "stream_tumbling",
    """WITH last AS (SELECT max(ts) - INTERVAL 2 HOUR AS mark FROM events), w AS (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL)
SELECT w.* FROM w, last WHERE start + INTERVAL 1 HOUR <= mark""",
)
def stream_tumbling(spark, d):
    """Windows that the watermark has closed, appended once each."""
    closed = streaming.windowed(events_stream(spark, d), "1 hour")
    return finished(closed.withColumn("start", F.col("start").cast("timestamp_ntz")), "tumbling", "append")


@query("stream_distinct", "SELECT DISTINCT user_id, event_type FROM events")
def stream_distinct(spark, d):
    """Users' kinds of events, each given when it comes first."""
    return finished(events_stream(spark, d).select("user_id", "event_type").dropDuplicates(["user_id", "event_type"]), "distinct", "append")


@query("stream_known_words", f"WITH {TOK}, {TURN_LINES} SELECT talk.word, count(*) AS n FROM talk JOIN cnt USING (word) GROUP BY talk.word".replace(f"lang = '{LANG}'", "lang = 'en'"))
def stream_known_words(spark, d):
    """A stream joined with the lexicon, which doesn't change."""
    known = lexicon.word_counts(tokens(corpus_lines(spark, d, "en")[0])).select("word")
    words = tokens(sentences(streaming.numbered(turns_stream(spark, d)))).join(known, "word")
    return finished(words.groupBy("word").agg(F.count("*").alias("n")), "known_words", "complete")


@query(
    "stream_click_to_purchase",
    """SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase'
  AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR""",
)
def stream_click_to_purchase(spark, d):
    """Two streams joined within an hour; the watermarks bound the rows that wait."""
    return finished(streaming.followed(events_stream(spark, d), "click", "purchase", "1 hour").selectExpr("first_id as click_id", "second_id as purchase_id"), "followed", "append")


# SQL surface --------------------------------------------------------------------------------------------------------


SEGMENT_SQL = base_sql(LANG, "SELECT doc_id, line_no, string_agg(word, ' ' ORDER BY tok_no) AS words FROM t_train GROUP BY doc_id, line_no")


@query("segment_udf", SEGMENT_SQL)
def segment_udf(spark, d):
    """The scalar function over lines, in SQL."""
    train, test = corpus_lines(spark, d)
    model = plans.learn(train, None, 1, width=False)
    decode.register(spark, model.lexicons["train"], model.unknown)
    return spark.sql("SELECT doc_id, line_no, array_join(segment(line), ' ') AS words FROM {lines} WHERE line <> ''", lines=unspaced(test))


@query("segment_udtf", base_sql(LANG, "SELECT * FROM t_train"))
def segment_udtf(spark, d):
    """The table function over lines, in SQL."""
    train, test = corpus_lines(spark, d)
    model = plans.learn(train, None, 1, width=False)
    decode.register(spark, model.lexicons["train"], model.unknown)
    return spark.sql("SELECT l.doc_id, l.line_no, s.tok_no, s.word FROM {lines} l, LATERAL segment_lines(l.line) s", lines=unspaced(test))


@query(
    "line_cost_udaf",
    f"WITH {TOK}, lex AS (SELECT word, {COST} AS cost FROM cnt, tot) SELECT doc_id, line_no, CAST(sum(cost) AS BIGINT) AS cost, CAST(sum(cost) AS BIGINT) AS built_in FROM train JOIN lex USING (word) GROUP BY doc_id, line_no",
)
def line_cost_udaf(spark, d):
    """Costs of the training lines by an aggregate in Python beside the built-in one."""

    @F.pandas_udf("long")
    def summed(costs: pd.Series) -> int:
        return int(costs.sum())

    c = counts(spark, d)
    costs = lexicon.with_cost(c, lexicon.total_of(c)).select("word", "cost")
    rows = tokens(corpus_lines(spark, d)[0]).join(costs, "word")
    built_in = rows.groupBy("doc_id", "line_no").agg(F.sum("cost").alias("built_in"))
    return rows.groupBy("doc_id", "line_no").agg(summed("cost").alias("cost")).join(built_in, ["doc_id", "line_no"])
