"""The steps on small hand-made fixtures, and properties against brute force."""

import itertools
import pickle
import random
from fractions import Fraction

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from pyspark.sql import functions as F

from lexseg.functions import sentences, spans, tokens, unspaced
from lexseg.operators import audit, contested, decode, lattice, lexicon, newwords, phrases, repair, scoring
from lexseg.streaming import followed, segmented, windowed

LATTICE3 = {"研究": 6, "研究生": 2, "生命": 5, "生": 1, "命": 1}


def costs_of(counts, total):
    import math

    return {w: round(1e6 * (math.log(total) - math.log(max(n, 0.5)))) for w, n in counts.items()}


def cuts(text):
    for k in range(len(text)):
        for at in itertools.combinations(range(1, len(text)), k):
            edges = [0, *at, len(text)]
            yield [text[a:b] for a, b in zip(edges, edges[1:])]


def brute(text, costs, unknown):
    best = None
    for words in cuts(text):
        if all(w in costs or len(w) == 1 for w in words):
            ends = list(itertools.accumulate(map(len, words)))
            way = (sum(costs.get(w, unknown) for w in words), len(words), [0, *ends][:-1][::-1], words)
            best = way if best is None or way < best else best
    return best[3]


def test_three_paths(spark):
    lex = spark.createDataFrame([(w, n, c) for (w, n), c in zip(LATTICE3.items(), costs_of(LATTICE3, 20).values())], "word string, n long, cost long")
    frags = spark.createDataFrame([("研究生命",)], "frag string")
    unknown = spark.createDataFrame([(costs_of({"?": 0}, 20)["?"],)], "cost long")
    edges = lattice.edges(frags, lex, 3, unknown)
    paths = {"/".join(r["words"]) for r in decode.all_paths(edges).collect()}
    dictionary_only = {p for p in paths if all(w in LATTICE3 for w in p.split("/"))}
    assert dictionary_only == {"研究/生命", "研究生/命", "研究/生/命"}
    chances = [decode.probability(p.split("/"), LATTICE3, 20) for p in ("研究/生命", "研究生/命", "研究/生/命")]
    assert chances == pytest.approx([0.075, 0.005, 0.00075])
    assert decode.best_path(edges).first()["words"] == ["研究", "生命"]
    assert decode.greedy_path(edges).first()["words"] == ["研究生", "命"]
    assert decode.greedy_path(edges, backward=True).first()["words"] == ["研究", "生命"]
    assert decode.segmented_fragments(frags, lex, 10**8).first()["words"] == ["研究", "生命"]


@settings(max_examples=150, deadline=None)
@given(st.text("abc", min_size=1, max_size=9), st.dictionaries(st.text("abc", min_size=1, max_size=4), st.integers(0, 5), max_size=8))
def test_cheapest_path_is_brute_force(text, counts):
    costs, unknown = costs_of(counts, 40), costs_of({"?": 0}, 40)["?"]
    words = decode.cheapest(text, costs, max(map(len, counts), default=1), unknown)
    assert "".join(words) == text
    assert words == brute(text, costs, unknown)
    best = decode.k_cheapest(text, costs, max(map(len, counts), default=1), unknown, 3)
    assert best[0][0] == sum(costs.get(w, unknown) for w in words)
    for way in (decode.longest_words(text, costs, 4), decode.longest_words(text, costs, 4, backward=True)):
        assert "".join(way) == text
        assert sum(costs.get(w, unknown) for w in way) >= best[0][0]


def test_cheapest_path_tries_only_lengths_that_words_have():
    costs = decode.Costs({"ab": 3, "abcd": 5, "abcdefgh": 6, "z" * 500: 1, "b": 2})
    assert costs.lengths == {"abcd": (1, 2, 4, 8), "zzzz": (1, 500)}
    tried = []

    class Watched(decode.Costs):
        def get(self, word, default=None):
            tried.append(word)
            return super().get(word, default)

    watched, text = Watched(costs), "abcdefghab" * 20
    assert decode.cheapest(text, watched, 500, 9) == ["abcdefgh", "ab"] * 20
    assert len(tried) < 4 * len(text)
    again = pickle.loads(pickle.dumps(costs))
    assert again == costs and again.lengths == costs.lengths


def test_join_path_decodes_long_fragments(spark):
    counts = {"a": 5, "ab": 3, "b": 2, "bab": 1, "c": 4}
    costs = costs_of(counts, 20)
    lex = spark.createDataFrame([(w, n, costs[w]) for w, n in counts.items()], "word string, n long, cost long")
    texts = ["c" * 4100, "abbabc" * 720, "abcx"]
    frags = spark.createDataFrame([(t,) for t in texts], "frag string")
    for method in ("cheapest", "forward", "backward"):
        sent = {r["frag"]: r["words"] for r in decode.segmented_fragments(frags, lex, 10**8, method).collect()}
        joined = {r["frag"]: r["words"] for r in decode.segmented_fragments(frags, lex, 10**8, method, most_words=1).collect()}
        assert joined == sent and joined["c" * 4100] == ["c"] * 4100


def test_native_and_arrow_decoders_agree(spark):
    import random

    dice = random.Random(3)
    counts = {"".join(dice.choices("abcd", k=dice.randint(1, 4))): dice.randint(1, 9) for _ in range(25)}
    texts = sorted({"".join(dice.choices("abcd", k=dice.randint(1, 30))) for _ in range(60)})
    total = sum(counts.values())
    costs = costs_of(counts, total)
    unknown = costs_of({"?": 0}, total)["?"]
    lex = spark.createDataFrame([(w, n, costs[w]) for w, n in counts.items()], "word string, n long, cost long")
    frags = spark.createDataFrame([(t,) for t in texts], "frag string")
    edges = lattice.edges(frags, lex, 4, spark.createDataFrame([(unknown,)], "cost long"))
    native = {r["frag"]: r["words"] for r in decode.best_path(edges).collect()}
    arrow = {r["frag"]: r["words"] for r in decode.segmented_fragments(frags, lex, unknown).collect()}
    assert native == arrow
    greedy = {r["frag"]: r["words"] for r in decode.greedy_path(edges, backward=True).collect()}
    assert greedy == {r["frag"]: r["words"] for r in decode.segmented_fragments(frags, lex, unknown, "backward").collect()}


def test_recursive_decoder_beyond_the_row_limit(spark):
    key = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(key)
    lex = spark.createDataFrame([("ab", 1, 5), ("b", 1, 9), ("abc", 1, 30)], "word string, n long, cost long")
    frags = spark.createDataFrame([("ab" * k + "c",) for k in range(8)], "frag string")
    edges = lattice.edges(frags, lex, 3, spark.createDataFrame([(20,)], "cost long"))
    want = {r["frag"]: r["words"] for r in decode.best_path(edges).collect()}
    try:
        spark.conf.set(key, "10")
        assert {r["frag"]: r["words"] for r in decode.best_path_sql(edges).collect()} == want and len(want) == 8
        assert spark.conf.get(key) == "10"
    finally:
        spark.conf.set(key, before)


def test_recursive_decoder_takes_any_length(spark):
    key = "spark.sql.cteRecursionLevelLimit"
    before = spark.conf.get(key)
    lex = spark.createDataFrame([("ab", 1, 5), ("b", 1, 9), ("bca", 1, 12), ("abc", 1, 30)], "word string, n long, cost long")
    frags = spark.createDataFrame([("abc" * 400)[:k] for k in (1, 16, 17, 63, 64, 65, 128, 129, 1200)], "string").toDF("frag")
    edges = lattice.edges(frags, lex, 3, spark.createDataFrame([(20,)], "cost long"))
    want = {r["frag"]: r["words"] for r in decode.best_path(edges).collect()}
    try:
        spark.conf.set(key, "3")
        assert {r["frag"]: r["words"] for r in decode.best_path_sql(edges).collect()} == want and len(want) == 9
        assert spark.conf.get(key) == "3"
    finally:
        spark.conf.set(key, before)


def toks(spark, *lines):
    rows = [(1, i, k, w) for i, line in enumerate(lines) for k, w in enumerate(line.split())]
    return spark.createDataFrame(rows, "doc_id long, line_no int, tok_no int, word string")


def texts_of(df):
    return [" ".join(r["words"]) for r in repair.lines_of(df).orderBy("line_no").collect()]


def test_merge_singles(spark):
    stats = spark.createDataFrame([("a", 0.9), ("b", 0.95), ("c", 0.99), ("d", 0.85)], "ch string, p_inword double")
    lines = toks(spark, "xx a b c d yy", "a d b", "a", "z a b")
    assert texts_of(repair.merge_singles(lines, stats)) == ["xx abc d yy", "a d b", "a", "z ab"]
    assert texts_of(repair.merge_singles(lines, stats, mode="all_or_none")) == ["xx a b c d yy", "a d b", "a", "z a b"]
    assert texts_of(repair.merge_singles(lines, stats, unseen_inword=0.9))[3] == "zab"


def test_attach_suffixes(spark):
    suffixes = spark.createDataFrame([("s",), ("t",)], "ch string")
    assert texts_of(repair.attach_suffixes(toks(spark, "ab s c", "a s b", "ab s t", "s ab"), suffixes)) == ["abs c", "a s b", "abst", "s ab"]


def consistent(words, best, order, lock):
    """Plain passes over one line."""
    free = [True] * len(words)
    for k in range(order, 0, -1):
        out, opened, i = [], [], 0
        while i < len(words):
            text = "".join(words[i : i + k])
            hit = best.get(text) if i + k <= len(words) and all(free[i : i + k]) else None
            if hit and (lock or hit != words[i : i + k]):
                out += hit
                opened += [not lock] * len(hit)
                i += k
            else:
                out.append(words[i])
                opened.append(free[i])
                i += 1
        words, free = out, opened
    return words


def test_consistency(spark):
    train = sentences(spark.createDataFrame([(0, "the ab x\n" * 9 + "q a b\n" * 3 + "a b\n" * 9 + "cd ab\n")], "doc_id long, text string"))
    best = lexicon.phrase_best(lexicon.phrase_table(train, 3))
    table = {r["text"]: r["seg"].split(" ") for r in best.collect()}
    given_ = ["the a b x", "zz ab", "q ab", "cd a b", "ab", "k m"]
    for lock in (True, False):
        got = [" ".join(r["words"]) for r in repair.make_consistent(repair.lines_of(toks(spark, *given_)), best, 3, lock).orderBy("line_no").collect()]
        assert got == [" ".join(consistent(line.split(), table, 3, lock)) for line in given_]
    locked = [" ".join(r["words"]) for r in repair.make_consistent(repair.lines_of(toks(spark, *given_)), best, 3).orderBy("line_no").collect()]
    assert locked[0] == "the ab x"  # the context decides
    assert locked[1] == "zz a b"  # the majority decides: 12 times two words, 10 times one


def test_restoring_looks_all_runs_up_at_once(spark):
    rng = random.Random(7)
    docs = [(k, "\n".join(" ".join(rng.choices(["a", "b", "ab", "ba", "aba", "é", "𠀀", "."], k=rng.randrange(9))) for _ in range(4))) for k in range(40)]
    lines = sentences(spark.createDataFrame(docs, "doc_id long, text string"))
    train, test = lines.where("doc_id % 2 = 0"), lines.where("doc_id % 2 = 1").select("doc_id", "line_no", "words")
    for order in (1, 3, 4):
        best = lexicon.phrase_best(lexicon.phrase_table(train, order))
        table = {r["text"]: r["seg"].split(" ") for r in best.collect()}
        ways = phrases.phrase_ways(train, order)
        assert sorted(r["seg"] for r in ways.collect()) == sorted(" ".join(seg) for seg in table.values())
        got = {(r["doc_id"], r["line_no"]): r["words"] for r in phrases.restored(test, ways, order).collect()}
        given_ = {(r["doc_id"], r["line_no"]): r["words"] for r in test.collect()}
        assert got == {k: consistent(w, table, order, True) for k, w in given_.items()}
        assert (got == given_) == (order == 1)


def test_steps_of_lines_are_those_of_tokens(spark):
    stats = spark.createDataFrame([("a", 0.9), ("b", 0.95), ("c", 0.85), ("s", 0.1), (".", 1.0)], "ch string, p_inword double")
    suffixes = spark.createDataFrame([("s",), ("t",)], "ch string")
    given_ = toks(spark, "xx a b c d yy", "a b . . s", "s ab s t", "12 s a t t", "b a a")
    lines = repair.lines_of(given_)
    letters, none = repair.inword_letters(stats, [0.85, 1.0])
    assert letters == {"a", "b"} and not none
    rows = lambda df: {r["line_no"]: r["words"] for r in df.collect()}
    assert rows(repair.repaired_lines(lines, letters, None)) == rows(repair.lines_of(repair.merge_singles(given_, stats)))
    assert rows(repair.repaired_lines(lines, None, {"s", "t"})) == rows(repair.lines_of(repair.attach_suffixes(given_, suffixes)))


def test_scores_of_lines_are_those_of_spans(spark):
    gold, base = toks(spark, "ab c d", "e", "abc d"), toks(spark, "a b c d", "e", "a b c d")
    words = spark.createDataFrame([("ab",), ("c",)], "word string")
    lines = repair.lines_of(gold)
    settings = {0: {"a", "b"}, 1: {"a", "b", "c"}, 2: set()}
    got = {r["setting"]: r[1:] for r in scoring.score_lines(lines, {0: repair.lines_of(base)}, words, settings).collect()}
    for k, letters in settings.items():
        stats = spark.createDataFrame([(c, 1.0) for c in letters], "ch string, p_inword double")
        assert got[k] == tuple(scoring.score(spans(gold), spans(repair.merge_singles(base, stats)), words).first())
    both = scoring.score_lines(lines, {1: lines, 2: lines.where("line_no = 1"), 3: lines.where("line_no > 9")}, words).collect()
    assert [(r["setting"], r["n_gold"], r["n_sys"], r["n_hit"], r["n_oov"], r["hit_oov"]) for r in both] == [(1, 6, 6, 6, 4, 4), (2, 6, 1, 1, 4, 1), (3, 6, 0, 0, 4, 0)]


def test_scores(spark):
    gold, system = spans(toks(spark, "ab c d", "e")), spans(toks(spark, "ab cd", "e"))
    words = spark.createDataFrame([("ab",), ("c",)], "word string")
    row = scoring.score(gold, system, words).first()
    assert (row["n_gold"], row["n_sys"], row["n_hit"], row["n_oov"], row["hit_oov"]) == (4, 3, 2, 2, 1)
    assert Fraction(row["recall"]) == Fraction(1, 2) and row["precision"] == pytest.approx(2 / 3) and row["f"] == pytest.approx(4 / 7)
    same = scoring.score(gold, gold, words).first()
    assert same["recall"] == same["precision"] == same["f"] == same["r_oov"] == same["r_iv"] == 1.0


def test_audit(spark):
    lines = sentences(spark.createDataFrame([(0, "a bc\nab c\nx ab c\nx a bc")], "doc_id long, text string"))
    found = audit.inconsistent(audit.segmentations(lines))
    assert {r["text"] for r in found.collect()} == {"abc"}
    test = sentences(spark.createDataFrame([(0, "a b c")], "doc_id long, text string"))
    crossed = audit.cross(audit.segmentations(lines), audit.segmentations(test))
    assert {(r["text"], r["test_seg"]) for r in crossed.collect()} == {("bc", "b c"), ("ab", "a b")}
    stretch = audit.disagreements(spans(toks(spark, "ab c d e")), spans(toks(spark, "a bc d e"))).collect()
    assert [(r["c_start"], r["c_end"], r["n_gold"], r["n_sys"]) for r in stretch] == [(0, 3, 2, 2)]


def test_contested_texts_are_all_that_audits_need(spark):
    rng = random.Random(5)
    words = ["a", "b", "ab", "ba", "aba", "é", "éa", "aé", "1", "12", "2", ".", "’", "ab" * 40_000, "b" + "ab" * 39_999 + "a"]
    weights = [9] * 13 + [0.05] * 2
    docs = [(k, "\n".join(" ".join(rng.choices(words, weights, k=rng.randrange(12))) for _ in range(3))) for k in range(60)] + [(60, None), (61, "")]
    docs += [(62, "unlike others"), (63, "these are cut in one way")]
    lines = sentences(spark.createDataFrame(docs, "doc_id long, text string")).cache()
    train, test = lines.where("doc_id % 3 > 0"), lines.where("doc_id % 3 = 0")
    whole, few = [audit.segmentations(p) for p in (train, test)], contested.contested(train, test)
    rows = lambda df: sorted(map(tuple, df.collect()))
    for f in (audit.cross, audit.cross_constant):
        assert rows(f(*few)) == rows(f(*whole)) != []
    assert rows(audit.inconsistent(*contested.contested(train))) == rows(audit.inconsistent(whole[0])) != []
    kept = {r["text"] for p in few for r in p.select("text").collect()}
    assert not kept & {"unlike", "unlikeothers", "thesearecut", ".", "’"}
    nothing = lines.where("1 = 0")
    assert [p.count() for p in contested.contested(nothing, nothing)] == [0, 0]


def test_recognisers(spark):
    def words(f, *rows, **options):
        return sorted(r["word"] for r in f(spark.createDataFrame([(x,) for x in rows], "text string"), **options).collect())

    runs = newwords.charset_runs(spark.createDataFrame([("共三百年。",), ("第五年的",), ("于一九九八年，",)], "text string"))
    assert sorted(r["word"] for r in newwords.post_rules(runs).collect()) == sorted(["三百", "第五", "一九九八年"])
    assert words(newwords.before_marker, "代表，李小明（男），", "（男）") == ["李小明"]
    assert words(newwords.enumerations, "：王一、李二三、张四五、", "王一、李二") == ["张四五", "李二三", "王一"]
    assert words(newwords.after_title, "教授王小一，") == ["王小一"]
    assert words(newwords.by_context, "这书是周大石写给我们", "这书是吴大石写给我们") == ["周大石"]
    assert words(newwords.places, "江东省大河市小山镇上村") == ["上村", "大河市", "小山镇"]
    names = spark.createDataFrame([("欧阳小明",), ("王二",), ("叶小小",)], "word string")
    surnames = spark.createDataFrame([("欧阳",), ("欧",), ("王",), ("叶",)], "surname string")
    split = {r["word"]: (r["family"], r["given"]) for r in newwords.split_family(names, surnames, foreign=names.where("word = '叶小小'")).collect()}
    assert split == {"欧阳小明": ("欧阳", "小明"), "王二": ("王", "二"), "叶小小": (None, "叶小小")}


def test_all_rules_against_patterns(spark):
    import re

    from lexseg.sources.notices import notices, truth

    customers = spark.range(1, 301).withColumnRenamed("id", "c_custkey")
    whole = notices(customers, split=False)
    text = unspaced(whole).select(F.col("line").alias("text"))
    lines = [r["text"] for r in text.collect()]
    han, alt = "[\u4e00-\u9fff]", newwords.alternatives
    want = set()
    for line in lines:
        want |= {("before_marker", w) for w in re.findall(rf"({han}{{2,4}})(?=[(（](?:{alt(newwords.MARKERS)})[)）])", line)}
        for found in re.findall(rf"((?:{han}{{2,4}})(?:、(?:{han}{{2,4}})){{2,}})", line):
            want |= {("enumerations", w) for w in found.split("、")}
        want |= {("after_title", w) for w in re.findall(rf"(?:{alt(newwords.TITLES)})({han}{{2,3}}(?:·{han}{{2,6}})*)", line)}
        want |= {("by_context", w) for w in re.findall(rf"(?<=[是和由])((?:{alt(newwords.SURNAMES)}){han}{{1,2}})(?=[写在，])", line)}
        marks = "[" + "".join(newwords.DESIGNATORS) + "]"
        want |= {("places", w) for w in re.findall(rf"(?<={marks})((?:(?!{marks})\w){{1,3}}{marks})", line)}
    rules = ("before_marker", "enumerations", "after_title", "by_context", "places")
    got = {tuple(r) for r in newwords.all_rules(text, rules, split=False).collect()}
    assert got == want
    scores = {r["rule"]: r for r in newwords.score_rules(newwords.all_rules(text, rules, split=False), truth(whole)).collect()}
    assert scores["places"]["recall"] == 1.0 and scores["by_context"]["recall"] > 0.5 and scores["after_title"]["n_true"] > 30
    parts = {r["word"] for r in newwords.all_rules(text, rules).collect()}
    assert {"欧阳", "王"} <= parts and not {w for w in parts if len(w) in (2, 3) and w[0] in "王李张" and w[-1] not in "市镇省"}


def test_recognised_words_raise_recall(spark):
    from lexseg import plans
    from lexseg.sources.notices import notices

    for split in (True, False):
        lines = notices(spark.range(1, 401).withColumnRenamed("id", "c_custkey"), split)
        rows = [((1,), "train"), ((1,), "full"), ((1, 2), "full"), ((1, 2, 3, 4), "full")]
        got = plans.ladder_of(lines.where("doc_id % 10 < 5"), lines.where("doc_id % 10 >= 5"), rows, 4, False, split).orderBy("row").collect()
        assert got[1]["r_oov"] > got[0]["r_oov"] + 0.2 and got[1]["f"] > got[0]["f"]


def test_odd_lines(spark):
    docs = spark.createDataFrame([(1, None), (2, ""), (3, "a"), (4, "..."), (5, "𠀀 b")], "doc_id long, text string")
    lines = sentences(docs)
    assert {r["doc_id"]: r["words"] for r in lines.collect()} == {2: [], 3: ["a"], 4: [".", ".", "."], 5: ["𠀀", "b"]}
    assert tokens(lines).count() == 6
    assert sorted(r["line"] for r in unspaced(lines).collect()) == sorted(["", "a", "...", "𠀀b"])


def test_width_variants(spark):
    lex = spark.createDataFrame([("１２", 3, "train"), ("ab", 2, "train")], "word string, n long, origin string")
    got = {(r["word"], r["n"]) for r in lexicon.width_variants(lex).collect()}
    assert got == {("１２", 3), ("ab", 2), ("12", 0)}
    assert ("12", 3) in {(r["word"], r["n"]) for r in lexicon.width_variants(lex, derived_freq="inherit").collect()}


def test_stream_equals_batch(spark, tmp_path):
    from lexseg.streaming import word_counts

    docs = spark.createDataFrame([(k, f"a b c{k % 3}\na") for k in range(20)], "doc_id long, text string")
    docs.repartition(4).write.parquet(str(tmp_path / "in"))
    stream = word_counts(spark.readStream.schema(docs.schema).parquet(str(tmp_path / "in")))
    query = stream.writeStream.format("memory").queryName("counted").outputMode("complete").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "ck")).start()
    query.awaitTermination(120)
    assert {tuple(r) for r in spark.table("counted").collect()} == {tuple(r) for r in word_counts(docs).collect()}


def test_late_rows_are_dropped(spark, tmp_path):
    """A row two hours behind the watermark doesn't change a window that has been given out."""
    from datetime import datetime

    path, out = tmp_path / "in", str(tmp_path / "out")
    schema = "event_id long, ts timestamp, user_id long, event_type string"

    def arrive(k, rows):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(path))
        stream = windowed(spark.readStream.schema(schema).parquet(str(path)), "1 hour", watermark="1 hour")
        run = stream.writeStream.format("parquet").outputMode("append").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "ck")).start(out)
        run.awaitTermination(120)

    arrive(1, [(1, datetime(2024, 1, 1, 0, 10), 1, "a"), (2, datetime(2024, 1, 1, 5, 0), 1, "a")])
    arrive(2, [(3, datetime(2024, 1, 1, 0, 20), 1, "a"), (4, datetime(2024, 1, 1, 5, 30), 1, "a"), (5, datetime(2024, 1, 1, 9, 0), 1, "a")])
    got = {(r["start"].hour, r["n"]) for r in spark.read.parquet(out).collect()}
    assert got == {(0, 1), (5, 2)}  # the row of 0:20 came too late, that of 5:30 in time; the window of 9:00 is open


def test_streams_equal_batches(spark, tmp_path):
    from datetime import datetime, timedelta

    lex = spark.createDataFrame([("ab", 10), ("c", 7)], "word string, cost long")
    docs = spark.createDataFrame([(1, "abc½c\nab 12 ab"), (2, None), (3, "")], "doc_id long, text string")
    docs.write.parquet(str(tmp_path / "docs"))
    costs = decode.sent_lexicon(lex)
    run = segmented(spark.readStream.schema(docs.schema).parquet(str(tmp_path / "docs")), costs, 9).writeStream.format("memory").queryName("cut_lines").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "ck1")).start()
    run.awaitTermination(120)
    batch = decoded_lines(spark, docs, lex)
    assert {(r["doc_id"], r["line_no"], tuple(r["words"])) for r in spark.table("cut_lines").collect() if r["words"]} == batch
    start = datetime(2024, 1, 1)
    events = spark.createDataFrame([(k, start + timedelta(minutes=17 * k), k % 3, "click" if k % 2 else "purchase") for k in range(40)], "event_id long, ts timestamp, user_id long, event_type string")
    events.write.parquet(str(tmp_path / "events"))
    stream = followed(spark.readStream.schema(events.schema).parquet(str(tmp_path / "events")), "click", "purchase", "1 hour")
    run = stream.writeStream.format("memory").queryName("pairs").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "ck2")).start()
    run.awaitTermination(120)
    assert {tuple(r) for r in spark.table("pairs").collect()} == {tuple(r) for r in followed(events, "click", "purchase", "1 hour").collect()} != set()


def decoded_lines(spark, docs, lex):
    """Lines of docs cut fragment by fragment, as the batch decoder does it."""
    frags = lattice.fragments(unspaced(sentences(docs)))
    cut = decode.segmented_fragments(lattice.distinct_fragments(frags), lex, 9)
    out = {}
    for r in frags.join(cut, "frag").orderBy("doc_id", "line_no", "frag_no").collect():
        out.setdefault((r["doc_id"], r["line_no"]), []).extend(r["words"])
    return {(*k, tuple(v)) for k, v in out.items()}


@settings(max_examples=50, deadline=None)
@given(st.text(alphabet="ab1 é½漢-𠀀", max_size=12))
def test_fragments_of_one_line(line):
    import regex

    assert lattice.fragments_of(line) == regex.findall(r"\p{L}+|[0-9]+|[^\p{L}0-9]", line)


def test_sql_functions(spark):
    lex = spark.createDataFrame([("ab", 10), ("c", 7)], "word string, cost long")
    decode.register(spark, lex, 9)
    assert spark.sql("SELECT segment('abca') AS w").first()["w"] == ["ab", "c", "a"]
    assert [tuple(r) for r in spark.sql("SELECT tok_no, word FROM segment_lines('ab12') ORDER BY tok_no").collect()] == [(0, "ab"), (1, "1"), (2, "2")]
    with pytest.raises(ValueError):
        decode.register(spark, lex, 9, most_words=1)


@settings(max_examples=30, deadline=None)
@given(st.text(alphabet="abc", min_size=1, max_size=7), st.dictionaries(st.text(alphabet="abc", min_size=1, max_size=3), st.integers(1, 4), max_size=6))
def test_k_best_is_brute_force(text, costs):
    ways = []
    for words in cuts(text):
        if all(w in costs or len(w) == 1 for w in words):
            starts = [0, *itertools.accumulate(map(len, words))][:-1]
            ways.append((sum(costs.get(w, 5) for w in words), len(words), starts[::-1], words))
    assert decode.k_cheapest(text, costs, 3, 5, 4) == [(c, w) for c, _, _, w in sorted(ways)[:4]]
