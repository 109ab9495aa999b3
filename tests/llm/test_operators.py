"""Operators against brute force on small fixtures with odd rows."""

import collections
import hashlib
import re
import sys
import zlib

import numpy as np
from lexseg import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from lexseg.llm import decontamination, graph, language, licenses, neighbours, ngram_join, packing, pii, substring_dedup, suffix_dedup, toxicity

TOKENIZER = _tokenizer_assets.path("word_bpe_49k.json")
BASE = " ".join(f"w{k}" for k in range(60))


def edited(text, at, word="zz"):
    words = text.split()
    words[at] = word
    return " ".join(words)


ROWS = [
    (1, BASE), (2, BASE), (3, edited(BASE, 30)), (4, edited(edited(BASE, 5), 50)), (5, None), (6, ""), (7, "one two"), (8, "One  TWO\n"), (9, " \t\n"),
    (10, "a b c d e f"), (11, "Straße é 𠀀 x" * 30), (12, "\n".join([BASE, "other line here now ok", BASE[:50]])), (12, "repeated id"), (12, "repeated id"), (None, "no id"),
]


def docs_of(spark, rows=ROWS):
    df = spark.createDataFrame(rows, "doc_id long, text string")
    return df.withColumns({"length": F.lit(1), "key": F.lit("k"), "cls": F.lit("c"), "email": F.lit("e"), "n": F.lit(2), "score": F.lit(0.5), "component": F.lit(3)})


def empty(spark):
    return docs_of(spark).where("1 = 0")


def test_packing(spark):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(TOKENIZER)
    rows = [*ROWS, (20, "word, " * 5000), (21, "don't <|endoftext|> ΑΣ İx ﬁ 1234 ,,. a..b " * 3)]
    got = packing.pack_documents(docs_of(spark, rows), TOKENIZER, shard_items=8).toPandas()
    want = collections.Counter()
    for doc_id, text in rows:
        ids = np.array(tokenizer.encode(text or "", add_special_tokens=False).ids + [0], dtype="<u4")
        for piece, at in enumerate(range(0, len(ids), 2048)):
            part = ids[at : at + 2048]
            want[(doc_id, piece, at, len(part), zlib.crc32(part.tobytes()))] += 1
    have = collections.Counter((None if r.doc_id != r.doc_id else int(r.doc_id), r.piece, r.start, r.length, r.ids_crc32) for r in got.itertuples())
    assert have == want
    for _, part in got.groupby("sequence_id"):
        part = part.sort_values("offset")
        assert part["length"].sum() <= 2048 and list(part["offset"]) == [0, *part["length"].cumsum()[:-1]]
    assert packing.pack_documents(empty(spark), TOKENIZER).count() == 0


def test_packing_with_full_cache(monkeypatch):
    from tokenizers import Tokenizer

    monkeypatch.setattr(packing, "MAX_CACHE", 3)
    tokenizer, cache = Tokenizer.from_file(TOKENIZER), packing.ChunkIds(TOKENIZER)
    for text in ("one two three four five", "a  b\n\nc, ", "", "one  six two  seven. eight  nine", "one  ten"):
        assert packing.encoded(text, cache) == np.array(tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()
        assert len(cache) <= 3 + len(text.split()) * 2


def test_packing_of_new_words_without_the_whole_tokeniser():
    from tokenizers import Tokenizer

    tokenizer, cache, met = Tokenizer.from_file(TOKENIZER), packing.ChunkIds(TOKENIZER), []

    class Noted:
        def encode(self, text, **options):
            met.append(text)
            return tokenizer.encode(text, **options)

    cache.tokenizer = Noted()
    odd = "Äöü ŉa ſt ǆ ßß ªº ñandú*** élan?! naïve-ish can't. don'ts, 'll x'll a<|endoftext|>. a<|b ok|> 1st 2.5 αβγ. слово! e\u0301a. ａｂ ʰa ɐb İI ... $%& ΑΣ"
    for text in (odd, odd.upper(), odd.title(), odd.replace(" ", ""), odd.lower()):
        assert packing.encoded(text, cache) == np.array(tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()
    met.clear()
    text = "zorbing quexly, flúmpe*** wöbbel. splörk"
    assert packing.encoded(text, cache) == np.array(tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()
    assert not [chunk for chunk in met if chunk.isalpha()]


def test_packing_cache_stays_small():
    cache = packing.ChunkIds(TOKENIZER)
    for k in range(0, 450_000, 1000):
        packing.encoded(" ".join("".join(chr(97 + n // 26**p % 26) for p in range(5)) for n in range(k, k + 1000)), cache)
    held = sum(sys.getsizeof(x) + sum(map(sys.getsizeof, [*x, *x.values()])) for x in (cache, cache.older))
    assert held < 30_000_000


def test_sum_of_squares_by_hand():
    rng = np.random.default_rng(1)
    sizes = rng.integers(1, 21, 200)
    bins = packing.sum_of_squares(sizes, 20)
    fill, counts = {}, collections.Counter()
    for size, b in zip(sizes.tolist(), bins.tolist()):
        def after(gap):
            new = counts.copy()
            if gap < 20:
                new[gap] -= 1
            if gap - size:
                new[gap - size] += 1
            return sum(v * v for v in new.values())

        gaps = sorted(g for g in counts if counts[g] > 0 and g >= size) + [20]
        gap = 20 - fill[b] if b in fill else 20
        assert after(gap) == min(map(after, gaps))
        if gap < 20:
            counts[gap] -= 1
        fill[b] = fill.get(b, 0) + size
        if fill[b] < 20:
            counts[20 - fill[b]] += 1
    assert max(fill.values()) <= 20


def shingles(text):
    words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").lower())
    return {tuple(words[i : i + 5]) for i in range(max(len(words) - 4, 1))} if words else set()


def test_decontamination(spark):
    item = " ".join(f"q{k}" for k in range(40))
    items = spark.createDataFrame([(1, item), (2, "tiny one"), (3, None), (4, ""), (5, BASE)], "item_id long, text string")
    rows = [*ROWS, (30, "x " * 3000 + item.upper() + " y" * 3000), (31, edited(item, 20)), (32, edited(edited(item, 8), 30)), (33, "a tiny, one"), (34, "tiny two one")]
    for block in (10, 10**6):
        got = {(r["doc_id"], r["item_id"]) for r in decontamination.contained_items(docs_of(spark, rows), items, block_chars=block).collect()}
        want = set()
        for doc_id, text in rows:
            words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").lower())
            for item_id, q in items.collect():
                own = shingles(q)
                have = {tuple(words[i : i + n]) for n in {len(s) for s in own} for i in range(len(words) - n + 1)}
                if own and len(own & have) >= 0.8 * len(own):
                    want.add((doc_id, item_id))
        assert got == want and {(30, 1), (31, 1), (33, 2)} <= got and (32, 1) not in got
    clean = decontamination.clean_documents(docs_of(spark, rows), items)
    assert clean.columns == docs_of(spark).columns
    gone = {t for d, t in rows for i, _ in want if d == i and t and (d != 12 or len(t) > 20)}
    assert collections.Counter((r["doc_id"], r["text"]) for r in clean.collect()) == collections.Counter((d, t) for d, t in rows if t not in gone)
    assert decontamination.contained_items(empty(spark), items).count() == 0
    assert decontamination.contained_items(docs_of(spark), items.where("1 = 0")).count() == 0


def doc_shingles(text):
    words = [w for w in re.split(rb"[\x20\x09-\x0d]+", (text or "").encode().lower()) if w]
    return {tuple(words[i : i + 5]) for i in range(max(len(words) - 4, 1))} if words else set()


def components_of(sets):
    parent = list(range(len(sets)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            if a and 100 * len(a & sets[j]) >= 80 * len(a | sets[j]):
                parent[root(i)] = root(j)
    return [root(i) for i in range(len(sets))]


def test_ngram_join(spark):
    rng = np.random.default_rng(5)
    rows = list(ROWS[:12])
    text = [f"v{k}" for k in range(40)]
    for k in range(60):  # a chain of edits, and copies
        text = list(text)
        text[int(rng.integers(0, 40))] = f"e{k // 2}"
        rows.append((100 + k, " ".join(text)))
        rows += [(300 + k, " ".join(text))] * (k % 3 == 0)
    rows += [(500 + k, "common words that every one of these shares " * 2 + f"and {k} then {k * 7} so {k + 1}") for k in range(40)]
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.doc_components(docs_of(spark, rows)).collect()}
    sets = [doc_shingles(t) for _, t in rows]
    roots = components_of(sets)
    lowest = {}
    for (doc_id, _), root in zip(rows, roots):
        lowest[root] = min(lowest.get(root, doc_id), doc_id)
    assert got == {doc_id: (len(s), lowest[r]) for (doc_id, _), s, r in zip(rows, sets, roots)}
    assert ngram_join.doc_components(empty(spark)).count() == 0
    kept = ngram_join.one_of_each(docs_of(spark))
    assert kept.columns == docs_of(spark).columns
    assert sorted(r["doc_id"] or 0 for r in kept.collect()) == [0, 1, 4, 5, 6, 7, 9, 10, 11, 12, 12]


def test_components_of_few_links_need_no_exchange(spark, monkeypatch):
    rng = np.random.default_rng(3)
    edges = spark.createDataFrame(rng.integers(-40, 40, (30, 2)).tolist() + [[5, 5], [None, 1]], "a long, b long")
    few = graph.components(edges)
    assert "Exchange" not in few._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(graph, "FEW", 0)
    assert sorted(few.collect()) == sorted(graph.components(edges).collect())


@pytest.mark.parametrize("few", [0, 1000])
def test_components_both_ways(spark, monkeypatch, few):
    monkeypatch.setattr(graph, "FEW", few)
    test_components(spark)


def test_components(spark):
    edges = [(k, k + 1) for k in range(1, 40)] + [(100, k) for k in range(101, 130)] + [(7, 7), (200, 90)]
    got = {r["node"]: r["component"] for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{k: 1 for k in range(1, 41)}, **{k: 100 for k in range(100, 130)}, 90: 90, 200: 90}
    assert graph.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_substring_dedup(spark):
    assert substring_dedup.tune_bands(0.8, 0.999) == (3, 10)
    got = substring_dedup.repeated_paragraphs(docs_of(spark)).toPandas()
    whole = got[got["piece"] == 0]
    groups = [set(map(int, g)) for _, g in whole.groupby("cluster_id")["doc_id"]]
    assert {1, 2, 3, 12} in groups or {1, 2, 3, 4, 12} in groups
    assert {7, 8} in groups and not set(whole["doc_id"]) & {5, 6, 9, 10, 11}
    assert all((~g["removed"]).sum() == 1 for _, g in got.groupby("cluster_id"))
    passage = " ".join(f"p{k}" for k in range(70))
    rows = [(1, "start " * 3 + passage + " " + " ".join(f"a{k}" for k in range(90))), (2, " ".join(f"b{k}" for k in range(80)) + " " + passage + " end")]
    found = substring_dedup.repeated_paragraphs(docs_of(spark, rows)).toPandas()
    assert set(found["doc_id"]) == {1, 2}
    assert substring_dedup.repeated_paragraphs(empty(spark)).count() == 0


def test_substring_dedup_across_lines(spark):
    def broken(words, *at):
        return "\n".join(" ".join(words[a:b]) for a, b in zip([0, *at], [*at, len(words)]))

    passage = [f"p{k}" for k in range(50)]
    rows = [(k, broken([f"a{k}x{n}" for n in range(30)] + passage + [f"b{k}x{n}" for n in range(30)], *at)) for k, at in enumerate([(43, 60), (37, 37, 53, 71), (20, 49, 66, 90)])]
    rows.append((9, broken([f"c{n}" for n in range(200)], *range(7, 200, 7))))
    got = substring_dedup.repeated_paragraphs(docs_of(spark, rows)).toPandas()
    assert set(got["doc_id"]) == {0, 1, 2} and (got["piece"] > 0).all()
    assert {g["n_words"].sum() for _, g in got.groupby(["doc_id", "piece"])} == {24}
    for r in got.itertuples():
        ends = np.cumsum([0, *[len(line.split()) for line in dict(rows)[r.doc_id].split("\n")]])
        a, b = max(r.piece - 1, ends[r.paragraph]), min(r.piece + 23, ends[r.paragraph + 1])
        assert r.n_words == b - a > 0 and r.piece > 30 and r.piece + 23 <= 80
    assert set(got[~got["removed"]]["doc_id"]) == {0} and set(got[got["removed"]]["doc_id"]) == {1, 2}


def suffix_brute(texts, width):
    seen = collections.Counter(t[i : i + width] for t in texts for i in range(len(t) - width + 1))
    out = []
    for t in texts:
        gone = np.zeros(len(t), dtype=bool)
        for i in range(len(t) - width + 1):
            if seen[t[i : i + width]] > 1:
                gone[i : i + width] = True
        kept = bytes(np.frombuffer(t, dtype=np.uint8)[~gone])
        runs = int((gone[1:] & ~gone[:-1]).sum() + (len(gone) > 0 and gone[0]))
        out.append((len(t), int(gone.sum()), runs, hashlib.sha256(kept).hexdigest()))
    return out


@pytest.mark.parametrize("most, chunk", [(50_000, 4096), (8, 8)])
def test_suffix_dedup(spark, most, chunk):
    rng = np.random.default_rng(2)
    shared = "".join(rng.choice(list("abcdefgh "), 400))
    rows = [*ROWS, (40, "ab" * 300), (41, "x" * 199), (42, "x" * 200), (43, shared)]
    rows += [(100 + k, "".join(rng.choice(list("xyz"), 30)) + shared[: 250 + k] + "".join(rng.choice(list("uvw"), 40))) for k in range(40)]
    got = suffix_dedup.without_repeats(docs_of(spark, rows), most=most, chunk=chunk)
    want = suffix_brute([(t or "").encode() for _, t in rows], 200)
    assert collections.Counter(tuple(r) for r in got.collect()) == collections.Counter((i, *w) for (i, _), w in zip(rows, want))
    assert suffix_dedup.without_repeats(empty(spark)).count() == 0


def test_language(spark):
    rng = np.random.default_rng(3)
    words = {"aa": ["the", "and", "house", "tree", "going"], "bb": ["der", "und", "haus", "baum", "gehen"], "cc": ["дом", "река", "мост", "зима"]}
    rows = [(k, " ".join(rng.choice(words[lang], 12)), lang) for k, lang in enumerate(list(words) * 30)]
    docs = spark.createDataFrame([*rows, (900, "the", None), (901, None, "aa")], "doc_id long, text string, lang string")
    model = language.train(docs.where("doc_id % 4 <> 2"))
    got = {r["doc_id"]: r for r in language.predictions(docs, model).collect()}
    assert all(got[i]["lang_pred"] == lang and 0 <= got[i]["score"] <= 1 for i, _, lang in rows)
    odd = spark.createDataFrame([(1, None), (2, "123 ..."), (3, "the house " * 9 + "и река мост " * 9)], "doc_id long, text string")
    got = {r["doc_id"]: r["lang_pred"] for r in language.predictions(odd, model).collect()}
    assert got[1] == got[2] == "und"
    parts = [(r["lang"], r["first_word"]) for r in language.spans(odd, model).orderBy("doc_id", "span").collect()]
    assert parts == [("aa", 0), ("cc", 18)]
    assert language.predictions(odd, language.train(docs.where("1 = 0"))).select("lang_pred").distinct().collect()[0][0] == "und"
    with_loop = language.best_labels(np.array([[0, -9], [-9, 0], [-9, 0], [-9, 0], [0, -9.0]]), 10)
    assert with_loop.tolist() == [0, 1, 1, 1, 0] or with_loop.tolist() == [1, 1, 1, 1, 1]


def viterbi_brute(score, penalty):
    import itertools

    best = max(itertools.product(range(score.shape[1]), repeat=len(score)), key=lambda p: sum(score[t, k] for t, k in enumerate(p)) - penalty * sum(a != b for a, b in zip(p, p[1:])))
    return sum(score[t, k] for t, k in enumerate(best)) - penalty * sum(a != b for a, b in zip(best, best[1:]))


def test_viterbi_is_optimal():
    rng = np.random.default_rng(8)
    for _ in range(60):
        score = rng.normal(0, 5, (int(rng.integers(1, 7)), 3))
        labels = language.best_labels(score, 4.0).tolist()
        value = sum(score[t, k] for t, k in enumerate(labels)) - 4.0 * sum(a != b for a, b in zip(labels, labels[1:]))
        assert value == pytest.approx(viterbi_brute(score, 4.0))


def test_licenses(spark):
    rows = [*ROWS, (50, "Licensed under CC BY-NC 4.0.\nx"), (51, "a cc by cc by all rights reserved; General Public\nLicense"), (52, "Released under the MIT License. " + "w " * 90), (53, "licensed apache version")]
    got = {(r["doc_id"], r["n_words"]): r for r in licenses.license_digest(docs_of(spark, rows)).collect()}
    for doc_id, text in rows:
        words = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (text or "").lower())
        places = [(i, label) for phrase, label in licenses.PHRASES.items() for i in range(len(words)) if words[i : i + len(phrase.split())] == phrase.split()]
        row = got[doc_id, len(words)]
        assert row["n_base"] == len(places) and row["base_labels"] == ",".join(sorted({x for _, x in places}))
        assert (row["first_word"], row["last_word"]) == ((min(places)[0], max(places)[0]) if places else (None, None))
    assert got[50, 8]["labels"] == "cc-by,cc-by-nc" and "mit" in got[52, 95]["labels"] and got[53, 3]["labels"] == ""
    assert licenses.license_digest(empty(spark)).count() == 0


def test_license_join_is_exact(spark):
    rng = np.random.default_rng(4)
    vocabulary = [f"t{k}" for k in range(12)]
    templates = [(f"l{k}", " ".join(rng.choice(vocabulary, int(rng.integers(3, 8)), replace=False))) for k in range(6)]
    rows = [(k, " ".join(rng.choice([*vocabulary, "x", "y"], int(rng.integers(1, 12))))) for k in range(120)]
    got = {r["doc_id"]: {m["label"] for m in r["matches"]} for r in licenses.scanned(docs_of(spark, rows), templates).collect()}
    for doc_id, text in rows:
        fits = [(len(set(t.split()) & set(text.split())) / len(t.split()), len(t.split()), label) for label, t in templates]
        fits = [f for f in fits if 100 * round(f[0] * f[1]) >= 80 * f[1]]
        top = max((f[:2] for f in fits), default=None)
        assert got[doc_id] == ({min(f[2] for f in fits if f[:2] == top)} if fits else set())


def test_license_join_returns_every_pair(spark):
    rng = np.random.default_rng(4)
    vocabulary = [f"t{k}" for k in range(12)]
    templates = [(f"l{k}", " ".join(rng.choice(vocabulary, int(rng.integers(3, 8)), replace=False))) for k in range(6)]
    rows = [(k, " ".join(rng.choice([*vocabulary, "x", "y"], int(rng.integers(1, 12))))) for k in range(120)]
    got = {r["doc_id"]: r for r in licenses.scanned(docs_of(spark, rows), templates).collect()}
    several = 0
    for doc_id, text in rows:
        shared = {label: (len(set(t.split()) & set(text.split())), len(t.split())) for label, t in templates}
        want = {(label, n / size, size) for label, (n, size) in shared.items() if 100 * n >= 80 * size}
        assert {tuple(m) for m in got[doc_id]["pairs"]} == want and set(got[doc_id]["labels"]) >= {w[0] for w in want}
        several += len(want) > 1
    assert several > 5
    line = "Released under the MIT License or licensed under the Apache License, Version 2.0"
    assert licenses.license_digest(docs_of(spark, [(1, line)])).first()["labels"] == "apache-2.0,mit"


def test_pii(spark):
    text = "é a@b.cd_e@f.g 1.2.3.4.5.6.7.8 256.1.1.1 001.2.3.4 card 4111 1111 1111 1111, 4111-1111-1111-1112 call +1 (555) 123-4567 now"
    rows = [*ROWS, (60, text), (61, "x" * 20_000 + "@b.c"), (62, "1" * 20_000)]
    rows += [(70 + k, f"unique{k} Zorblatt wrote from zed@corp.example about thing{k * 3}") for k in range(6)]
    got = {r["doc_id"]: r for r in pii.pii_spans(docs_of(spark, rows)).collect()}
    assert (got[60]["n_email"], got[60]["n_ip"], got[60]["n_card"], got[60]["n_phone"]) == (2, 3, 1, 1)
    at = text.index("a@b.cd")
    assert got[60]["spans"].startswith(f"email:{at}:{at + 6},")
    assert got[5]["spans"] == "" and got[61]["n_email"] == 1
    assert "term:" in got[70]["spans"] and got[70]["n_term"] >= 1
    clean = pii.sanitised(docs_of(spark, rows))
    assert clean.columns == docs_of(spark).columns
    texts = {r["doc_id"]: r["text"] for r in clean.collect()}
    assert "<email>" in texts[60] and "a@b" not in texts[60] and "<card>" in texts[60] and "zorblatt" not in texts[70].lower()
    assert texts[1] == BASE and texts[5] is None
    assert pii.pii_spans(empty(spark)).count() == 0


def test_licenses_across_lines(spark):
    notices = dict(licenses.TEMPLATES)

    def wrapped(text, width):
        words = text.split()
        return "\n".join(" * " + " ".join(words[k : k + width]) for k in range(0, len(words), width))

    rows, want = [], []
    for n, label in enumerate(["mit-text", "bsd", "gpl-notice", "mpl-2.0"]):
        rows += [(10 * n + at, f"// file {at}\n" + "code line\n" * 7 * at + wrapped(notices[label], 8) + "\nend" * 40) for at in range(6)]
        want += [(10 * n + at, label) for at in range(6)]
    rows += [(90, "x y\nreleased under the\nMIT license\nz"), (91, "released\n" + "w " * 80 + "\nunder the\nlicense")]
    got = {r["doc_id"]: r["labels"].split(",") for r in licenses.license_digest(docs_of(spark, rows)).collect()}
    assert all(label in got[k] for k, label in want) and got[90] == ["mit"] and got[91] == [""]
    long = " ".join(f"t{k}" for k in range(100))
    rows = [(k, "x " * at + long + " y" * 200) for k, at in enumerate((0, 31, 64, 99, 150))] + [(9, "x\n" * 45 + wrapped(long, 9))]
    assert all(r["labels"] == ["long"] for r in licenses.scanned(docs_of(spark, rows), [("long", long)]).collect())


NAMES = ["Émilette", "Øystein", "Özilmann", "Иванова", "Γιώργος", "ZORBLATT"]


def test_pii_terms_fold_all_letters(spark):
    rows = [(k, f"unique{k} {name} wrote from zed{n}@corp.example about thing{k}") for n, name in enumerate(NAMES) for k in range(6 * n, 6 * n + 6)]
    rows += [(100 + k, f"other{k} text that names nobody and goes on for row{k}") for k in range(60)]
    got = {r["doc_id"]: r["spans"].split(",") for r in pii.pii_spans(docs_of(spark, rows)).collect()}
    texts = {r["doc_id"]: r["text"] for r in pii.sanitised(docs_of(spark, rows)).collect()}
    for n, name in enumerate(NAMES):
        for k in range(6 * n, 6 * n + 6):
            at = dict(rows)[k].index(name)
            assert f"term:{at}:{at + len(name)}" in got[k] and name not in texts[k]


def test_pii_terms_of_any_length_and_place(spark):
    names = ["Kim", "Li", "李明", "सुनीता", "İnci", "A4711", "90210x"]
    far = " ".join(f"the common word{n} goes on" for n in range(12))
    assert len(far) > 200
    rows = [(k, f"unique{k} {name} {far if n % 2 else 'wrote'} from zed{n}@corp.example row{k}") for n, name in enumerate(names) for k in range(6 * n, 6 * n + 6)]
    rows += [(200 + k, f"somebody said Kims {'and li9 ' * (k % 2)}for row{k} {far}") for k in range(80)]
    got = {r["doc_id"]: r for r in pii.pii_spans(docs_of(spark, rows)).collect()}
    for n, name in enumerate(names):
        for k in range(6 * n, 6 * n + 6):
            at = dict(rows)[k].index(name)
            assert f"term:{at}:{at + len(name)}" in got[k]["spans"].split(",") and got[k]["n_term"] == 1
    assert all(got[200 + k]["spans"] == "" for k in range(80))


def test_toxicity(spark):
    rng = np.random.default_rng(6)
    rows, labels = [], []
    for k in range(300):
        toxic = k % 4 == 0
        words = [*rng.choice(["calm", "tree", "walk", "green", "river", "stone"], 8), *(["vile"] if toxic else []), *(["muslim"] if k % 8 == 0 or k % 16 == 5 else [])]
        rows.append((k, " ".join(rng.permutation(words))))
        labels.append((k, int(toxic)))
    docs, labelled = docs_of(spark, [*rows, (None, None), (999, "")]), spark.createDataFrame([*labels, (5, None), (None, 1)], "doc_id long, toxic int")
    model = toxicity.train(docs, labelled)
    got = {r["doc_id"]: r["score"] for r in toxicity.scores(docs, model).collect()}
    assert all((got[k] >= 0.5) == bool(y) for k, y in labels)
    plain = toxicity.train(docs, labelled, swap_weight=0.0)
    key = toxicity.word_key(b"muslim")
    others = [toxicity.word_key(w.encode()) for w in ("christian", "jewish")]

    def gap(m):
        return max(abs(m["weights"].get(key, 0) - m["weights"].get(o, 0)) for o in others)

    assert gap(model) < gap(plain)
    kept = toxicity.accepted(docs, model)
    assert kept.columns == docs.columns and kept.count() == sum(1 - y for _, y in labels) + 2
    nothing = toxicity.train(docs, labelled.where("1 = 0"))
    assert all(0 <= r["score"] <= 0.5 for r in toxicity.scores(docs, nothing).collect())


def test_neighbours(spark):
    rng = np.random.default_rng(7)
    vectors = rng.normal(0, 1, (600, 12)).astype("f4")
    vectors[100:300] = vectors[0]
    rows = [(k, v.tolist()) for k, v in enumerate(vectors)] + [(1000, None), (1050, [0.0] * 12), (1100, [float("nan")] * 12), (1150, [None] * 12), (1200, [1.0]), (0, vectors[0].tolist())]
    got = neighbours.nearest(spark.createDataFrame(rows, "vec_id long, embedding array<float>"), trees=3, leaf=64, rounds=2, degree=12).toPandas()
    wide = vectors.astype(float)
    norm = np.linalg.norm(wide, axis=1)
    hits = total = 0
    for q in range(0, 600, 50):
        score = wide @ wide[q] / (norm * norm[q])
        score[q] = -9
        best = np.lexsort((np.arange(600), -score.round(12)))[:5]
        mine = got[got["query_id"] == q].sort_values("rank")
        assert list(mine["rank"]) == [1, 2, 3, 4, 5]
        assert mine["score"].to_numpy() == pytest.approx(score[mine["vec_id"]])
        hits, total = hits + len(set(best) & set(mine["vec_id"])), total + 5
    assert hits / total >= 0.9 and set(got["query_id"]) == set(range(0, 600, 50))
    assert neighbours.nearest(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0
