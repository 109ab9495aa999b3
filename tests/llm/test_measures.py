"""Accuracy on rows kept out of training, recall and spans against brute force, and the pipeline from end to end."""

import os
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from lexseg.llm import ngram_join, pii, queries, substring_dedup, toxicity

GIVEN = "/root/testdata/sf0.01"
given_tables = pytest.mark.skipif(not os.path.exists(f"{GIVEN}/documents.parquet"), reason="no given tables")


def shingles(text):
    words = text.split()
    return {tuple(words[k : k + 5]) for k in range(len(words) - 4)} or ({tuple(words)} if words else set())


def groups_of(links, nodes):
    of = {n: n for n in nodes}

    def root(n):
        while of[n] != n:
            n = of[n]
        return n

    for a, b in links:
        a, b = sorted((root(a), root(b)))
        of[b] = a
    return {n: root(n) for n in nodes}


def test_paragraph_recall(spark):
    """All pairs of whole texts under a passage's length: at least .9 of the like ones share a cluster, and no others do."""
    rng = np.random.default_rng(11)
    rows = []
    for family in range(40):
        base = [f"f{family}w{k}" for k in rng.integers(0, 900, rng.integers(25, 47))]
        for _ in range(5):
            words = list(base)
            for at in rng.choice([0, 1, 2, -3, -2, -1, len(words) // 2], rng.integers(0, 3)):  # an edit near an end costs few shingles
                words[at] = f"e{rng.integers(0, 10**6)}"
            rows.append((len(rows), " ".join(words)))
    sets = {k: shingles(t) for k, t in rows}
    links = [(a, b) for a in sets for b in sets if a < b and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])]
    want = groups_of(links, sets)
    found = substring_dedup.repeated_paragraphs(spark.createDataFrame(rows, "doc_id long, text string")).where("piece = 0").toPandas()
    cluster = dict(zip(found["doc_id"], found["cluster_id"]))
    met = sum(a in cluster and cluster.get(a) == cluster.get(b) for a, b in links)
    assert len(links) > 100 and met >= 0.9 * len(links)
    for _, g in found.groupby("cluster_id"):
        assert len({want[d] for d in g["doc_id"]}) == 1


@given_tables
def test_language_on_held_out_rows(spark):
    docs = spark.read.parquet(f"{GIVEN}/documents.parquet").where("lang is not null").select("doc_id", "lang")
    got = queries.QUERIES["op5_language_id"](spark, GIVEN).where("held_out and lang_pred <> 'und'").join(docs, "doc_id").toPandas()
    assert len(got) > 100 and (got["lang_pred"] == got["lang"]).mean() >= 0.97


@given_tables
def test_toxicity_on_held_out_rows(spark):
    labels = spark.read.parquet(f"{GIVEN}/labels.parquet").where("toxic is not null").select("doc_id", "toxic")
    got = queries.QUERIES["op9_toxicity"](spark, GIVEN).where("held_out").join(labels, "doc_id").toPandas()
    assert all(zlib.crc32(str(d).encode()) % 5 == 0 for d in got["doc_id"])
    assert len(got) > 40 and (got["predicted"] == got["toxic"]).mean() >= 0.9


def test_fewer_false_positives_on_neutral_mentions(spark):
    """One group stands mostly in toxic training texts; new neutral texts that name it are rejected less with the swaps."""
    rng = np.random.default_rng(12)
    plain, rude = [f"p{k}" for k in range(60)], [f"r{k}" for k in range(40)]

    def text(*more):
        return " ".join(rng.permutation([*rng.choice(plain, 8), *more]))

    rows, labels = [], []
    for k in range(600):
        toxic = k % 2
        named = "muslim" if rng.random() < (0.8 if toxic else 0.04) else "" if toxic else rng.choice(["christian", "jewish", "hindu", "sikh", ""])
        rows.append((k, text(named, *(rng.choice(rude, 1) if toxic else []))))
        labels.append((k, toxic))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labelled = spark.createDataFrame(labels, "doc_id long, toxic int")
    fresh = spark.createDataFrame([(k, text("muslim")) for k in range(200)], "doc_id long, text string")
    rejected = {}
    for weight in (0.0, 1.0):
        model = toxicity.train(docs, labelled, swap_weight=weight)
        rejected[weight] = toxicity.scores(fresh, model).where("score >= 0.5").count()
    assert rejected[0.0] > 20 and rejected[1.0] < rejected[0.0] / 2, rejected


def luhn(digits):
    doubled = [int(c) * 2 if k % 2 else int(c) for k, c in enumerate(reversed(digits))]
    return sum(v - 9 if v > 9 else v for v in doubled) % 10 == 0


def base_spans(text):
    digits = lambda m: re.sub("[^0-9]", "", m.group())
    kinds = [
        ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda m: True),
        ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda m: all(int(p) <= 255 for p in m.group().split("."))),
        ("card", r"[0-9]([\x20-]?[0-9])+", lambda m: 16 <= len(digits(m)) <= 19 and luhn(digits(m))),
        ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda m: 8 <= len(digits(m)) <= 15),
    ]
    return [f"{kind}:{m.start()}:{m.end()}" for kind, pattern, good in kinds for m in re.finditer(pattern, text) if good(m)]


def test_personal_data_is_brute_force(spark):
    rng = np.random.default_rng(13)
    parts = ["a", "Z", "0", "9", "255", "256", "1", ".", "@", "-", "+", " ", "(", ")", "%", "_", "é", "𠀀", "\n", "4111 1111 1111 1111", "4111-1111-1111-1112", "a@b.c", "+1 555 123 4567", "1.2.3.4"]
    rows = [(k, "".join(rng.choice(parts, rng.integers(0, 60)))) for k in range(600)]
    got = {r["doc_id"]: r["spans"] for r in pii.pii_spans(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for k, text in rows:
        assert [s for s in got[k].split(",") if s and not s.startswith("term:")] == base_spans(text), text


def test_pipeline_end_to_end(spark, tmp_path):
    rng = np.random.default_rng(14)

    def prose(k, n):
        return [f"d{k}x{v}" for v in rng.integers(0, 5000, n)]

    item = " ".join(f"item{k}" for k in range(40))
    rows, labels = [], []
    for k in range(120):
        rude = ["vile"] if k % 3 == 0 else []
        rows.append((k, " ".join([*prose(k, 60), *rude, "calm"])))
        labels.append((k, int(bool(rude))))
    near = " ".join(prose(500, 200))
    rows += [(500, near), (501, near), (502, near.replace(near.split()[50], "other", 1)), (510, " ".join([*prose(510, 80), item, *prose(511, 80)]))]
    rows += [(520, " ".join([*prose(520, 4000), "write to somebody@corp.example"])), (530, None), (531, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumns({"lang": F.lit("en"), "gone": F.lit(1), "named": F.lit("x"), "source": F.lit("s"), "n_chars": F.length("text")})
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(*r, 0) for r in labels], "doc_id long, toxic int, quality int").write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([(None, item), (2, "some words that nobody has written anywhere before this one")], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    got = corpus_pipeline.run(spark, str(tmp_path)).toPandas()
    kept = set(got["doc_id"])
    assert kept - {530, 531} == {k for k in range(120) if k % 3} | {500, 520}
    assert (got["length"] <= 2048).all() and set(got[got["doc_id"] == 520]["piece"]) >= {0, 1}
    for _, g in got.groupby("sequence_id"):
        g = g.sort_values("offset")
        assert list(g["offset"]) == [0, *np.cumsum(g["length"])[:-1]] and g["length"].sum() <= 2048
    texts = {k: v for k, v in rows}
    one = ngram_join.one_of_each(docs).where("doc_id in (500, 501, 502)")
    assert one.columns == docs.columns and [r["text"] for r in one.collect()] == [texts[500]]
