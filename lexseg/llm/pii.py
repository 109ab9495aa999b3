"""Information-theoretic sanitisation of personal data, in DataFrame functions only.

Protected entities are e-mail addresses, IPs, card and phone numbers. Terms are runs of letters, marks and digits of any
length. A term reveals an entity as far as it predicts it: over the corpus, PMI(term; entity) = log2(c(e,t) N / (c(e) n(t))),
where c(e) counts the documents that name the entity, c(e,t) those that have the term outside the entity's mentions, n(t)
the documents with the term and N all documents. Its disclosure is PMI over the entity's own information log2(N / c(e)):
1 if the term never occurs without it. Terms over `disclosure` are spans of kind `term` in documents that name the entity
if they share at least `support` documents of different texts with it, or `support` different surroundings of its
mentions (`window` characters to each side). Sanitising generalises entities to their kind and removes such terms.

Patterns are anchored so that a failed match isn't tried again inside the same run of characters, which keeps them
linear; what they match is the same as without.

Defined cases: null and empty texts have no spans; repeated rows are each scanned and counted (and are one text of the support); an empty table
gives no rows; other columns are ignored by `pii_spans` and returned by `sanitised`; spans of several kinds may overlap.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .frames import checkpointed, doc_texts

KINDS = ("email", "ip", "card", "phone")
#: The pattern of each kind, and a cheap one that any text with a match has.
PATTERNS = {
    "email": (r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", None),
    "ip": (r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++", r"[0-9]\.[0-9]++\.[0-9]++\.[0-9]"),
    "card": (r"[0-9](?:[\x20-]?[0-9])++", r"[0-9](?:[\x20-]?[0-9]){15}"),
    "phone": (r"\+[0-9][\x20().0-9-]+[0-9]", None),
}
MARKS = {"email": "@", "phone": "+"}
SPAN = "struct<start:bigint,end:bigint,value:string>"
TERM, NO_TERM = r"[\p{L}\p{M}\p{N}]+", r"[^\p{L}\p{M}\p{N}]+"


def chunks_of(items: Column, chunk: int = 128) -> Column:
    last = F.floor((F.greatest(F.size(items), F.lit(1)) - 1) / chunk).cast("int")
    return F.transform(F.sequence(F.lit(0), last), lambda k: F.slice(items, k * chunk + 1, chunk))


def matches(text: Column, pattern: Column) -> Column:
    """array<struct<start, end, value>> of all matches, in code points; built chunk by chunk, so that appending stays cheap."""
    pieces, values = F.split(text, pattern, -1), F.regexp_extract_all(text, pattern, 0)
    none = F.array().cast(f"array<{SPAN}>")

    def step(so_far: Column, pair: Column) -> Column:
        begin = so_far["at"] + F.length(pair["piece"])
        end = begin + F.length(pair["value"])
        span = F.struct(begin.alias("start"), end.alias("end"), pair["value"].alias("value"))
        return F.struct(end.alias("at"), F.concat(so_far["out"], F.array(span)).alias("out"))

    def chunk_step(so_far: Column, chunk: Column) -> Column:
        start = F.struct(so_far["at"].alias("at"), none.alias("out"))
        return F.aggregate(chunk, start, step, lambda done: F.struct(done["at"].alias("at"), F.concat(so_far["outs"], F.array(done["out"])).alias("outs")))

    pairs = F.zip_with(F.slice(pieces, 1, F.size(values)), values, lambda p, v: F.struct(p.alias("piece"), v.alias("value")))
    first = F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast(f"array<array<{SPAN}>>").alias("outs"))
    return F.aggregate(chunks_of(pairs), first, chunk_step, lambda done: F.flatten(done["outs"]))


def digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(value: Column) -> Column:
    own = F.reverse(digits(value))
    total = F.aggregate(
        F.sequence(F.lit(1), F.length(own)),
        F.lit(0),
        lambda so_far, at: so_far + F.when(at % 2 == 1, digit(own, at)).otherwise(digit(own, at) * 2 - F.when(digit(own, at) > 4, 9).otherwise(0)),
    )
    return total % 10 == 0


def digit(value: Column, at: Column) -> Column:
    return F.substring(value, at, 1).cast("int")


def valid(kind: str, value: Column) -> Column:
    size = F.length(digits(value))
    if kind == "ip":
        parts = F.transform(F.split(value, r"\."), lambda p: F.ltrim(p, F.lit("0")))
        return F.forall(parts, lambda p: (F.length(p) < 3) | ((F.length(p) == 3) & (p <= "255")))
    if kind == "card":
        return (size >= 16) & (size <= 19) & luhn(value)
    if kind == "phone":
        return (size >= 8) & (size <= 15)
    return F.lit(True)


def entities(text: Column, kind: str) -> Column:
    """array<struct<start, end, value>> of one kind."""
    pattern, cheap = PATTERNS[kind]
    some = F.contains(text, F.lit(MARKS[kind])) if kind in MARKS else F.rlike(text, F.lit(cheap))
    found = F.filter(matches(text, F.lit(pattern)), lambda m: valid(kind, m["value"]))
    return F.when(some, found).otherwise(F.array().cast(f"array<{SPAN}>"))


def with_entities(docs: DataFrame) -> DataFrame:
    return docs.withColumns({kind: entities(F.col("text"), kind) for kind in KINDS})


def identity(kind: Column, value: Column) -> Column:
    """What of a match names the entity: case and punctuation don't."""
    return F.concat(kind, F.lit(":"), F.when(kind == "email", F.lower(value)).when(kind == "ip", value).otherwise(digits(value)))


def tagged(kind: str) -> Column:
    """The spans of a kind as array<struct<kind, start, end, back, value>>; back sorts longer ones first."""
    return F.transform(
        kind, lambda m: F.struct(m["start"].alias("start"), (-m["end"]).alias("back"), m["end"].alias("end"), F.lit(kind).alias("kind"), m["value"].alias("value"))
    )


def marked(docs: DataFrame) -> DataFrame:
    """(doc_id, text, marks) of the documents with a protected match; marks: array<struct<entity, start, end>>."""
    every = F.concat(*[tagged(kind) for kind in KINDS])
    named = F.transform(every, lambda m: F.struct(identity(m["kind"], m["value"]).alias("entity"), m["start"].alias("start"), m["end"].alias("end")))
    return with_entities(docs).select("doc_id", "text", named.alias("marks")).where(F.size("marks") > 0)


def mentions(docs: DataFrame) -> DataFrame:
    """(doc_id, text, entity, start, end) of every protected match."""
    return marked(docs).select("doc_id", "text", F.explode("marks").alias("m")).select("doc_id", "text", "m.entity", "m.start", "m.end")


def terms_of(text: Column) -> Column:
    """The distinct terms of a lower-cased text."""
    return F.array_distinct(F.regexp_extract_all(text, F.lit(TERM), F.lit(0)))


def small_side(df: DataFrame, most: int = 100_000) -> DataFrame:
    """df, broadcast if it has at most so many rows."""
    return F.broadcast(df) if df.limit(most + 1).count() <= most else df


def revealing_terms(docs: DataFrame, window: int = 160, support: int = 3, disclosure: float = 0.8) -> DataFrame:
    """(entity, term, contexts, pmi, disclosure), lower-cased terms; counts are over all documents.

    contexts: of the different texts and the different surroundings with both, the larger number."""
    docs = doc_texts(docs)
    left, right = F.greatest(F.col("start") - window, F.lit(0)), F.col("end") + window
    around = F.lower(F.concat(
        F.substring("text", (left + 1).cast("int"), (F.col("start") - left).cast("int")), F.lit("\n"),
        F.substring("text", (F.col("end") + 1).cast("int"), (right - F.col("end")).cast("int")),
    ))
    text_key = F.xxhash64(F.lower("text"))

    # an entity in fewer texts and surroundings than the support has no term with enough
    named = marked(docs).withColumn("text_key", text_key)
    rows = named.select("text_key", F.explode(F.array_distinct(F.transform("marks", lambda m: m["entity"]))).alias("entity"))
    texts = rows.groupBy("entity", "text_key").agg(F.count("*").alias("n"))
    texts = texts.groupBy("entity").agg(F.sum("n").alias("c_e"), F.count("*").alias("texts"))
    places = mentions(docs).select("entity", F.xxhash64(around).alias("near")).distinct().groupBy("entity").agg(F.count("*").alias("places"))
    entities = checkpointed(texts.join(places, "entity").where(F.greatest("texts", "places") >= support).select("entity", "c_e"))
    wanted = small_side(entities.select("entity"))

    # the terms of whole texts, without the entity's own mentions
    whole = named.select("text", "text_key", "marks", F.explode(F.array_distinct(F.transform("marks", lambda m: m["entity"]))).alias("entity")).join(wanted, "entity")
    own = F.transform(F.filter("marks", lambda m: m["entity"] == F.col("entity")), lambda m: F.struct(m["start"], (-m["end"]).alias("back"), m["end"]))
    rest = F.lower(redacted(F.col("text"), own, lambda _: F.lit("\n")))
    both = whole.select("entity", "text_key", F.explode(terms_of(rest)).alias("term")).groupBy("entity", "term", "text_key").agg(F.count("*").alias("n"))
    both = both.groupBy("entity", "term").agg(F.sum("n").alias("c_et"), F.count("*").alias("texts"))
    # the terms near the mentions
    near = mentions(docs).join(wanted, "entity").select("entity", around.alias("near")).distinct()
    near = near.select("entity", F.explode(terms_of(F.col("near"))).alias("term")).groupBy("entity", "term").agg(F.count("*").alias("places"))
    both = both.join(near.where(F.col("places") >= support), ["entity", "term"], "left")
    both = both.withColumn("contexts", F.greatest("texts", "places")).where(F.col("contexts") >= support)
    pairs = checkpointed(both.join(small_side(entities), "entity").select("entity", "term", "contexts", "c_et", "c_e"))

    asked = small_side(pairs.select("term").distinct())
    words = docs.select(F.explode(F.array_distinct(F.split(F.lower("text"), NO_TERM))).alias("term"))
    seen = words.groupBy("term").agg(F.count("*").alias("n_t")).join(asked, "term")
    total = docs.count()
    pmi = F.log2(F.col("c_et") * F.lit(float(total)) / (F.col("c_e") * F.greatest("n_t", "c_et")))
    own_bits = F.log2(F.lit(float(total)) / F.col("c_e"))
    scored = pairs.join(seen, "term").select("entity", "term", "contexts", pmi.alias("pmi"), (pmi / own_bits).alias("disclosure"))
    return scored.where(F.col("disclosure") >= disclosure)


def terms_by_text(docs: DataFrame, revealing: DataFrame) -> DataFrame:
    """(text_key, terms) of the texts that name an entity with revealing terms."""
    named = mentions(docs).select(F.xxhash64("text").alias("text_key"), "entity").distinct().join(revealing.select("entity", "term"), "entity")
    return named.groupBy("text_key").agg(F.array_sort(F.collect_set("term")).alias("terms"))


def with_spans(docs: DataFrame, window: int = 160, support: int = 3, disclosure: float = 0.8) -> DataFrame:
    """docs (doc_id, text and others) with columns email, ip, card, phone and term, arrays of spans."""
    texts = doc_texts(docs)
    revealing = checkpointed(revealing_terms(texts, window, support, disclosure))
    terms = checkpointed(terms_by_text(texts, revealing))
    some = terms.limit(50_001).count()
    none = F.array().cast(f"array<{SPAN}>")
    docs = with_entities(docs)
    if some == 0:
        return docs.withColumn("term", none)
    docs = docs.withColumn("text_key", F.xxhash64("text")).join(F.broadcast(terms) if some <= 50_000 else terms, "text_key", "left")
    # lower-casing makes two characters of İ only; (?iu) folds all others as single ones
    folded = F.replace(F.array_join("terms", "|"), F.lit("i\u0307"), F.lit("(?:i\u0307|\u0130)"))
    pattern = F.concat(F.lit(r"(?iu)(?<![\p{L}\p{M}\p{N}])(?:"), folded, F.lit(r")(?![\p{L}\p{M}\p{N}])"))
    return docs.withColumn("term", F.when(F.col("terms").isNotNull(), matches(F.col("text"), pattern)).otherwise(none)).drop("terms", "text_key")


def written(kind: str) -> Column:
    return F.transform(kind, lambda m: F.concat_ws(":", F.lit(kind), m["start"].cast("string"), m["end"].cast("string")))


def pii_spans(docs: DataFrame) -> DataFrame:
    """(doc_id, n_email, n_ip, n_card, n_phone, n_term, base_sha256, spans) of every row."""
    found = with_spans(doc_texts(docs))
    base = F.array_join(F.concat(*[written(k) for k in KINDS]), ",")
    return found.select(
        "doc_id", *[F.size(k).cast("long").alias(f"n_{k}") for k in (*KINDS, "term")],
        F.sha2(base.cast("binary"), 256).alias("base_sha256"), F.array_join(F.concat(*[written(k) for k in (*KINDS, "term")]), ",").alias("spans"),
    )


def kind_label(m: Column) -> Column:
    return F.when(m["kind"] == "term", "").otherwise(F.concat(F.lit("<"), m["kind"], F.lit(">")))


def redacted(text: Column, spans: Column, label: Callable[[Column], Column] = kind_label) -> Column:
    """text with every span replaced by its label; of overlapping ones the first (then the longest) counts."""
    none = F.array().cast("array<string>")

    def chunk_step(so_far: Column, chunk: Column) -> Column:
        base = so_far["at"]
        stop = F.greatest(base, F.array_max(F.transform(chunk, lambda m: m["end"])))

        def within(own: Column) -> Column:  # the text from base to the chunk's last end
            def step(done: Column, m: Column) -> Column:
                piece = F.substring(own, (done["at"] - base + 1).cast("int"), (m["start"] - done["at"]).cast("int"))
                inside = m["start"] < done["at"]
                out = F.when(inside, done["out"]).otherwise(F.concat(done["out"], F.array(piece, label(m))))
                return F.struct(F.greatest(done["at"], m["end"]).alias("at"), out.alias("out"))

            start = F.struct(base.alias("at"), none.alias("out"))
            return F.aggregate(chunk, start, step, lambda done: F.struct(done["at"].alias("at"), F.concat(so_far["outs"], F.array(F.array_join(done["out"], ""))).alias("outs")))

        own = F.substring(text, (base + 1).cast("int"), (stop - base).cast("int"))
        return F.when(F.size(chunk) > 0, F.element_at(F.transform(F.array(own), within), 1)).otherwise(so_far)

    def finish(done: Column) -> Column:
        return F.concat(F.array_join(done["outs"], ""), F.substring(text, (done["at"] + 1).cast("int"), 2147483647))

    first = F.struct(F.lit(0).cast("bigint").alias("at"), none.alias("outs"))
    return F.aggregate(chunks_of(F.array_sort(spans)), first, chunk_step, finish)


def sanitised(docs: DataFrame) -> DataFrame:
    """docs with all their columns; in text, entities are generalised to <kind> and revealing terms removed."""
    names = docs.columns
    found = with_spans(docs.withColumnsRenamed({k: f"_{k}_" for k in (*KINDS, "term", "terms", "text_key") if k in names}))
    labelled = F.concat(*[tagged(k) for k in (*KINDS, "term")])
    text = F.when(F.size(labelled) > 0, redacted(F.col("text"), labelled)).otherwise(F.col("text"))
    out = found.withColumn("text", text).drop(*KINDS, "term")
    return out.withColumnsRenamed({f"_{k}_": k for k in (*KINDS, "term", "terms", "text_key") if k in names}).select(*names)
