"""DuckDB SQL of whole runs: decoder, longest match, steps, ladders, sweeps and error analysis on real output.

Dynamic programming is a fold over a fragment's ends with list functions. The rules for names and places need ideographs,
of which the prose has none: the recognised words are its runs of digits."""

from __future__ import annotations

from . import plans
from .queries import CHARS, COST, CROSSED, DISAGREE, LANG, MEASURED, ORACLES, RATES, SPANS, SUFFIX, TEXTS, TOK, WIDTH, consistent_pass, grams

STATE = "STRUCT(c BIGINT, w BIGINT, s BIGINT)[]"
NO_WAY = "[]::STRUCT(s BIGINT, c BIGINT)[]"
#: Fragments of the test lines and all places of words in them.
PLACES = r"""
runs AS (SELECT DISTINCT unnest(regexp_extract_all(array_to_string(words, ''), '[0-9]+')) AS word FROM tested),
pieces AS MATERIALIZED (SELECT doc_id, line_no, regexp_extract_all(array_to_string(words, ''), '\p{L}+|[0-9]+|[^\p{L}0-9]') AS frags FROM tested),
each_frag AS MATERIALIZED (SELECT doc_id, line_no, generate_subscripts(frags, 1) AS frag_no, unnest(frags) AS frag FROM pieces),
longest AS (SELECT max(length(word)) AS m FROM (SELECT word FROM cnt UNION ALL SELECT word FROM runs)),
starts AS (SELECT frag, unnest(range(0, length(frag))) AS s FROM (SELECT DISTINCT frag FROM each_frag)),
places AS (SELECT frag, s, unnest(range(1, least((SELECT m FROM longest), length(frag) - s) + 1)) AS k FROM starts),
unk AS (SELECT CAST(round(1e6 * (ln(total) - ln(0.5))) AS BIGINT) AS cost FROM tot)"""


def start_sql(lang: str, unseen: bool = False) -> str:
    """Training and test tokens of a corpus, and the places in the test lines."""
    new = " AND raw NOT IN (SELECT raw FROM sent WHERE doc_id % 10 < 8)" if unseen else ""
    tok = TOK.replace("test AS (SELECT * FROM tok WHERE doc_id % 10 >= 8)", "test AS (SELECT tok.* FROM tok SEMI JOIN tested USING (doc_id, line_no))")
    tok = tok.replace("train AS (", f"tested AS MATERIALIZED (SELECT * FROM sent WHERE doc_id % 10 >= 8{new}),\ntrain AS (")
    return f"{tok.replace(f"lang = '{LANG}'", f"lang = '{lang}'")}, {PLACES}"


def dictionary_sql(name: str, wide: bool) -> str:
    """Table dict_{name}: train, with copies of other width (case) or full."""
    known = "wide" if wide and name != "train" else "cnt"
    more = f" UNION ALL SELECT word, 0 FROM runs WHERE word NOT IN (SELECT word FROM {known})" if name == "full" else ""
    return f"dict_{name} AS MATERIALIZED (SELECT word, {COST} AS cost FROM (SELECT word, n FROM {known}{more}), tot)"


def edges_sql(name: str) -> str:
    word = "substr(frag, CAST(s + 1 AS BIGINT), k)"
    return f"""edge_{name} AS MATERIALIZED (SELECT frag, s, s + k AS e, coalesce(l.cost, unk.cost) AS cost
  FROM places LEFT JOIN dict_{name} l ON l.word = {word}, unk WHERE l.cost IS NOT NULL OR k = 1)"""


def decode_sql(name: str) -> str:
    """Table cut_{name} (frag, words): the cheapest path through edge_{name}."""
    way = "{'c': a.st[i.s + 1].c + i.c, 'w': a.st[i.s + 1].w + 1, 's': i.s}"
    return f"""
lat_{name} AS (SELECT frag, list({{'ins': ins, 'st': []::{STATE}}} ORDER BY e) AS ends FROM (SELECT frag, e, list({{'s': s, 'c': cost}}) AS ins FROM edge_{name} GROUP BY frag, e) GROUP BY frag),
dp_{name} AS MATERIALIZED (SELECT frag, list_reduce(list_concat([{{'ins': {NO_WAY}, 'st': [{{'c': 0, 'w': 0, 's': 0}}]::{STATE}}}], ends),
  lambda a, b: {{'ins': {NO_WAY}, 'st': list_append(a.st, list_sort(list_transform(b.ins, lambda i: {way}))[1])}}).st AS st FROM lat_{name}),
cut_{name} AS MATERIALIZED (SELECT frag, {walk_sql('length(frag)::BIGINT', 'a.at > 0', 'st[a.at + 1].s', 'st[a.at + 1].s + 1, a.at - st[a.at + 1].s', True)} AS words FROM dp_{name})"""


def longest_sql(name: str, backward: bool) -> str:
    """Table cut_{name} (frag, words): the longest match through edge_{name}."""
    pick, by = ("min(s) AS o", "e") if backward else ("max(e) AS o", "s")
    if backward:
        walk = walk_sql("length(frag)::BIGINT", "a.at > 0", "too[a.at]", "too[a.at] + 1, a.at - too[a.at]", True)
    else:
        walk = walk_sql("0::BIGINT", "a.at < length(frag)", "too[a.at + 1]", "a.at + 1, too[a.at + 1] - a.at", False)
    return f"""
jump_{name} AS (SELECT frag, list(o::BIGINT ORDER BY {by}) AS too FROM (SELECT frag, {by}, {pick} FROM edge_{name} GROUP BY frag, {by}) GROUP BY frag),
cut_{name} AS MATERIALIZED (SELECT frag, {walk} AS words FROM jump_{name})"""


def walk_sql(first: str, more: str, to: str, word: str, front: bool) -> str:
    """Words met on a walk through a fragment, one fold step a character at most."""
    put = f"list_prepend(substr(frag, {word}), a.words)" if front else f"list_append(a.words, substr(frag, {word}))"
    return f"""list_reduce(list_concat([{{'at': {first}, 'words': []::VARCHAR[]}}], list_transform(range(length(frag)), lambda i: {{'at': 0::BIGINT, 'words': []::VARCHAR[]}})),
  lambda a, b: CASE WHEN {more} THEN {{'at': {to}, 'words': {put}}} ELSE a END).words"""


def tokens_sql(cut: str, to: str) -> str:
    return f"""{to}_flat AS (SELECT doc_id, line_no, frag_no, generate_subscripts(words, 1) AS k, unnest(words) AS word FROM each_frag JOIN {cut} USING (frag)),
{to} AS MATERIALIZED (SELECT doc_id, line_no, CAST(row_number() OVER (PARTITION BY doc_id, line_no ORDER BY frag_no, k) - 1 AS INTEGER) AS tok_no, word FROM {to}_flat)"""


def merged_sql(source: str, to: str, threshold: float = 0.85) -> str:
    return rf"""
{to}_f AS (SELECT s.*, length(word) = 1 AND regexp_matches(word, '^\p{{L}}$') AND coalesce(n_in / n_all > {threshold}::DOUBLE, false) AS fits FROM {source} s LEFT JOIN stat ON ch = word),
{to}_r AS (SELECT *, CASE WHEN fits AND lag(fits, 1, false) OVER (PARTITION BY doc_id, line_no ORDER BY tok_no) THEN 0 ELSE 1 END AS starts FROM {to}_f),
{to}_i AS (SELECT *, sum(starts) OVER (PARTITION BY doc_id, line_no ORDER BY tok_no) AS run FROM {to}_r),
{to} AS MATERIALIZED (SELECT doc_id, line_no, CAST(row_number() OVER (PARTITION BY doc_id, line_no ORDER BY run) - 1 AS INTEGER) AS tok_no, string_agg(word, '' ORDER BY tok_no) AS word
  FROM {to}_i GROUP BY doc_id, line_no, run)"""


def attached_sql(source: str, to: str) -> str:
    return f"""
{to}_m AS (SELECT s.*, suf.ch IS NOT NULL AS suffix FROM {source} s LEFT JOIN suf ON ch = word),
{to}_h AS (SELECT *, last_value(CASE WHEN suffix THEN NULL ELSE tok_no END IGNORE NULLS) OVER l AS head,
  last_value(CASE WHEN suffix THEN NULL ELSE length(word) END IGNORE NULLS) OVER l AS size FROM {to}_m WINDOW l AS (PARTITION BY doc_id, line_no ORDER BY tok_no)),
{to}_i AS (SELECT *, CASE WHEN suffix AND coalesce(size >= 2, false) THEN head ELSE tok_no END AS island FROM {to}_h),
{to} AS MATERIALIZED (SELECT doc_id, line_no, CAST(row_number() OVER (PARTITION BY doc_id, line_no ORDER BY min(tok_no)) - 1 AS INTEGER) AS tok_no, string_agg(word, '' ORDER BY tok_no) AS word
  FROM {to}_i GROUP BY doc_id, line_no, island)"""


def restored_sql(source: str, to: str, order: int) -> str:
    passes = ",".join(consistent_pass(k, True) for k in range(order, 0, -1))
    return f"""trained AS (SELECT * FROM sent WHERE doc_id % 10 < 8), phrase AS ({grams('trained', order)}),
p AS (SELECT text, seg, n_words, count(*) AS freq FROM phrase GROUP BY ALL),
best AS MATERIALIZED (SELECT text, seg FROM (SELECT *, row_number() OVER (PARTITION BY text ORDER BY freq DESC, n_words, seg) AS r FROM p) WHERE r = 1),
c{order} AS MATERIALIZED (SELECT doc_id, line_no, tok_no, word, true AS open FROM {source}), {passes},
{to} AS MATERIALIZED (SELECT doc_id, line_no, CAST(tok_no AS INTEGER) AS tok_no, word FROM c0)"""


def steps_sql(lang: str, rows: list, unseen: bool = False) -> tuple[str, list[str]]:
    """Common tables of the rows (steps, dictionary) of a ladder, and the name of each row's token table."""
    parts, made, out = [start_sql(lang, unseen), CHARS, SUFFIX, WIDTH], set(), []
    order = plans.OPTIONS[lang]["order"]
    for steps, dictionary in rows:
        name = f"t_{dictionary}"
        if dictionary not in made:
            parts += [dictionary_sql(dictionary, lang == LANG), edges_sql(dictionary), decode_sql(dictionary), tokens_sql(f"cut_{dictionary}", name)]
            made.add(dictionary)
        for step in steps[1:]:
            source, name = name, f"{name}_{step}"
            if name not in made:
                parts.append(merged_sql(source, name) if step == 2 else attached_sql(source, name) if step == 3 else restored_sql(source, name, order))
                made.add(name)
        out.append(name)
    return ",".join(parts), out


def scored_sql(source: str, more: str) -> str:
    """One row of measures of a token table; gold spans are in `gold`."""
    return f"""SELECT {more}, n_gold, n_sys, n_hit, n_oov, hit_oov, {RATES}, CASE WHEN n_gold > 0 THEN n_oov / n_gold END AS oov_rate FROM (
SELECT (SELECT count(*) FROM gold) AS n_gold, (SELECT count(*) FROM {source}) AS n_sys, count(*) AS n_hit, (SELECT count(*) FROM gold WHERE NOT known) AS n_oov, count(*) FILTER (NOT gold.known) AS hit_oov
FROM gold JOIN ({SPANS.format(source)}) y USING (doc_id, line_no, c_start, c_end))"""


GOLD = f"gold AS MATERIALIZED (SELECT g.*, c.word IS NOT NULL AS known FROM ({SPANS.format('test')}) g LEFT JOIN cnt c ON c.word = g.word)"


def ladder_sql(lang: str, unseen: bool = False) -> str:
    rows = plans.LADDERS[lang]
    tables, names = steps_sql(lang, rows, unseen)
    each = [scored_sql(n, f"CAST({k} AS INTEGER) AS row, '{'-'.join(map(str, s))}' AS steps, '{d}' AS dictionary") for k, ((s, d), n) in enumerate(zip(rows, names), 1)]
    return f"WITH {tables}, {GOLD} {' UNION ALL '.join(each)}"


def sweep_sql(lang: str) -> str:
    """Measures at each threshold; the development third of the training part stands for the test part."""
    parts = [start_sql(lang), CHARS, dictionary_sql("full", False), edges_sql("full"), decode_sql("full"), tokens_sql("cut_full", "base")]
    parts += [merged_sql("base", f"m{k}", threshold) for k, threshold in enumerate(plans.GRID)]
    each = [scored_sql(f"m{k}", f"CAST({threshold} AS DOUBLE) AS threshold") for k, threshold in enumerate(plans.GRID)]
    sql = f"WITH {','.join(parts)}, {GOLD} {' UNION ALL '.join(each)}"
    return sql.replace("doc_id % 10 < 8", "doc_id % 10 < 8 AND doc_id % 3 < 2").replace("doc_id % 10 >= 8", "doc_id % 10 < 8 AND doc_id % 3 = 2")


def matching_sql(lang: str, backward: bool) -> str:
    parts = [start_sql(lang), dictionary_sql("train", False), edges_sql("train"), longest_sql("train", backward), tokens_sql("cut_train", "t_train"), GOLD]
    return f"WITH {','.join(parts)} SELECT {', '.join(MEASURED)} FROM ({scored_sql('t_train', '1 AS one')})"


def base_sql(lang: str, then: str) -> str:
    tables, _ = steps_sql(lang, [((1,), "train")])
    return f"WITH {tables}, {GOLD} {then}"


def both_sql(lang: str) -> str:
    base = base_sql(lang, scored_sql("t_train", "1 AS one"))
    return f"""SELECT '{lang}' AS corpus, {', '.join('b.' + m for m in MEASURED)}, m.f AS f_matching, b.f - m.f AS gain FROM ({base}) b, ({matching_sql(lang, False)}) m"""


def whole_sql(lang: str, then: str, more: str = "") -> str:
    """SQL over the tokens after all steps, in table `shat`."""
    tables, (name,) = steps_sql(lang, plans.LADDERS[lang][-1:])
    return f"WITH {tables}, shat AS MATERIALIZED (SELECT * FROM {name}){more} {then}"


def analysis_sql(lang: str) -> str:
    more = f""", {DISAGREE}, {TEXTS}, {CROSSED}, fresh_words AS (SELECT * FROM g WHERE word NOT IN (SELECT word FROM cnt)),
held AS (SELECT s.doc_id, s.line_no, s.c_start, s.c_end, s.n_gold, count(w.c_start) AS new FROM stretch s
  LEFT JOIN fresh_words w ON w.doc_id = s.doc_id AND w.line_no = s.line_no AND w.c_start >= s.c_start AND w.c_end <= s.c_end GROUP BY ALL),
ex AS (SELECT count(*) AS n_all, count(DISTINCT text) AS n_unique, count(*) FILTER (text IN (SELECT text FROM crossed)) AS n_explained FROM texts),
nw AS (SELECT count(*) AS n_held, count(*) FILTER (n_gold = 1 AND new = 1) AS n_new, count(*) FILTER (new > 0) AS n_involved FROM held)"""
    shares = """CASE WHEN n_all > 0 THEN n_explained / n_all END AS share, n_new, n_involved, CASE WHEN n_held > 0 THEN n_new / n_held END AS new_share,
  CASE WHEN n_held > 0 THEN n_involved / n_held END AS involved_share"""
    return whole_sql(lang, f"SELECT n_all, n_unique, n_explained, {shares} FROM ex, nw", more)


ORACLES["base_segment"] = base_sql("de", "SELECT frag, array_to_string(words, ' ') AS words FROM cut_train")
ORACLES["base_segment_arrow"] = base_sql("de", "SELECT * FROM t_train")
ORACLES["score_base"] = f"{both_sql('de')} UNION ALL {both_sql('en')}"
for _name, _lang, _backward in (("score_mm_de", "de", False), ("score_mm_en", "en", False), ("score_mm_backward", "de", True)):
    ORACLES[_name] = matching_sql(_lang, _backward)
for _lang in ("de", "en"):
    ORACLES[f"pipeline_{_lang}"] = whole_sql(_lang, "SELECT doc_id, line_no, tok_no, word FROM shat")
ORACLES["error_analysis"], ORACLES["error_analysis_en"] = analysis_sql("de"), analysis_sql("en")
ORACLES["score_ladder_p"], ORACLES["score_ladder_a"] = ladder_sql("de"), ladder_sql("en")
ORACLES["score_ladder_p_unseen"] = ladder_sql("de", unseen=True)
_CHANGES = ", ".join(f"{c} - lag({c}) OVER (ORDER BY row) AS d_{c}" for c in ("recall", "precision", "f", "r_oov", "r_iv"))
ORACLES["ladder_deltas"] = f"SELECT row, {_CHANGES} FROM ({ladder_sql('de')})"
for _lang in ("de", "en", "es"):
    ORACLES[f"threshold_sweep_{_lang}"] = sweep_sql(_lang)
ORACLES["threshold_chosen"] = " UNION ALL ".join(
    f"(SELECT '{lang}' AS corpus, threshold FROM ({sweep_sql(lang)}) ORDER BY f DESC, threshold LIMIT 1)" for lang in ("de", "en")
)
