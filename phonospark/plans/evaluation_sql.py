"""DuckDB SQL for the queries of evaluation.py."""

from __future__ import annotations

from .romanisation_sql import CASCADE, COLL, CTX, GAPS, LEX, NAMES, PATS, STATS, V, WORDJ, acc, aligned, chain, chunks, decoded_prons, edges_of, grouped, pronounced, rom, spell, spoken, syl, syllable_gaps, with_, words

ORACLE_SQL: dict[str, str] = {}

_TOKENS = "SELECT unnest(regexp_extract_all(coalesce(text, ''), '\\p{L}+')) AS t FROM documents"
SPECIAL = f"""cp AS (SELECT lower(t) AS word FROM ({_TOKENS}) GROUP BY lower(t) HAVING bool_and(regexp_full_match(t, '[A-Z]{{2,}}'))),
{words("all", "aw")}, hm AS (SELECT word, lang, row_number() OVER (PARTITION BY word ORDER BY count(*) DESC, lang) AS r FROM aw GROUP BY word, lang),
sp AS (SELECT hm.word, lang, CASE WHEN cp.word IS NOT NULL THEN 'abbreviation' WHEN r > 1 THEN 'foreign word' END AS special FROM hm LEFT JOIN cp USING (word))"""
_GOLD = f"""pu AS (SELECT lang, raw, unspaced, count(*) AS n FROM pieces GROUP BY ALL),
pw AS (SELECT lang, raw, unspaced, n, k, word, (sum(length(word)) OVER (PARTITION BY lang, raw ORDER BY k))::BIGINT AS e FROM (SELECT lang, raw, unspaced, n, unnest(string_split(raw, ' ')) AS word, unnest(generate_series(1, len(string_split(raw, ' ')))) AS k FROM pu)),
gt AS (SELECT DISTINCT word, lang, {syl("word")} AS s FROM pw), {aligned("gt", "gl")},
gd AS (SELECT word, lang, {spell(f'list({rom("pron")} ORDER BY pos)')} AS gold FROM gl GROUP BY word, lang),
ct AS (SELECT raw AS unspaced, list(c ORDER BY c) AS cuts FROM (SELECT raw, sum(length(form)) OVER (PARTITION BY raw ORDER BY i)::BIGINT AS c FROM cg) GROUP BY raw),
jg AS (SELECT pw.*, e - length(word) AS b, gold, special, {syl("word")} AS gs FROM pw JOIN gd USING (word, lang) LEFT JOIN sp USING (word, lang)),
jx AS (SELECT jg.*, tx.r AS pred, list_transform(generate_series(0, len(gs)), lambda i: jg.b + length(array_to_string(gs[1 : i], ''))) AS want,
  CASE WHEN jg.b = 0 OR list_contains(cuts, jg.b) THEN [jg.b] ELSE [] END || list_filter(cuts, lambda c: c > jg.b AND c <= jg.e) AS got
  FROM jg JOIN ct USING (unspaced) LEFT JOIN tx ON tx.raw = jg.unspaced AND tx.b = jg.b AND tx.e = jg.e),
jt AS (SELECT *, n AS tokens, CASE WHEN pred = gold THEN 'correct' WHEN special IS NOT NULL THEN special WHEN want <> got THEN 'syllable cut' WHEN pred IS NULL THEN 'word recognition' ELSE 'pronunciation' END AS cause FROM jx)"""
JUDGE = f"{CASCADE},\n{SPECIAL},\n{_GOLD}"
ORACLE_SQL["accuracy_text"] = with_(JUDGE) + acc("jt", "lang")
ORACLE_SQL["accuracy_adjusted"] = with_(JUDGE) + acc("(SELECT * FROM jt WHERE special IS NULL)")
ORACLE_SQL["error_taxonomy"] = with_(JUDGE) + "SELECT cause, sum(tokens)::BIGINT AS tokens, count(DISTINCT word) AS forms FROM jt GROUP BY cause"
ORACLE_SQL["error_forms"] = with_(JUDGE) + "SELECT cause, word, sum(tokens)::BIGINT AS tokens FROM jt WHERE cause <> 'correct' GROUP BY ALL"
ORACLE_SQL["boundary_f1"] = f"""{with_(GAPS)},
f AS (SELECT raw, i FROM gaps WHERE i > 0 AND gain <= 0),
w AS (SELECT raw, k, len({syl("w")}) AS m FROM (SELECT raw, unnest(string_split(raw, ' ')) AS w, unnest(generate_series(1, len(string_split(raw, ' ')))) AS k FROM te)),
t AS (SELECT raw, i FROM (SELECT raw, sum(m) OVER (PARTITION BY raw ORDER BY k) - m AS i FROM w) WHERE i > 0),
n AS (SELECT (SELECT count(*) FROM f SEMI JOIN t USING (raw, i)) AS tp, (SELECT count(*) FROM f) AS found, (SELECT count(*) FROM t) AS true)
SELECT *, (tp * 20000 // (found + n.true))::BIGINT AS f1_basis_points FROM n"""
_LINK = "regexp_matches({0}, '\\+[ptkNsf]a1$')"
_PAIR = f"""{CTX}, {chunks("test", "tc")},
pr0 AS (SELECT DISTINCT lang, unnest(ws[1 : len(ws) - 1]) AS a, unnest(ws[2 : len(ws)]) AS b FROM (SELECT lang, string_split(raw, ' ') AS ws FROM tc) WHERE len(ws) > 1),
pr1 AS (SELECT lang, coalesce(sa[len(sa) - 1], '#') AS prev, sa[len(sa)] AS cur, first FROM (SELECT lang, {syl("a")} AS sa, ({syl("b")})[1] AS first FROM pr0)),
pr2 AS (SELECT lang, 'one word' AS reading, prev, cur, first AS nxt FROM pr1 UNION ALL SELECT lang, 'two words', prev, cur, '#' FROM pr1),
pr3 AS (SELECT *, nxt <> '#' AND substr(nxt, 1, 1) IN ('r', 'l', 'm', 'n') AS link, prev <> '#' AND regexp_matches(prev, '[{V}]$') AS voiced, prev = '#' AND nxt <> '#' AS lead, true AS short, prev = '#' AND nxt = '#' AND lang = 'fr' AS silent FROM pr2),
{spoken("pr3", "pr4")}, {decoded_prons("pr4", "ctx", "pr5")}"""
ORACLE_SQL["linking_by_boundary"] = with_(_PAIR) + f"SELECT lang, reading, count(*) AS pairs, count(*) FILTER ({_LINK.format('pron')}) AS links, count(*) FILTER ({_LINK.format('pred')}) AS predicted, count(*) FILTER ({_LINK.format('pron')} AND {_LINK.format('pred')}) AS both FROM pr5 GROUP BY ALL"
ORACLE_SQL["accuracy_gate"] = f"SELECT task, basis_points, basis_points >= 9900 AS target, basis_points > 9000 AS above_usual FROM (SELECT 'running text' AS task, basis_points FROM ({with_(JUDGE) + acc('jt')}) UNION ALL SELECT 'given words', basis_points FROM ({with_(WORDJ) + acc('jt')}))"
#: Names without their spaces through the cascade: `ln` (kind, raw, pred, gold) as lines of words.
_COLL9 = COLL.replace("tr_c", "tr9_c").replace(" tr ", " tr9 ").replace("tr AS", "tr9 AS")
_NAMED = f"""{STATS},\n{PATS},\n{NAMES},\nnu AS (SELECT DISTINCT replace(raw, ' ', '') AS unit FROM nm), {edges_of("nu", "edges")},\n{chain("edges", "ch")},\n{_COLL9},\n{LEX},\n{syllable_gaps("ch", "cg")},\n{grouped("cg", "lx", "gx")},\n{CTX},\n{pronounced("gx", "ctx", "tx")},
ng AS (SELECT kind || '|' || raw || '|' || k AS word, 'en' AS lang, {syl("w")} AS s FROM (SELECT kind, raw, unnest(string_split(raw, ' ')) AS w, unnest(generate_series(1, len(string_split(raw, ' ')))) AS k FROM nm)), {aligned("ng", "na")},
gl AS (SELECT split_part(word, '|', 1) AS kind, split_part(word, '|', 2) AS raw, string_agg(r, ' ' ORDER BY split_part(word, '|', 3)::INT) AS gold FROM (SELECT word, {spell(f'list({rom("pron")} ORDER BY pos)')} AS r FROM na GROUP BY word) GROUP BY ALL),
ln AS (SELECT kind, nm.raw, pred, gold FROM nm JOIN gl USING (kind, raw) JOIN (SELECT raw AS unit, string_agg(r, ' ' ORDER BY k) AS pred FROM tx GROUP BY raw) p ON p.unit = replace(nm.raw, ' ', ''))"""
_CAPS = "CASE WHEN kind = 'place' THEN array_to_string(list_transform(string_split({0}, ' '), lambda x: upper(left(x, 1)) || substr(x, 2)), ' ') ELSE {0} END AS {0}"
ORACLE_SQL["transcribe_names"] = f"{with_(_NAMED)}SELECT kind, raw, {_CAPS.format('pred')}, {_CAPS.format('gold')} FROM ln"
ORACLE_SQL["accuracy_names"] = with_(_NAMED) + acc("(SELECT kind, pred, gold, 1::BIGINT AS tokens FROM ln)", "kind")
ORACLE_SQL["name_layout"] = f"""{with_(_NAMED)}SELECT kind, raw, pred AS text, array_to_string(list_transform(string_split(pred, ' '), lambda x: upper(left(x, 1)) || substr(x, 2)), ' ') AS place, upper(left(pred, 1)) || substr(replace(pred, ' ', ''), 2) AS person,
  array_to_string(list_transform(string_split(pred, ' '), lambda x: upper(left(x, 1)) || substr(x, 2)), ' ') AS person_parts FROM ln"""
