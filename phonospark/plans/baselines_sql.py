"""DuckDB SQL for the queries of baselines.py."""

from __future__ import annotations

from .romanisation_sql import CTX, GOLD, acc, al, chunks, decoded_prons, rom, spell, spoken, types, with_, words

ORACLE_SQL: dict[str, str] = {}
_TOK = "tk AS (SELECT word, lang, count(*) AS tokens FROM ah_w GROUP BY ALL)"
ORACLE_SQL["translit_baseline"] = with_(GOLD, _TOK) + acc("(SELECT lang, gold, tokens, translate(word, 'àáâäãåèéêëìíîïòóôöõùúûüýÿæœßçñ', 'aaaaaaeeeeiiiiooooouuuuyyaoscn') AS pred FROM gw JOIN tk USING (word, lang))", "lang")
_RULES = f"rl AS (SELECT word, lang, pos, cur, false AS link, false AS voiced, false AS lead, true AS short, false AS silent FROM ah), {spoken('rl', 'rs')}, rw AS (SELECT word, lang, {spell(f'list({rom("pron")} ORDER BY pos)')} AS pred FROM rs GROUP BY word, lang)"
ORACLE_SQL["rules_only_words"] = with_(GOLD, _TOK, _RULES) + acc("(SELECT lang, gold, pred, tokens FROM gw JOIN rw USING (word, lang) JOIN tk USING (word, lang))", "lang")
_DICT = f"{al('train', 'ta')}, tg AS (SELECT word, lang, {spell(f'list({rom("pron")} ORDER BY pos)')} AS gold FROM ta GROUP BY word, lang), kn AS (SELECT word, gold AS k FROM (SELECT word, gold, row_number() OVER (PARTITION BY word ORDER BY count(*) DESC, gold) AS r FROM tg GROUP BY word, gold) WHERE r = 1)"
ORACLE_SQL["dict_rules_baseline"] = with_(GOLD, _TOK, _RULES, _DICT) + acc("(SELECT gw.lang, gw.gold, coalesce(k, pred) AS pred, tokens FROM gw JOIN rw USING (word, lang) JOIN tk USING (word, lang) LEFT JOIN kn ON kn.word = gw.word)", "lang")
_CH = "SELECT word, i, substr('^' || word || '$', i, 4) AS win, list_contains(list_transform(generate_series(1, len(s)), lambda k: length(array_to_string(s[1:k], ''))), i) AS cut FROM (SELECT word, s, unnest(generate_series(1, length(word) - 1)) AS i FROM {0} WHERE length(word) > 1)"
ORACLE_SQL["char_level_baseline"] = f"{with_(types('train', 'a'), types('test', 'b'), f'x AS ({_CH.format("a")})', f'y AS ({_CH.format("b")})', 'g AS (SELECT win, sum(CASE WHEN cut THEN 1 ELSE -1 END) > 0 AS guess FROM x GROUP BY win)')}SELECT count(*) AS gaps, count(*) FILTER (coalesce(guess, false) AND cut) AS tp, count(*) FILTER (coalesce(guess, false)) AS found, count(*) FILTER (cut) AS true FROM y LEFT JOIN g USING (win)"
_JD = f"{CTX},\n{al('test', 'ah')},\n{decoded_prons('ah', 'ctx', 'jd')},\n{_TOK},\njw AS (SELECT word, lang, {spell(f'list({rom("pred")} ORDER BY pos)')} AS pred, {spell(f'list({rom("pron")} ORDER BY pos)')} AS gold FROM jd GROUP BY word, lang)"
ORACLE_SQL["word_level_baseline"] = f"""{with_(words("train", "lw"), "lx AS (SELECT DISTINCT word FROM lw)", "lk AS (SELECT DISTINCT length(word) AS k FROM lx)", chunks("test", "tc"), "u AS (SELECT DISTINCT raw, replace(raw, ' ', '') AS unit FROM tc)")},
x AS (SELECT DISTINCT unit FROM u), xb AS (SELECT unit, unnest(generate_series(0, length(unit) - 1)) AS b FROM x),
jm AS MATERIALIZED (SELECT unit, b, max(k) AS k FROM (SELECT unit, b, k FROM xb CROSS JOIN lk SEMI JOIN lx ON lx.word = substr(unit, b + 1, k) WHERE b + k <= length(unit) UNION ALL SELECT unit, b, 1 FROM xb) GROUP BY ALL),
wk AS (SELECT unit, 0 AS loc FROM x UNION ALL SELECT wk.unit, (loc + k)::INT FROM wk JOIN jm ON jm.unit = wk.unit AND jm.b = wk.loc),
f AS (SELECT raw, loc AS i FROM u JOIN wk USING (unit) WHERE loc > 0 AND loc < length(unit)),
tw AS (SELECT raw, unnest(string_split(raw, ' ')) AS w, unnest(generate_series(1, len(string_split(raw, ' ')))) AS k FROM (SELECT DISTINCT raw FROM u)),
t AS (SELECT raw, i FROM (SELECT raw, (sum(length(w)) OVER (PARTITION BY raw ORDER BY k) - length(w))::INT AS i FROM tw) WHERE i > 0)
SELECT (SELECT count(*) FROM f SEMI JOIN t USING (raw, i)) AS tp, (SELECT count(*) FROM f) AS found, (SELECT count(*) FROM t) AS true"""
ORACLE_SQL["spelling_consistency"] = with_(_JD) + "SELECT ours, truth, count(*) AS words FROM (SELECT word, count(DISTINCT pred) AS ours, count(DISTINCT gold) AS truth FROM jw GROUP BY word) GROUP BY ALL"
_GRID = {"full": "b0 b1 b2 b3", "no back-off": "b0", "left context": "b1 b3", "right context": "b2 b3", "centre only": "b3"}
_ABL = f"""{CTX},\n{al("test", "ah")},\n{decoded_prons("ah", "ctx", "jd")},\n{_TOK},
lv AS (SELECT q.*, b0.pron AS p0, b1.pron AS p1, b2.pron AS p2, b3.pron AS p3, ru.pron AS pr FROM ah q LEFT JOIN jd_b0 b0 ON b0.prev = q.prev AND b0.cur = q.cur AND b0.nxt = q.nxt LEFT JOIN jd_b1 b1 ON b1.prev = q.prev AND b1.cur = q.cur LEFT JOIN jd_b2 b2 ON b2.cur = q.cur AND b2.nxt = q.nxt LEFT JOIN jd_b3 b3 ON b3.cur = q.cur JOIN jd_rule ru ON ru.cur = q.cur)"""
_ONE = lambda cols: acc(f"(SELECT pred, gold, tokens FROM (SELECT word, lang, {spell(f'list({rom(cols)} ORDER BY pos)')} AS pred, {spell(f'list({rom("pron")} ORDER BY pos)')} AS gold FROM lv GROUP BY word, lang) JOIN tk USING (word, lang))")
ORACLE_SQL["ablation_grid"] = with_(_ABL) + " UNION ALL ".join(f"SELECT '{m}' AS model, * FROM ({_ONE('coalesce(' + ', '.join('p' + b[1] for b in c.split()) + ', pr)')})" for m, c in _GRID.items())


def _thai(e: str) -> str:
    """One spoken syllable of a transcription in the national spelling."""
    out = f"regexp_replace({e}, '[0-4]', '', 'g')"
    for v in "aeiouɛɔəɨ":
        out = f"replace({out}, '{v}{v}', '{v}')"
    out = f"replace(replace(regexp_replace(regexp_replace({out}, 'w$', 'o'), 'j$', 'i'), 'ch', 'c'), 'c', 'ch')"
    for x, y in (("ŋ", "ng"), ("ɛ", "ae"), ("ɔ", "o"), ("ə", "oe"), ("ɨ", "ue"), ("?", "")):
        out = f"replace({out}, '{x}', '{y}')"
    return out


_CAP = "upper({0}[1]) || {0}[2:]"
_THAI = f"""tw AS (SELECT word, lang, translate(string_agg(pron, '-' ORDER BY pos), 'EN', 'ɛŋ') AS pron FROM ah GROUP BY word, lang),
th AS (SELECT word, lang, pron, list_reduce(list_transform(regexp_split_to_array(pron, '[-+]'), lambda x: {_thai("x")}), lambda a, b: a || CASE WHEN regexp_matches(b, '^[aeiou]') OR (regexp_matches(a, '[aeiou]$') AND b LIKE 'ng%') THEN '-' ELSE '' END || b) AS r FROM tw),
pw AS (SELECT DISTINCT lang, unnest(ws[1 : len(ws) - 1]) AS a, unnest(ws[2 : len(ws)]) AS b FROM (SELECT lang, string_split(raw, ' ') AS ws FROM tc) WHERE len(ws) > 1),
p2 AS (SELECT DISTINCT x.pron || ' ' || y.pron AS pron, x.r AS a, y.r AS b FROM pw JOIN th x ON x.word = a AND x.lang = pw.lang JOIN th y ON y.word = b AND y.lang = pw.lang)"""
ORACLE_SQL["thai_spelling"] = f"""{with_(al("test", "ah"), chunks("test", "tc"), _THAI)}SELECT DISTINCT pron, 'word' AS kind, r AS roman FROM th UNION ALL SELECT pron, 'text', a || ' ' || b FROM p2
UNION ALL SELECT pron, 'place', {_CAP.format("a")} || ' ' || {_CAP.format("b")} FROM p2 UNION ALL SELECT pron, 'person', {_CAP.format("(a || b)")} FROM p2"""
