"""DuckDB SQL for the queries of romanisation.py, written from the definitions and independent of the Spark code."""

from __future__ import annotations

V = "aeiouyàáâäãåèéêëìíîïòóôöõùúûüýÿæœ"
C = "bcdfghjklmnpqrstvwxzßçñ"
L = V + C
ORACLE_SQL: dict[str, str] = {}


def syl(e: str) -> str:
    return f"string_split(regexp_replace(regexp_replace({e}, '([{C}]?[{V}]+)', '|\\1', 'g'), '^([{C}]*)\\|', '\\1'), '|')"


def cls(e: str) -> str:
    return f"translate({e}, '{L}', '{'V' * len(V)}{'C' * len(C)}')"


def bare(e: str) -> str:
    return f"NOT regexp_matches({e}, '[{V}]')"


FOLDS = {"all": "true", "train": "doc_id % 10 <> 0", "test": "doc_id % 10 = 0"}


def words(part: str, name: str) -> str:
    return f"""{name} AS (SELECT doc_id, lang, unnest(ws) AS word, unnest(generate_series(0, len(ws) - 1)) AS pos
  FROM (SELECT doc_id, lang, regexp_extract_all(lower(coalesce(text, '')), '[{L}]+') AS ws FROM documents WHERE {FOLDS[part]}))"""


def chunks(part: str, name: str) -> str:
    return f"""{name} AS (SELECT doc_id, lang, unnest(cs) AS raw, unnest(generate_series(0, len(cs) - 1)) AS ord
  FROM (SELECT doc_id, lang, regexp_extract_all(lower(coalesce(text, '')), '[{L}]+(?: [{L}]+)*') AS cs FROM documents WHERE {FOLDS[part]}))"""


def sents(part: str, name: str) -> str:
    return f"""{chunks(part, name + "_c")},
{name} AS (SELECT raw, n, flatten(list_transform(string_split(raw, ' '), lambda w: {syl("w")})) AS s FROM (SELECT raw, count(*) AS n FROM {name}_c GROUP BY raw))"""


def types(part: str, name: str) -> str:
    return f"{words(part, name + '_w')},\n{name} AS (SELECT word, n, {syl('word')} AS s FROM (SELECT word, count(*) AS n FROM {name}_w GROUP BY word))"


def forms(part: str, name: str) -> str:
    return f"{types(part, name + '_t')},\n{name} AS (SELECT form, sum(n)::BIGINT AS n FROM (SELECT n, unnest(s) AS form FROM {name}_t) GROUP BY form)"


def micro(e: str) -> str:
    return f"CAST(round(-ln({e}) * 1000000) AS BIGINT)"


def with_(*ctes: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(ctes) + "\n"


PATS = f"{forms('train', 'tf')},\npats AS (SELECT {cls('form')} AS cls, sum(n)::BIGINT AS n FROM tf WHERE NOT ({bare('form')}) GROUP BY 1 HAVING sum(n) >= 5),\nexcs AS (SELECT form, n FROM tf WHERE {bare('form')})"
def edges_of(units: str, name: str) -> str:
    """CTEs from units (unit) to `name`: every candidate syllable."""
    return f"""{name}_s AS (SELECT unit, b, k, substr(unit, b + 1, k) AS form FROM (SELECT unit, b, unnest(generate_series(1, least(10, length(unit) - b))) AS k FROM (SELECT unit, unnest(generate_series(0, length(unit) - 1)) AS b FROM {units} WHERE unit <> ''))),
{name} AS (SELECT unit, b, b + k AS e, q.form, CASE WHEN excs.form IS NOT NULL THEN 'exception' WHEN pats.cls IS NOT NULL THEN 'pattern' ELSE 'fallback' END AS kind
  FROM {name}_s q LEFT JOIN pats ON pats.cls = {cls("q.form")} LEFT JOIN excs ON excs.form = q.form WHERE excs.form IS NOT NULL OR pats.cls IS NOT NULL OR k = 1)"""


EDGES = f"{PATS},\n{words('test', 'ew')}, eu AS (SELECT DISTINCT word AS unit FROM ew),\n{edges_of('eu', 'edges')}"
#: Pieces of running text: long chunks are cut at a space, or hard.
PIECES = f"""{chunks("test", "rc")},
pieces AS (SELECT lang, trim(part) AS raw, replace(trim(part), ' ', '') AS unspaced FROM (SELECT lang, unnest(CASE WHEN length(raw) <= 200 THEN [raw] ELSE regexp_extract_all(raw, '(\\S.{{0,199}})(?: |$)|(\\S{{1,200}})', 0) END) AS part FROM rc))"""

ORACLE_SQL["unit_stats"] = f"{with_(chunks('all', 'c'))}SELECT lang, count(*) AS chunks, sum(len(string_split(raw, ' ')))::BIGINT AS words, sum(length(raw))::BIGINT AS chars, max(length(raw))::BIGINT AS longest, count(*) FILTER (length(raw) > 200) AS over FROM c GROUP BY lang"
ORACLE_SQL["class_strings"] = f"{with_(types('all', 't'))}SELECT {cls('word')} AS cls, count(*) AS types, sum(n)::BIGINT AS tokens FROM t GROUP BY 1"
ORACLE_SQL["pattern_inventory"] = f"{with_(PATS)}SELECT * FROM pats"
ORACLE_SQL["pattern_match"] = f"{with_(EDGES)}SELECT length(form) AS size, count(*) AS edges, count(DISTINCT unit) AS units FROM edges WHERE kind = 'pattern' GROUP BY 1"
ORACLE_SQL["exception_match"] = f"{with_(EDGES)}SELECT form, count(*) AS edges FROM edges WHERE kind = 'exception' GROUP BY 1"
ORACLE_SQL["lattice_size"] = f"{with_(EDGES)}SELECT length(unit) AS size, count(DISTINCT unit) AS units, count(*) AS edges FROM edges GROUP BY 1"
ORACLE_SQL["ambiguity_histogram"] = f"""{with_(EDGES, "f AS (SELECT unit, 0 AS loc, 1::BIGINT AS c FROM eu UNION ALL SELECT unit, loc, sum(c)::BIGINT FROM (SELECT f.unit, e.e AS loc, f.c FROM f JOIN edges e ON e.unit = f.unit AND e.b = f.loc) GROUP BY unit, loc)")}
SELECT paths, count(*) AS units FROM (SELECT unit, sum(c)::BIGINT AS paths FROM f WHERE loc = length(unit) GROUP BY unit) GROUP BY 1"""
KIND = f"""CASE WHEN {bare("form")} THEN 'unwritten vowel' WHEN n IN ('ai', 'ei') AND (c LIKE 's%' OR c LIKE 'ch%') THEN 'irregular length' WHEN length(o) >= 2 THEN 'cluster or leading syllable' WHEN o = 's' THEN 'irregular letter'
 WHEN c <> '' AND contains('ptkbdgcqx', right(c, 1)) THEN 'linking sound' WHEN length(c) >= 2 THEN 'two-letter coda' WHEN length(n) >= 2 THEN 'vowel of several letters' ELSE 'regular' END"""
PARTS = f"regexp_extract(form, '^([{C}]*)([{V}]*)([{C}]*)$', 1) AS o, regexp_extract(form, '^([{C}]*)([{V}]*)([{C}]*)$', 2) AS n, regexp_extract(form, '^([{C}]*)([{V}]*)([{C}]*)$', 3) AS c"
ORACLE_SQL["ambiguity_kinds"] = f"{with_(forms('train', 'tf'))}SELECT {KIND} AS kind, count(*) AS forms FROM (SELECT form, {PARTS} FROM tf) GROUP BY 1"

GRAMS = f"""{sents("train", "tr")},
pad AS (SELECT n, ['<s>', '<s>'] || s || ['</s>'] AS a FROM tr),
g3 AS (SELECT h1, h2, w, sum(n)::BIGINT AS n FROM (SELECT n, unnest(a[1 : len(a) - 2]) AS h1, unnest(a[2 : len(a) - 1]) AS h2, unnest(a[3 : len(a)]) AS w FROM pad) GROUP BY ALL),
g2 AS (SELECT h2, w, sum(n)::BIGINT AS n FROM g3 GROUP BY ALL), g1 AS (SELECT w, sum(n)::BIGINT AS n FROM g2 GROUP BY ALL)"""
STATS = f"""{GRAMS},
tot AS (SELECT count(*) AS v, sum(n)::BIGINT AS nn FROM g1), t2 AS (SELECT h2, sum(n)::BIGINT AS n2, count(*) AS t2 FROM g2 GROUP BY 1), t3 AS (SELECT h1, h2, sum(n)::BIGINT AS n3, count(*) AS t3 FROM g3 GROUP BY ALL)"""


def price(src: str, name: str) -> str:
    """CTE `name`: rows of src (h1, h2, w) with p1, p2, p3."""
    return f"""{name}_1 AS (SELECT q.*, (coalesce(g1.n, 0) + v::DOUBLE * (1.0::DOUBLE / (v + 1))) / (nn + v)::DOUBLE AS p1 FROM {src} q CROSS JOIN tot LEFT JOIN g1 ON g1.w = q.w),
{name}_2 AS (SELECT q.*, g2.n AS k2, t2.n2, t2.t2, CASE WHEN t2.n2 IS NULL THEN p1 ELSE (coalesce(g2.n, 0) + t2.t2 * p1) / (t2.n2 + t2.t2) END AS p2 FROM {name}_1 q LEFT JOIN g2 ON g2.h2 = q.h2 AND g2.w = q.w LEFT JOIN t2 ON t2.h2 = q.h2),
{name} AS (SELECT q.*, g3.n AS k3, t3.n3, t3.t3, CASE WHEN t3.n3 IS NULL THEN p2 ELSE (coalesce(g3.n, 0) + t3.t3 * p2) / (t3.n3 + t3.t3) END AS p3 FROM {name}_2 q LEFT JOIN g3 ON g3.h1 = q.h1 AND g3.h2 = q.h2 AND g3.w = q.w LEFT JOIN t3 ON t3.h1 = q.h1 AND t3.h2 = q.h2)"""


ORACLE_SQL["ngram_uni"] = f"{with_(GRAMS)}SELECT * FROM g1"
ORACLE_SQL["ngram_bi"] = f"{with_(GRAMS)}SELECT * FROM g2"
ORACLE_SQL["ngram_tri"] = f"{with_(GRAMS)}SELECT * FROM g3"
ORACLE_SQL["wb_unigram"] = f"{with_(STATS, 'q AS (SELECT NULL::VARCHAR AS h1, NULL::VARCHAR AS h2, w, n FROM g1)', price('q', 'p'))}SELECT w, n, {micro('p1')} AS cost FROM p"
ORACLE_SQL["wb_bigram"] = f"{with_(STATS, 'q AS (SELECT NULL::VARCHAR AS h1, h2, w, n FROM g2)', price('q', 'p'))}SELECT h2, w, n, {micro('p2')} AS cost FROM p"
ORACLE_SQL["wb_trigram"] = f"{with_(STATS, price('g3', 'p'))}SELECT h1, h2, w, n, {micro('p3')} AS cost FROM p"
HELD = f"""{sents("test", "te")},
hp AS (SELECT raw, n, ['<s>', '<s>'] || s || ['</s>'] AS a FROM te),
hr AS (SELECT raw, n, unnest(a[1 : len(a) - 2]) AS h1, unnest(a[2 : len(a) - 1]) AS h2, unnest(a[3 : len(a)]) AS w FROM hp)"""
ORACLE_SQL["sequence_cost"] = f"{with_(STATS, HELD, price('hr', 'p'))}SELECT raw, sum({micro('p3')})::BIGINT AS cost FROM p GROUP BY raw"
ORACLE_SQL["perplexity"] = f"""{with_(STATS, HELD, price("hr", "p"))}SELECT tokens, micro_nats, round(exp(micro_nats / 1e6 / tokens), 4) AS ppl FROM (SELECT sum(n)::BIGINT AS tokens, sum(n * {micro("p3")})::BIGINT AS micro_nats FROM p)"""
_BO2 = "CASE WHEN n2 IS NULL THEN p1 WHEN k2 IS NOT NULL THEN k2 / (n2 + t2) ELSE t2 / (n2 + t2) * p1 END"
_BO3 = "CASE WHEN n3 IS NULL THEN b2 WHEN k3 IS NOT NULL THEN k3 / (n3 + t3) ELSE t3 / (n3 + t3) * b2 END"
_ABL = {"wb3": "p3", "wb2": "p2", "wb1": "p1", "wb_backoff": _BO3, "mle": "CASE WHEN k3 > 0 THEN k3 / n3 END", "add1": "(coalesce(k3, 0) + 1.0::DOUBLE) / (coalesce(n3, 0) + (v + 1)::DOUBLE)"}
ORACLE_SQL["smoothing_ablation"] = (
    with_(STATS, HELD, price("hr", "p"), f"b AS (SELECT p.*, v, {_BO2} AS b2 FROM p CROSS JOIN tot)")
    + "\nUNION ALL ".join(f"SELECT '{m}' AS method, sum(n)::BIGINT AS tokens, sum(n * {micro(e)})::BIGINT AS micro_nats, coalesce(sum(n) FILTER (({e}) IS NULL), 0)::BIGINT AS unseen FROM b" for m, e in _ABL.items())
)


def decoded(edges_cte: str) -> str:
    """CTEs of the cheapest path by frontiers: state (unit, position, last two syllables), best first, ties by path."""
    return f"""req AS (SELECT DISTINCT a.unit, a.b, a.e, coalesce(z.form, '<s>') AS h1, coalesce(y.form, '<s>') AS h2, a.form AS w, a.kind = 'fallback' AS odd
  FROM (SELECT * FROM {edges_cte} UNION ALL SELECT DISTINCT unit, length(unit), length(unit) + 1, '</s>', 'end' FROM {edges_cte}) a
  LEFT JOIN {edges_cte} y ON y.unit = a.unit AND y.e = a.b LEFT JOIN {edges_cte} z ON z.unit = a.unit AND z.e = y.b),
asked AS (SELECT DISTINCT h1, h2, w FROM req), {price("asked", "pa")},
step AS (SELECT req.*, {micro("p3")} + CASE WHEN odd THEN 20000000 ELSE 0 END AS cost FROM req JOIN pa USING (h1, h2, w)),
vit AS (SELECT DISTINCT unit, 0 AS loc, '<s>' AS h1, '<s>' AS h2, 0::BIGINT AS cost, []::VARCHAR[] AS path FROM {edges_cte}
  UNION ALL SELECT unit, loc, h1, h2, cost, path FROM (
    SELECT s.unit, s.e AS loc, s.h2 AS h1, s.w AS h2, vit.cost + s.cost AS cost, CASE WHEN s.w = '</s>' THEN vit.path ELSE list_append(vit.path, s.w) END AS path,
      row_number() OVER (PARTITION BY s.unit, s.e, s.h2, s.w ORDER BY vit.cost + s.cost, list_append(vit.path, s.w)) AS r
    FROM vit JOIN step s ON s.unit = vit.unit AND s.b = vit.loc AND s.h1 = vit.h1 AND s.h2 = vit.h2) WHERE r = 1)"""


ORACLE_SQL["viterbi_words"] = f"""{with_(STATS, EDGES, decoded("edges"))}SELECT unit, cost, array_to_string(path, '-') AS syls FROM (
  SELECT unit, cost, path, row_number() OVER (PARTITION BY unit ORDER BY cost, path) AS r FROM vit WHERE loc = length(unit) + 1) WHERE r = 1"""
PATHS = "short AS (SELECT * FROM edges WHERE length(unit) <= 8), walk AS (SELECT DISTINCT unit, 0 AS loc, []::VARCHAR[] AS path FROM short UNION ALL SELECT w.unit, e.e, list_append(w.path, e.form) FROM walk w JOIN short e ON e.unit = w.unit AND e.b = w.loc), paths AS (SELECT unit, path FROM walk WHERE loc = length(unit))"
ORACLE_SQL["all_segmentations"] = f"{with_(EDGES, PATHS)}SELECT unit, array_to_string(path, '-') AS syls FROM paths"


def kbest(k: int) -> str:
    """The k cheapest paths of every held-out word."""
    return decoded("edges").replace("WHERE r = 1)", f"WHERE r <= {k})") + f""",
kb AS (SELECT unit, place, cost, path FROM (SELECT unit, cost, path, row_number() OVER (PARTITION BY unit ORDER BY cost, path) AS place FROM vit WHERE loc = length(unit) + 1) WHERE place <= {k})"""


ORACLE_SQL["nbest_segmentations"] = f"{with_(STATS, EDGES, kbest(3))}SELECT unit, place, cost, array_to_string(path, '-') AS syls FROM kb"


def chain(edges_cte: str, name: str) -> str:
    """CTEs of the cheapest path of long units, position by position: `name` (unit, cost, path with spaces between syllables)."""
    return f"""{name}_q AS (SELECT a.unit, a.b, a.e, coalesce(y.form, '<s>') AS h2, a.form AS w, a.kind = 'fallback' AS odd
  FROM (SELECT * FROM {edges_cte} UNION ALL SELECT DISTINCT unit, length(unit), length(unit) + 1, '</s>', 'end' FROM {edges_cte}) a LEFT JOIN {edges_cte} y ON y.unit = a.unit AND y.e = a.b),
{name}_a AS (SELECT DISTINCT '<s>' AS h1, h2, w FROM {name}_q), {price(name + "_a", name + "_p")},
{name}_r AS MATERIALIZED (SELECT q.*, p2 FROM {name}_q q JOIN {name}_p USING (h2, w)),
{name}_v AS (SELECT DISTINCT 0 AS t, unit, 0 AS loc, '<s>' AS h1, '<s>' AS h2, 0::BIGINT AS cost, '' AS path FROM {edges_cte}
  UNION ALL SELECT t + 1, unit, loc, h1, h2, cost, path FROM (
    SELECT *, row_number() OVER (PARTITION BY unit, loc, h1, h2 ORDER BY cost, path) AS r FROM (
      SELECT t, unit, loc, h1, h2, cost, path FROM {name}_v WHERE loc > t
      UNION ALL
      SELECT v.t, v.unit, a.e, v.h2, a.w, v.cost + {micro("CASE WHEN t3.n3 IS NULL THEN p2 ELSE (coalesce(g3.n, 0) + t3.t3 * p2) / (t3.n3 + t3.t3) END")} + CASE WHEN a.odd THEN 20000000 ELSE 0 END,
        CASE WHEN a.w = '</s>' THEN v.path WHEN v.path = '' THEN a.w ELSE v.path || ' ' || a.w END
      FROM {name}_v v JOIN {name}_r a ON a.unit = v.unit AND a.b = v.loc AND a.h2 = v.h2 LEFT JOIN g3 ON g3.h1 = v.h1 AND g3.h2 = a.h2 AND g3.w = a.w LEFT JOIN t3 ON t3.h1 = v.h1 AND t3.h2 = v.h2 WHERE v.loc = v.t)) WHERE r = 1),
{name} AS (SELECT unit, cost, path FROM (SELECT unit, cost, path, row_number() OVER (PARTITION BY unit ORDER BY cost, path) AS r FROM {name}_v WHERE loc = t AND h2 = '</s>') WHERE r = 1)"""


CHUNK_EDGES = f"{PATS},\n{PIECES},\nru AS (SELECT DISTINCT unspaced AS unit FROM pieces),\n{edges_of('ru', 'edges')}"
ORACLE_SQL["viterbi_chunks"] = f"{with_(STATS, CHUNK_EDGES, chain('edges', 'ch'))}SELECT unit, cost, replace(path, ' ', '-') AS syls FROM ch"
ORACLE_SQL["viterbi_native"] = f"""{with_(STATS, EDGES, decoded("edges").replace("p3", "p2"))}SELECT unit, cost, array_to_string(path, '-') AS syls FROM (
  SELECT unit, cost, path, row_number() OVER (PARTITION BY unit ORDER BY cost, path) AS r FROM vit WHERE loc = length(unit) + 1) WHERE r = 1"""

PAIRS = f"""{sents("train", "tr")},
pr_ AS (SELECT n, unnest(s[1 : len(s) - 1]) AS x, unnest(s[2 : len(s)]) AS y, 1 AS d FROM tr WHERE len(s) > 1 UNION ALL SELECT n, unnest(s[1 : len(s) - 2]), unnest(s[3 : len(s)]), 2 FROM tr WHERE len(s) > 2),
cc AS (SELECT x, y, sum(CASE WHEN d = 1 THEN n ELSE 0 END)::BIGINT AS n_adj, sum(CASE WHEN d = 2 THEN n ELSE 0 END)::BIGINT AS n_skip FROM pr_ GROUP BY x, y)"""


def lnr(e: str) -> str:
    return f"CAST(round(ln({e}) * 1000000) AS BIGINT)"


COLL = f"{PAIRS},\ncoll AS (SELECT *, {lnr('(n_adj + 0.5::DOUBLE) / (n_skip + 0.5::DOUBLE)')} AS strength FROM cc)"
ORACLE_SQL["colloc_counts"] = f"{with_(PAIRS)}SELECT * FROM cc"
ORACLE_SQL["colloc_strength"] = f"{with_(COLL)}SELECT x, y, strength FROM coll"
ORACLE_SQL["colloc_identity"] = f"{with_(PAIRS)}SELECT count(*) AS pairs, count(*) FILTER (abs(round((ln((n_adj / cx) / (n_skip / cx)) - ln(n_adj / n_skip)) * 1e6)) > 0) AS differ FROM (SELECT *, sum(n_adj) OVER (PARTITION BY x)::DOUBLE AS cx FROM cc WHERE n_adj > 0 AND n_skip > 0)"
_STRICT = f"CASE WHEN n_adj > 0 AND n_skip > 0 THEN {lnr('n_adj / n_skip')} END"
_FLOOR = f"CASE WHEN n_adj > 0 AND n_skip > 0 THEN greatest(-3000000, least(3000000, {lnr('n_adj / n_skip')})) WHEN n_adj > 0 THEN 3000000 WHEN n_skip > 0 THEN -3000000 ELSE 0 END"
ORACLE_SQL["colloc_zero_modes"] = with_(COLL) + " UNION ALL ".join(f"SELECT '{m}' AS mode, count(v) AS defined, count(*) FILTER (v > 0) AS joinable, sum(v)::BIGINT AS total FROM (SELECT {e} AS v FROM coll)" for m, e in (("add_delta", "strength"), ("strict", _STRICT), ("floor", _FLOOR)))
ORACLE_SQL["colloc_threshold"] = with_(COLL) + " UNION ALL ".join(f"SELECT {t} AS tau, count(*) FILTER (strength > {t}) AS joinable FROM coll" for t in (0, 500_000, 1_000_000, 2_000_000))
_GAPS = "SELECT raw, i, form, CASE WHEN i > 0 THEN coalesce(strength, 0) END AS gain FROM (SELECT raw, unnest(generate_series(0, len(s) - 1)) AS i, unnest(s) AS form, unnest([NULL] || s[1 : len(s) - 1]) AS px FROM {src}) q LEFT JOIN coll ON coll.x = q.px AND coll.y = q.form"
GAPS = f"{COLL},\n{sents('test', 'te')},\ngaps AS ({_GAPS.format(src='te')})"
ORACLE_SQL["word_strength"] = f"{with_(COLL, words('test', 'tw'), f'wd AS (SELECT DISTINCT word AS raw, {syl("word")} AS s FROM tw)', f'gaps AS ({_GAPS.format(src="wd")})')}SELECT raw AS word, coalesce(sum(gain), 0)::BIGINT AS strength FROM gaps GROUP BY raw"
ORACLE_SQL["sequence_strength"] = f"""{with_(COLL, words("test", "tw"), f"wd AS (SELECT DISTINCT word AS raw, {syl('word')} AS s FROM tw)", f"gaps AS ({_GAPS.format(src='wd')})", "ws AS (SELECT raw AS word, coalesce(sum(gain), 0)::BIGINT AS strength FROM gaps GROUP BY raw)", chunks("test", "tc"))}
SELECT raw, sum(strength)::BIGINT AS strength FROM (SELECT raw, unnest(string_split(raw, ' ')) AS word FROM (SELECT DISTINCT raw FROM tc)) JOIN ws USING (word) GROUP BY raw"""
ORACLE_SQL["group_free"] = f"""{with_(GAPS)}SELECT raw, word_no, string_agg(form, '' ORDER BY i) AS word, min(i)::BIGINT AS from_syl, count(*) AS n_syl, sum(CASE WHEN gain > 0 THEN gain ELSE 0 END)::BIGINT AS strength
FROM (SELECT *, sum(CASE WHEN coalesce(gain, 0) <= 0 THEN 1 ELSE 0 END) OVER (PARTITION BY raw ORDER BY i)::BIGINT AS word_no FROM gaps) GROUP BY raw, word_no"""


def _spaced(c: str) -> str:
    return f"array_to_string(regexp_extract_all(lower({c}), '[{L}]+'), ' ')"


NAMES = f"""{words("train", "lexw")},
nm AS (SELECT DISTINCT * FROM (
  SELECT 'place' AS kind, {_spaced("p_name")} AS raw FROM part UNION ALL SELECT 'place', {_spaced("p_type")} FROM part UNION ALL SELECT 'place', {_spaced("r_name")} FROM region UNION ALL SELECT 'word', {_spaced("c_mktsegment")} FROM customer
  UNION ALL SELECT 'word', unnest(regexp_extract_all(lower(regexp_extract(url, '//([^/]+)', 1)), '[{L}]+')) FROM pages
  UNION ALL SELECT 'text', w FROM (SELECT unnest(regexp_extract_all(lower(coalesce(text, '')), '[{L}]+')) AS w FROM benchmark) WHERE w NOT IN (SELECT word FROM lexw)) WHERE raw <> '')"""
ORACLE_SQL["group_single_word"] = f"{with_(NAMES)}SELECT kind, raw, replace(raw, ' ', '') AS word, len(flatten(list_transform(string_split(raw, ' '), lambda w: {syl('w')}))) AS syls FROM nm"
ORACLE_SQL["group_enumerate"] = f"""{with_(GAPS)}SELECT raw, string_agg(CASE WHEN i > 0 AND gain <= 0 THEN ' ' ELSE '' END || form, '' ORDER BY i) AS words, sum(CASE WHEN gain > 0 THEN gain ELSE 0 END)::BIGINT AS strength FROM gaps GROUP BY raw"""
ORACLE_SQL["groupings_ranked"] = f"""{with_(GAPS, "gl AS (SELECT raw, list(form ORDER BY i) AS f, list(gain ORDER BY i) AS g FROM gaps GROUP BY raw)")},
gr AS (SELECT 1 AS t, raw, f[1] AS words, 0::BIGINT AS less FROM gl
  UNION ALL SELECT t + 1, raw, words, less FROM (SELECT *, row_number() OVER (PARTITION BY raw ORDER BY less, words) AS r FROM (
    SELECT t, gr.raw, words || sep || f[t + 1] AS words, less - CASE WHEN sep = '' THEN g[t + 1] ELSE 0 END AS less FROM gr JOIN gl ON gl.raw = gr.raw AND t < len(f) CROSS JOIN (VALUES (''), (' ')) j(sep))) WHERE r <= 8)
SELECT gr.raw, words, -less AS strength, row_number() OVER (PARTITION BY gr.raw ORDER BY less, words)::INT AS place FROM gr JOIN gl ON gl.raw = gr.raw AND t = len(f)"""


def grouped(src: str, lex: str, name: str) -> str:
    """CTEs from src (raw, i, form, gain) and lex (word, extra) to `name`: raw, strength, words, f, cuts (where words start)."""
    return f"""{name}_l AS (SELECT raw, list(form ORDER BY i) AS f, list(coalesce(gain, 0) ORDER BY i) AS g FROM {src} GROUP BY raw),
{name}_c AS MATERIALIZED (SELECT raw, i, j, word, s + coalesce(extra, 0) AS s FROM (SELECT raw, i, j, array_to_string(f[i + 1 : j], '') AS word, coalesce(list_sum(g[i + 2 : j]), 0)::BIGINT AS s
  FROM (SELECT raw, f, g, i, unnest(generate_series(i + 1, least(i + 8, len(f)))) AS j FROM (SELECT raw, f, g, unnest(generate_series(0, len(f) - 1)) AS i FROM {name}_l))) LEFT JOIN {lex} USING (word) WHERE j - i = 1 OR extra IS NOT NULL),
{name}_v AS (SELECT 0 AS t, raw, 0 AS loc, 0::BIGINT AS less, '' AS words, []::BIGINT[] AS cuts FROM {name}_l
  UNION ALL SELECT t + 1, raw, loc, less, words, cuts FROM (SELECT *, row_number() OVER (PARTITION BY raw, loc ORDER BY less, words, cuts) AS r FROM (
    SELECT t, raw, loc, less, words, cuts FROM {name}_v WHERE loc > t
    UNION ALL SELECT t, v.raw, j, less - s, CASE WHEN i = 0 THEN word ELSE words || ' ' || word END, list_append(cuts, i) FROM {name}_v v JOIN {name}_c c ON c.raw = v.raw AND c.i = v.loc WHERE v.loc = t)) WHERE r = 1),
{name} AS (SELECT v.raw, -less AS strength, words, f, cuts FROM {name}_v v JOIN {name}_l l ON l.raw = v.raw AND v.t = len(f) AND v.loc = len(f))"""


LEX = f"{words('train', 'lw')},\nlx AS (SELECT DISTINCT word, 0::BIGINT AS extra FROM lw)"
ORACLE_SQL["group_lexicon"] = f"{with_(GAPS, LEX, grouped('gaps', 'lx', 'gx'))}SELECT raw, strength, words FROM gx"
_OWN = f"""ux AS (SELECT word, max(extra)::BIGINT AS extra FROM (SELECT * FROM lx UNION ALL SELECT unnest(regexp_extract_all(lower(p_name), '[{L}]+')), 10000000 FROM part UNION ALL SELECT unnest(regexp_extract_all(lower(r_name), '[{L}]+')), 10000000 FROM region) GROUP BY word)"""
ORACLE_SQL["group_user_dict"] = f"""{with_(COLL, NAMES, LEX, _OWN, f"nd AS (SELECT DISTINCT raw, flatten(list_transform(string_split(raw, ' '), lambda w: {syl('w')})) AS s FROM nm WHERE kind = 'place')", f"gaps AS ({_GAPS.format(src='nd')})", grouped("gaps", "lx", "ga"), grouped("gaps", "ux", "gb"))}SELECT gb.raw, gb.strength, gb.words, ga.words AS without FROM gb JOIN ga USING (raw)"""


def spoken(src: str, name: str) -> str:
    """CTEs from src (cur and flags link, voiced, lead, short, silent) to `name` with pron."""
    cut = f"'^([{C}]*)([{V}]*)([{C}]*)$'"
    soft = "('e', 'i', 'é', 'è', 'ê', 'ë', 'í', 'î', 'ï')"
    onset = lambda o, nu: f"replace(translate(replace(CASE WHEN {nu} IN {soft} THEN replace({o}, 'c', 's') ELSE replace({o}, 'c', 'k') END, 'ph', 'f'), 'qçß', 'kss'), 'ñ', 'nj')"
    coda = lambda c: f"translate(replace({c}, 'ng', 'N'), 'bdgcqçñßx', 'ptkkksnsk')"
    return f"""{name}_1 AS (SELECT *, regexp_extract(cur, {cut}, 1) AS o0, regexp_extract(cur, {cut}, 2) AS v0, regexp_extract(cur, {cut}, 3) AS c0 FROM {src}),
{name}_2 AS (SELECT *, CASE WHEN silent AND regexp_matches(c0, '[st]$') THEN left(c0, -1) ELSE c0 END AS c1, CASE WHEN voiced AND o0 = 's' THEN 'z' ELSE {onset("o0", "substr(v0, 1, 1)")} END AS o1, translate(v0, 'àáâäãåéëìíîïòóôöõùúûüýÿæœèê', 'aaaaaaeeiiiiooooouuuuyyaoEE') AS v1 FROM {name}_1),
{name}_3 AS (SELECT *, CASE WHEN lead AND length(o0) >= 2 THEN substr(o1, 1, 1) || 'a1+' || substr(o1, 2) ELSE o1 END AS o2, CASE WHEN c1 = '' AND length(v1) = 1 THEN v1 || v1 ELSE v1 END AS v2,
  CASE WHEN c1 = '' THEN '0' WHEN contains('ptkbdgcqx', right(c1, 1)) AND right(c1, 2) <> 'zz' THEN '1' WHEN contains('lmnrwj', right(c1, 1)) THEN '2' WHEN right(c1, 2) = 'ng' THEN '2' ELSE '4' END AS tone FROM {name}_2),
{name} AS (SELECT * EXCLUDE (o0, v0, c0, o1, v1, c1, o2, v2, tone), CASE WHEN {bare("cur")} THEN {onset("cur", "''")} || 'a3' ELSE o2 || CASE WHEN short AND v0 IN ('ai', 'ei') AND (c0 LIKE 's%' OR c0 LIKE 'ch%') THEN substr(v2, 1, 1) ELSE v2 END || {coda("c1")} || tone
  || CASE WHEN link AND c0 <> '' AND contains('ptkbdgcqx', right(c0, 1)) THEN '+' || right({coda("c0")}, 1) || 'a1' ELSE '' END END AS pron FROM {name}_3)"""


FLAGS = f"nxt <> '#' AND substr(nxt, 1, 1) IN ('r', 'l', 'm', 'n') AS link, prev <> '#' AND regexp_matches(prev, '[{V}]$') AS voiced, prev = '#' AND nxt <> '#' AS lead, true AS short, prev = '#' AND nxt = '#' AND lang = 'fr' AS silent"


def aligned(src: str, name: str) -> str:
    """CTEs from src (word, lang, s) to `name`: word, lang, pos, prev, cur, nxt, pron."""
    return f"""{name}_s AS (SELECT word, lang, unnest(generate_series(0, len(s) - 1)) AS pos, unnest(['#'] || s[1 : len(s) - 1]) AS prev, unnest(s) AS cur, unnest(s[2 : len(s)] || ['#']) AS nxt FROM {src}),
{name}_f AS (SELECT *, {FLAGS} FROM {name}_s), {spoken(name + "_f", name)}"""


def al(part: str, name: str) -> str:
    return f"{words(part, name + '_w')},\n{name}_t AS (SELECT DISTINCT word, lang, {syl('word')} AS s FROM {name}_w),\n{aligned(name + '_t', name)}"


CTX = f"{al('train', 'loc')},\nctx AS (SELECT prev, cur, nxt, pron, count(*) AS n FROM loc GROUP BY ALL)"


def best(ctx: str, tag: str) -> str:
    out = []
    for k, keys in enumerate(("prev, cur, nxt", "prev, cur", "cur, nxt", "cur")):
        out.append(f"{tag}{k} AS (SELECT {keys}, pron FROM (SELECT {keys}, pron, row_number() OVER (PARTITION BY {keys} ORDER BY n DESC, pron) AS r FROM (SELECT {keys}, pron, sum(n) AS n FROM {ctx} GROUP BY ALL)) WHERE r = 1)")
    return ",\n".join(out)


def decoded_prons(rows: str, ctx: str, name: str) -> str:
    """CTEs: rows (prev, cur, nxt, ..) with pred and level."""
    t = name + "_b"
    return f"""{best(ctx, t)},
{name}_r AS (SELECT DISTINCT cur, false AS link, false AS voiced, false AS lead, true AS short, false AS silent FROM {rows}), {spoken(name + "_r", name + "_rule")},
{name} AS (SELECT q.*, coalesce(b0.pron, b1.pron, b2.pron, b3.pron, ru.pron) AS pred, CASE WHEN b0.pron IS NOT NULL THEN 1 WHEN b1.pron IS NOT NULL THEN 2 WHEN b2.pron IS NOT NULL THEN 3 WHEN b3.pron IS NOT NULL THEN 4 ELSE 5 END AS level
  FROM {rows} q LEFT JOIN {t}0 b0 ON b0.prev = q.prev AND b0.cur = q.cur AND b0.nxt = q.nxt LEFT JOIN {t}1 b1 ON b1.prev = q.prev AND b1.cur = q.cur LEFT JOIN {t}2 b2 ON b2.cur = q.cur AND b2.nxt = q.nxt LEFT JOIN {t}3 b3 ON b3.cur = q.cur JOIN {name}_rule ru ON ru.cur = q.cur)"""


VAR = [("short", ""), ("", ""), ("short", "link"), ("short", "voiced"), ("short", "lead"), ("short lead", "link"), ("short voiced", "link"), ("short", "silent")]
_VARS = " UNION ALL ".join(f"SELECT form AS cur, {i} AS k, " + ", ".join(f"{str(f in (a + ' ' + b).split()).lower()} AS {f}" for f in ("link", "voiced", "lead", "short", "silent")) + " FROM tf" for i, (a, b) in enumerate(VAR))
ORACLE_SQL["rule_pronunciations"] = f"{with_(forms('train', 'tf'), f'vr AS ({_VARS})', spoken('vr', 'sp'))}SELECT cur AS form, string_agg(pron, ' ' ORDER BY k) AS prons FROM (SELECT cur, pron, min(k) AS k FROM sp GROUP BY cur, pron) GROUP BY cur"
JUDGED = f"{CTX},\n{al('test', 'ah')},\n{decoded_prons('ah', 'ctx', 'jd')}"
ORACLE_SQL["pron_context_counts"] = f"{with_(CTX)}SELECT * FROM ctx"
ORACLE_SQL["pron_prob"] = f"{with_(CTX)}SELECT prev, cur, nxt, pron, round(n / sum(n) OVER (PARTITION BY prev, cur, nxt), 9) AS p FROM ctx"
_LEVEL = "SELECT level, count(*) AS syls, count(*) FILTER (pred = pron) AS correct FROM jd GROUP BY level"
ORACLE_SQL["pron_backoff_level"] = f"{with_(JUDGED)}{_LEVEL}"
ORACLE_SQL["accuracy_by_backoff"] = f"{with_(JUDGED)}SELECT *, (correct * 10000 // syls)::BIGINT AS basis_points FROM ({_LEVEL})"
ORACLE_SQL["pron_decode"] = f"{with_(JUDGED)}SELECT word, string_agg(pred, '-' ORDER BY pos) AS pron FROM (SELECT DISTINCT word, pos, pred FROM jd) GROUP BY word"
_LINK = "regexp_matches({0}, '\\+[ptkNsf]a1$')"
ORACLE_SQL["linking_syllables"] = f"{with_(JUDGED)}SELECT lang, count(*) FILTER (t) AS links, count(*) FILTER (p) AS predicted, count(*) FILTER (t AND p) AS both FROM (SELECT lang, {_LINK.format('pron')} AS t, {_LINK.format('pred')} AS p FROM jd) GROUP BY lang"
_WHY = f"CASE WHEN pred = pron THEN 'correct' WHEN {_LINK.format('pron')} <> {_LINK.format('pred')} THEN 'linking syllable' WHEN contains(pron, 'a1+') <> contains(pred, 'a1+') THEN 'leading syllable' WHEN level = 5 THEN 'unseen syllable' ELSE 'other pronunciation' END"
ORACLE_SQL["pron_error_kinds"] = f"{with_(JUDGED)}SELECT {_WHY} AS reason, count(*) AS syls, count(DISTINCT cur) AS forms FROM jd GROUP BY 1"
ORACLE_SQL["pron_error_forms"] = f"{with_(JUDGED)}SELECT * FROM (SELECT {_WHY} AS reason, cur, count(*) AS errors FROM jd GROUP BY ALL) WHERE reason <> 'correct'"
ORACLE_SQL["cluster_choice"] = f"{with_(al('train', 'loc'))}SELECT pos = 0 AS first, contains(pron, 'a1+') AS leading, count(*) AS n FROM loc WHERE length(regexp_extract(cur, '^([{C}]*)', 1)) >= 2 AND NOT ({bare('cur')}) GROUP BY ALL"
ORACLE_SQL["homographs"] = f"{with_(al('train', 'loc'), "wp AS (SELECT word, lang, string_agg(pron, '-' ORDER BY pos) AS pron FROM loc GROUP BY ALL)")}SELECT word, prons, tokens FROM (SELECT word, count(DISTINCT pron) AS prons FROM wp GROUP BY word HAVING count(DISTINCT pron) > 1) JOIN (SELECT word, count(*) AS tokens FROM loc_w GROUP BY word) USING (word)"


def rom(e: str) -> str:
    out = f"regexp_replace({e}, '[0-4+]', '', 'g')"
    for v in "aeiouyE":
        out = f"replace({out}, '{v}{v}', '{v}')"
    return f"replace(replace(regexp_replace(regexp_replace({out}, 'w$', 'o'), 'j$', 'i'), 'N', 'ng'), 'E', 'ae')"


def spell(lst: str) -> str:
    """One word from a list of roman syllables; list_reduce keeps the joint rule."""
    return f"list_reduce({lst}, lambda a, b: a || CASE WHEN regexp_matches(b, '^[aeiouy]') OR (regexp_matches(a, '[aeiouy]$') AND b LIKE 'ng%') THEN '-' ELSE '' END || b)"


ORACLE_SQL["roman_map"] = f"{with_(al('train', 'loc'))}SELECT DISTINCT pron, {rom('pron')} AS roman FROM loc"
_BARE = "regexp_replace(pron, '[0-4]', '', 'g')"
for _v in "aeiouyE":
    _BARE = f"replace({_BARE}, '{_v}{_v}', '{_v}')"
ORACLE_SQL["strip_tone_length"] = f"{with_(al('train', 'loc'))}SELECT {_BARE} AS bare, count(*) AS prons FROM (SELECT DISTINCT pron FROM loc) GROUP BY 1"
GOLD = f"{al('test', 'ah')},\ngw AS (SELECT word, lang, {spell(f'list({rom("pron")} ORDER BY pos)')} AS gold FROM ah GROUP BY word, lang)"
ORACLE_SQL["hyphen_rule"] = f"""{with_(GOLD, chunks("test", "tc"), "pw AS (SELECT DISTINCT lang, unnest(ws[1 : len(ws) - 1]) AS a, unnest(ws[2 : len(ws)]) AS b FROM (SELECT lang, string_split(raw, ' ') AS ws FROM tc) WHERE len(ws) > 1)")}
SELECT pw.lang, a, b, {spell("[x.gold, y.gold]")} AS joined FROM pw JOIN gw x ON x.word = a AND x.lang = pw.lang JOIN gw y ON y.word = b AND y.lang = pw.lang"""
ORACLE_SQL["space_rule"] = f"{with_(GOLD, chunks('test', 'tc'))}SELECT doc_id, ord, string_agg(gold, ' ' ORDER BY k) AS roman FROM (SELECT doc_id, lang, ord, unnest(string_split(raw, ' ')) AS word, unnest(generate_series(1, len(string_split(raw, ' ')))) AS k FROM tc) JOIN gw USING (word, lang) GROUP BY doc_id, ord"
WORDJ = f"""{JUDGED},
jw AS (SELECT word, lang, {spell(f"list({rom('pred')} ORDER BY pos)")} AS pred, {spell(f"list({rom('pron')} ORDER BY pos)")} AS gold FROM jd GROUP BY word, lang),
jt AS (SELECT jw.*, tokens FROM jw JOIN (SELECT word, lang, count(*) AS tokens FROM ah_w GROUP BY ALL) USING (word, lang))"""


def acc(src: str, by: str = "") -> str:
    g = f"GROUP BY {by}" if by else ""
    return f"SELECT *, n - correct AS incorrect, CASE WHEN n > 0 THEN (correct * 10000 // n)::BIGINT END AS basis_points FROM (SELECT {by + ',' if by else ''} coalesce(sum(tokens), 0)::BIGINT AS n, coalesce(sum(CASE WHEN pred = gold THEN tokens ELSE 0 END), 0)::BIGINT AS correct FROM {src} {g})"


ORACLE_SQL["accuracy_words"] = with_(WORDJ) + acc("jt", "lang")
ORACLE_SQL["char_error_rate"] = with_(WORDJ) + "SELECT lang, sum(levenshtein(pred, gold) * tokens)::BIGINT AS edits, sum(length(gold) * tokens)::BIGINT AS chars FROM jt GROUP BY lang"
_NROWS = f"""np AS (SELECT kind, raw, unnest(string_split(raw, ' ')) AS w, unnest(generate_series(1, len(string_split(raw, ' ')))) AS k FROM nm),
n1 AS (SELECT kind || '|' || raw || '|' || k AS word, 'en' AS lang, {syl("w")} AS s FROM np), {aligned("n1", "na")},
n2 AS (SELECT kind || '|' || raw || '|1' AS word, 'en' AS lang, flatten(list_transform(string_split(raw, ' '), lambda x: {syl("x")})) AS s FROM nm), {aligned("n2", "nb")}"""


def _line(src: str, col: str) -> str:
    return f"(SELECT split_part(word, '|', 1) AS kind, split_part(word, '|', 2) AS raw, string_agg(r, ' ' ORDER BY split_part(word, '|', 3)::INT) AS t FROM (SELECT word, {spell(f'list({rom(col)} ORDER BY pos)')} AS r FROM {src} GROUP BY word) GROUP BY ALL)"


NAMEJ = f"{CTX},\n{NAMES},\n{_NROWS},\n{decoded_prons('na', 'ctx', 'ja')},\n{decoded_prons('nb', 'ctx', 'jb')}"
ORACLE_SQL["accuracy_names_given"] = with_(NAMEJ) + acc(f"(SELECT p.kind, p.t AS pred, g.t AS gold, 1::BIGINT AS tokens FROM {_line('ja', 'pred')} p JOIN {_line('ja', 'pron')} g USING (kind, raw))", "kind")
ORACLE_SQL["mode_switch"] = with_(NAMEJ) + f"SELECT a.kind, a.raw, a.t AS as_text, b.t AS as_word FROM {_line('ja', 'pred')} a JOIN {_line('jb', 'pred')} b USING (kind, raw)"
_TOK = "unnest(regexp_extract_all(coalesce(text, ''), '\\p{L}+')) AS t"
ORACLE_SQL["special_tokens"] = f"""{with_(f"tk AS (SELECT {_TOK} FROM documents)", "cp AS (SELECT t, count(*) AS n FROM tk WHERE regexp_full_match(t, '[A-Z]{2,}') GROUP BY t)", "lw AS (SELECT DISTINCT lower(t) AS w FROM tk WHERE NOT regexp_full_match(t, '[A-Z]{2,}'))", words("all", "aw"), "tp AS (SELECT word, n FROM (SELECT word, lang, count(*) AS n, row_number() OVER (PARTITION BY word ORDER BY count(*) DESC, lang) AS r FROM aw GROUP BY word, lang) WHERE r > 1)")}
SELECT 'abbreviation' AS kind, count(*) AS forms, coalesce(sum(n), 0)::BIGINT AS tokens FROM cp WHERE lower(t) NOT IN (SELECT w FROM lw) UNION ALL SELECT 'foreign', count(DISTINCT word), coalesce(sum(n), 0)::BIGINT FROM tp"""
ORACLE_SQL["corpus_sizes"] = f"{with_(PATS)}SELECT 'words' AS name, (SELECT sum(n)::BIGINT FROM tf_t) AS n UNION ALL SELECT 'word types', (SELECT count(*) FROM tf_t) UNION ALL SELECT 'syllables', (SELECT sum(n)::BIGINT FROM tf) UNION ALL SELECT 'forms', (SELECT count(*) FROM tf) UNION ALL SELECT 'patterns', (SELECT count(*) FROM pats) UNION ALL SELECT 'exceptions', (SELECT count(*) FROM excs)"
ORACLE_SQL["published_arithmetic"] = "SELECT *, (count * 20000 + total) // (total * 2) AS computed, (count * 20000 + total) // (total * 2) = hundredths AS matches FROM (SELECT user_id, count, total, round(count * 10000.0::DOUBLE / total)::BIGINT AS hundredths FROM (SELECT user_id, count(*) FILTER (event_type = 'click') AS count, count(*) AS total FROM events GROUP BY user_id))"
ORACLE_SQL["bayes_order"] = f"""{with_(al("train", "loc"), "wp AS (SELECT word, lang, string_agg(pron, '-' ORDER BY pos) AS pron FROM loc GROUP BY ALL)", "wn AS (SELECT word, lang, count(*) AS n FROM loc_w GROUP BY ALL)", "wc AS (SELECT word, pron, sum(n)::BIGINT AS n FROM wp JOIN wn USING (word, lang) GROUP BY ALL)")}
SELECT words, count(*) AS prons, sum(moved)::BIGINT AS moved FROM (SELECT pron, count(*) AS words, count(*) FILTER (a <> b) AS moved FROM (
  SELECT pron, rank() OVER (PARTITION BY pron ORDER BY n DESC) AS a, rank() OVER (PARTITION BY pron ORDER BY round((nw / t) * (n / nw) * t * 1000) DESC) AS b
  FROM (SELECT *, sum(n) OVER (PARTITION BY word) AS nw, sum(n) OVER () AS t FROM wc)) GROUP BY pron) GROUP BY words"""


def options(rows: str, ctx: str, name: str) -> str:
    """CTEs from rows (word, pos, prev, cur, nxt) to `name`: pos, cost, pron of every candidate of every syllable."""
    levels = [("prev", "cur", "nxt"), ("prev", "cur"), ("cur", "nxt"), ("cur",)]
    out = []
    for k, keys in enumerate(levels):
        c = ", ".join(keys)
        out.append(f"{name}_{k} AS (SELECT {c}, pron, CAST(round(-ln(n / sum(n) OVER (PARTITION BY {c})) * 1000000) AS BIGINT) AS cost FROM (SELECT {c}, pron, sum(n) AS n FROM {ctx} GROUP BY ALL))")
    have = lambda k: " AND ".join(f"x.{c} = q.{c}" for c in levels[k])
    first = "CASE " + " ".join(f"WHEN EXISTS (SELECT 1 FROM {name}_{k} x WHERE {have(k)}) THEN {k}" for k in range(4)) + " ELSE 4 END"
    rule = " UNION ALL ".join(f"SELECT cur, " + ", ".join(f"{str(f in (a + ' ' + b).split()).lower()} AS {f}" for f in ("link", "voiced", "lead", "short", "silent")) + f" FROM (SELECT DISTINCT cur FROM {rows})" for a, b in VAR)
    out.append(f"{name}_v AS ({rule}), {spoken(name + '_v', name + '_sp')}, {name}_4 AS (SELECT cur, pron, CAST(round(ln(count(*) OVER (PARTITION BY cur)) * 1000000) AS BIGINT) AS cost FROM (SELECT DISTINCT cur, pron FROM {name}_sp))")
    out.append(f"{name}_f AS (SELECT q.*, {first} AS lvl FROM {rows} q)")
    on = [*(have(k) for k in range(4)), "x.cur = q.cur"]
    out.append(f"{name} AS (" + " UNION ALL ".join(f"SELECT q.word, q.pos, x.cost, x.pron FROM {name}_f q JOIN {name}_{k} x ON {on[k]} WHERE q.lvl = {k}" for k in range(5)) + ")")
    return ",\n".join(out)


_PROD = f"""{CTX},\n{words("test", "pw")},
px AS (SELECT word, unnest(generate_series(0, len(s) - 1)) AS pos, unnest(['#'] || s[1 : len(s) - 1]) AS prev, unnest(s) AS cur, unnest(s[2 : len(s)] || ['#']) AS nxt FROM (SELECT DISTINCT word, {syl('word')} AS s FROM pw)),
{options("px", "ctx", "op")},
pl AS (SELECT word, max(pos) + 1 AS k FROM px GROUP BY word),
pd AS (SELECT word, 0::BIGINT AS pos, 0::BIGINT AS cost, []::VARCHAR[] AS ps FROM pl UNION ALL SELECT pd.word, pd.pos + 1, pd.cost + op.cost, list_append(ps, op.pron) FROM pd JOIN op ON op.word = pd.word AND op.pos = pd.pos)"""
ORACLE_SQL["pron_enumerate"] = f"{with_(_PROD)}SELECT pd.word, cost, array_to_string(ps, '-') AS pron FROM pd JOIN pl ON pl.word = pd.word AND pd.pos = pl.k"
ORACLE_SQL["pron_nbest"] = f"{with_(_PROD)}SELECT * FROM (SELECT pd.word, row_number() OVER (PARTITION BY pd.word ORDER BY cost, ps)::INT AS place, cost, array_to_string(ps, '-') AS pron FROM pd JOIN pl ON pl.word = pd.word AND pd.pos = pl.k) WHERE place <= 3"


def syllable_gaps(src: str, name: str) -> str:
    """CTEs from src (unit, path) to `name`: raw, i, form, gain."""
    return f"{name}_u AS (SELECT unit AS raw, string_split(path, ' ') AS s FROM {src}), {name} AS ({_GAPS.format(src=name + '_u')})"


def pronounced(src: str, ctx: str, name: str) -> str:
    """CTEs from src (raw, words, f, cuts) to `name`: raw, k, b, e, w, s, r, one row a word with its place and roman spelling."""
    return f"""{name}_w AS (SELECT raw, k, f[cuts[k] + 1 : coalesce(cuts[k + 1], len(f))] AS s FROM (SELECT raw, f, cuts, unnest(generate_series(1, len(cuts))) AS k FROM {src})),
{name}_d AS (SELECT DISTINCT array_to_string(s, '-') AS word, 'en' AS lang, s FROM {name}_w), {aligned(name + "_d", name + "_al")},
{decoded_prons(name + "_al", ctx, name + "_p")},
{name}_r AS (SELECT word, {spell(f'list({rom("pred")} ORDER BY pos)')} AS r FROM {name}_p GROUP BY word),
{name} AS (SELECT raw, k, (sum(length(w)) OVER (PARTITION BY raw ORDER BY k) - length(w))::BIGINT AS b, (sum(length(w)) OVER (PARTITION BY raw ORDER BY k))::BIGINT AS e, w, s, r FROM (SELECT raw, k, array_to_string(s, '') AS w, s, r FROM {name}_w JOIN {name}_r ON word = array_to_string(s, '-')))"""


#: The whole cascade over running text: `tx` (raw, k, b, e, w, s, r) and `ch` (unit, cost, path).
CASCADE = f"{STATS},\n{CHUNK_EDGES},\n{chain('edges', 'ch')},\n{COLL.replace('tr_c', 'tr9_c').replace(' tr ', ' tr9 ').replace('tr AS', 'tr9 AS')},\n{LEX},\n{syllable_gaps('ch', 'cg')},\n{grouped('cg', 'lx', 'gx')},\n{CTX},\n{pronounced('gx', 'ctx', 'tx')}"
ORACLE_SQL["transcribe_text"] = f"{with_(CASCADE)}SELECT raw, string_agg(w, ' ' ORDER BY k) AS words, string_agg(r, ' ' ORDER BY k) AS roman FROM tx GROUP BY raw"
