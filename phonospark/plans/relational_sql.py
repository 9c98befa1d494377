"""DuckDB SQL for the queries of relational.py."""

from __future__ import annotations

from .romanisation_sql import COLL, EDGES, GAPS, GOLD, GRAMS, C, L, V, bare, chunks, cls, forms, rom, sents, spell, spoken, syl, types, with_, words

SYL = f"{words('all', 'w')},\nsy AS (SELECT doc_id, lang, word, pos AS word_no, unnest({syl('word')}) AS form FROM w)"
_PATS_ALL = f"{forms('all', 'tf')},\npats AS (SELECT {cls('form')} AS cls, sum(n)::BIGINT AS n FROM tf WHERE NOT ({bare('form')}) GROUP BY 1 HAVING sum(n) >= 5)"
_GRAMS_ALL = GRAMS.replace("doc_id % 10 <> 0", "true")
_VOC = lambda t: f"SELECT DISTINCT unnest(regexp_extract_all(lower(coalesce(text, '')), '[{L}]+')) AS word FROM {t}"
_WC = f"regexp_extract_all(lower(coalesce(text, '')), '[{L}]+')"
_HTML = "regexp_replace(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '(?s)<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g')"
for _a, _b in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&amp;", "&")):
    _HTML = f"replace({_HTML}, '{_a}', '{_b}')"

ORACLE_SQL = {
    "scan_parquet": "SELECT lang, count(*) AS docs, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY lang",
    "scan_csv_roundtrip": "SELECT n_regionkey, count(*) AS nations, min(n_name) AS first FROM nation GROUP BY 1",
    "scan_json_roundtrip": "SELECT event_type, count(*) AS n, count(DISTINCT user_id) AS users FROM events GROUP BY 1",
    "scan_orc_roundtrip": "SELECT p_size, count(*) AS n, max(p_name) AS last FROM part GROUP BY 1",
    "scan_text_lines": "SELECT least(length(v), 100)::BIGINT AS size, count(*) AS lines FROM (SELECT unnest(string_split(coalesce(text, ''), chr(10))) AS v FROM documents) GROUP BY 1",
    "sink_partitioned": f"{with_(SYL)}SELECT form, count(*) AS n FROM sy WHERE lang = 'fr' GROUP BY form",
    "sink_bucketed": f"{with_(_GRAMS_ALL)}SELECT h2, w, n, sum(n) OVER (PARTITION BY h2)::BIGINT AS total FROM g2",
    "source_inventory": f"SELECT letter, cls, coalesce(n, 0)::BIGINT AS n FROM (SELECT unnest(string_split('{V}', '')) AS letter, 'V' AS cls UNION ALL SELECT unnest(string_split('{C}', '')), 'C') LEFT JOIN (SELECT letter, count(*) AS n FROM (SELECT unnest(string_split(lower(text), '')) AS letter FROM conversations) GROUP BY letter) USING (letter)",
    "filter_letters": "SELECT doc_id, lang, length(text)::BIGINT AS chars FROM documents WHERE regexp_matches(text, '[çñß]') AND lang IN ('fr', 'es', 'de') AND doc_id BETWEEN 1 AND 1000000000 AND source NOT LIKE 'src1%'",
    "null_safe_filter": "SELECT d.doc_id, lang, coalesce(quality, -1) AS quality FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id WHERE quality IS NOT DISTINCT FROM toxic OR quality IS NULL",
    "project_units": f"SELECT item_id, pos, word, length(word) AS size, {cls('word')} AS cls FROM (SELECT item_id, unnest(ws) AS word, unnest(generate_series(0, len(ws) - 1)) AS pos FROM (SELECT item_id, {_WC} AS ws FROM benchmark))",
    "join_inner": f"{with_(_PATS_ALL)}SELECT cls, count(*) AS forms, max(pats.n) AS tokens FROM (SELECT form, {cls('form')} AS cls FROM tf) JOIN pats USING (cls) GROUP BY cls",
    "join_broadcast": "SELECT n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey",
    "join_sort_merge": f"{with_(_GRAMS_ALL)}SELECT h2, g2.w, g2.n, g1.n AS n1 FROM g2 JOIN g1 ON g1.w = g2.w",
    "join_left_backoff": f"""{with_(GRAMS, sents("test", "te"), "hp AS (SELECT ['<s>', '<s>'] || s || ['</s>'] AS a FROM te)", "q AS (SELECT DISTINCT * FROM (SELECT unnest(a[1 : len(a) - 2]) AS h1, unnest(a[2 : len(a) - 1]) AS h2, unnest(a[3 : len(a)]) AS w FROM hp))")}
SELECT CASE WHEN g3.n IS NOT NULL THEN 3 WHEN g2.n IS NOT NULL THEN 2 WHEN g1.n IS NOT NULL THEN 1 ELSE 0 END AS level, count(*) AS trigrams FROM q LEFT JOIN g3 USING (h1, h2, w) LEFT JOIN g2 ON g2.h2 = q.h2 AND g2.w = q.w LEFT JOIN g1 ON g1.w = q.w GROUP BY 1""",
    "join_semi_known": f"{with_(words('train', 'a'), words('test', 'b'))}SELECT lang, count(*) AS types FROM (SELECT DISTINCT word, lang FROM b) WHERE word IN (SELECT word FROM a) GROUP BY lang",
    "join_anti_oov": f"{with_(words('train', 'a'), words('test', 'b'))}SELECT lang, count(*) AS types FROM (SELECT DISTINCT word, lang FROM b) WHERE word NOT IN (SELECT word FROM a) GROUP BY lang",
    "join_full_retest": f"{with_(words('train', 'x'), words('test', 'y'))}SELECT CASE WHEN a IS NULL THEN 'test only' WHEN b IS NULL THEN 'train only' ELSE 'both' END AS side, count(*) AS words, sum(coalesce(a, 0) + coalesce(b, 0))::BIGINT AS tokens FROM (SELECT word, count(*) AS a FROM x GROUP BY word) FULL JOIN (SELECT word, count(*) AS b FROM y GROUP BY word) USING (word) GROUP BY 1",
    "join_cross": "SELECT a.r_name AS a, b.r_name AS b, levenshtein(a.r_name, b.r_name) AS distance FROM region a CROSS JOIN region b",
    "join_range_overlap": f"{with_(EDGES, "k AS (SELECT unit, b, e FROM edges WHERE kind <> 'fallback')")}SELECT x.unit, count(*) AS overlaps FROM k x JOIN k y ON x.unit = y.unit AND x.b < y.b AND y.b < x.e AND x.e < y.e GROUP BY 1",
    "join_asof_events": "SELECT event_id, user_id, view_id FROM (SELECT *, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS view_id FROM events WHERE event_type IN ('view', 'purchase')) WHERE event_type = 'purchase'",
    "join_interval_events": "SELECT c.event_id AS click, p.event_id AS purchase, c.user_id FROM events c JOIN events p ON p.user_id = c.user_id AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR WHERE c.event_type = 'click' AND p.event_type = 'purchase'",
    "join_self_variants": f"{with_(GOLD)}SELECT gold, count(DISTINCT word) AS words, min(word) AS first FROM gw GROUP BY gold HAVING count(DISTINCT word) > 1",
    "subquery_exists": f"{with_(words('train', 'a'), words('test', 'b'))}SELECT DISTINCT doc_id FROM b WHERE word NOT IN (SELECT word FROM a)",
    "subquery_scalar": "SELECT doc_id, n_chars FROM documents WHERE n_chars > (SELECT avg(n_chars) FROM documents)",
    "agg_counts": f"{with_(SYL)}SELECT lang, count(*) AS syls, sum(length(form))::BIGINT AS chars, min(form) AS least, max(form) AS most FROM sy GROUP BY lang",
    "agg_distinct_forms": f"{with_(SYL)}SELECT lang, count(DISTINCT form) AS forms FROM sy GROUP BY lang",
    "agg_rollup_lang_source": "SELECT lang, source, count(*) AS docs, grouping_id(lang, source)::BIGINT AS level FROM documents GROUP BY ROLLUP (lang, source)",
    "agg_cube_quality": "SELECT quality, lang, count(*) AS docs FROM documents JOIN labels USING (doc_id) GROUP BY CUBE (quality, lang)",
    "agg_grouping_sets": "SELECT lang, source, count(*) AS docs FROM documents GROUP BY GROUPING SETS ((lang), (source), ())",
    "agg_pivot_kind": f"{with_(SYL)}SELECT lang, count(*) FILTER (s = 'bare') AS bare, count(*) FILTER (s = 'open') AS open, count(*) FILTER (s = 'closed') AS closed FROM (SELECT lang, CASE WHEN {bare('form')} THEN 'bare' WHEN regexp_matches(form, '[{V}]$') THEN 'open' ELSE 'closed' END AS s FROM sy) GROUP BY lang",
    "agg_max_by": f"{with_(forms('all', 'tf'))}SELECT {cls('form')} AS cls, arg_max(form, (n, form)) AS form, max(n) AS n FROM tf GROUP BY 1",
    "agg_percentile": f"{with_(chunks('all', 'c'))}SELECT lang, quantile_cont(length(raw), 0.5) AS median, quantile_cont(length(raw), 0.9) AS p90 FROM c GROUP BY lang",
    "win_rank_forms": f"{with_(SYL)}SELECT lang, form, n, row_number() OVER (PARTITION BY lang ORDER BY n DESC, form) AS rn, rank() OVER o AS rk, dense_rank() OVER o AS dr, round(percent_rank() OVER o, 9) AS pr FROM (SELECT lang, form, count(*) AS n FROM sy GROUP BY ALL) WINDOW o AS (PARTITION BY lang ORDER BY n DESC)",
    "win_lag_lead_context": f"{with_(types('all', 't'))}SELECT word, pos, form, lag(form, 1, '#') OVER o AS prev, lead(form, 1, '#') OVER o AS nxt FROM (SELECT word, unnest(s) AS form, unnest(generate_series(0, len(s) - 1)) AS pos FROM t) WINDOW o AS (PARTITION BY word ORDER BY pos)",
    "win_running_cut": f"{with_(GAPS)}SELECT raw, i, form, sum(CASE WHEN coalesce(gain, 0) <= 0 THEN 1 ELSE 0 END) OVER (PARTITION BY raw ORDER BY i)::BIGINT AS word_no FROM gaps",
    "win_rows_frame": f"SELECT conv_id, turn, words, sum(words) OVER (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS recent FROM (SELECT conv_id, turn, len({_WC})::BIGINT AS words FROM conversations)",
    "win_range_frame": "SELECT event_id, user_id, count(*) OVER (PARTITION BY user_id ORDER BY floor(epoch(ts))::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS last_hour FROM events",
    "win_ntile": "SELECT doc_id, lang, ntile(4) OVER (PARTITION BY lang ORDER BY n_chars, doc_id) AS quarter FROM documents",
    "win_first_last": "SELECT DISTINCT conv_id, first_value(length(text)) OVER o AS first, last_value(length(text)) OVER o AS last FROM conversations WINDOW o AS (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
    "topk_words": f"{with_(words('all', 'w'))}SELECT word, count(*) AS n FROM w GROUP BY word ORDER BY n DESC, word LIMIT 50",
    "topk_per_lang": f"{with_(words('all', 'w'))}SELECT * FROM (SELECT lang, word, count(*) AS n, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, word) AS place FROM w GROUP BY lang, word) WHERE place <= 10",
    "topk_collocations": f"{with_(COLL)}SELECT x, y, n_adj, strength FROM coll ORDER BY strength DESC, x, y LIMIT 50",
    "set_union_lexicons": " UNION ".join(_VOC(t) for t in ("documents", "conversations", "benchmark")),
    "set_intersect_vocab": f"{_VOC('documents')} INTERSECT {_VOC('conversations')}",
    "set_except_vocab": f"{_VOC('benchmark')} EXCEPT ALL {_VOC('documents')}",
    "sample_hash": "SELECT doc_id, lang FROM documents WHERE ((doc_id % 10) + 10) % 10 = 3",
    "fn_string": "SELECT n_name, lower(n_name) AS low, length(n_name) AS size, substr(n_name, 2, 3) AS mid, translate(n_name, 'AE', '43') AS tr, replace(n_name, 'A', 'aa') AS re, regexp_replace(n_name, '[AEIOU]+', '-', 'g') AS rx, concat_ws('/', n_name, reverse(n_name)) AS cat, lpad(n_name, 12, '.') AS pad, trim('  ' || n_name) AS cut, levenshtein(n_name, 'FRANCE') AS lev, instr(n_name, 'A') AS pos FROM nation",
    "fn_datetime": "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS dd, quarter(o_orderdate) AS q, date_trunc('month', o_orderdate)::DATE::VARCHAR AS month, date_diff('day', o_orderdate::DATE, DATE '2000-01-01') AS age, (o_orderdate::DATE + 10)::VARCHAR AS due FROM orders",
    "fn_math": "SELECT l_orderkey, l_linenumber, round(ln(l_quantity), 6) AS ln, round(exp(l_discount), 6) AS ex, floor(l_quantity / 7)::BIGINT AS fl, ceil(l_quantity / 7)::BIGINT AS ce, greatest(l_quantity, 25.0::DOUBLE) AS gr, least(l_quantity, 25.0::DOUBLE) AS le, pow(l_quantity, 2) AS po, l_quantity::BIGINT % 7 AS mo, round(sqrt(l_quantity), 6) AS sq, abs(l_quantity - 25) AS ab FROM lineitem",
    "fn_array": f"{with_(types('all', 't'))}SELECT word, len(s) AS k, array_to_string(list_transform(s, lambda x: reverse(x)), '.') AS up, len(list_filter(s, lambda x: length(x) > 2)) AS long, list_sum(list_transform(s, lambda x: length(x)))::BIGINT AS chars, list_min(s) AS least, s[-1] AS last, array_to_string(s[1:2], '-') AS head, list_contains(s, 'tion') AS has FROM t",
    "fn_map": f"{with_(SYL)}SELECT lang, count(*) AS keys, max(n) FILTER (size = 2) AS two, max(n) FILTER (size = 3) AS three FROM (SELECT lang, least(length(form), 5) AS size, count(*) AS n FROM sy GROUP BY ALL) GROUP BY lang",
    "fn_json": "SELECT event_type, k, count(*) AS n, count(DISTINCT v) AS distinct FROM (SELECT event_type, k, props ->> k AS v FROM (SELECT event_type, props, unnest(json_keys(props)) AS k FROM events)) GROUP BY ALL",
    "fn_vector": "SELECT vec_id, list_sum(list_transform(embedding, lambda x: round(x::DOUBLE * x::DOUBLE * 1e6)::BIGINT))::BIGINT AS norm, list_sum(list_transform(list_zip(embedding, q), lambda z: round(z[1]::DOUBLE * z[2]::DOUBLE * 1e6)::BIGINT))::BIGINT AS dot FROM embeddings, (SELECT embedding AS q FROM embeddings ORDER BY vec_id LIMIT 1)",
    "pages_text_units": f"SELECT page_id, len(w) AS words, len(list_distinct(w)) AS types FROM (SELECT page_id, regexp_extract_all(lower({_HTML}), '[{L}]+') AS w FROM pages)",
    "generate_explode": f"{with_(types('all', 't'))}SELECT 'syllables' AS what, sum(len(s))::BIGINT AS total, max(len(s)) AS most FROM t UNION ALL SELECT 'chars', sum(length(word))::BIGINT, max(length(word)) FROM t",
    "udf_roman": f"{with_(forms('all', 'tf'))}SELECT form, replace(replace(translate(form, 'àáâäãåèéêëìíîïòóôöõùúûüýÿ', 'aaaaaaeeeeiiiiooooouuuuyy'), 'ss', 's'), 'll', 'l') AS bare FROM tf",
    "udaf_entropy": f"{with_(SYL)}SELECT lang, round(-sum((n / t) * ln(n / t)), 6) AS nats FROM (SELECT lang, form, count(*)::DOUBLE AS n, sum(count(*)) OVER (PARTITION BY lang)::DOUBLE AS t FROM sy GROUP BY lang, form) GROUP BY lang",
    "udtf_edges": f"SELECT k AS size, count(*) AS n FROM (SELECT word, b, unnest(generate_series(1, least(4, length(word) - b))) AS k FROM (SELECT word, unnest(generate_series(0, length(word) - 1)) AS b FROM ({_VOC('benchmark')}))) GROUP BY k",
}

ORACLE_SQL["join_star"] = f"""{with_(f"nn AS (SELECT n_nationkey, n_name, array_to_string(regexp_extract_all(lower(n_name), '[{L}]+'), ' ') AS n FROM nation)", "nw AS (SELECT n_nationkey, unnest(string_split(n, ' ')) AS w, unnest(generate_series(1, len(string_split(n, ' ')))) AS k FROM nn)", f"ns AS (SELECT n_nationkey, k, unnest({syl('w')}) AS cur, unnest(generate_series(1, len({syl('w')}))) AS i, false AS link, false AS voiced, false AS lead, true AS short, false AS silent FROM nw)", spoken("ns", "np"), f"nr AS (SELECT n_nationkey, k, {spell(f'list({rom("pron")} ORDER BY i)')} AS r FROM np GROUP BY ALL)", "nl AS (SELECT n_nationkey, string_agg(r, ' ' ORDER BY k) AS nation FROM nr GROUP BY 1)")}
SELECT nation, n_name, sum(CAST(round(l_extendedprice * (1 - l_discount) * 100) AS BIGINT))::BIGINT AS cents FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nn ON c_nationkey = nn.n_nationkey JOIN nl USING (n_nationkey) GROUP BY ALL"""
