"""Batch results, as DuckDB SQL, that the streams have to reach."""

from __future__ import annotations

from ..plans.romanisation_sql import L, rom, spell, spoken, syl, types, with_, words

ORACLE_SQL = {
    "stream_state_lexicon": f"SELECT word, count(*) AS n FROM (SELECT unnest(regexp_extract_all(lower(coalesce(text, '')), '[{L}]+')) AS word FROM conversations) GROUP BY word",
    "stream_transcribe": f"""{with_(types("all", "t"), "q AS (SELECT word, unnest(generate_series(0, len(s) - 1)) AS pos, unnest(s) AS cur, false AS link, false AS voiced, false AS lead, true AS short, false AS silent FROM t)", spoken("q", "sp"), f"r AS (SELECT word, {spell(f'list({rom("pron")} ORDER BY pos)')} AS roman FROM sp GROUP BY word)", words("all", "w"))}SELECT doc_id, pos, word, roman FROM w JOIN r USING (word)""",
    "stream_ngram_counts": f"SELECT form, count(*) AS n FROM (SELECT unnest({syl('word')}) AS form FROM (SELECT unnest(regexp_extract_all(lower(coalesce(text, '')), '[{L}]+')) AS word FROM conversations)) GROUP BY form",
    "stream_tumbling": "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY ALL",
    "stream_sliding": "SELECT strftime(h, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS h FROM events) GROUP BY ALL",
    "stream_session": "SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, k",
    "stream_dedup": "SELECT event_id, event_type FROM events",
    "stream_interval_join": "SELECT c.event_id AS click, p.event_id AS purchase, c.user_id FROM events c JOIN events p ON p.user_id = c.user_id AND p.ts > c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR WHERE c.event_type = 'click' AND p.event_type = 'purchase'",
}
