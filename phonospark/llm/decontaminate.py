"""Benchmark decontamination with a positional inverted index, DataFrame functions only.

Words are runs of digits, letters and non-ASCII characters after A-Z is lowered. A benchmark item is cut into windows of
WINDOW words (fewer words: one window). Steps:

1. Document frequencies of the benchmark's terms are counted over all documents.
2. Each window is looked up by its rarest term only. The index keeps a posting (document, position) for every occurrence
   of such a term, with the terms around it: the part of the other terms' lists that the offsets of a window can reach.
3. Postings join windows on the rarest term; the other terms' lists are met at their offsets in place, from that slice, so that
   no list of a frequent term is ever shuffled. A window matches where each of its terms stands at its offset.

Terms that hold more than their share of the postings are dealt over several tasks by document, and their windows with them
(at most as many such terms as there are partitions); rows of documents without postings are dealt by document.

The result has a row for every document; matched positions are united by document. Up to MAX_TERMS terms are tested inside the
scan, more are left to the join; the result is the same. `index`, `phrase_search` and `proximity_search` store whole positional
lists and intersect them for single queries.

Edge cases: null text or an empty one has no words (0 hits, not contaminated); items without words have no windows;
repeated rows are each reported; repeated items count once per id; a null item id is no item; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import checkpoint_dir, partitions, table

WINDOW = 10
#: Terms that are tested inside a scan; above it they are joined.
MAX_TERMS = 50_000
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: ASCII that is part of no word: everything but digits and letters.
_GAPS = "".join(chr(c) for c in range(128) if not chr(c).isalnum())


def words(text: Column) -> Column:
    """Words of a text in order; null has none."""
    plain = F.translate(F.coalesce(text, F.lit("")), _UPPER + _GAPS, _LOWER + " " * len(_GAPS))
    return F.filter(F.split(plain, " "), lambda w: w != "")


def item_windows(items: DataFrame, window: int = WINDOW, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """(item_id, terms): every window of consecutive words; a shorter item is one window."""
    w = items.filter(F.col(id_col).isNotNull()).select(F.col(id_col).alias("item_id"), words(F.col(text_col)).alias("w")).filter(F.size("w") > 0)
    start = F.explode(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size("w") - window + 1)))
    return w.select("item_id", "w", start.alias("s")).select("item_id", F.slice("w", F.col("s"), window).alias("terms")).distinct()


def term_frequencies(docs: DataFrame, terms: DataFrame, text_col: str = "text") -> DataFrame:
    """(term, df): occurrences in all documents of every term of `terms`; pre-aggregated before the shuffle."""
    found = docs.select(F.explode(_members(words(F.col(text_col)), terms)).alias("term"))
    counts = found.groupBy("term").agg(F.count("*").alias("df"))
    return terms.join(counts, "term", "left").select("term", F.coalesce("df", F.lit(0)).alias("df"))


def _listed(terms: DataFrame) -> list[str] | None:
    """The distinct terms where they are few, else None."""
    got = [r["term"] for r in terms.select("term").distinct().limit(MAX_TERMS + 1).collect()]
    return got if len(got) <= MAX_TERMS else None


def _members(w: Column, terms: DataFrame) -> Column:
    """Words that are among the terms, tested in place where the terms are few; else all words (a join decides)."""
    few = _listed(terms)
    return w if few is None else F.filter(w, lambda x: x.isin(few))


def rarest_term(windows: DataFrame, frequencies: DataFrame) -> DataFrame:
    """Windows with `term`, their rarest term, and `at`, its place in the window (0-based, the first on ties)."""
    keyed = windows.withColumn("window", F.xxhash64("item_id", "terms"))
    parts = keyed.select("item_id", "window", "terms", F.posexplode("terms").alias("at", "term")).join(frequencies, "term")
    best = parts.groupBy("item_id", "window", "terms").agg(F.min(F.struct("df", "at", "term")).alias("b"))
    return best.select("item_id", "terms", F.col("b.term").alias("term"), F.col("b.at").alias("at"))


def postings(docs: DataFrame, lookups: DataFrame, window: int = WINDOW, text_col: str = "text") -> DataFrame:
    """One row per document without terms, else one per posting: _row, n_words, term, pos, around, before, and docs' id.

    around: the terms from `before` places ahead of the posting to window - 1 behind it.
    """
    few = _listed(lookups)
    span = window - 1
    w = F.col("_w")
    spots = F.sequence(F.lit(1), F.size(w))
    kept = F.filter(spots, lambda i: w[i - 1].isin(few)) if few is not None else spots
    cut = F.transform(kept, lambda i: F.struct(w[i - 1].alias("term"), (i - 1).alias("pos"), F.slice(w, F.greatest(i - span, F.lit(1)), F.least(i, F.lit(window)) + span).alias("around"), F.least(i - 1, F.lit(span)).alias("before")))
    rows = docs.select("*", words(F.col(text_col)).alias("_w")).drop(text_col)
    rows = rows.withColumn("n_words", F.size("_w").cast("long"))
    rows = rows.withColumn("_p", F.when(F.size("_w") > 0, cut)).drop("_w")
    return rows.select("*", F.explode_outer("_p").alias("_q")).select(*[c for c in rows.columns if c != "_p"], "_q.*")


def matches(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """docs: (_row, doc_id, text). Rows (_row, doc_id, n_words, item_id, start, stop); item_id is null where nothing matched."""
    checkpoint_dir(docs.sparkSession)
    windows = item_windows(items, window)
    terms = windows.select(F.explode("terms").alias("term")).distinct()
    counted = term_frequencies(docs, terms).checkpoint()
    lookups = rarest_term(windows, counted).checkpoint()
    return _met(postings(docs, lookups, window), lookups, _hot(counted.join(lookups.select("term").distinct(), "term", "left_semi"), partitions(docs.sparkSession)))


def _hot(counted: DataFrame, parts: int) -> DataFrame:
    """(term, salts): the terms with more than one part's share of the postings; fewer than `parts`, as shares add up to one."""
    total = counted.agg(F.sum("df").alias("n")).select("n").scalar()
    share = F.ceil(F.col("df") * F.lit(parts) / total).cast("int")
    return counted.filter(F.col("df") > 0).withColumn("salts", share).filter("salts > 1").select("term", "salts")


def _met(posts: DataFrame, lookups: DataFrame, hot: DataFrame) -> DataFrame:
    """Postings with the windows that match around them; a row without any keeps one row."""
    parts = partitions(posts.sparkSession)
    spread = F.when(F.col("term").isNull(), F.pmod(F.xxhash64("_row"), F.lit(parts))).otherwise(F.pmod(F.xxhash64("_row", "pos"), F.coalesce("salts", F.lit(1)))).cast("int")
    left = posts.join(F.broadcast(hot), "term", "left").withColumn("salt", spread).withColumn("key", F.coalesce("term", F.lit(""))).drop("term", "salts")
    asks = lookups.join(F.broadcast(hot), "term", "left").select(F.col("term").alias("key"), "item_id", "at", "terms", F.explode(F.sequence(F.lit(0), F.coalesce("salts", F.lit(1)) - 1)).alias("salt"))
    a, q = left.alias("a"), asks.alias("q")
    there = F.slice("around", F.greatest(F.col("before") - F.col("at") + 1, F.lit(1)), F.size("terms")) == F.col("terms")
    on = (F.col("a.key") == F.col("q.key")) & (F.col("a.salt") == F.col("q.salt")) & (F.col("at") <= F.col("before")) & there
    start = F.col("pos") - F.col("at")
    return a.join(q, on, "left").select("_row", "doc_id", "n_words", "item_id", start.alias("start"), (start + F.size("terms")).alias("stop"))


def report(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated for every row of docs (doc_id, text)."""
    rows = docs.select(F.monotonically_increasing_id().alias("_row"), F.col("doc_id"), F.col("text"))
    found = matches(rows, items, window)
    by = found.groupBy("_row").agg(F.first("doc_id").alias("doc_id"), F.first("n_words").alias("n_words"), F.collect_set(F.when(F.col("item_id").isNotNull(), F.col("item_id").cast("string"))).alias("items"), F.array_sort(F.collect_set(F.when(F.col("start").isNotNull(), F.struct("start", "stop")))).alias("spans"))
    zero = F.struct(F.lit(0).cast("long").alias("hit"), F.lit(0).alias("end"))
    united = F.aggregate("spans", zero, lambda a, s: F.struct((a["hit"] + F.greatest(F.lit(0), s["stop"] - F.greatest(s["start"], a["end"]))).cast("long").alias("hit"), F.greatest(a["end"], s["stop"]).alias("end")), lambda a: a["hit"])
    return by.select("doc_id", "n_words", united.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join(F.array_sort("items"), ","), 256).alias("items_sha256"), (F.size("spans") > 0).alias("contaminated"))


def clean(docs: DataFrame, items: DataFrame, window: int = WINDOW, id_col: str = "doc_id") -> DataFrame:
    """The rows of docs, all columns, in which no window of an item occurs. Rows are told apart by id and text."""
    mark = F.xxhash64(F.coalesce("text", F.lit("")))
    rows = docs.select(mark.alias("_row"), F.col(id_col).alias("doc_id"), "text")
    bad = matches(rows, items, window).filter("item_id is not null").select(F.col("doc_id").alias("_id"), "_row").distinct()
    same = (mark == bad["_row"]) & docs[id_col].eqNullSafe(bad["_id"])
    return docs.join(bad, same, "left_anti")


def index(docs: DataFrame, terms: DataFrame | None = None) -> DataFrame:
    """Positional inverted index (term, doc_id, positions) of all documents, or of the given terms only."""
    w = words(F.col("text"))
    posts = docs.select("doc_id", F.posexplode(w).alias("pos", "term"))
    if terms is not None:
        posts = posts.join(terms.select("term").distinct(), "term", "left_semi")
    return posts.groupBy("term", "doc_id").agg(F.array_sort(F.collect_list("pos")).alias("positions"))


def phrase_search(idx: DataFrame, phrase: list[str]) -> DataFrame:
    """(doc_id, starts): where the words stand in a row; offset-adjusted lists are intersected from the rarest term."""
    lists = _by_rarity(idx, phrase)
    out = None
    for place, term in lists:
        own = idx.filter(F.col("term") == term).select("doc_id", F.transform("positions", _back(place)).alias("more"))
        out = own.withColumnRenamed("more", "starts") if out is None else out.join(own, "doc_id").select("doc_id", F.array_intersect("starts", "more").alias("starts")).filter(F.size("starts") > 0)
    return out.select("doc_id", F.array_sort(F.filter("starts", lambda p: p >= 0)).alias("starts")).filter(F.size("starts") > 0)


def proximity_search(idx: DataFrame, terms: list[str], within: int) -> DataFrame:
    """(doc_id, starts): positions of the rarest term that have every other term at most `within` words away."""
    lists = _by_rarity(idx, list(dict.fromkeys(terms)))
    out = None
    for _, term in lists:
        own = idx.filter(F.col("term") == term).select("doc_id", F.col("positions").alias("more"))
        if out is None:
            out = own.withColumnRenamed("more", "starts")
            continue
        near = F.filter("starts", lambda p: F.exists("more", lambda q: F.abs(p - q) <= within))
        out = out.join(own, "doc_id").select("doc_id", near.alias("starts")).filter(F.size("starts") > 0)
    return out


def _back(place: int):
    return lambda p: p - place


def _by_rarity(idx: DataFrame, phrase: list[str]) -> list[tuple[int, str]]:
    size = {r["term"]: r["n"] for r in idx.filter(F.col("term").isin(phrase)).groupBy("term").agg(F.sum(F.size("positions")).alias("n")).collect()}
    return sorted(enumerate(phrase), key=lambda x: (size.get(x[1], 0), x[0]))


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


#: DuckDB: every window of every item is compared with every window of every document, as joined words.
OP7_SQL = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
i AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
iw AS (
  SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[s : s + 9], ' ') AS k
  FROM (SELECT item_id, w, unnest(generate_series(1, greatest(1, len(w) - 9))) AS s FROM i WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT n FROM iw),
dw AS (
  SELECT doc_id, n, s, array_to_string(w[s : s + n - 1], ' ') AS k
  FROM (SELECT doc_id, n, w, unnest(generate_series(1, len(w) - n + 1)) AS s FROM d CROSS JOIN sizes WHERE len(w) >= n)),
m AS (SELECT doc_id, item_id, s, n FROM dw JOIN iw USING (n, k)),
h AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(generate_series(s, s + n - 1)) AS p FROM m) GROUP BY doc_id),
g AS (SELECT doc_id, count(*) AS n_items, string_agg(x, ',' ORDER BY x) AS ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS x FROM m) GROUP BY doc_id)
SELECT d.doc_id, len(d.w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  sha256(coalesce(ids, '')) AS items_sha256, n_hit IS NOT NULL AS contaminated
FROM d LEFT JOIN h USING (doc_id) LEFT JOIN g USING (doc_id)
"""
