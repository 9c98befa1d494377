"""Queries of the operators around the methods: scans, sinks, joins, aggregates, windows, sets, functions, generators."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import latin as la
from ..functions import udfs
from ..operators import collocation as co
from ..operators import lattice as lat
from ..operators import ngrams as ng
from ..operators import units as un
from ..sources import io
from ..sources.tables import documents, table
from . import models as mo
from . import romanisation as rom

QUERIES: dict = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def syls(s, d):
    return un.syllable_rows(documents(s, d))


# Scans and sinks


@query
def scan_parquet(s, d):
    return table(s, d, "documents", "lang", "n_chars").groupBy("lang").agg(F.count("*").alias("docs"), F.sum("n_chars").alias("chars"))


@query
def scan_csv_roundtrip(s, d):
    back = io.roundtrip(s, table(s, d, "nation", "n_nationkey", "n_name", "n_regionkey"), "csv", header=True)
    return back.groupBy("n_regionkey").agg(F.count("*").alias("nations"), F.min("n_name").alias("first"))


@query
def scan_json_roundtrip(s, d):
    back = io.roundtrip(s, table(s, d, "events", "event_id", "event_type", "user_id"), "json")
    return back.groupBy("event_type").agg(F.count("*").alias("n"), F.countDistinct("user_id").alias("users"))


@query
def scan_orc_roundtrip(s, d):
    back = io.roundtrip(s, table(s, d, "part", "p_partkey", "p_name", "p_size"), "orc")
    return back.groupBy("p_size").agg(F.count("*").alias("n"), F.max("p_name").alias("last"))


@query
def scan_text_lines(s, d):
    """Lines of the documents through the text source."""
    lines = table(s, d, "documents", "text").select(F.explode(F.split(F.coalesce("text", F.lit("")), "\n")).alias("value"))
    back = io.roundtrip(s, lines, "text", lineSep="\n")
    return back.groupBy(F.least(F.length("value"), F.lit(100)).cast("long").alias("size")).agg(F.count("*").alias("lines"))


@query
def sink_partitioned(s, d):
    path = io.fresh(s, "by-lang")
    syls(s, d).groupBy("lang", "form").agg(F.count("*").alias("n")).write.partitionBy("lang").parquet(path)
    return s.read.parquet(path).filter(F.col("lang") == "fr").select("form", "n")


@query
def sink_bucketed(s, d):
    """Bigrams bucketed by history, joined to the histories' totals without another exchange of the table."""
    name = io.bucketed(s, ng.counts(un.sentences(documents(s, d)), 2), "bigrams", "h2", 8)
    big = s.table(name)
    return big.join(big.groupBy("h2").agg(F.sum("n").alias("total")), "h2").select("h2", "w", "n", "total")


@query
def source_inventory(s, d):
    """Letters of the inventory, through a Python data source, and how often the conversations hold each."""
    io.register(s)
    held = table(s, d, "conversations", "text").select(F.explode(F.split(F.lower("text"), "")).alias("letter")).groupBy("letter").agg(F.count("*").alias("n"))
    return s.read.format("inventory").option("name", "latin").load().join(held, "letter", "left").select("letter", "cls", F.coalesce("n", F.lit(0)).alias("n"))


# Filters and projections


@query
def filter_letters(s, d):
    x = documents(s, d).filter(F.col("text").rlike("[çñß]") & F.col("lang").isin("fr", "es", "de") & F.col("doc_id").between(1, 10**9) & ~F.col("source").like("src1%"))
    return x.select("doc_id", "lang", F.length("text").cast("long").alias("chars"))


@query
def null_safe_filter(s, d):
    x = table(s, d, "documents", "doc_id", "lang").join(table(s, d, "labels"), "doc_id", "left")
    return x.filter(F.col("quality").eqNullSafe(F.col("toxic")) | F.col("quality").isNull()).select("doc_id", "lang", F.coalesce("quality", F.lit(-1)).alias("quality"))


@query
def project_units(s, d):
    w = table(s, d, "benchmark").select("item_id", F.posexplode(la.words(F.col("text"))).alias("pos", "word"))
    return w.select("item_id", "pos", "word", F.length("word").alias("size"), la.classes(F.col("word")).alias("cls"))


# Joins


@query
def join_inner(s, d):
    f = un.distinct_words(documents(s, d)).select(F.explode("syls").alias("form")).distinct().withColumn("cls", la.classes(F.col("form")))
    return f.join(lat.patterns(un.distinct_words(documents(s, d))), "cls").groupBy("cls").agg(F.count("*").alias("forms"), F.max("n").alias("tokens"))


@query
def join_broadcast(s, d):
    """Nations and regions are fixed tables of 25 and 5 rows."""
    n, r = table(s, d, "nation"), table(s, d, "region")
    return n.join(F.broadcast(r), n["n_regionkey"] == r["r_regionkey"]).select("n_name", "r_name")


@query
def join_sort_merge(s, d):
    sents = un.sentences(documents(s, d))
    a, b = ng.counts(sents, 2), ng.counts(sents, 1).withColumnRenamed("n", "n1")
    return a.join(b.hint("merge"), "w").select("h2", "w", "n", "n1")


@query
def join_left_backoff(s, d):
    m = ng.WittenBell(un.sentences(documents(s, d, "train")))
    asked = ng.trigram_rows(un.sentences(documents(s, d, "test"))).select("h1", "h2", "w").distinct()
    x = asked.join(m.tri.select("h1", "h2", "w", F.lit(3).alias("k3")), ["h1", "h2", "w"], "left").join(m.bi.select("h2", "w", F.lit(2).alias("k2")), ["h2", "w"], "left").join(m.uni.select("w", F.lit(1).alias("k1")), "w", "left")
    return x.groupBy(F.coalesce("k3", "k2", "k1", F.lit(0)).alias("level")).agg(F.count("*").alias("trigrams"))


def _known(s, d, how):
    t = un.word_rows(documents(s, d, "test")).select("word", "lang").distinct()
    return t.join(un.word_rows(documents(s, d, "train")).select("word").distinct(), "word", how).groupBy("lang").agg(F.count("*").alias("types"))


QUERIES["join_semi_known"] = lambda s, d: _known(s, d, "left_semi")
QUERIES["join_anti_oov"] = lambda s, d: _known(s, d, "left_anti")


@query
def join_full_retest(s, d):
    a = un.word_rows(documents(s, d, "train")).groupBy("word").agg(F.count("*").alias("a"))
    b = un.word_rows(documents(s, d, "test")).groupBy("word").agg(F.count("*").alias("b"))
    side = F.when(F.col("a").isNull(), "test only").when(F.col("b").isNull(), "train only").otherwise("both")
    return a.join(b, "word", "full").groupBy(side.alias("side")).agg(F.count("*").alias("words"), F.sum(F.coalesce("a", F.lit(0)) + F.coalesce("b", F.lit(0))).alias("tokens"))


@query
def join_cross(s, d):
    """Spelling distance between region names (five fixed rows)."""
    r = table(s, d, "region", "r_name")
    return r.select(F.col("r_name").alias("a")).crossJoin(r.select(F.col("r_name").alias("b"))).select("a", "b", F.levenshtein("a", "b").alias("distance"))


@query
def join_range_overlap(s, d):
    """Overlapping candidate syllables within a word: equal unit and a range predicate."""
    e = rom.word_edges(s, d).filter("kind <> 'fallback'").select("unit", "b", "e")
    o = e.select(F.col("unit").alias("u"), F.col("b").alias("b2"), F.col("e").alias("e2"))
    x = e.join(o, (F.col("unit") == F.col("u")) & (F.col("b") < F.col("b2")) & (F.col("b2") < F.col("e")) & (F.col("e") < F.col("e2")))
    return x.groupBy("unit").agg(F.count("*").alias("overlaps"))


@query
def join_asof_events(s, d):
    """Last view of the user before each purchase."""
    e = table(s, d, "events", "event_id", "ts", "user_id", "event_type").filter("event_type in ('view', 'purchase')")
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    x = e.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w))
    return x.filter("event_type = 'purchase'").select("event_id", "user_id", "view_id")


@query
def join_interval_events(s, d):
    """Clicks followed by a purchase of the same user within an hour."""
    e = table(s, d, "events", "event_id", "ts", "user_id", "event_type")
    c = e.filter("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("t0"))
    p = e.filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("u"), F.col("ts").alias("t1"))
    return c.join(p, (F.col("user_id") == F.col("u")) & (F.col("t1") > F.col("t0")) & (F.col("t1") <= F.col("t0") + F.expr("interval 1 hour"))).select("click", "purchase", "user_id")


@query
def join_star(s, d):
    c, o, li, n = (table(s, d, t) for t in ("customer", "orders", "lineitem", "nation"))
    x = li.join(o, li["l_orderkey"] == o["o_orderkey"]).join(c, o["o_custkey"] == c["c_custkey"]).join(n, c["c_nationkey"] == n["n_nationkey"])
    cents = F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")) * 100).cast("long")
    name = F.array_join(F.transform(la.words(F.col("n_name")), lambda w: la.join_syllables(F.transform(la.syllables(w), lambda f: la.roman(la.spoken(f, short=True))))), " ")
    return x.groupBy("n_name").agg(F.sum(cents).alias("cents")).select(name.alias("nation"), "n_name", "cents")


@query
def join_self_variants(s, d):
    """Words that share their roman spelling with another."""
    g = rom.gold_words(s, d).groupBy("gold").agg(F.array_sort(F.collect_set("word")).alias("ws")).filter(F.size("ws") > 1)
    return g.select("gold", F.size("ws").cast("long").alias("words"), F.get("ws", F.lit(0)).alias("first"))


@query
def subquery_exists(s, d):
    un.word_rows(documents(s, d, "train")).select("word").distinct().createOrReplaceTempView("train_words")
    un.word_rows(documents(s, d, "test")).select("doc_id", "word").distinct().createOrReplaceTempView("test_rows")
    return s.sql("SELECT DISTINCT doc_id FROM test_rows t WHERE NOT EXISTS (SELECT 1 FROM train_words w WHERE w.word = t.word)")


@query
def subquery_scalar(s, d):
    table(s, d, "documents", "doc_id", "n_chars").createOrReplaceTempView("doc_sizes")
    return s.sql("SELECT doc_id, n_chars FROM doc_sizes WHERE n_chars > (SELECT avg(n_chars) FROM doc_sizes)")


# Aggregates


@query
def agg_counts(s, d):
    return syls(s, d).groupBy("lang").agg(F.count("*").alias("syls"), F.sum(F.length("form")).alias("chars"), F.min("form").alias("least"), F.max("form").alias("most"))


@query
def agg_distinct_forms(s, d):
    return syls(s, d).groupBy("lang").agg(F.countDistinct("form").alias("forms"))


@query
def agg_rollup_lang_source(s, d):
    return documents(s, d).rollup("lang", "source").agg(F.count("*").alias("docs"), F.grouping_id().cast("long").alias("level"))


@query
def agg_cube_quality(s, d):
    x = documents(s, d).join(table(s, d, "labels"), "doc_id")
    return x.cube("quality", "lang").agg(F.count("*").alias("docs"))


@query
def agg_grouping_sets(s, d):
    documents(s, d).createOrReplaceTempView("docs_gs")
    return s.sql("SELECT lang, source, count(*) AS docs FROM docs_gs GROUP BY GROUPING SETS ((lang), (source), ())")


@query
def agg_pivot_kind(s, d):
    shape = F.when(la.vowelless(F.col("form")), "bare").when(la.part(F.col("form"), 3) == "", "open").otherwise("closed")
    return syls(s, d).withColumn("shape", shape).groupBy("lang").pivot("shape", ["bare", "open", "closed"]).count().na.fill(0)


@query
def agg_max_by(s, d):
    c = un.distinct_words(documents(s, d)).select("n", F.explode("syls").alias("form")).groupBy("form").agg(F.sum("n").alias("n"))
    return c.groupBy(la.classes(F.col("form")).alias("cls")).agg(F.max_by("form", F.struct("n", "form")).alias("form"), F.max("n").alias("n"))


@query
def agg_percentile(s, d):
    c = un.chunk_rows(documents(s, d)).select("lang", F.length("raw").alias("n"))
    return c.groupBy("lang").agg(F.expr("percentile(n, 0.5)").alias("median"), F.expr("percentile(n, 0.9)").alias("p90"))


@query
def approx_distinct_forms(s, d):
    return syls(s, d).groupBy("lang").agg(F.approx_count_distinct("form").alias("estimate"), F.hll_sketch_estimate(F.hll_sketch_agg("form")).alias("sketch"), F.countDistinct("form").alias("exact"))


# Windows


@query
def win_rank_forms(s, d):
    c = syls(s, d).groupBy("lang", "form").agg(F.count("*").alias("n"))
    w = W.partitionBy("lang").orderBy(F.desc("n"))
    return c.select("lang", "form", "n", F.row_number().over(W.partitionBy("lang").orderBy(F.desc("n"), "form")).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.round(F.percent_rank().over(w), 9).alias("pr"))


@query
def win_lag_lead_context(s, d):
    w = W.partitionBy("word").orderBy("pos")
    x = un.distinct_words(documents(s, d)).select("word", F.posexplode("syls").alias("pos", "form"))
    return x.select("word", "pos", "form", F.lag("form", 1, "#").over(w).alias("prev"), F.lead("form", 1, "#").over(w).alias("nxt"))


@query
def win_running_cut(s, d):
    g = co.gaps(rom.test_sentences(s, d), mo.collocations(s, d))
    w = W.partitionBy("raw").orderBy("i")
    return g.select("raw", "i", "form", F.sum(F.when(F.coalesce("gain", F.lit(0)) <= 0, 1).otherwise(0)).over(w).alias("word_no"))


@query
def win_rows_frame(s, d):
    c = table(s, d, "conversations", "conv_id", "turn", "text").select("conv_id", "turn", F.size(la.words(F.col("text"))).cast("long").alias("words"))
    w = W.partitionBy("conv_id").orderBy("turn").rowsBetween(-2, 0)
    return c.select("conv_id", "turn", "words", F.sum("words").over(w).alias("recent"))


@query
def win_range_frame(s, d):
    e = table(s, d, "events", "event_id", "ts", "user_id").withColumn("sec", F.unix_timestamp("ts"))
    w = W.partitionBy("user_id").orderBy("sec").rangeBetween(-3600, 0)
    return e.select("event_id", "user_id", F.count("*").over(w).alias("last_hour"))


@query
def win_ntile(s, d):
    x = table(s, d, "documents", "doc_id", "lang", "n_chars")
    return x.select("doc_id", "lang", F.ntile(4).over(W.partitionBy("lang").orderBy("n_chars", "doc_id")).alias("quarter"))


@query
def win_first_last(s, d):
    c = table(s, d, "conversations", "conv_id", "turn", "text").withColumn("n", F.length("text"))
    w = W.partitionBy("conv_id").orderBy("turn").rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    return c.select("conv_id", F.first("n").over(w).alias("first"), F.last("n").over(w).alias("last")).distinct()


# Order, sets, samples


@query
def topk_words(s, d):
    """The 50 most frequent words, a report."""
    return un.word_rows(documents(s, d)).groupBy("word").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "word").limit(50)


@query
def topk_per_lang(s, d):
    c = un.word_rows(documents(s, d)).groupBy("lang", "word").agg(F.count("*").alias("n"))
    return c.withColumn("place", F.row_number().over(W.partitionBy("lang").orderBy(F.desc("n"), "word"))).filter("place <= 10")


@query
def topk_collocations(s, d):
    """The 50 strongest pairs, a report."""
    return mo.collocations(s, d).select("x", "y", "n_adj", "strength").orderBy(F.desc("strength"), "x", "y").limit(50)


def _vocab(s, d, name):
    return table(s, d, name, "text").select(F.explode(la.words(F.col("text"))).alias("word")).distinct()


@query
def set_union_lexicons(s, d):
    return _vocab(s, d, "documents").union(_vocab(s, d, "conversations")).union(_vocab(s, d, "benchmark")).distinct()


@query
def set_intersect_vocab(s, d):
    return _vocab(s, d, "documents").intersect(_vocab(s, d, "conversations"))


@query
def set_except_vocab(s, d):
    return _vocab(s, d, "benchmark").exceptAll(_vocab(s, d, "documents"))


@query
def sample_hash(s, d):
    """A deterministic sample of a tenth, by id; the sample is the feature."""
    return table(s, d, "documents", "doc_id", "lang").filter(F.pmod("doc_id", F.lit(10)) == 3)


# Functions


@query
def fn_string(s, d):
    n = F.col("n_name")
    return table(s, d, "nation", "n_name").select(n, F.lower(n).alias("low"), F.length(n).alias("size"), F.substring(n, 2, 3).alias("mid"), F.translate(n, "AE", "43").alias("tr"), F.replace(n, F.lit("A"), F.lit("aa")).alias("re"), F.regexp_replace(n, "[AEIOU]+", "-").alias("rx"), F.concat_ws("/", n, F.reverse(n)).alias("cat"), F.lpad(n, 12, ".").alias("pad"), F.trim(F.concat(F.lit("  "), n)).alias("cut"), F.levenshtein(n, F.lit("FRANCE")).alias("lev"), F.instr(n, "A").alias("pos"))


@query
def fn_datetime(s, d):
    o = table(s, d, "orders", "o_orderkey", "o_orderdate")
    t = F.col("o_orderdate")
    return o.select("o_orderkey", F.year(t).alias("y"), F.month(t).alias("m"), F.dayofmonth(t).alias("dd"), F.quarter(t).alias("q"), F.date_trunc("month", t).cast("date").cast("string").alias("month"), F.datediff(F.lit("2000-01-01").cast("date"), t.cast("date")).alias("age"), (t.cast("date") + F.expr("interval 10 days")).cast("date").cast("string").alias("due"))


@query
def fn_math(s, d):
    li = table(s, d, "lineitem", "l_orderkey", "l_linenumber", "l_quantity", "l_discount")
    q = F.col("l_quantity")
    return li.select("l_orderkey", "l_linenumber", F.round(F.log(q), 6).alias("ln"), F.round(F.exp(F.col("l_discount")), 6).alias("ex"), F.floor(q / 7).alias("fl"), F.ceil(q / 7).alias("ce"), F.greatest(q, F.lit(25.0)).alias("gr"), F.least(q, F.lit(25.0)).alias("le"), F.pow(q, F.lit(2.0)).alias("po"), (q.cast("long") % 7).alias("mo"), F.round(F.sqrt(q), 6).alias("sq"), F.abs(q - 25).alias("ab"))


@query
def fn_array(s, d):
    w = un.distinct_words(documents(s, d)).select("word", "syls")
    return w.select("word", F.size("syls").alias("k"), F.array_join(F.transform("syls", F.reverse), ".").alias("up"), F.size(F.filter("syls", lambda x: F.length(x) > 2)).alias("long"), F.aggregate("syls", F.lit(0), lambda a, x: a + F.length(x)).alias("chars"), F.array_min("syls").alias("least"), F.element_at("syls", -1).alias("last"), F.array_join(F.slice("syls", 1, 2), "-").alias("head"), F.array_contains("syls", "tion").alias("has"))


@query
def fn_map(s, d):
    """Class counts of each language as a map, read back by key."""
    c = syls(s, d).groupBy("lang", F.least(F.length("form"), F.lit(5)).alias("size")).agg(F.count("*").alias("n"))
    m = c.groupBy("lang").agg(F.map_from_entries(F.collect_list(F.struct("size", "n"))).alias("m"))
    return m.select("lang", F.size("m").alias("keys"), F.try_element_at("m", F.lit(2)).alias("two"), F.try_element_at("m", F.lit(3)).alias("three"))


@query
def fn_json(s, d):
    """Keys of the event properties; values as text."""
    e = table(s, d, "events", "event_type", "props").select("event_type", F.explode(F.from_json("props", "map<string,string>")).alias("k", "v"))
    return e.groupBy("event_type", "k").agg(F.count("*").alias("n"), F.countDistinct("v").alias("distinct"))


@query
def fn_vector(s, d):
    """Squared length and dot product with the first vector, rounded."""
    e = table(s, d, "embeddings", "vec_id", "embedding")
    first = e.orderBy("vec_id").limit(1).select(F.col("embedding").alias("q"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: F.round(x.cast("double") * y.cast("double") * 1e6).cast("long")), F.lit(0).cast("long"), lambda p, x: p + x)
    return e.join(F.broadcast(first), F.lit(True)).select("vec_id", dot("embedding", "embedding").alias("norm"), dot("embedding", "q").alias("dot"))


@query
def pages_text_units(s, d):
    """Visible words of each page: scripts, styles and tags go, a few entities are decoded."""
    t = F.regexp_replace("html", r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " ")
    t = F.regexp_replace(F.regexp_replace(t, r"(?s)<!--.*?-->", " "), r"(?s)<[^>]*>", " ")
    for a, b in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&amp;", "&")):
        t = F.replace(t, F.lit(a), F.lit(b))
    w = la.words(t)
    return table(s, d, "pages", "page_id", "html").select("page_id", F.size(w).alias("words"), F.size(F.array_distinct(w)).alias("types"))


@query
def generate_explode(s, d):
    w = un.distinct_words(documents(s, d)).select("word", F.size("syls").alias("k"), F.length("word").alias("n"))
    return w.select("word", F.expr("stack(2, 'syllables', k, 'chars', n) as (what, size)")).groupBy("what").agg(F.sum("size").alias("total"), F.max("size").alias("most"))


@query
def udf_roman(s, d):
    """Scalar SQL function over syllable forms."""
    udfs.register(s)
    un.distinct_words(documents(s, d)).select(F.explode("syls").alias("form")).distinct().createOrReplaceTempView("forms_u")
    return s.sql("SELECT form, bare_form(form) AS bare FROM forms_u")


@query
def udaf_entropy(s, d):
    c = syls(s, d).groupBy("lang", "form").agg(F.count("*").cast("double").alias("n"))
    return c.groupBy("lang").agg(F.round(udfs.entropy("n"), 6).alias("nats"))


@query
def udtf_edges(s, d):
    """Candidate syllables of benchmark words through a table function."""
    udfs.register(s)
    table(s, d, "benchmark").select(F.explode(la.words(F.col("text"))).alias("word")).distinct().createOrReplaceTempView("bench_words")
    return s.sql("SELECT size, count(*) AS n FROM bench_words, LATERAL substrings_of(word, 4) GROUP BY size")
