"""Queries of the romanisation methods: units, lattices, language model, collocations, pronunciation, evaluation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import latin as la
from ..operators import blocks as bk
from ..operators import collocation as co
from ..operators import lattice as lat
from ..operators import ngrams as ng
from ..operators import pronunciation as pr
from ..operators import units as un
from ..sources.io import saved, stored
from ..sources.tables import documents, spread, table
from . import models as mo
from .models import lexicon, test, train

QUERIES: dict = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def test_words(s, d) -> DataFrame:
    return mo.word_counts(s, d, "test").select("word").distinct()


def test_sentences(s, d) -> DataFrame:
    return un.sentences(test(s, d))


def word_edges(s, d) -> DataFrame:
    return lat.edges(test_words(s, d).select(F.col("word").alias("unit")), mo.patterns(s, d), mo.exceptions(s, d))


# Units and lattices


@query
def unit_stats(s, d):
    """Chunks, words and characters by language; chunks over the decoding limit."""
    c = un.chunk_rows(documents(s, d)).select("lang", "raw", F.length("raw").cast("long").alias("n"))
    return c.groupBy("lang").agg(F.count("*").alias("chunks"), F.sum(F.size(F.split("raw", " "))).cast("long").alias("words"), F.sum("n").alias("chars"), F.max("n").alias("longest"), F.sum(F.when(F.col("n") > la.MAX_CHARS, 1).otherwise(0)).cast("long").alias("over"))


@query
def class_strings(s, d):
    w = un.word_rows(documents(s, d)).groupBy("word").agg(F.count("*").alias("n"))
    return w.groupBy(la.classes(F.col("word")).alias("cls")).agg(F.count("*").alias("types"), F.sum("n").alias("tokens"))


@query
def pattern_inventory(s, d):
    return lat.patterns(un.distinct_words(train(s, d)))


@query
def pattern_match(s, d):
    e = word_edges(s, d).filter("kind = 'pattern'")
    return e.groupBy(F.length("form").alias("size")).agg(F.count("*").alias("edges"), F.countDistinct("unit").alias("units"))


@query
def exception_match(s, d):
    return word_edges(s, d).filter("kind = 'exception'").groupBy("form").agg(F.count("*").alias("edges"))


@query
def lattice_size(s, d):
    per = word_edges(s, d).groupBy("unit").agg(F.count("*").alias("n"))
    return per.groupBy(F.length("unit").alias("size")).agg(F.count("*").alias("units"), F.sum("n").alias("edges"))


@query
def ambiguity_histogram(s, d):
    """Number of segmentations of each distinct held-out word."""
    p = lat.path_counts(lat.rows(word_edges(s, d)))
    return p.groupBy(F.col("n_paths").cast("long").alias("paths")).agg(F.count("*").alias("units"))


@query
def rule_pronunciations(s, d):
    f = mo.train_types(s, d).select(F.explode("syls").alias("form")).distinct()
    return f.select("form", F.array_join(la.rule_candidates(F.col("form")), " ").alias("prons"))


@query
def ambiguity_kinds(s, d):
    """Which of the described difficulties a syllable form shows, the first that applies."""
    f = mo.train_types(s, d).select(F.explode("syls").alias("form")).distinct()
    o, n, c = (la.part(F.col("form"), i) for i in (1, 2, 3))
    kind = F.when(la.vowelless(F.col("form")), "unwritten vowel").when(n.isin("ai", "ei") & (c.startswith("s") | c.startswith("ch")), "irregular length").when(F.length(o) >= 2, "cluster or leading syllable").when(o == "s", "irregular letter").when(F.substring(c, -1, 1).isin(*la.STOPS), "linking sound").when(F.length(c) >= 2, "two-letter coda").when(F.length(n) >= 2, "vowel of several letters").otherwise("regular")
    return f.groupBy(kind.alias("kind")).agg(F.count("*").alias("forms"))


# Language model


def _ngram(order):
    return lambda s, d: ng.counts(un.sentences(train(s, d)), order)


QUERIES |= {"ngram_uni": _ngram(1), "ngram_bi": _ngram(2), "ngram_tri": _ngram(3)}


_model = mo.language_model


@query
def wb_unigram(s, d):
    return _model(s, d).unigrams()


@query
def wb_bigram(s, d):
    m = _model(s, d)
    return m.price(m.bi.select(F.lit(la.START).alias("h1"), "h2", "w", "n"), 2).select("h2", "w", "n", "cost")


@query
def wb_trigram(s, d):
    m = _model(s, d)
    return m.price(m.tri).select("h1", "h2", "w", "n", "cost")


@query
def smoothing_ablation(s, d):
    """Held-out cost of the true syllables under each estimate; unseen counts those without one."""
    rows = ng.trigram_rows(test_sentences(s, d)).groupBy("h1", "h2", "w").agg(F.sum("n").alias("n"))
    priced = _model(s, d).variants(rows)
    kinds = F.explode(F.array(*(F.struct(F.lit(k).alias("method"), F.col(k).alias("cost")) for k in ng.VARIANTS)))
    each = priced.select("n", kinds.alias("x")).select("n", "x.*")
    return each.groupBy("method").agg(F.sum("n").alias("tokens"), F.sum(F.col("n") * F.col("cost")).alias("micro_nats"), F.sum(F.when(F.col("cost").isNull(), F.col("n")).otherwise(0)).alias("unseen"))


@query
def sequence_cost(s, d):
    rows = ng.trigram_rows(test_sentences(s, d))
    priced = _model(s, d).price(rows.select("h1", "h2", "w").distinct())
    return rows.join(priced, ["h1", "h2", "w"]).groupBy("raw").agg(F.sum("cost").alias("cost"))


@query
def perplexity(s, d):
    rows = ng.trigram_rows(test_sentences(s, d))
    priced = _model(s, d).price(rows.select("h1", "h2", "w").distinct())
    t = rows.join(priced, ["h1", "h2", "w"]).agg(F.sum("n").alias("tokens"), F.sum(F.col("n") * F.col("cost")).alias("micro_nats"))
    return t.select("tokens", "micro_nats", F.round(F.exp(F.col("micro_nats") / 1e6 / F.col("tokens")), 4).alias("ppl"))


@query
def viterbi_words(s, d):
    """Best syllables of each distinct held-out word."""
    return lat.viterbi(word_edges(s, d), _model(s, d)).select("unit", "cost", F.array_join("syls", "-").alias("syls"))


@query
def viterbi_native(s, d):
    """The best syllables by the bigram level, folded over positions by built-in functions only."""
    return lat.viterbi_native(word_edges(s, d), _model(s, d)).select("unit", "cost", F.array_join("syls", "-").alias("syls"))


def running_units(s, d) -> DataFrame:
    """(lang, raw, unspaced, n): distinct pieces of held-out running text, with and without their spaces."""
    return un.make_units(test(s, d)).groupBy("lang", "raw", "unspaced").agg(F.count("*").alias("n"))


def chunk_units(s, d) -> DataFrame:
    """(unit): distinct pieces of held-out running text without their spaces."""
    return un.make_units(test(s, d), keep_spaces=False).select(F.col("unspaced").alias("unit")).distinct()


def cut_units(s, d, units: DataFrame, order: int = 3, best: int = 1, excs: DataFrame | None = None) -> DataFrame:
    """(unit, place, cost, syls): units cut into syllables by the model of the training text."""
    return bk.decode(units, mo.patterns(s, d), mo.exceptions(s, d) if excs is None else excs, mo.packed_model(s, d), lambda df, name: saved(s, df, name), order, best)


@query
def viterbi_chunks(s, d):
    """Best syllables of each distinct held-out chunk without its spaces."""
    return cut_units(s, d, chunk_units(s, d)).select("unit", "cost", F.array_join("syls", "-").alias("syls"))


SHORT = 8


@query
def all_segmentations(s, d):
    """Every segmentation of the held-out words of at most SHORT characters, the operator's limit."""
    return lat.segmentations(word_edges(s, d).filter(F.length("unit") <= SHORT)).select("unit", F.array_join("syls", "-").alias("syls"))


@query
def nbest_segmentations(s, d):
    """The three cheapest segmentations of every held-out word (fallback edges at their penalty)."""
    return lat.decode(word_edges(s, d), _model(s, d), 3, 3).select("unit", "place", "cost", F.array_join("syls", "-").alias("syls"))


# Collocations


@query
def colloc_counts(s, d):
    return co.pair_counts(un.sentences(train(s, d)))


@query
def colloc_strength(s, d):
    return co.strengths(un.sentences(train(s, d))).select("x", "y", "strength")


@query
def colloc_identity(s, d):
    """The marginal cancels: both forms of the ratio agree for every pair seen both ways."""
    c = mo.collocations(s, d).filter("n_adj > 0 and n_skip > 0")
    x = c.groupBy("x").agg(F.sum("n_adj").alias("cx"))
    long = F.log((F.col("n_adj") / F.col("cx")) / (F.col("n_skip") / F.col("cx")))
    gap = F.abs(F.round((long - F.log(F.col("n_adj") / F.col("n_skip"))) * 1e6))
    return c.join(x, "x").agg(F.count("*").alias("pairs"), F.sum(F.when(gap > 0, 1).otherwise(0)).cast("long").alias("differ"))


@query
def colloc_zero_modes(s, d):
    kinds = F.explode(F.array(*(F.struct(F.lit(m).alias("mode"), co.strength(m).alias("v")) for m in ("add_delta", "strict", "floor"))))
    each = mo.collocations(s, d).select(kinds.alias("x")).select("x.*")
    return each.groupBy("mode").agg(F.count("v").alias("defined"), F.sum(F.when(F.col("v") > 0, 1).otherwise(0)).cast("long").alias("joinable"), F.sum("v").alias("total"))


@query
def colloc_threshold(s, d):
    each = mo.collocations(s, d).select(F.explode(F.array(*(F.lit(t) for t in (0, 500_000, 1_000_000, 2_000_000)))).alias("tau"), "strength")
    return each.groupBy("tau").agg(F.count(F.when(F.col("strength") > F.col("tau"), 1)).alias("joinable"))


def _gaps(s, d, tau=co.TAU):
    return co.gaps(test_sentences(s, d), mo.collocations(s, d), tau)


@query
def word_strength(s, d):
    """Strength of every distinct held-out word: the sum over its inner pairs."""
    w = test_words(s, d).select(F.col("word").alias("raw"), la.syllables(F.col("word")).alias("syls"))
    g = co.gaps(w, mo.collocations(s, d))
    return g.groupBy(F.col("raw").alias("word")).agg(F.coalesce(F.sum("gain"), F.lit(0)).alias("strength"))


@query
def sequence_strength(s, d):
    """Strength of every held-out chunk under its true words."""
    w = test_sentences(s, d).select("raw", F.posexplode(F.split("raw", " ")).alias("k", "word"))
    return w.join(word_strength(s, d), "word").groupBy("raw").agg(F.sum("strength").alias("strength"))


@query
def group_free(s, d):
    return co.group_free(_gaps(s, d)).select("raw", "word_no", "word", F.col("from_syl").cast("long").alias("from_syl"), "n_syl", "strength")


@query
def group_lexicon(s, d):
    g = words_of(s, d, test_sentences(s, d))
    return g.select("raw", "strength", F.array_join("words", " ").alias("words"))


def words_of(s, d, sents: DataFrame, coll: DataFrame | None = None) -> DataFrame:
    """(raw, strength, words, syls): sequences (raw, syls) grouped into words of the lexicon by the collocations."""
    return bk.group_lexicon(sents, mo.collocations(s, d) if coll is None else coll, lexicon(s, d), lambda df, name: saved(s, df, name))


def user_words(s, d) -> DataFrame:
    p = table(s, d, "part", "p_name").select(F.explode(la.words(F.col("p_name"))).alias("word"))
    r = table(s, d, "region", "r_name").select(F.explode(la.words(F.col("r_name"))).alias("word"))
    return p.union(r).distinct()


def names(s, d) -> DataFrame:
    """(kind, raw): every distinct name: places of several words, single words, and words of running text never trained on."""
    spaced = lambda c: F.concat_ws(" ", la.words(F.col(c))).alias("raw")
    place = [table(s, d, t, c).select(F.lit("place").alias("kind"), spaced(c)) for t, c in (("part", "p_name"), ("part", "p_type"), ("region", "r_name"))]
    segment = table(s, d, "customer", "c_mktsegment").select(F.lit("word").alias("kind"), spaced("c_mktsegment"))
    host = table(s, d, "pages", "url").select(F.lit("word").alias("kind"), F.explode(la.words(F.regexp_extract("url", "//([^/]+)", 1))).alias("raw"))
    text = table(s, d, "benchmark", "text").select(F.explode(la.words(F.col("text"))).alias("raw")).distinct()
    text = text.join(lexicon(s, d), text["raw"] == F.col("word"), "left_anti").select(F.lit("text").alias("kind"), "raw")
    return place[0].union(place[1]).union(place[2]).union(segment).union(host).union(text).filter("raw <> ''").distinct()


@query
def group_user_dict(s, d):
    """Names joined without their space, with and without the user dictionary."""
    n = names(s, d).filter("kind = 'place'").select("raw").distinct().withColumn("syls", la.chunk_syllables(F.col("raw")))
    g = co.gaps(n, mo.collocations(s, d))
    own = co.group_lexicon(g, lexicon(s, d), user_words(s, d))
    plain = co.group_lexicon(g, lexicon(s, d)).select("raw", F.array_join("words", " ").alias("without"))
    return own.select("raw", "strength", F.array_join("words", " ").alias("words")).join(plain, "raw")


@query
def group_single_word(s, d):
    """One-word mode: the whole input is one word, whatever its gaps."""
    return names(s, d).select("kind", "raw", F.replace(F.col("raw"), F.lit(" "), F.lit("")).alias("word"), F.size(la.chunk_syllables(F.col("raw"))).alias("syls"))


ENUMERATED, RANKED = 10, 8


@query
def group_enumerate(s, d):
    """Best grouping: of all groupings where a chunk has at most ENUMERATED syllables, by the fold over prefixes where it has more."""
    w = W.partitionBy("raw").orderBy(F.desc("strength"), "mask")
    g = _gaps(s, d)
    few = co.groupings(g, ENUMERATED).withColumn("r", F.row_number().over(w)).filter("r = 1").select("raw", "words", "strength")
    many = g.join(g.groupBy("raw").agg(F.count("*").alias("n")).filter(F.col("n") > ENUMERATED), "raw", "left_semi")
    return few.unionByName(co.ranked_groupings(many, 1).select("raw", "words", "strength"))


@query
def groupings_ranked(s, d):
    """The RANKED strongest groupings of every held-out chunk."""
    return co.ranked_groupings(_gaps(s, d), RANKED)


# Pronunciation


_ctx = mo.contexts


@query
def pron_context_counts(s, d):
    return pr.context_counts(pr.aligned(train(s, d)))


@query
def pron_prob(s, d):
    w = W.partitionBy("prev", "cur", "nxt")
    return _ctx(s, d).select("prev", "cur", "nxt", "pron", F.round(F.col("n") / F.sum("n").over(w), 9).alias("p"))


def _judged(s, d, ctx=None, levels=pr.LEVELS, rows=None):
    """Held-out word types, syllable by syllable, with truth, prediction and level."""
    return pr.decode(aligned_test(s, d) if rows is None else rows, _ctx(s, d) if ctx is None else ctx, levels)


def aligned_test(s, d) -> DataFrame:
    return pr.aligned_words(spread(mo.word_counts(s, d, "test")).select("word", "lang"))


@query
def pron_backoff_level(s, d):
    j = _judged(s, d)
    return j.groupBy("level").agg(F.count("*").alias("syls"), F.sum(F.when(F.col("pred") == F.col("pron"), 1).otherwise(0)).cast("long").alias("correct"))


@query
def accuracy_by_backoff(s, d):
    j = pron_backoff_level(s, d)
    return j.select("level", "syls", "correct", F.floor(F.col("correct") * 10000 / F.col("syls")).alias("basis_points"))


@query
def pron_decode(s, d):
    """Spoken form of each held-out word type."""
    j = _judged(s, d).select("word", "pos", "pred").distinct()
    return j.groupBy("word").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", "pred"))), lambda x: x["pred"]), "-").alias("pron"))


def _options(s, d) -> DataFrame:
    w = test_words(s, d).select("word", la.syllables(F.col("word")).alias("syls"))
    return pr.candidates(pr.in_word(w), _ctx(s, d))


@query
def pron_enumerate(s, d):
    """Every pronunciation of every held-out word type with its cost: the whole product over its syllables, cheapest first."""
    return pr.product(_options(s, d), ["word"]).select("word", "cost", "pron")


@query
def pron_nbest(s, d):
    """The three cheapest pronunciations of every held-out word type, without making the product."""
    return pr.product(_options(s, d), ["word"], 3).select("word", (F.col("k") + 1).alias("place"), "cost", "pron")


@query
def pron_word_isolation(s, d):
    """Syllables whose prediction changes when neighbours are taken across word boundaries."""
    sents = test_sentences(s, d).select(F.col("raw").alias("word"), F.split("raw", " ").alias("ws"))
    alone = sents.select("word", F.posexplode("ws").alias("k", "w")).select("word", "k", "w", la.syllables(F.col("w")).alias("syls"))
    inside = pr.in_word(alone).withColumnRenamed("pos", "p")
    across = pr.in_word(sents.select("word", F.flatten(F.transform("ws", la.syllables)).alias("syls")))
    order = W.partitionBy("word").orderBy("k", "p")
    inside = inside.withColumn("pos", F.row_number().over(order) - 1).select("word", "pos", "prev", "cur", "nxt")
    ctx = _ctx(s, d)
    a = pr.decode(inside, ctx).select("word", "pos", F.col("pred").alias("a"))
    b = pr.decode(across, ctx).select("word", "pos", F.col("pred").alias("b"))
    return a.join(b, ["word", "pos"]).agg(F.count("*").alias("syls"), F.sum(F.when(F.col("a") != F.col("b"), 1).otherwise(0)).cast("long").alias("changed"))


@query
def linking_syllables(s, d):
    """Linking syllables in held-out word types: true and predicted."""
    j = _judged(s, d)
    t, p = F.col("pron").contains("+") & ~F.col("pron").contains("1+"), F.col("pred").contains("+") & ~F.col("pred").contains("1+")
    one = lambda c: F.sum(F.when(c, 1).otherwise(0)).cast("long")
    link = lambda c: F.col(c).rlike(r"\+[ptkNsf]a1$")
    return j.select("lang", link("pron").alias("t"), link("pred").alias("p")).groupBy("lang").agg(one(F.col("t")).alias("links"), one(F.col("p")).alias("predicted"), one(F.col("t") & F.col("p")).alias("both"))


@query
def cluster_choice(s, d):
    """Initial clusters: spoken as a leading syllable or as a cluster, by position in the word."""
    a = mo.aligned_train(s, d).filter(F.length(la.part(F.col("cur"), 1)) >= 2).filter(~la.vowelless(F.col("cur")))
    return a.groupBy((F.col("pos") == 0).alias("first"), F.col("pron").contains("a1+").alias("leading")).agg(F.count("*").alias("n"))


def _word_prons(rows):
    return rows.groupBy("word", "lang").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("pos", "pron"))), lambda x: x["pron"]), "-").alias("pron"))


@query
def homographs(s, d):
    """Training words with more than one pronunciation, and their tokens."""
    p = _word_prons(mo.aligned_train(s, d)).groupBy("word").agg(F.countDistinct("pron").alias("prons")).filter("prons > 1")
    n = mo.train_words(s, d).groupBy("word").agg(F.sum("n").alias("tokens"))
    return p.join(n, "word")


def _extra(s, d):
    """Aligned rows added for the retest: words of the conversations and every other name, by hash of its spelling."""
    c = table(s, d, "conversations", "text").select(F.explode(la.words(F.col("text"))).alias("word")).distinct()
    n = names(s, d).select("raw").distinct().filter(F.crc32(F.col("raw").cast("binary")) % 2 == 0).select(F.explode(F.split("raw", " ")).alias("word"))
    w = c.union(n).distinct().withColumn("lang", F.lit("en")).withColumn("syls", la.syllables(F.col("word")))
    x = pr.in_word(w)
    return x.withColumn("pron", la.gold(F.col("prev"), F.col("cur"), F.col("nxt"), F.col("lang")))


def _more_ctx(s, d):
    return ng.merge(_ctx(s, d), pr.context_counts(_extra(s, d)))


@query
def augment_pron_model(s, d):
    """Contexts before and after adding the names: counts add up."""
    a, b = _ctx(s, d), _more_ctx(s, d)
    one = lambda c, k: c.agg(F.lit(k).alias("model"), F.count("*").alias("contexts"), F.sum("n").alias("rows"))
    return one(a, "base").unionByName(one(b, "augmented"))


# Spelling


@query
def roman_map(s, d):
    p = mo.aligned_train(s, d).select("pron").distinct()
    return p.select("pron", la.roman(F.col("pron")).alias("roman"))


@query
def strip_tone_length(s, d):
    p = mo.aligned_train(s, d).select("pron").distinct()
    out = F.regexp_replace("pron", "[0-4]", "")
    for v in "aeiouyE":
        out = F.replace(out, F.lit(v + v), F.lit(v))
    return p.groupBy(out.alias("bare")).agg(F.count("*").alias("prons"))


def gold_words(s, d, part="test") -> DataFrame:
    """(word, lang, gold): true roman spelling of word types."""
    return pr.spell(pr.aligned_words(spread(mo.word_counts(s, d, part)).select("word", "lang")), ["word", "lang"], "pron", "gold")


@query
def hyphen_rule(s, d):
    """Neighbouring held-out words spelled as one: a hyphen stands where the joint would be ambiguous."""
    w = un.chunk_rows(test(s, d)).select("lang", F.split("raw", " ").alias("ws")).filter(F.size("ws") > 1)
    pair = w.select("lang", F.explode(F.transform(F.sequence(F.lit(1), F.size("ws") - 1), lambda i: F.struct(F.get("ws", i - 1).alias("a"), F.get("ws", i).alias("b")))).alias("p")).select("lang", "p.*").distinct()
    g = gold_words(s, d)
    j = pair.join(g.select(F.col("word").alias("a"), "lang", F.col("gold").alias("ra")), ["a", "lang"]).join(g.select(F.col("word").alias("b"), "lang", F.col("gold").alias("rb")), ["b", "lang"])
    return j.select("lang", "a", "b", la.join_syllables(F.array("ra", "rb")).alias("joined"))


@query
def space_rule(s, d):
    """Running text: words of a chunk separated by spaces."""
    w = un.chunk_rows(test(s, d)).select("doc_id", "lang", "ord", F.posexplode(F.split("raw", " ")).alias("k", "word"))
    j = w.join(gold_words(s, d), ["word", "lang"])
    return j.groupBy("doc_id", "ord").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("k", "gold"))), lambda x: x["gold"]), " ").alias("roman"))


def _lines(x: DataFrame, keys: list[str], name: str) -> DataFrame:
    """Words (k, r) of one line, by single spaces."""
    return x.groupBy(*keys).agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("k", "r"))), lambda y: y["r"]), " ").alias(name))


def name_truth(s, d) -> DataFrame:
    """(kind, raw, gold): names spelled word by word."""
    n = names(s, d)
    true = pr.in_word(n.select("kind", "raw", F.posexplode(F.split("raw", " ")).alias("k", "w")).withColumn("syls", la.syllables(F.col("w"))))
    true = pr.spell(true.withColumn("pron", la.gold(F.col("prev"), F.col("cur"), F.col("nxt"), F.lit("en"))), ["kind", "raw", "k"], "pron", "r")
    return _lines(true, ["kind", "raw"], "gold")


def _given_names(s, d, ctx, single: bool) -> DataFrame:
    """(kind, raw, pred): names whose words and syllables are given, word by word or as one word."""
    n = names(s, d)
    plain = F.split("raw", " ")
    parts = n.select("kind", "raw", F.posexplode(F.array(F.replace(F.col("raw"), F.lit(" "), F.lit(""))) if single else plain).alias("k", "w"))
    whole = F.when(F.lit(single), la.chunk_syllables(F.col("raw"))).otherwise(la.syllables(F.col("w")))
    return _lines(pr.spell(pr.decode(pr.in_word(parts.withColumn("syls", whole)), ctx), ["kind", "raw", "k"], "pred", "r"), ["kind", "raw"], "pred")


@query
def mode_switch(s, d):
    """Each name, its words and syllables given, romanised as running text and as one word."""
    a = _given_names(s, d, _ctx(s, d), False).withColumnRenamed("pred", "as_text")
    return a.join(_given_names(s, d, _ctx(s, d), True).withColumnRenamed("pred", "as_word"), ["kind", "raw"])


def cut_words(s, d, units: DataFrame, order: int = 3, excs: DataFrame | None = None, coll: DataFrame | None = None) -> DataFrame:
    """(raw, words, syls): unspaced units cut into syllables, then grouped into words."""
    v = cut_units(s, d, units, order, excs=excs).select(F.col("unit").alias("raw"), "syls")
    return words_of(s, d, v, mo.cut_collocations(s, d) if coll is None else coll).select("raw", "words", "syls")


def spelled(s, groups: DataFrame, ctx: DataFrame, levels: tuple = pr.LEVELS) -> DataFrame:
    """(raw, words, syls, r): groups (raw, words, syls) in one row each, with the syllables and the roman spelling of every word.

    Distinct words are pronounced once.
    """
    return spelled_rows(saved(s, numbered(groups), "groups"), ctx, levels)


def numbered(groups: DataFrame) -> DataFrame:
    """(id, raw, words, syls) of groups (raw, words, syls), the syllables of a word as one string; to be written before use."""
    return groups.select(F.monotonically_increasing_id().alias("id"), "raw", "words", F.transform("syls", lambda x: F.array_join(x, "-")).alias("syls"))


def spelled_rows(g: DataFrame, ctx: DataFrame, levels: tuple = pr.LEVELS) -> DataFrame:
    """spelled for groups that are numbered and written."""
    kinds = g.select(F.explode("syls").alias("word")).distinct().select("word", F.split("word", "-").alias("syls"))
    r = pr.spell(pr.decode(pr.in_word(kinds), ctx, levels), ["word"], "pred", "r").withColumnRenamed("word", "syl")
    told = un.told(g.select("id", F.transform("syls", lambda x: F.struct(x.alias("syl"))).alias("items")), "items", r, ["syl"])
    return g.join(told, "id").select("raw", "words", "syls", F.transform("told", lambda x: x["r"]).alias("r"))


def begins(words) -> Column:
    """Where each of the words of a unit begins, and where the last one ends."""
    return F.aggregate(words, F.array(F.lit(0)), lambda acc, w: F.concat(acc, F.array(F.element_at(acc, -1) + F.length(w))))


def stored_words(s, d) -> DataFrame:
    """(id, raw, words, syls): held-out running text without spaces, cut and grouped, before it is pronounced; written once for a
    session and an input folder."""
    return stored(s, d, "words_found", lambda: numbered(cut_words(s, d, chunk_units(s, d))))


def cascade(s, d) -> DataFrame:
    """The cascade over held-out running text without spaces: syllables, words, pronunciations, spelling; a row for every unit."""
    return spelled_rows(stored_words(s, d), _ctx(s, d))


def stored_cascade(s, d) -> DataFrame:
    """The same, written once for a session and an input folder."""
    return stored(s, d, "cascade", lambda: cascade(s, d))


@query
def transcribe_text(s, d):
    """Held-out chunks without spaces, romanised end to end."""
    return stored_cascade(s, d).select("raw", F.array_join("words", " ").alias("words"), F.array_join("r", " ").alias("roman"))


def name_syllables(s, d) -> DataFrame:
    """(raw, syls): names without their spaces, cut by the trigram model."""
    units = names(s, d).select(F.replace(F.col("raw"), F.lit(" "), F.lit("")).alias("unit")).distinct()
    e = lat.edges(units, mo.patterns(s, d), mo.exceptions(s, d))
    return stored(s, d, "name_syllables", lambda: lat.viterbi(e, _model(s, d)).select(F.col("unit").alias("raw"), "syls"))


def name_spelling(s, d, ctx, single: bool, user: DataFrame | None = None) -> DataFrame:
    """(kind, raw, pred): names romanised end to end, as running text (words by collocation and lexicon) or as one word."""
    v = name_syllables(s, d)
    groups = v.select("raw", F.array("raw").alias("words"), F.array("syls").alias("syls")) if single else co.group_lexicon(co.gaps(v, mo.collocations(s, d)), lexicon(s, d), user).select("raw", "words", "syls")
    line = spelled(s, groups, ctx).select(F.col("raw").alias("unit"), F.array_join("r", " ").alias("pred"))
    n = names(s, d).withColumn("unit", F.replace(F.col("raw"), F.lit(" "), F.lit("")))
    return n.join(line, "unit").select("kind", "raw", "pred")


def laid_out(line, kind):
    """A romanised line by its kind: places have a capital on every word, a single word or a text has none."""
    return F.when(kind == "place", F.array_join(F.transform(F.split(line, " "), la.capital), " ")).otherwise(line)


@query
def name_layout(s, d):
    """The predicted spelling of each name as running text, place, and person: one part fused, several parts kept apart."""
    n = name_spelling(s, d, _ctx(s, d), False)
    caps = F.array_join(F.transform(F.split("pred", " "), la.capital), " ")
    return n.select("kind", "raw", F.col("pred").alias("text"), caps.alias("place"), la.capital(F.replace(F.col("pred"), F.lit(" "), F.lit(""))).alias("person"), caps.alias("person_parts"))


@query
def transcribe_names(s, d):
    """Names end to end in the layout of their kind, beside the truth."""
    j = name_spelling(s, d, _ctx(s, d), False).join(name_truth(s, d), ["kind", "raw"])
    return j.select("kind", "raw", laid_out(F.col("pred"), F.col("kind")).alias("pred"), laid_out(F.col("gold"), F.col("kind")).alias("gold"))


@query
def special_tokens(s, d):
    """Abbreviation-like runs of capitals and words whose usual language is another."""
    docs = documents(s, d)
    tokens = docs.select(F.explode(F.regexp_extract_all("text", F.lit(r"(\p{L}+)"), F.lit(1))).alias("t"))
    shout = F.col("t").rlike("^[A-Z]{2,}$")
    caps = tokens.filter(shout).groupBy("t").agg(F.count("*").alias("n"))
    low = tokens.filter(~shout).select(F.lower("t").alias("w")).distinct()
    abbr = caps.join(low, F.lower("t") == F.col("w"), "left_anti").agg(F.lit("abbreviation").alias("kind"), F.count("*").alias("forms"), F.coalesce(F.sum("n"), F.lit(0)).alias("tokens"))
    by = un.word_rows(docs).groupBy("word", "lang").agg(F.count("*").alias("n"))
    top = by.withColumn("r", F.row_number().over(W.partitionBy("word").orderBy(F.desc("n"), "lang"))).filter("r > 1")
    foreign = top.agg(F.lit("foreign").alias("kind"), F.countDistinct("word").alias("forms"), F.coalesce(F.sum("n"), F.lit(0)).alias("tokens"))
    return abbr.unionByName(foreign)


