"""Baselines the methods are held against, ablations, the joint search, and the readable examples of the Thai spelling."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import latin as la
from ..functions import thai
from ..operators import blocks as bk
from ..operators import pronunciation as pr
from ..operators import units as un
from ..sources.io import saved
from . import evaluation as ev
from . import models as mo
from . import romanisation as rom

QUERIES: dict = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def judge(s, d, rows: DataFrame) -> DataFrame:
    """rows (word, lang, pos, pron, pred) -> word types with gold, pred and tokens."""
    both = pr.spell(rows, ["word", "lang"], "pred", "pred").join(pr.spell(rows, ["word", "lang"], "pron", "gold"), ["word", "lang"])
    return both.join(mo.word_counts(s, d).withColumnRenamed("n", "tokens"), ["word", "lang"])


@query
def translit_baseline(s, d):
    """One letter, one letter: the spelling without accents."""
    j = rom.gold_words(s, d).join(mo.word_counts(s, d).withColumnRenamed("n", "tokens"), ["word", "lang"])
    return ev.accuracy(j.withColumn("pred", F.translate("word", *la.PLAIN)), "lang")


def _judged_without_words(s, d, syls: DataFrame) -> DataFrame:
    """syls (unspaced, at, r): where the syllables of unspaced pieces begin (and the last one ends), and their spelling. A true
    word is right where syllables end at both its ends and their spelling is its own."""
    j = ev.true_units(s, d).withColumn("own", rom.begins(F.split("raw", " "))).select("lang", "unspaced", F.col("n").alias("tokens"), F.transform("told", lambda w: F.struct(F.get("own", w["k"]).alias("b"), F.get("own", w["k"] + 1).alias("e"), w["gold"].alias("gold"))).alias("words"))
    x = j.join(syls, "unspaced").select("lang", "tokens", "at", "r", F.explode("words").alias("w"))
    first, last = F.array_position("at", F.col("w.b")).cast("int"), F.array_position("at", F.col("w.e")).cast("int")
    pred = F.when((first > 0) & (last > 0), la.join_syllables(F.slice("r", F.greatest(first, F.lit(1)), F.greatest(last - first, F.lit(0)))))
    # A word inside one long syllable has no syllable that starts in it.
    return x.select("lang", "tokens", F.col("w.gold").alias("gold"), pred.alias("pred"))


@query
def rules_only_baseline(s, d):
    """No statistics: longest patterns from the left over running text, the first rule pronunciation of every syllable."""
    walked = bk.walk(rom.chunk_units(s, d), mo.patterns(s, d), mo.exceptions(s, d), lambda df, name: saved(s, df, name))
    g = saved(s, walked.select(F.monotonically_increasing_id().alias("id"), F.col("unit").alias("unspaced"), "syls"), "walked")
    items = g.select("id", F.transform("syls", lambda x: F.struct(x.alias("form"))).alias("items"))
    forms = g.select(F.explode("syls").alias("form")).distinct()
    r = forms.select("form", la.roman(la.spoken(F.col("form"), short=True)).alias("r"))
    x = g.join(un.told(items, "items", r, ["form"]), "id").select("unspaced", rom.begins("syls").alias("at"), F.transform("told", lambda x: x["r"]).alias("r"))
    return ev.accuracy(_judged_without_words(s, d, x), "lang")


@query
def rules_only_words(s, d):
    """The first rule pronunciation of every syllable of given words, without context."""
    return ev.accuracy(judge(s, d, rom.aligned_test(s, d).withColumn("pred", la.spoken(F.col("cur"), short=True))), "lang")


@query
def syllable_only_baseline(s, d):
    """The trigram cut without words: every syllable is pronounced by its neighbours, whatever word they are in."""
    g = rom.stored_words(s, d).select(F.col("raw").alias("unspaced"), F.split(F.array_join("syls", "-"), "-").alias("syls"))
    g = saved(s, g.select(F.monotonically_increasing_id().alias("id"), "unspaced", "syls"), "cut")
    near = lambda x, i: F.struct(F.coalesce(F.when(i > 0, F.get("syls", i - 1)), F.lit(la.EDGE)).alias("prev"), x.alias("cur"), F.coalesce(F.get("syls", i + 1), F.lit(la.EDGE)).alias("nxt"))
    items = g.select("id", F.transform("syls", near).alias("items"))
    need = items.select(F.explode("items").alias("x")).select("x.*").distinct()
    r = pr.decode(need, mo.contexts(s, d)).select("prev", "cur", "nxt", la.roman(F.col("pred")).alias("r"))
    x = g.join(un.told(items, "items", r, ["prev", "cur", "nxt"]), "id").select("unspaced", rom.begins("syls").alias("at"), F.transform("told", lambda x: x["r"]).alias("r"))
    return ev.accuracy(_judged_without_words(s, d, x), "lang")


@query
def word_level_baseline(s, d):
    """No syllables: greedy longest dictionary word from the left, over the chunk without spaces; boundary counts."""
    x = bk.longest_words(rom.test_sentences(s, d).select("raw"), mo.lexicon(s, d), lambda df, name: saved(s, df, name))
    return x.agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("tp", "found", "true")))


def _char_rows(words: DataFrame) -> DataFrame:
    """(word, i, win, cut): every inner gap with two characters on either side, and whether a syllable ends there."""
    ends = F.transform(F.sequence(F.lit(1), F.size("syls")), lambda k: F.length(F.array_join(F.slice("syls", F.lit(1), k), "")))
    x = words.filter(F.length("word") > 1).select("word", ends.alias("ends"), F.concat(F.lit("^"), "word", F.lit("$")).alias("p"))
    return x.select("word", "ends", "p", F.explode(F.sequence(F.lit(1), F.length("word") - 1)).alias("i")).select("word", "i", F.substring("p", F.col("i"), F.lit(4)).alias("win"), F.array_contains("ends", F.col("i")).alias("cut"))


@query
def char_level_baseline(s, d):
    """Syllable ends guessed from character windows; windows never seen are no ends."""
    t = _char_rows(mo.train_types(s, d)).groupBy("win").agg((F.sum(F.when(F.col("cut"), 1).otherwise(-1)) > 0).alias("guess"))
    j = _char_rows(un.distinct_words(rom.test(s, d))).join(t, "win", "left").withColumn("g", F.coalesce("guess", F.lit(False)))
    one = lambda c: F.sum(F.when(c, 1).otherwise(0)).cast("long")
    return j.agg(F.count("*").alias("gaps"), one(F.col("g") & F.col("cut")).alias("tp"), one(F.col("g")).alias("found"), one(F.col("cut")).alias("true"))


@query
def dict_rules_baseline(s, d):
    """Whole words from the dictionary, rules for the others."""
    known = rom.gold_words(s, d, "train").groupBy("word", "gold").agg(F.count("*").alias("n"))
    top = known.withColumn("r", F.row_number().over(W.partitionBy("word").orderBy(F.desc("n"), "gold"))).filter("r = 1").select("word", F.col("gold").alias("k"))
    j = judge(s, d, rom.aligned_test(s, d).withColumn("pred", la.spoken(F.col("cur"), short=True)))
    return ev.accuracy(j.join(top, "word", "left").withColumn("pred", F.coalesce("k", "pred")), "lang")


@query
def tree_baseline(s, d):
    """A decision tree that says whether a linking syllable follows, from letters around the syllable's end."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.feature import StringIndexer, VectorAssembler

    def rows(x):
        letter = lambda c: F.when(c == "", "#").otherwise(c)
        return x.select("word", "pos", letter(F.substring("cur", -1, 1)).alias("a"), letter(F.substring("nxt", 1, 1)).alias("b"), F.col("pron").rlike(r"\+[ptkNsf]a1$").cast("double").alias("label"))

    steps = [StringIndexer(inputCol=c, outputCol=f"{c}_i", handleInvalid="keep") for c in ("a", "b")]
    p = Pipeline(stages=[*steps, VectorAssembler(inputCols=["a_i", "b_i"], outputCol="features"), DecisionTreeClassifier(maxDepth=8, maxBins=64, seed=1)])
    got = p.fit(rows(mo.aligned_train(s, d))).transform(rows(rom.aligned_test(s, d)))
    return got.groupBy("label", "prediction").agg(F.count("*").alias("syls"))


@query
def spelling_consistency(s, d):
    """Spellings per word: ours by language of the document, and the truth."""
    j = ev.judged_words(s, d).groupBy("word").agg(F.countDistinct("pred").alias("ours"), F.countDistinct("gold").alias("truth"))
    return j.groupBy("ours", "truth").agg(F.count("*").alias("words"))


NBEST = 20


@query
def joint_rescore(s, d):
    """Joint search: of each held-out word's NBEST segmentations, with the words that free grouping makes of them, the one whose
    language cost, less the strength of the joined pairs, plus the cost of its best pronunciations is least."""
    nb = rom.cut_units(s, d, rom.test_words(s, d).select(F.col("word").alias("unit")), 3, NBEST)
    total = bk.rescored(nb, mo.collocations(s, d), lambda x: pr.decode(x, mo.contexts(s, d), cost=True), lambda df, name: saved(s, df, name))
    best = total.groupBy("unit").agg(F.min(F.struct("total", "syls", "place")).alias("b"))
    return best.select("unit", F.array_join("b.syls", "-").alias("syls"), F.col("b.total").alias("total"), (F.col("b.place") > 1).alias("changed"))


@query
def thai_spelling(s, d):
    """Transcriptions of held-out words, and of words that stand side by side, to roman: one word, running text, place, person."""
    w = rom._word_prons(rom.aligned_test(s, d)).withColumn("pron", F.translate("pron", "EN", "ɛŋ"))
    ws = un.chunk_rows(rom.test(s, d)).select("lang", F.split("raw", " ").alias("ws")).filter(F.size("ws") > 1)
    near = F.transform(F.sequence(F.lit(1), F.size("ws") - 1), lambda i: F.struct(F.get("ws", i - 1).alias("a"), F.get("ws", i).alias("b")))
    pair = ws.select("lang", F.explode(near).alias("p")).select("lang", "p.*").distinct()
    side = lambda c: w.select(F.col("word").alias(c), "lang", F.col("pron").alias(f"p{c}"))
    two = pair.join(side("a"), ["a", "lang"]).join(side("b"), ["b", "lang"]).select(F.concat_ws(" ", "pa", "pb").alias("pron")).distinct()
    rows = w.select("pron", F.lit("word").alias("kind")).distinct().unionByName(two.select("pron", F.explode(F.array(*(F.lit(k) for k in ("text", "place", "person")))).alias("kind")))
    return rows.select("pron", "kind", thai.layout(F.col("pron"), F.col("kind")).alias("roman"))
