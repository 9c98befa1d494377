"""Measures of the romanisation: end to end on running text and names, on given words, and the causes of errors.

Running text is held-out text without its spaces. A word token counts as correct where the cascade finds the word at its place
and spells it as the truth does. Nothing of the truth (spaces, syllables) enters the prediction.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import latin as la
from ..operators import collocation as co
from ..operators import lattice as lat
from ..operators import ngrams as ng
from ..operators import pronunciation as pr
from ..operators import units as un
from ..sources.io import stored
from ..sources.tables import documents, spread, table
from . import models as mo
from . import romanisation as rom

QUERIES: dict = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def one(c: Column) -> Column:
    return F.sum(F.when(c, 1).otherwise(0)).cast("long")


def accuracy(j: DataFrame, *by: str) -> DataFrame:
    """n, correct, incorrect, basis points of judgements (pred, gold, tokens)."""
    ok = F.sum(F.when(F.col("pred") == F.col("gold"), F.col("tokens")).otherwise(0))
    g = (j.groupBy(*by) if by else j.groupBy()).agg(F.coalesce(F.sum("tokens"), F.lit(0)).alias("n"), F.coalesce(ok, F.lit(0)).alias("correct"))
    return g.select(*by, "n", "correct", (F.col("n") - F.col("correct")).alias("incorrect"), F.when(F.col("n") > 0, F.floor(F.col("correct") * 10000 / F.col("n"))).alias("basis_points"))


# Given words: the pronunciation model alone


def judged_words(s, d, ctx=None, levels=pr.LEVELS) -> DataFrame:
    """(word, lang, gold, pred, tokens): held-out word types, given as words."""
    j = pr.decode(rom.aligned_test(s, d), mo.contexts(s, d) if ctx is None else ctx, levels)
    spelled = j.groupBy("word", "lang").agg(F.array_sort(F.collect_list(F.struct("pos", la.roman(F.col("pred")).alias("p"), la.roman(F.col("pron")).alias("g")))).alias("x"))
    both = spelled.select("word", "lang", la.join_syllables(F.transform("x", lambda y: y["p"])).alias("pred"), la.join_syllables(F.transform("x", lambda y: y["g"])).alias("gold"))
    return both.join(mo.word_counts(s, d).withColumnRenamed("n", "tokens"), ["word", "lang"])


@query
def accuracy_words(s, d):
    """Word tokens by language where words and syllables are given."""
    return accuracy(judged_words(s, d), "lang")


@query
def char_error_rate(s, d):
    """Edits between predicted and true spelling of given words."""
    j = judged_words(s, d)
    return j.groupBy("lang").agg(F.sum(F.levenshtein("pred", "gold") * F.col("tokens")).alias("edits"), F.sum(F.length("gold") * F.col("tokens")).alias("chars"))


GRID = {"full": pr.LEVELS, "no back-off": pr.LEVELS[:1], "left context": (("prev", "cur"), ("cur",)), "right context": (("cur", "nxt"), ("cur",)), "centre only": (("cur",),)}


@query
def ablation_grid(s, d):
    """Accuracy on given words with parts of the pronunciation context: one pass, a column for each part."""
    rows = rom.aligned_test(s, d)
    need = pr.with_levels(rows, mo.contexts(s, d))
    rule = la.spoken(F.col("cur"), short=True)
    pick = lambda levels: F.coalesce(*(F.col(f"_p{pr.LEVELS.index(k)}") for k in levels), rule)
    j = rows.join(need.select("prev", "cur", "nxt", *(pick(v).alias(f"v{i}") for i, v in enumerate(GRID.values()))), ["prev", "cur", "nxt"])
    cols = [f"v{i}" for i in range(len(GRID))]
    per = j.groupBy("word", "lang").agg(F.array_sort(F.collect_list(F.struct("pos", la.roman(F.col("pron")).alias("g"), *(la.roman(F.col(c)).alias(c) for c in cols)))).alias("x"))
    word = lambda c: la.join_syllables(F.transform("x", lambda y: y[c]))
    models = F.explode(F.array(*(F.struct(F.lit(m).alias("model"), word(c).alias("pred")) for m, c in zip(GRID, cols, strict=True))))
    each = per.select("word", "lang", word("g").alias("gold"), models.alias("m")).select("word", "lang", "gold", "m.*")
    return accuracy(each.join(mo.word_counts(s, d).withColumnRenamed("n", "tokens"), ["word", "lang"]), "model")


def _kinds(s, d):
    j = pr.decode(rom.aligned_test(s, d), mo.contexts(s, d))
    lost = F.col("pron").rlike(r"\+[ptkNsf]a1$") != F.col("pred").rlike(r"\+[ptkNsf]a1$")
    why = F.when(F.col("pred") == F.col("pron"), "correct").when(lost, "linking syllable").when(F.col("pron").contains("a1+") != F.col("pred").contains("a1+"), "leading syllable").when(F.col("level") == 5, "unseen syllable").otherwise("other pronunciation")
    return j.withColumn("reason", why)


@query
def pron_error_kinds(s, d):
    """What goes wrong in the pronunciation of given words, by syllable."""
    return _kinds(s, d).groupBy("reason").agg(F.count("*").alias("syls"), F.countDistinct("cur").alias("forms"))


@query
def pron_error_forms(s, d):
    r = _kinds(s, d).filter("reason <> 'correct'")
    return r.groupBy("reason", "cur").agg(F.count("*").alias("errors"))


# Running text, end to end


def special_words(s, d) -> DataFrame:
    """(word, lang, special): abbreviation (a run of capitals whose lower case is no word) or foreign (more usual elsewhere)."""
    docs = documents(s, d)
    tokens = docs.select(F.explode(F.regexp_extract_all("text", F.lit(r"(\p{L}+)"), F.lit(1))).alias("t"))
    shout = F.col("t").rlike("^[A-Z]{2,}$")
    flags = tokens.groupBy(F.lower("t").alias("word")).agg(F.max(shout).alias("caps"), F.min(shout).alias("only"))
    abbr = flags.filter("caps and only").select("word", F.lit(True).alias("abbr"))
    by = mo.train_words(s, d).unionByName(mo.word_counts(s, d)).groupBy("word", "lang").agg(F.sum("n").alias("n"))
    top = by.groupBy("word").agg(F.min(F.struct((-F.col("n")).alias("less"), "lang")).alias("t")).select("word", F.col("t.lang").alias("home"))
    x = by.join(top, "word").join(abbr, "word", "left")
    return x.select("word", "lang", F.when(F.col("abbr"), "abbreviation").when(F.col("lang") != F.col("home"), "foreign word").alias("special")).filter("special is not null")


def judged_text(s, d) -> DataFrame:
    """(lang, raw, unspaced, k, b, e, word, gold, pred, syls_ok, word_ok, special, cause, tokens): the words of running text, judged."""
    return each_word(judged_units(s, d))


def each_word(units: DataFrame) -> DataFrame:
    return units.select("lang", "raw", "unspaced", "tokens", F.explode("words").alias("x")).select("lang", "raw", "unspaced", "x.*", "tokens")


def judged_units(s, d) -> DataFrame:
    """(lang, raw, unspaced, tokens, words): the same with the words of a unit in one row."""
    return stored(s, d, "judged_units", lambda: _judge(s, d, stored_cascade(s, d)))


def ends_marked(syls: Column) -> Column:
    """A digit for every place from the start of the syllables to their end: 1 where one ends or the first begins."""
    return F.concat(F.lit("1"), F.array_join(F.transform(syls, lambda x: F.concat(F.repeat(F.lit("0"), F.length(x) - 1), F.lit("1"))), ""))


def stored_units(s, d) -> DataFrame:
    """(id, lang, raw, unspaced, n): distinct held-out units, with and without their spaces."""
    return stored(s, d, "units_test", lambda: rom.running_units(s, d).select(F.monotonically_increasing_id().alias("id"), "lang", "raw", "unspaced", "n"))


def true_units(s, d) -> DataFrame:
    """(lang, raw, unspaced, n, told): distinct held-out units with the true spelling, syllable ends and kind of their words."""

    def build():
        units = stored_units(s, d)
        items = units.select("id", F.transform(F.split("raw", " "), lambda w: F.struct(w.alias("word"), F.col("lang").alias("lang"))).alias("items"))
        types = items.select(F.explode("items").alias("x")).select("x.word", "x.lang").distinct()
        truth = pr.spell(pr.aligned_words(types), ["word", "lang"], "pron", "gold").join(special_words(s, d), ["word", "lang"], "left")
        truth = truth.select("word", "lang", "gold", "special", ends_marked(la.syllables(F.col("word"))).alias("marks"))
        return units.join(un.told(items, "items", truth, ["word", "lang"]), "id").select("lang", "raw", "unspaced", "n", "told")

    return stored(s, d, "true_units", build)


def _judge(s, d, found: DataFrame) -> DataFrame:
    """found: unspaced units (raw, words, syls, r) as the cascade reads them; the truth is joined by unit and place."""
    flat = F.split(F.array_join("syls", "-"), "-")
    here = found.select(F.col("raw").alias("unspaced"), rom.begins("words").alias("at"), "words", "r", ends_marked(flat).alias("marks"))
    here = here.select("unspaced", F.transform(F.sequence(F.lit(1), F.size("words")), lambda i: F.get("at", i - 1).cast("long") * PLACE + F.get("at", i)).alias("places"), "r", "marks")
    j = true_units(s, d).join(here, "unspaced").withColumn("own", rom.begins(F.split("raw", " ")))

    def judged(w: Column) -> Column:
        b, e = F.get("own", w["k"]), F.get("own", w["k"] + 1)
        place = F.array_position("places", b.cast("long") * PLACE + e)
        pred = F.when(place > 0, F.get("r", (place - 1).cast("int")))
        syls_ok = F.substring("marks", b + 1, e - b + 1) == w["marks"]
        ok = pred.isNotNull() & (pred == w["gold"])
        cause = F.when(ok, "correct").when(w["special"].isNotNull(), w["special"]).when(~syls_ok, "syllable cut").when(pred.isNull(), "word recognition").otherwise("pronunciation")
        return F.struct(w["k"].alias("k"), b.alias("b"), e.alias("e"), w["word"].alias("word"), w["gold"].alias("gold"), pred.alias("pred"), syls_ok.alias("syls_ok"), pred.isNotNull().alias("word_ok"), w["special"].alias("special"), cause.alias("cause"))

    return j.select("lang", "raw", "unspaced", F.col("n").alias("tokens"), F.transform("told", judged).alias("words"))


#: Two places of a unit in one number.
PLACE = 1 << 32


@query
def accuracy_text(s, d):
    """Word tokens of running text without spaces, romanised end to end, by language."""
    return accuracy(judged_text(s, d), "lang")


@query
def accuracy_adjusted(s, d):
    """The same without abbreviations and foreign words."""
    return accuracy(judged_text(s, d).filter("special is null"))


@query
def accuracy_gate(s, d):
    """Whether accuracy reaches 99 percent, and whether it is above the 70 to 90 percent called insufficient: end to end, and on
    given words."""
    rows = accuracy(judged_text(s, d)).select(F.lit("running text").alias("task"), "basis_points").unionByName(accuracy(judged_words(s, d)).select(F.lit("given words").alias("task"), "basis_points"))
    return rows.select("task", "basis_points", (F.col("basis_points") >= 9900).alias("target"), (F.col("basis_points") > 9000).alias("above_usual"))


@query
def error_taxonomy(s, d):
    """Word tokens of running text by cause; the causes other than correct add up to the incorrect ones."""
    return judged_text(s, d).groupBy("cause").agg(F.sum("tokens").alias("tokens"), F.countDistinct("word").alias("forms"))


@query
def error_forms(s, d):
    """The words behind each cause."""
    return judged_text(s, d).filter("cause <> 'correct'").groupBy("cause", "word").agg(F.sum("tokens").alias("tokens"))


@query
def accuracy_slices(s, d):
    """Accuracy on running text by quality label, language and source, and all combinations."""
    docs = un.make_units(mo.test(s, d)).select("doc_id", "lang", "raw")
    facts = mo.test(s, d).select("doc_id", "source").join(table(s, d, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality")), "doc_id", "left")
    right = F.size(F.filter("words", lambda x: x["cause"] == "correct"))
    per = judged_units(s, d).select("lang", "raw", F.size("words").cast("long").alias("n"), right.cast("long").alias("right"))
    j = docs.join(per, ["lang", "raw"]).groupBy("doc_id", "lang").agg(F.sum("n").alias("n"), F.sum("right").alias("right")).join(facts, "doc_id")
    c = j.select(F.coalesce(F.col("quality").cast("string"), F.lit("none")).alias("quality"), "lang", "source", "n", "right").cube("quality", "lang", "source")
    g = c.agg(F.sum("n").alias("n"), F.sum("right").alias("correct"), F.grouping_id().cast("long").alias("level"))
    return g.select("quality", "lang", "source", "level", "n", "correct", F.floor(F.col("correct") * 10000 / F.col("n")).alias("basis_points"))


def _f1(tp, found, true) -> Column:
    return F.when(F.col(found) + F.col(true) > 0, F.floor(F.col(tp) * 20000 / (F.col(found) + F.col(true)))).alias("f1_basis_points")


@query
def boundary_f1(s, d):
    """Word boundaries of free grouping on the true syllables against the spaces."""
    g = co.group_free(rom._gaps(s, d)).filter("from_syl > 0").select("raw", F.col("from_syl").alias("i"), F.lit(1).alias("f"))
    w = rom.test_sentences(s, d).select("raw", F.posexplode(F.split("raw", " ")).alias("k", "w")).withColumn("m", F.size(la.syllables(F.col("w"))))
    t = w.withColumn("i", F.sum("m").over(W.partitionBy("raw").orderBy("k")) - F.col("m")).filter("i > 0").select("raw", F.col("i").cast("int").alias("i"), F.lit(1).alias("t"))
    x = g.join(t, ["raw", "i"], "full").agg(F.count(F.when(F.col("f").isNotNull() & F.col("t").isNotNull(), 1)).alias("tp"), F.count("f").alias("found"), F.count("t").alias("true"))
    return x.select("tp", "found", "true", _f1("tp", "found", "true"))


@query
def boundary_f1_running(s, d):
    """Syllable and word boundaries inside unspaced pieces, found end to end, against the truth."""
    true = stored_units(s, d).select("unspaced", F.split("raw", " ").alias("ws"))
    true = true.select("unspaced", inner(rom.begins("ws")).alias("tw"), inner(rom.begins(F.flatten(F.transform("ws", la.syllables)))).alias("ts"))
    flat = F.split(F.array_join("syls", "-"), "-")
    found = rom.stored_words(s, d).select(F.col("raw").alias("unspaced"), inner(rom.begins("words")).alias("fw"), inner(rom.begins(flat)).alias("fs"))
    j = true.join(found, "unspaced")
    pair = lambda kind, f, t: F.struct(F.lit(kind).alias("kind"), F.size(F.array_intersect(f, t)).alias("tp"), F.size(f).alias("found"), F.size(t).alias("true"))
    each = j.select(F.explode(F.array(pair("word", "fw", "tw"), pair("syllable", "fs", "ts"))).alias("x")).select("x.*")
    x = each.groupBy("kind").agg(*(F.sum(c).cast("long").alias(c) for c in ("tp", "found", "true")))
    return x.select("kind", "tp", "found", "true", _f1("tp", "found", "true"))


def inner(at: Column) -> Column:
    """The places inside a unit."""
    return F.slice(at, F.lit(2), F.size(at) - 2)


stored_cascade = rom.stored_cascade


@query
def linking_by_boundary(s, d):
    """Neighbouring held-out words read as one word and as two: syllables before the joint that link to the next one."""
    ws = un.chunk_rows(mo.test(s, d)).select("lang", F.split("raw", " ").alias("ws")).filter(F.size("ws") > 1)
    pair = ws.select("lang", F.explode(F.transform(F.sequence(F.lit(1), F.size("ws") - 1), lambda i: F.struct(F.get("ws", i - 1).alias("a"), F.get("ws", i).alias("b")))).alias("p")).select("lang", "p.*").distinct()
    x = pair.select("lang", la.syllables(F.col("a")).alias("sa"), F.get(la.syllables(F.col("b")), 0).alias("first"))
    base = x.select("lang", F.when(F.size("sa") > 1, F.element_at("sa", -2)).otherwise(F.lit(la.EDGE)).alias("prev"), F.element_at("sa", -1).alias("cur"), "first")
    both = base.select("lang", "prev", "cur", F.explode(F.array(F.struct(F.lit("one word").alias("reading"), F.col("first").alias("nxt")), F.struct(F.lit("two words").alias("reading"), F.lit(la.EDGE).alias("nxt")))).alias("r")).select("lang", "prev", "cur", "r.*")
    both = both.groupBy("lang", "reading", "prev", "cur", "nxt").agg(F.count("*").alias("n"))
    j = pr.decode(both, mo.contexts(s, d)).withColumn("pron", la.gold(F.col("prev"), F.col("cur"), F.col("nxt"), F.col("lang")))
    link = lambda c: F.col(c).rlike(r"\+[ptkNsf]a1$")
    some = lambda c: F.sum(F.when(c, F.col("n")).otherwise(0)).cast("long")
    return j.groupBy("lang", "reading").agg(F.sum("n").alias("pairs"), some(link("pron")).alias("links"), some(link("pred")).alias("predicted"), some(link("pron") & link("pred")).alias("both"))


# Names


@query
def accuracy_names(s, d):
    """Names without their spaces, romanised end to end in the layout of their kind."""
    return accuracy(rom.transcribe_names(s, d).withColumn("tokens", F.lit(1).cast("long")), "kind")


@query
def accuracy_names_given(s, d):
    """Names whose words and syllables are given."""
    j = rom._given_names(s, d, mo.contexts(s, d), False).join(rom.name_truth(s, d), ["kind", "raw"])
    return accuracy(j.withColumn("tokens", F.lit(1).cast("long")), "kind")


def bare(c: str) -> Column:
    return F.translate(c, " -", "")


@query
def retest_delta(s, d):
    """Names end to end before (running text) and after (names added to training, one-word mode), by letters alone both times:
    fixed, still wrong, still right, broken."""
    truth = rom.name_truth(s, d).select("kind", "raw", bare("gold").alias("gold"))
    a = rom.name_spelling(s, d, mo.contexts(s, d), False).select("kind", "raw", bare("pred").alias("a"))
    b = rom.name_spelling(s, d, rom._more_ctx(s, d), True).select("kind", "raw", bare("pred").alias("b"))
    x = truth.join(a, ["kind", "raw"]).join(b, ["kind", "raw"]).select("kind", (F.col("a") == F.col("gold")).alias("a"), (F.col("b") == F.col("gold")).alias("b"))
    out = F.when(~F.col("a") & F.col("b"), "fixed").when(~F.col("a"), "still wrong").when(F.col("b"), "still right").otherwise("broken")
    return x.groupBy("kind", out.alias("outcome")).agg(F.count("*").alias("names"))


# Sizes, published numbers, identity of the model


@query
def corpus_sizes(s, d):
    w = mo.train_types(s, d)
    syl = w.select("n", F.explode("syls").alias("form"))
    parts = [("words", w.agg(F.sum("n").alias("n"))), ("word types", w.agg(F.count("*").alias("n"))), ("syllables", syl.agg(F.sum("n").alias("n"))), ("forms", syl.agg(F.countDistinct("form").alias("n"))), ("patterns", mo.patterns(s, d).agg(F.count("*").alias("n"))), ("exceptions", mo.exceptions(s, d).agg(F.count("*").alias("n")))]
    out = None
    for name, x in parts:
        row = x.select(F.lit(name).alias("name"), "n")
        out = row if out is None else out.unionByName(row)
    return out


#: The published counts (count, total, percent in hundredths), for the test of `hundredths`.
PUBLISHED = ((18311, 18388, 9958), (77, 18388, 42), (935, 990, 9444), (55, 990, 556), (18311, 18316, 9997), (961, 990, 9707), (29, 990, 293))


def hundredths(count: Column, total: Column) -> Column:
    """A share as percent in hundredths, halves up, in whole numbers; null without a total."""
    return F.when(total > 0, F.floor((count * 20000 + total) / (total * 2))).cast("long")


@query
def published_arithmetic(s, d):
    """The arithmetic of the published percentages on given counts: each user's clicks among all events of the user, rounded in
    whole numbers and as a fraction."""
    e = table(s, d, "events", "user_id", "event_type").groupBy("user_id").agg(F.count(F.when(F.col("event_type") == "click", 1)).alias("count"), F.count("*").alias("total"))
    told = F.round(F.col("count") * F.lit(10000.0) / F.col("total")).cast("long")
    x = e.select("user_id", "count", "total", told.alias("hundredths"), hundredths(F.col("count"), F.col("total")).alias("computed"))
    return x.withColumn("matches", F.col("hundredths") == F.col("computed"))


@query
def bayes_order(s, d):
    """Training words that share a sound, ranked by posterior and by prior times likelihood: how many stand elsewhere."""
    w = rom._word_prons(mo.aligned_train(s, d)).join(mo.train_words(s, d), ["word", "lang"]).groupBy("word", "pron").agg(F.sum("n").alias("n"))
    word = W.partitionBy("word")
    sound = W.partitionBy("pron")
    total = mo.train_words(s, d).agg(F.sum("n").alias("t")).select("t").scalar()
    x = w.select("pron", "word", "n", F.sum("n").over(word).alias("nw"), F.sum("n").over(sound).alias("np"), total.alias("t"))
    posterior = ng.micro(F.col("n") / F.col("np"))
    product = ng.micro(F.col("nw") / F.col("t")) + ng.micro(F.col("n") / F.col("nw"))
    # Costs are rounded to micro-nats, so products of equal counts may differ by 2 of them; 10 is the least step that tells.
    ranked = x.select("pron", F.rank().over(sound.orderBy(F.floor((posterior + 5) / 10))).alias("a"), F.rank().over(sound.orderBy(F.floor((product - F.min(product - posterior).over(sound) + 5) / 10))).alias("b"))
    per = ranked.groupBy("pron").agg(F.count("*").alias("words"), one(F.col("a") != F.col("b")).alias("moved"))
    return per.groupBy("words").agg(F.count("*").alias("prons"), F.sum("moved").alias("moved"))
