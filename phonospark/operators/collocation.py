"""Collocation strength of syllable pairs and grouping of syllables into words."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .units import dealt

DELTA, TAU, CAP = 0.5, 0.0, 3_000_000
MAX_SYLLABLES = 8


def pair_counts(sents: DataFrame) -> DataFrame:
    """(x, y, n_adj, n_skip): next to each other, and with exactly one syllable between; one pass, no self-join."""
    s = F.col("syls")
    near = F.transform(F.sequence(F.lit(1), F.size(s) - 1), lambda i: F.struct(F.get(s, i - 1).alias("x"), F.get(s, i).alias("y"), F.lit(1).alias("d")))
    far = F.transform(F.sequence(F.lit(2), F.size(s) - 1), lambda i: F.struct(F.get(s, i - 2).alias("x"), F.get(s, i).alias("y"), F.lit(2).alias("d")))
    none = F.array().cast("array<struct<x:string,y:string,d:int>>")
    pairs = F.concat(F.when(F.size(s) > 1, near).otherwise(none), F.when(F.size(s) > 2, far).otherwise(none))
    rows = sents.select("n", F.explode(pairs).alias("p"))
    return rows.groupBy("p.x", "p.y").agg(F.sum(F.when(F.col("p.d") == 1, F.col("n")).otherwise(0)).alias("n_adj"), F.sum(F.when(F.col("p.d") == 2, F.col("n")).otherwise(0)).alias("n_skip"))


def _micro(r: Column) -> Column:
    return F.round(F.log(r) * 1_000_000).cast("long")


def strength(zero: str = "add_delta", delta: float = DELTA) -> Column:
    """Micro-nat log ratio of adjacent to one-apart counts. zero: add_delta, strict (null without both) or floor (capped)."""
    a, s = F.col("n_adj"), F.col("n_skip")
    if zero == "add_delta":
        return _micro((a + F.lit(delta)) / (s + F.lit(delta)))
    both = (a > 0) & (s > 0)
    raw = F.when(both, _micro(a / F.when(s > 0, s)))
    if zero == "strict":
        return raw
    return F.when(both, F.greatest(F.lit(-CAP), F.least(F.lit(CAP), raw))).when(a > 0, F.lit(CAP)).when(s > 0, F.lit(-CAP)).otherwise(F.lit(0)).cast("long")


def strengths(sents: DataFrame, zero: str = "add_delta", delta: float = DELTA) -> DataFrame:
    return pair_counts(sents).select("x", "y", "n_adj", "n_skip", strength(zero, delta).alias("strength"))


def gaps(sents: DataFrame, coll: DataFrame, tau: float = TAU) -> DataFrame:
    """(raw, i, form, gain): every syllable with the strength of the gap before it (null for the first)."""
    each = sents.select("raw", "syls", F.posexplode("syls").alias("i", "form")).withColumn("x", F.when(F.col("i") > 0, F.get("syls", F.col("i") - 1)))
    pair = coll.select("x", F.col("y").alias("form"), "strength")
    gain = F.when(F.col("i") > 0, F.coalesce("strength", F.lit(0)) - F.lit(round(tau * 1_000_000)))
    return each.join(pair, ["x", "form"], "left").select("raw", "i", "form", gain.alias("gain"))


def group_free(gap_table: DataFrame) -> DataFrame:
    """(raw, word_no, word, from_syl, n_syl, strength): the best grouping without a lexicon joins a gap iff its gain is positive."""
    w = W.partitionBy("raw").orderBy("i")
    cut = F.when(F.coalesce(F.col("gain"), F.lit(0)) <= 0, 1).otherwise(0)
    marked = gap_table.withColumn("word_no", F.sum(cut).over(w)).withColumn("inner", F.when(F.col("gain") > 0, F.col("gain")).otherwise(0))
    return marked.groupBy("raw", "word_no").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("i", "form"))), lambda s: s["form"]), "").alias("word"), F.min("i").alias("from_syl"), F.count("*").alias("n_syl"), F.sum("inner").alias("strength"))


def spans(gap_table: DataFrame, most: int = MAX_SYLLABLES) -> DataFrame:
    """(raw, i, j, word, strength): candidate words of up to `most` syllables; strength is the sum over inner pairs."""
    per = dealt(gap_table, "raw").groupBy("raw").agg(F.array_sort(F.collect_list(F.struct("i", "form", "gain"))).alias("g"))
    n = F.size("g")
    each = F.flatten(F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.transform(F.sequence(i, F.least(n - 1, i + most - 1)), lambda j: F.struct(i.alias("i"), (j + 1).alias("j"), F.slice("g", i + 1, j - i + 1).alias("p")))))
    x = per.select("raw", F.explode(each).alias("x")).select("raw", "x.*")
    total = F.aggregate(F.slice("p", F.lit(2), F.greatest(F.size("p") - 1, F.lit(0))), F.lit(0).cast("long"), lambda a, s: a + s["gain"])
    return x.select("raw", "i", "j", F.array_join(F.transform("p", lambda s: s["form"]), "").alias("word"), total.alias("strength"))


def group_lexicon(gap_table: DataFrame, lexicon: DataFrame, user: DataFrame | None = None, bonus: int = 10_000_000) -> DataFrame:
    """(raw, strength, words, syls): words must be in the lexicon, the user dictionary (worth a bonus) or be one syllable.

    Largest total; ties by the words in order. syls holds the syllables of each word. Candidate words of a sequence meet in
    one row, by the syllable where they end, and a fold keeps the best grouping of every prefix.
    """
    lex = lexicon.select("word", F.lit(0).cast("long").alias("extra"))
    if user is not None:
        lex = lex.unionByName(user.select("word", F.lit(bonus).cast("long").alias("extra"))).groupBy("word").agg(F.max("extra").alias("extra"))
    cand = spans(gap_table).join(lex, "word", "left").filter((F.col("j") - F.col("i") == 1) | F.col("extra").isNotNull())
    own = F.struct("i", "word", (F.col("strength") + F.coalesce("extra", F.lit(0))).alias("s"))
    ends = dealt(cand, "raw").groupBy("raw", "j").agg(F.collect_list(own).alias("c")).groupBy("raw").agg(F.array_sort(F.collect_list(F.struct("j", "c"))).alias("ends"))
    none = F.struct(F.lit(0).cast("long").alias("less"), F.lit("").alias("words"), F.array().cast("array<int>").alias("cuts"))

    def step(acc, x):
        old = lambda c: F.get(acc, c["i"])
        text = lambda c: F.when(c["i"] == 0, c["word"]).otherwise(F.concat(old(c)["words"], F.lit(" "), c["word"]))
        longer = F.transform(x["c"], lambda c: F.struct((old(c)["less"] - c["s"]).alias("less"), text(c).alias("words"), F.concat(old(c)["cuts"], F.array(c["i"])).alias("cuts")))
        return F.concat(acc, F.array(F.array_min(longer)))

    best = ends.select("raw", F.aggregate("ends", F.array(none), step, lambda acc: F.element_at(acc, -1)).alias("b"), F.size("ends").alias("n"))
    forms = gap_table.groupBy("raw").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "form"))), lambda g: g["form"]).alias("f"))
    cut = F.concat(F.col("b.cuts"), F.array("n"))
    syls = F.transform(F.col("b.cuts"), lambda c, k: F.slice("f", c + 1, F.get(cut, k + 1) - c))
    return best.join(forms, "raw").select("raw", (-F.col("b.less")).alias("strength"), F.split("b.words", " ").alias("words"), syls.alias("syls"))


def ranked_groupings(gap_table: DataFrame, most: int) -> DataFrame:
    """(raw, place, words, strength): the `most` strongest groupings of each sequence, whatever its length; ties by the words.

    A fold over the syllables keeps the best `most` prefixes: groupings of one prefix keep their order under any continuation.
    """
    per = dealt(gap_table, "raw").groupBy("raw").agg(F.array_sort(F.collect_list(F.struct("i", "form", "gain"))).alias("g"))
    first = F.array(F.struct(F.lit(0).cast("long").alias("less"), F.get("g", 0)["form"].alias("words")))

    def step(acc, s):
        split = F.transform(acc, lambda p: F.struct(p["less"].alias("less"), F.concat(p["words"], F.lit(" "), s["form"]).alias("words")))
        joined = F.transform(acc, lambda p: F.struct((p["less"] - s["gain"]).alias("less"), F.concat(p["words"], s["form"]).alias("words")))
        return F.slice(F.array_sort(F.concat(split, joined)), 1, most)

    fold = F.aggregate(F.slice("g", F.lit(2), F.greatest(F.size("g") - 1, F.lit(0))), first, step)
    out = per.select("raw", F.posexplode(fold).alias("k", "x"))
    return out.select("raw", (F.col("k") + 1).alias("place"), F.col("x.words").alias("words"), (-F.col("x.less")).alias("strength"))


def groupings(gap_table: DataFrame, most: int = 10) -> DataFrame:
    """(raw, mask, words, strength): every grouping of sequences of up to `most` syllables; bit k joins gap k."""
    per = dealt(gap_table, "raw").groupBy("raw").agg(F.array_sort(F.collect_list(F.struct("i", "form", "gain"))).alias("g")).filter(F.size("g") <= most)
    masks = F.explode(F.sequence(F.lit(0), F.pow(F.lit(2), F.size("g") - 1).cast("int") - 1))
    x = per.select("raw", "g", masks.alias("mask"))
    on = lambda i: F.col("mask").bitwiseAND(F.pow(F.lit(2), i - 1).cast("int")) > 0
    words = F.aggregate("g", F.lit(""), lambda a, s: F.when(s["i"] == 0, s["form"]).when(on(s["i"]), F.concat(a, s["form"])).otherwise(F.concat(a, F.lit(" "), s["form"])))
    total = F.aggregate("g", F.lit(0).cast("long"), lambda a, s: a + F.when((s["i"] > 0) & on(s["i"]), s["gain"]).otherwise(F.lit(0)))
    return x.select("raw", "mask", words.alias("words"), total.alias("strength"))
