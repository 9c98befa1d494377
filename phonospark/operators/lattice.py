"""Syllable lattices and their decoding.

Candidate syllables are substrings whose class string is a pattern (an equi-join, not a regular expression each) or whose
form is an exception; a single character is a fallback edge, so every unit has a path. Edges stay in one row of a unit.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import latin as la
from . import ngrams, paths
from .units import dealt

MIN_COUNT = 5


def patterns(words: DataFrame, min_count: int = MIN_COUNT) -> DataFrame:
    """(cls, n): class strings of syllables with a vowel, at least min_count times. words: (n, syls)."""
    w = words.select("n", F.explode("syls").alias("form"))
    return w.filter(~la.vowelless(F.col("form"))).groupBy(la.classes(F.col("form")).alias("cls")).agg(F.sum("n").alias("n")).filter(F.col("n") >= min_count)


def exceptions(words: DataFrame) -> DataFrame:
    """(form, n): forms without a vowel. words: (n, syls)."""
    w = words.select("n", F.explode("syls").alias("form"))
    return w.filter(la.vowelless(F.col("form"))).groupBy("form").agg(F.sum("n").alias("n"))


def substrings(strings: DataFrame, longest: int = la.LONGEST) -> DataFrame:
    """(unit, b, e, form): all substrings of up to `longest` characters."""
    n = F.length("unit")
    each = F.flatten(F.transform(F.sequence(F.lit(0), n - 1), lambda b: F.transform(F.sequence(F.lit(1), F.least(F.lit(longest), n - b)), lambda k: F.struct(b.alias("b"), (b + k).alias("e"), F.substring("unit", b + 1, k).alias("form")))))
    return strings.filter(n > 0).select("unit", F.explode(each).alias("x")).select("unit", "x.*")


def edges(strings: DataFrame, pats: DataFrame, excs: DataFrame) -> DataFrame:
    """(unit, b, e, form, kind): kind is pattern, exception or fallback.

    Class strings have two letters and at most LONGEST places, so there are under 2 ** (LONGEST + 1) patterns to broadcast.
    """
    sub = substrings(dealt(strings)).withColumn("cls", la.classes(F.col("form")))
    p = F.broadcast(pats.filter(F.length("cls") <= la.LONGEST).select("cls", F.lit(True).alias("_p")))
    x = excs.select("form", F.lit(True).alias("_x"))
    kind = F.when(F.col("_x").isNotNull(), "exception").when(F.col("_p").isNotNull(), "pattern").when(F.length("form") == 1, "fallback")
    return sub.join(p, "cls", "left").join(x, "form", "left").select("unit", "b", "e", "form", kind.alias("kind")).filter("kind is not null")


def rows(edge_table: DataFrame) -> DataFrame:
    """(unit, edges): the lattice of a unit in one row, sorted."""
    return dealt(edge_table, "unit").groupBy("unit").agg(F.array_sort(F.collect_list(F.struct("b", "e", "form", (F.col("kind") == "fallback").alias("odd")))).alias("edges"))


def path_counts(lattice: DataFrame) -> DataFrame:
    """(unit, n_edges, n_paths): paths counted by a fold over the sorted edges."""
    start = F.transform(F.sequence(F.lit(0), F.length("unit")), lambda i: F.when(i == 0, F.lit(1).cast("double")).otherwise(F.lit(0).cast("double")))
    fold = F.aggregate("edges", start, lambda acc, x: F.transform(acc, lambda v, i: F.when(i == x["e"], v + F.get(acc, x["b"])).otherwise(v)))
    return lattice.select("unit", F.size("edges").cast("long").alias("n_edges"), F.element_at(fold, -1).alias("n_paths"))


def statistics(edge_table: DataFrame, model: ngrams.WittenBell, order: int) -> DataFrame:
    """(unit, n, edges, pairs, triples, totals): each lattice in one row with what the model has seen of its n-grams.

    A bigram is asked for only where both syllables were seen, a trigram only where both its bigrams were; the model is joined,
    never broadcast, and only what it has comes back.
    """
    with_counts = edge_table.join(model.forms(), "form", "left")
    own = F.struct("b", "e", "form", (F.col("kind") == "fallback").alias("odd"), "n1", "n2", "t2")
    lattice = dealt(with_counts, "unit").groupBy("unit").agg(F.array_sort(F.collect_list(own)).alias("edges")).withColumn("n", F.length("unit"))
    asked = lattice.mapInArrow(paths.pair_requests, "unit string, x string, y string")
    pairs = asked.join(model.pairs(), ["x", "y"]).groupBy("unit").agg(F.collect_list(F.struct("x", "y", "n", "n3", "t3")).alias("pairs"))
    out = lattice.join(pairs, "unit", "left")
    if order == 3:
        wanted = out.mapInArrow(paths.triple_requests, "unit string, h1 string, h2 string, w string")
        triples = wanted.join(model.tri, ["h1", "h2", "w"]).groupBy("unit").agg(F.collect_list(F.struct("h1", "h2", "w", "n")).alias("triples"))
        out = out.join(triples, "unit", "left")
    return out.withColumn("totals", model.totals())


def decode(edge_table: DataFrame, model: ngrams.WittenBell, order: int = 3, best: int = 1) -> DataFrame:
    """(unit, place, cost, syls): the `best` cheapest paths of each unit; ties by the path itself."""
    return statistics(edge_table, model, order).mapInArrow(paths.decoder(order, best), paths.RESULT)


def viterbi(edge_table: DataFrame, model: ngrams.WittenBell, order: int = 3) -> DataFrame:
    """(unit, cost, syls): the cheapest path of each unit; ties by the path itself."""
    return decode(edge_table, model, order).select("unit", "cost", "syls")


def viterbi_native(edge_table: DataFrame, model: ngrams.WittenBell) -> DataFrame:
    """The same by built-in functions only, for the bigram level: priced arcs of a unit in one row, folded over positions.

    An array holds the best (cost, path) that ends with each edge; arcs come by the place where their second edge starts. The
    fold looks at all arcs of a place for each of its edges, so it is meant for short units (words).
    """
    e = rows(edge_table).select("unit", F.length("unit").alias("n"), F.posexplode("edges").alias("k", "x")).select("unit", "n", "k", "x.*")
    left = e.select("unit", F.col("k").alias("i"), F.col("e").alias("b"), F.col("form").alias("h2"))
    ends = e.select("unit", "n").distinct().select("unit", "n", F.lit(-2).alias("k"), F.col("n").alias("b"), (F.col("n") + 1).alias("e"), F.lit(la.END).alias("form"), F.lit(False).alias("odd"))
    right = e.select("unit", "n", "k", "b", "e", "form", "odd").unionByName(ends)
    arcs = right.join(left, ["unit", "b"], "left").select("unit", "n", F.coalesce("i", F.lit(-1)).alias("i"), "k", "b", F.coalesce("h2", F.lit(la.START)).alias("h2"), F.col("form").alias("w"), "odd")
    grams = arcs.select(F.lit(la.START).alias("h1"), "h2", "w").distinct()
    priced = arcs.join(model.price(grams, 2).drop("h1"), ["h2", "w"])
    cost = F.col("cost") + F.when(F.col("odd"), F.lit(la.UNKNOWN_COST)).otherwise(F.lit(0))
    into = priced.groupBy("unit", "b", "k", "w").agg(F.collect_list(F.struct("i", cost.alias("cost"))).alias("arcs"))
    per = into.groupBy("unit").agg(F.array_sort(F.collect_list(F.struct("b", "k", "w", "arcs"))).alias("steps"))
    start = F.struct(F.lit(-1).alias("k"), F.lit(0).cast("long").alias("cost"), F.lit("").alias("path"))

    def step(acc, x):
        came = lambda a: F.get(F.filter(acc, lambda s: s["k"] == a["i"]), 0)
        path = lambda old: F.when(x["k"] == -2, old["path"]).when(old["path"] == "", x["w"]).otherwise(F.concat(old["path"], F.lit(" "), x["w"]))
        new = F.array_min(F.transform(x["arcs"], lambda a: F.struct((came(a)["cost"] + a["cost"]).alias("cost"), path(came(a)).alias("path"))))
        return F.concat(acc, F.array(F.struct(x["k"].alias("k"), new["cost"].alias("cost"), new["path"].alias("path"))))

    fold = F.aggregate("steps", F.array(start), step, lambda acc: F.element_at(F.filter(acc, lambda s: s["k"] == -2), 1))
    return per.select("unit", fold.alias("b")).select("unit", F.col("b.cost").alias("cost"), F.split("b.path", " ").alias("syls"))


def segmentations(edge_table: DataFrame) -> DataFrame:
    """(unit, syls): every path of every unit (small units; the count is exponential in the length), by a fold over positions."""
    empty = F.array().cast("array<string>")
    start = F.transform(F.sequence(F.lit(0), F.length("unit")), lambda i: F.when(i == 0, F.array(F.lit(""))).otherwise(empty))
    longer = lambda acc, x: F.transform(F.get(acc, x["b"]), lambda p: F.when(p == "", x["form"]).otherwise(F.concat(p, F.lit(" "), x["form"])))
    fold = F.aggregate("edges", start, lambda acc, x: F.transform(acc, lambda v, i: F.when(i == x["e"], F.concat(v, longer(acc, x))).otherwise(v)))
    return rows(edge_table).select("unit", F.explode(F.element_at(fold, -1)).alias("p")).select("unit", F.split("p", " ").alias("syls"))
