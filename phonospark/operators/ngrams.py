"""Syllable n-gram counts and smoothed models. Costs are micro-nats, so sums do not depend on order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import latin as la


def padded(syls: Column) -> Column:
    """Two start marks, the syllables, one end mark."""
    return F.concat(F.array(F.lit(la.START), F.lit(la.START)), syls, F.array(F.lit(la.END)))


def counts(sents: DataFrame, order: int) -> DataFrame:
    """(h1, h2, w, n) for order 3, (h2, w, n) for 2, (w, n) for 1; sents: syls, n. One explode, partial counts first."""
    names = ["h1", "h2", "w"][3 - order :]
    gram = F.transform(F.sequence(F.lit(2), F.size("a") - 1), lambda i: F.struct(*(F.get("a", i - (len(names) - 1 - k)).alias(c) for k, c in enumerate(names))))
    return sents.select(padded(F.col("syls")).alias("a"), "n").select(F.explode(gram).alias("g"), "n").groupBy(*(F.col(f"g.{c}").alias(c) for c in names)).agg(F.sum("n").alias("n"))


def merge(a: DataFrame, b: DataFrame) -> DataFrame:
    """Counts of two corpora together; history statistics are derived again from the result."""
    keys = [c for c in a.columns if c != "n"]
    return a.unionByName(b).groupBy(*keys).agg(F.sum("n").alias("n"))


def micro(p: Column) -> Column:
    return F.round(-F.log(p) * 1_000_000).cast("long")


class WittenBell:
    """Interpolated Witten-Bell model: each level mixes observed counts with the level below by the number of followers.

    The text is counted once, as trigrams; the shorter n-grams are sums of these (every position has all three). Nothing runs
    while a plan is built: the few totals are scalar subqueries.
    """

    def __init__(self, sents: DataFrame | None = None, keep=None):
        """keep: (name, function that makes a table) -> the table, for tables that are to be written and read again."""
        keep = keep or (lambda name, build: build())
        self.tri = keep("trigrams", lambda: counts(sents, 3))
        self.bi = keep("bigrams", lambda: self.tri.groupBy("h2", "w").agg(F.sum("n").alias("n")))
        self.uni = keep("unigrams", lambda: self.bi.groupBy("w").agg(F.sum("n").alias("n")))
        self.bi_hist = self.bi.groupBy("h2").agg(F.sum("n").alias("n2"), F.count("*").alias("t2"))
        self.tri_hist = self.tri.groupBy("h1", "h2").agg(F.sum("n").alias("n3"), F.count("*").alias("t3"))

    def totals(self) -> Column:
        """One struct: v forms, n tokens, and the counts of the start and end marks, which every sentence has."""
        t = self.uni.agg(F.count("*").alias("v"), F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.max(F.when(F.col("w") == la.END, F.col("n"))).alias("end_n"))
        s = self.bi.filter(F.col("h2") == la.START).agg(F.sum("n").alias("start_n"), F.count("*").alias("start_t"))
        return t.select(F.struct("v", "n", "end_n", s.select("start_n").scalar().alias("start_n"), s.select("start_t").scalar().alias("start_t"))).scalar()

    def _with_totals(self, grams: DataFrame) -> DataFrame:
        t = self.uni.agg(F.count("*").alias("v"), F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
        return grams.withColumn("_t", t.select(F.struct("v", "n")).scalar())

    @staticmethod
    def _p1(n: Column) -> Column:
        v, total = F.col("_t.v"), F.col("_t.n")
        p0 = F.lit(1.0) / (v + 1)
        return F.when(total > 0, (n + v.cast("double") * p0) / (total + v).cast("double")).otherwise(p0)

    def unigrams(self) -> DataFrame:
        return self._with_totals(self.uni).select("w", "n", micro(self._p1(F.col("n"))).alias("cost"))

    def forms(self) -> DataFrame:
        """(form, n1, n2, t2): count as a token, and count and followers as a history."""
        h = self.bi_hist.select(F.col("h2").alias("form"), "n2", "t2")
        return self.uni.select(F.col("w").alias("form"), F.col("n").alias("n1")).join(h, "form", "left")

    def pairs(self) -> DataFrame:
        """(x, y, n, n3, t3): every seen bigram with its count, and its count and followers as a history."""
        h = self.tri_hist.select(F.col("h1").alias("x"), F.col("h2").alias("y"), "n3", "t3")
        return self.bi.select(F.col("h2").alias("x"), F.col("w").alias("y"), "n").join(h, ["x", "y"], "left")

    def _joined(self, grams: DataFrame, order: int) -> DataFrame:
        out = self._with_totals(grams).join(self.uni.select("w", F.col("n").alias("_n1")), "w", "left")
        if order >= 2:
            out = out.join(self.bi.select("h2", "w", F.col("n").alias("_n2")), ["h2", "w"], "left").join(self.bi_hist, "h2", "left")
        if order >= 3:
            out = out.join(self.tri.select("h1", "h2", "w", F.col("n").alias("_n3")), ["h1", "h2", "w"], "left").join(self.tri_hist, ["h1", "h2"], "left")
        return out

    def price(self, grams: DataFrame, order: int = 3) -> DataFrame:
        """grams (h1, h2, w and more) with cost: unseen parts fall through to the level below."""
        return self.prices(grams, {"cost": order})

    def prices(self, grams: DataFrame, orders: dict[str, int]) -> DataFrame:
        """grams with one cost column for every order asked for; the joins are shared."""
        top = max(orders.values())
        p = {1: self._p1(F.coalesce("_n1", F.lit(0)))}
        if top >= 2:
            p[2] = F.when(F.col("n2").isNull(), p[1]).otherwise((F.coalesce("_n2", F.lit(0)) + F.col("t2") * p[1]) / (F.col("n2") + F.col("t2")))
        if top >= 3:
            p[3] = F.when(F.col("n3").isNull(), p[2]).otherwise((F.coalesce("_n3", F.lit(0)) + F.col("t3") * p[2]) / (F.col("n3") + F.col("t3")))
        return self._joined(grams, top).select(*grams.columns, *(micro(p[k]).alias(c) for c, k in orders.items()))

    def variants(self, grams: DataFrame) -> DataFrame:
        """grams with the cost under every estimate (null where it gives none): interpolated of three orders, back-off (seen by
        n/(N+T), unseen by the reserved mass times the level below, not renormalised), maximum likelihood and add-one."""
        p1 = self._p1(F.coalesce("_n1", F.lit(0)))
        i2 = F.when(F.col("n2").isNull(), p1).otherwise((F.coalesce("_n2", F.lit(0)) + F.col("t2") * p1) / (F.col("n2") + F.col("t2")))
        i3 = F.when(F.col("n3").isNull(), i2).otherwise((F.coalesce("_n3", F.lit(0)) + F.col("t3") * i2) / (F.col("n3") + F.col("t3")))
        b2 = F.when(F.col("n2").isNull(), p1).when(F.col("_n2").isNotNull(), F.col("_n2") / (F.col("n2") + F.col("t2"))).otherwise(F.col("t2") / (F.col("n2") + F.col("t2")) * p1)
        b3 = F.when(F.col("n3").isNull(), b2).when(F.col("_n3").isNotNull(), F.col("_n3") / (F.col("n3") + F.col("t3"))).otherwise(F.col("t3") / (F.col("n3") + F.col("t3")) * b2)
        mle = F.when(F.col("_n3") > 0, F.col("_n3") / F.col("n3"))
        add1 = (F.coalesce("_n3", F.lit(0)) + F.lit(1.0)) / (F.coalesce("n3", F.lit(0)) + (F.col("_t.v") + 1).cast("double"))
        kinds = {"wb3": i3, "wb2": i2, "wb1": p1, "wb_backoff": b3, "mle": mle, "add1": add1}
        return self._joined(grams, 3).select(*grams.columns, *(micro(p).alias(c) for c, p in kinds.items()))


VARIANTS = ("wb3", "wb2", "wb1", "wb_backoff", "mle", "add1")


def trigram_rows(sents: DataFrame) -> DataFrame:
    """(raw, n, h1, h2, w): one row per syllable of each sentence, end mark included."""
    gram = F.transform(F.sequence(F.lit(2), F.size("a") - 1), lambda i: F.struct(F.get("a", i - 2).alias("h1"), F.get("a", i - 1).alias("h2"), F.get("a", i).alias("w")))
    return sents.select("raw", "n", padded(F.col("syls")).alias("a")).select("raw", "n", F.explode(gram).alias("g")).select("raw", "n", "g.*")
