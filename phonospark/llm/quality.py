"""Quality classifier: document evidence combined with host and path posteriors by hierarchical empirical Bayes.

1. Features of every text (shares of character classes, word lengths, repetition) give a document probability by logistic
   regression, fitted on at most TRAIN_PER_CLASS labelled documents a class.
2. Grouped aggregation sums the evidence by path (host and path) and by host. Beta priors come from the data by the method
   of moments: hosts shrink toward the global mean, paths toward their host, the more the fewer documents they have.
3. A document's score is its own evidence, as a likelihood ratio, on top of its path's posterior without that document: sums
   and counts of its path and host leave it out, so evidence counts once. A lone document has its host's mean without it.

A class that meets its training cap is drawn more thinly than the other; the intercept is moved by the log of the ratio, so
that probabilities follow the mix of the labelled documents.

Edge cases: null and empty texts have zero features; null hosts and paths are groups of their own; without labels of both
classes every document probability is the share of good labels (0.5 without labels); repeated rows are each scored; extra
columns are ignored. Sums are taken over integers, so they do not depend on the order of rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Prefix, checkpoint_dir, flat, slices, table
from .toxicity import held_out

TRAIN_PER_CLASS = 3000
KEEP = 0.5
#: Posterior strengths are kept in this range, in documents.
STRENGTH = (2.0, 1000.0)
MICRO = 1_000_000
FEATURES = 14


def _class_of() -> np.ndarray:
    """Class of every byte: 0 other, 1 lower, 2 upper, 3 digit, 4 white space, 5 sentence signs, 6 marks, 7 non-ASCII."""
    out = np.zeros(256, np.uint8)
    for b in range(256):
        c = chr(b)
        out[b] = 7 if b > 127 else 1 if c.islower() else 2 if c.isupper() else 3 if c.isdigit() else 4 if c in " \t\n\r\x0b\x0c" else 5 if c in ".,;:?'\"-" else 6 if b > 32 else 0
    return out


def features(texts) -> np.ndarray:
    """One row of FEATURES numbers for every text of an Arrow column."""
    data, off = flat(texts)
    n = len(off) - 1
    size = np.diff(off).astype(np.float64)
    full = np.maximum(size, 1)
    cls = _class_of()[data]

    def total(flags: np.ndarray) -> np.ndarray:
        run = np.concatenate([[0], np.cumsum(flags, dtype=np.int64)])
        return (run[off[1:]] - run[off[:-1]]).astype(np.float64)

    count = [total(cls == k) for k in range(8)]
    letters = np.maximum(count[1] + count[2] + count[7], 1)
    space = cls == 4
    fresh = np.zeros(len(data) + 1, bool)
    fresh[off] = True
    begin = np.flatnonzero(~space & (np.concatenate([[True], space[:-1]]) | fresh[:-1]))
    end = np.flatnonzero(~space & (np.concatenate([space[1:], [True]]) | fresh[1:])) + 1
    doc = np.searchsorted(off, begin, side="right") - 1
    words = np.maximum(np.bincount(doc, minlength=n).astype(np.float64), 1)
    length = (end - begin).astype(np.float64)
    word = Prefix(data).span(begin, end) if len(begin) else np.zeros(0, np.uint64)
    again = np.concatenate([[False], (word[1:] == word[:-1]) & (doc[1:] == doc[:-1])]) if len(word) else np.zeros(0, bool)
    last = cls[end - 1] if len(end) else np.zeros(0, np.uint8)
    by = lambda x: np.bincount(doc, weights=x, minlength=n)
    mean = by(length) / words
    spread = np.sqrt(np.maximum(by(length * length) / words - mean * mean, 0))
    distinct = np.bincount(np.unique(np.rec.fromarrays([doc, word]))["f0"], minlength=n) if len(word) else np.zeros(n)
    share = lambda x: np.sqrt(x)
    cols = [np.log1p(size), share(count[2] / letters), share(count[3] / full), share(count[6] / full), share(count[5] / full), share(count[4] / full), share(count[7] / full), np.log1p(mean), np.log1p(spread), share(by(again) / words), distinct / words, share(by(last == 6) / words), share(by((length == 1) & (last == 6)) / words), np.log1p(words)]
    return np.where(size[:, None] > 0, np.column_stack(cols), 0.0)


def _expanded(x: np.ndarray) -> np.ndarray:
    """Features, their squares and products."""
    i, j = np.triu_indices(x.shape[1])
    return np.column_stack([x, x[:, i] * x[:, j], np.ones(len(x))])


class Model:
    """Standardised logistic regression over expanded features; or a constant."""

    def __init__(self, x: np.ndarray, y: np.ndarray, ridge: float = 1.0, share: float | None = None):
        """share: share of good labels among all that could be learned from, where the rows are a sample by class."""
        self.constant = (float(y.mean()) if share is None else share) if len(y) else 0.5
        self.shift = 0.0
        if share is not None and len(y) and 0 < share < 1 and 0 < y.mean() < 1:
            self.shift = float(np.log(share / (1 - share)) - np.log(y.mean() / (1 - y.mean())))
        self.prior = min(max(self.constant, 1e-3), 1 - 1e-3)
        self.weight = None
        if not len(y) or y.min() == y.max():
            return
        self.mean, self.scale = x.mean(axis=0), np.maximum(x.std(axis=0), 1e-6)
        z = _expanded((x - self.mean) / self.scale)
        w = np.zeros(z.shape[1])
        for _ in range(60):
            p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
            g = z.T @ (p - y) + ridge * w
            h = (z * np.maximum(p * (1 - p), 1e-6)[:, None]).T @ z + ridge * np.eye(len(w))
            step = np.linalg.solve(h, g)
            w = w - step
            if np.abs(step).max() < 1e-7:
                break
        self.weight = w

    def probability(self, x: np.ndarray) -> np.ndarray:
        if self.weight is None:
            return np.full(len(x), self.constant)
        z = np.clip((x - self.mean) / self.scale, -8, 8)
        return 1 / (1 + np.exp(-np.clip(_expanded(z) @ self.weight + self.shift, -30, 30)))


def document_features(docs: DataFrame, host: Column, path: Column, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, host, path, f) of every row; one pass over the text."""

    def run(batches):
        for b in slices(batches, "text", 2 << 20):
            f = features(b.column("text"))
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, f.size + 1, FEATURES, dtype=np.int32)), pa.array(f.ravel()))
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("host"), b.column("path"), lists], ["id", "host", "path", "f"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), host.cast("string").alias("host"), path.cast("string").alias("path"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, host string, path string, f array<double>")


def train(feats: DataFrame, labels: DataFrame, per_class: int = TRAIN_PER_CLASS) -> Model:
    """From at most per_class labelled documents a class, in hash order; labels: doc_id, quality."""
    known = labels.select("doc_id", F.col("quality").cast("int").alias("y")).filter("y is not null and doc_id is not null").filter(~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.min("y").alias("y"))
    both = feats.select("id", "f").join(known, feats["id"] == known["doc_id"]).select("doc_id", "y", "f")
    order = F.xxhash64("doc_id")
    seen = {r["y"]: r["n"] for r in both.groupBy("y").agg(F.count("*").alias("n")).collect()}
    rows = [r for v in (0, 1) for r in both.filter(F.col("y") == v).orderBy(order, "doc_id").limit(per_class).collect()]
    return Model(np.array([r["f"] for r in rows], np.float64).reshape(-1, FEATURES), np.array([r["y"] for r in rows], np.float64), share=seen.get(1, 0) / max(1, seen.get(0, 0) + seen.get(1, 0)))


def _logit(p: Column) -> Column:
    q = F.least(F.greatest(p, F.lit(1e-6)), F.lit(1 - 1e-6))
    return F.log(q / (1 - q))


def _strength(groups: DataFrame, mean: Column) -> float:
    """Beta prior strength by moments: how much group means vary beyond what their sizes explain."""
    gap = (F.col("good") / F.col("n") - mean) * (F.col("good") / F.col("n") - mean)
    inside = mean * (1 - mean)
    r = groups.agg(F.sum(F.round(gap * F.col("n") * 1e6).cast("long")).alias("between"), F.sum(F.round(inside * 1e6).cast("long")).alias("noise"), F.sum("n").alias("n"), F.sum(F.round(inside * F.col("n") * 1e6).cast("long")).alias("inside")).head()
    if not r["n"]:
        return STRENGTH[1]
    extra = (r["between"] - r["noise"]) / r["n"]
    spread = r["inside"] / r["n"]
    return float(min(max(spread / extra - 1 if extra > 0 else STRENGTH[1], STRENGTH[0]), STRENGTH[1]))


def posteriors(evidence: DataFrame) -> DataFrame:
    """Sites of evidence (host, path, micro: a document's probability times 10**6) with what a posterior needs: host, path, their
    sums good and n, host_good, host_n, the prior strengths s and t, and mean."""
    paths = evidence.groupBy("host", "path").agg(F.count("*").alias("n"), F.sum("micro").alias("good")).checkpoint()
    hosts = paths.groupBy("host").agg(F.sum("n").alias("n"), F.sum("good").alias("good")).select("host", "n", (F.col("good") / MICRO).alias("good"))
    total = hosts.agg(F.sum("n").alias("n"), F.sum(F.round(F.col("good") * MICRO).cast("long")).alias("m")).head()
    mean = total["m"] / MICRO / total["n"] if total["n"] else 0.5
    s = _strength(hosts, F.lit(mean))
    known = hosts.select(F.col("host").alias("_host"), F.col("good").alias("host_good"), F.col("n").alias("host_n"))
    both = paths.withColumn("good", F.col("good") / MICRO).join(known, F.col("host").eqNullSafe(F.col("_host"))).drop("_host")
    t = _strength(both.withColumn("p_host", (F.col("host_good") + s * mean) / (F.col("host_n") + s)), F.col("p_host"))
    return both.select("host", "path", "good", "n", "host_good", "host_n", F.lit(s).alias("s"), F.lit(t).alias("t"), F.lit(mean).alias("mean"))


def quality(docs: DataFrame, labels: DataFrame, host: Column, path: Column, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, host, path, p_doc, p_host, p_path, score, keep for every row."""
    checkpoint_dir(docs.sparkSession)
    feats = document_features(docs, host, path, id_col, text_col).checkpoint()
    model = train(feats, labels)

    def run(batches):
        for b in batches:
            x = np.frombuffer(b.column("f").flatten().to_numpy(), np.float64).reshape(-1, FEATURES)
            yield pa.RecordBatch.from_arrays([b.column("id"), b.column("host"), b.column("path"), pa.array(np.round(model.probability(x) * MICRO).astype(np.int64))], ["id", "host", "path", "micro"])

    evidence = feats.mapInArrow(run, "id long, host string, path string, micro long").checkpoint()
    site = posteriors(evidence.select("host", "path", "micro")).withColumnsRenamed({"host": "_host", "path": "_path"})
    out = evidence.join(site, F.col("host").eqNullSafe(F.col("_host")) & F.col("path").eqNullSafe(F.col("_path")))
    p = F.col("micro") / MICRO
    #: Host and path without the document itself.
    host_p = (F.col("host_good") - p + F.col("s") * F.col("mean")) / (F.col("host_n") - 1 + F.col("s"))
    out = out.withColumn("p_host", host_p)
    out = out.withColumn("p_path", (F.col("good") - p + F.col("t") * F.col("p_host")) / (F.col("n") - 1 + F.col("t")))
    z = _logit(p) - _logit(F.lit(model.prior)) + _logit(F.col("p_path"))
    score = F.round(1 / (1 + F.exp(-z)), 6)
    return out.select(F.col("id").alias(id_col), "host", "path", F.round(p, 6).alias("p_doc"), F.round("p_host", 6).alias("p_host"), F.round("p_path", 6).alias("p_path"), score.alias("score"), (score >= KEEP).alias("keep"))


def url_host(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/:?#]+)", 1))


def url_path(url: Column) -> Column:
    """First path segment of a URL, the level between host and page."""
    return F.regexp_extract(url, r"^[a-zA-Z][a-zA-Z0-9+.-]*://[^/?#]+(/[^/?#]*)", 1)


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """documents by source (host) and language within the source (path)."""
    got = quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), F.col("source"), F.col("lang"))
    return got.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "p_doc", "p_host", "p_path", "score", "keep")
