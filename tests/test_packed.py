"""Counts kept as arrays are those of the rows, whatever the letters."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from phonospark.functions import latin as la
from phonospark.operators import collocation as co
from phonospark.operators import ngrams as ng
from phonospark.operators import packed as pk
from phonospark.operators import pronunciation as pr
from phonospark.operators import units as un

TEXTS = ["Ab  cd. ef GH", "pfft strom pfft", "", None, "x", "ßtrbcdfghjklm bcdfghjklmnpqa", "a1b c\nd e", " über  été, o ", "Où êtes-vous aí", "ba \U0001f600ba ba", "İstanbul bana"]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "en", "s") for i, t in enumerate(TEXTS * 3)], "doc_id long, text string, lang string, source string").repartition(3).persist()


def test_store_of_text_counts_as_rows_do(docs):
    tri = ng.counts(un.sentences(docs), 3)
    want = {tuple(pk.keys_of(pa.array([r.h1, r.h2, r.w])).tolist()): r.n for r in tri.collect()}
    for store in (pk.store_of_text(docs.select("text")), pk.store_of_rows(tri)):
        got = {}
        for r in store.collect():
            cols = [np.frombuffer(r[c], np.int64).tolist() for c in ("h1", "h2", "w", "n")]
            got |= {(a, b, c): n for a, b, c, n in zip(*cols, strict=True)}
        assert got == want
    model = ng.WittenBell(un.sentences(docs))
    forms = {r.form: (r.n1, r.n2, r.t2) for r in pk.forms_of(pk.store_of_text(docs.select("text"))).collect()}
    for r in model.forms().collect():
        assert forms[int(pk.keys_of(pa.array([r.form]))[0])] == (r.n1, r.n2 or 0, r.t2 or 0 if r.form != la.END else forms[pk.END][2])
    assert docs.sparkSession.range(1).select(pk.Model(pk.store_of_text(docs.select("text")), lambda df, name: df).totals().alias("t")).first().t == docs.sparkSession.range(1).select(model.totals().alias("t")).first().t


def test_rows_are_found_again_past_the_width_of_a_number():
    rnd = np.random.default_rng(1)
    have = [np.unique(rnd.integers(0, 1 << 62, 2000)), *(rnd.integers(0, 1 << 62, 2000) for _ in range(4))]
    ask = [np.append(c[::7], c[3]) for c in have]
    ask[4][-1] += 1
    assert pk.Rows(have).places(ask).tolist() == list(range(0, 2000, 7))
    assert len(pk.Rows([np.zeros(0, np.int64)] * 3).places([np.ones(2, np.int64)] * 3)) == 0


def test_neighbours_and_words_of_text_are_those_of_rows(docs):
    got = {tuple(r) for r in pk.neighbours_of_text(docs.select("text")).collect()}
    want = {tuple(r) for r in co.pair_counts(un.sentences(docs)).select("x", "y", "n_adj", "n_skip").collect() if max(len(r.x), len(r.y)) <= la.LONGEST}
    assert got == want and want
    words = un.word_rows(docs).groupBy("word", "lang").agg(F.count("*").alias("n"))
    assert sorted(map(tuple, un.counted_words(docs).collect())) == sorted(map(tuple, words.collect()))


def test_contexts_of_words_are_those_of_rows(docs, spark):
    words = un.counted_words(docs).select("word", "lang").union(spark.createDataFrame([("chants", "fr"), ("chat", "fr"), ("chat", None), ("salami", None)], "word string, lang string")).persist()
    want = pr.context_counts(pr.aligned_words(words))
    assert sorted(map(tuple, pr.word_contexts(words).collect())) == sorted(map(tuple, want.collect()))
