"""The string kernel against its definition; the explicit weights against the kernel; accuracy on held-out labels."""

import itertools

import numpy as np
from pyspark.sql import functions as F

from phonospark.llm import toxicity as tox

WORDS = ["^idiot", "^i.d-i.o.t", "^clown", "^the", "^ab", "^vequance", "^loooser", "^é日x", "aaaa"]


def plain(a, b, p=tox.ORDER, decay=tox.DECAY):
    def weights(s):
        out = {}
        for c in itertools.combinations(range(len(s)), p):
            k = "".join(s[i] for i in c)
            out[k] = out.get(k, 0) + decay ** (c[-1] - c[0] + 1)
        return out

    x, y = weights(a), weights(b)
    return sum(v * y.get(k, 0) for k, v in x.items())


def test_kernel_equals_definition():
    want = np.array([[plain(a, b) for b in WORDS] for a in WORDS])
    assert np.allclose(tox.kernel(WORDS, WORDS), want, atol=1e-5)
    assert np.allclose(tox.self_kernel(WORDS), np.diag(want), atol=1e-5)
    assert np.allclose(tox.explicit_kernel(WORDS, WORDS), want, atol=1e-5)


def test_explicit_weights_equal_landmark_expansion():
    marks, beta = WORDS[:5] + WORDS[6:], np.linspace(-1, 1, 8)
    alphabet, weight, keys = tox._weights(marks, beta)
    m = tox.Model(alphabet, weight, 0.25, 1.0, 0.0, marks, keys=keys)
    few = tox.Model(*tox._weights(marks, beta, 10)[:2], 0.25, 1.0, 0.0, marks, keys=tox._weights(marks, beta, 10)[2])
    other = ["^idioot", "^stupid", "^clowns", "^x日", "^lost"]
    norm = lambda ws: np.sqrt(np.maximum(tox.self_kernel(ws), 1e-12))
    want = (tox.kernel(other, marks) / norm(marks)[None] / norm(other)[:, None]) @ beta + 0.25
    assert keys is None and few.keys is not None
    assert np.allclose(m.margins(other), want, atol=1e-4) and np.allclose(few.margins(other), want, atol=1e-4)


def test_tokens_read_whole_texts():
    assert tox.words_of("You are (really) i d i o t!") == ["^you", "^are", "^really", "^idiot"]
    assert "^idiot" in tox.words_of("i.d.i.o.t")
    long = "x" * 300 + "idiot"
    assert any("idiot" in w for w in tox.words_of(long))


def test_held_out_accuracy_and_edges(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    model = tox.train(docs, labels)
    texts = ["such an idiot and a clown", "what a st-upid i.d.i.o.t", "the weather is mild", "", None]
    rows = spark.createDataFrame([(i, t, "x", 0.5) for i, t in enumerate(texts)], "doc_id long, text string, lang string, score double")
    got = {r.doc_id: r.score for r in tox.scores(rows, model).collect()}
    assert got[0] > 0.7 and got[1] > 0.7 and max(got[2], got[3], got[4]) < 0.1
    kept = tox.keep_clean(rows, model)
    assert kept.columns == rows.columns and {r.doc_id for r in kept.collect()} == {2, 3, 4}
    judged = tox.scores(docs, model).join(labels, "doc_id").filter(tox.held_out(F.col("doc_id"))).select("score", "toxic").collect()
    pos = [r.score for r in judged if r.toxic]
    neg = [r.score for r in judged if not r.toxic]
    auc = np.mean([(p > n) + 0.5 * (p == n) for p in pos for n in neg])
    assert auc > 0.85


def test_without_labels(spark):
    docs = spark.createDataFrame([(1, "some text"), (None, None)], "doc_id long, text string")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert [r.score for r in tox.scores(docs, tox.train(docs, none)).collect()] == [0.0, 0.0]
    one = spark.createDataFrame([(1, 1, None), (2, 1, 1)], "doc_id long, quality int, toxic int")
    assert tox.scores(docs.limit(0), tox.train(docs, one)).collect() == []
