"""Secrets, token counts, SentencePiece, fingerprints, quality: each against a plain version."""

import hashlib
import random
import re

import numpy as np
import pytest
import sentencepiece

from phonospark.llm import fingerprint as fp
from phonospark.llm import quality
from phonospark.llm import secret_scan as sec
from phonospark.llm import sentencepiece_codec as codec
from phonospark.llm import token_count as tc

ASSIGN = re.compile(r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")
ACCESS, HEX = re.compile("AKIA[A-Z0-9]+"), re.compile("[0-9a-f]+")


def plain_spans(t):
    out = [("assign", m.start(), m.end()) for m in ASSIGN.finditer(t) if len(m[1]) >= 12]
    out += [("access", m.start(), m.end()) for m in ACCESS.finditer(t) if len(m[0]) >= 18]
    out += [("hex", m.start(), m.end()) for m in HEX.finditer(t) if len(m[0]) >= 16]
    return sorted(out, key=lambda x: (x[1], sec.BASE_KINDS.index(x[0])))


def secret_texts(n=600):
    rnd = random.Random(1)
    bits = ["password", "PassWd", "token", "api_key", "apiKEY", "secret", " ", "=", ":", "'", '"', "AKIA", "AKI", "ABCDEF0123456789", "deadbeef", "0123456789abcdef", "é", "\n", "x", "==", "abcABC012/+", "pass", "tok", "\x00", "日"]
    return ["".join(rnd.choice(bits) for _ in range(rnd.randint(0, 40))) for _ in range(n)] + [None, "", "token=" + "a" * 9000, "é" * 5000 + "AKIA" + "Z" * 30]


def test_secret_report_equals_regexes(spark):
    rows = [(i, t, 5, "s") for i, t in enumerate(secret_texts())] + [(3, secret_texts()[3], 5, "s"), (None, "password: hunter2hunter2", 5, "s")]
    got = sec.scan_report(spark.createDataFrame(rows, "doc_id long, text string, start long, spans string")).collect()
    want = []
    for d, t, *_ in rows:
        s = plain_spans(t or "")
        n = [sum(k == kind for k, *_ in s) for kind in sec.BASE_KINDS]
        want.append((d, *n, hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in s).encode()).hexdigest()))
    assert sorted((tuple(r)[:5] for r in got), key=str) == sorted(want, key=str)
    assert sum(w[1] for w in want) > 20 and sum(w[2] for w in want) > 5


def test_redaction_and_added_rules(spark):
    rows = [(1, "a ghp_" + "A1" * 20 + " b", "k"), (2, "none", "k"), (3, None, "k")]
    df = spark.createDataFrame(rows, "doc_id long, text string, kind string")
    got = {r.doc_id: r.text for r in sec.redact(df).collect()}
    assert got == {1: "a <hosting> b", 2: "none", 3: None}
    assert [(r.kind, r.start, r.end) for r in sec.scan(df).collect()] == [("hosting", 2, 46)]
    assert sec.scan_report(df.limit(0)).collect() == []


def test_automaton_is_minimal_and_rejects_bad_rules():
    a = sec.Automaton()
    assert len(a.table) <= a.raw_states
    with pytest.raises(ValueError):
        sec.Automaton((sec.Rule("x", "a(bc)?"),))
    with pytest.raises(ValueError):
        sec.Automaton((sec.Rule("x", "a*"),))


def plain_count(word, pieces):
    rest, n = tc.MARK + word, 0
    while rest:
        best = max((p for p in pieces if p and rest.startswith(p)), key=len, default=None)
        n += 1 if best else len(rest[0].encode())
        rest = rest[len(best) if best else 1 :]
    return n


def test_token_counts_equal_greedy_matching(spark):
    rnd = random.Random(5)
    pieces = {"".join(rnd.choice("▁abcé") for _ in range(rnd.randint(1, 5))) for _ in range(60)}
    auto = tc.LongestMatch(pieces)
    for _ in range(3000):
        w = "".join(rnd.choice("abcéz日▁") for _ in range(rnd.randint(0, 14)))
        assert auto.count(tc.MARK + w) == plain_count(w, pieces)
    real = set(tc.model_pieces())
    texts = [None, "", " \n", "Hello wörld, 日本!", "a " * 50, "x" * 2000]
    df = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, n_words int")
    got = {r.doc_id: (r.n_words, r.n_tokens) for r in tc.token_counts(df, real).collect()}
    assert got == {i: (len((t or "").split()), sum(plain_count(w, real) for w in (t or "").split())) for i, t in enumerate(texts)}


def test_codec_equals_library(spark):
    lib = sentencepiece.SentencePieceProcessor(model_file=codec.PIECE_MODEL)
    rnd = random.Random(2)
    al = list("aaab eth  ing▁ñé\n") + ["aa", "the", "   ", "日", "€", "\x00", "ā", "   " * 12]
    texts = ["".join(rnd.choice(al) for _ in range(rnd.randint(0, 30))) for _ in range(1500)] + [None, "", "z" * 3000, " " * 77]
    df = spark.createDataFrame([(i, t, 1) for i, t in enumerate(texts)], "doc_id long, text string, token_ids int")
    model = codec.Model.load()
    enc = codec.encode(df, model)
    got = {r.doc_id: (list(r.token_ids), r.n_tokens, r.round_trip) for r in enc.collect()}
    for i, t in enumerate(texts):
        want = lib.encode(t or "")
        assert got[i][:2] == (want, len(want))
        assert got[i][2] == ("▁" not in (t or ""))
    back = {r.doc_id: r.text for r in codec.decode(enc, model).collect()}
    assert all(back[i] == lib.decode(got[i][0]) for i in got)
    assert codec.encode(df.limit(0), model).collect() == []


def test_suffix_array_orders_suffixes():
    rng = np.random.default_rng(0)
    sym = rng.integers(1, 4, 500)
    order = codec.suffix_array(sym, 8).tolist()
    keys = [sym[i : i + 8].tolist() for i in order]
    assert keys == sorted(keys) and sorted(order) == list(range(500))


def test_fingerprint_report(spark):
    rnd = random.Random(7)
    texts = ["".join(rnd.choice("abcdefgh é日") for _ in range(rnd.choice([0, 1, 3, 7, 60, 500]))) for _ in range(90)] + [None, "same", "same"]
    rows = [(i * 37 % 1009, t) for i, t in enumerate(texts)] + [(5000, "tie b"), (5000, "tie a"), (None, "no id")]
    df = spark.createDataFrame([(d, t, "x") for d, t in rows], "doc_id long, text string, fingerprint string")
    got = sorted((tuple(r) for r in fp.edit_report(df).collect()), key=str)
    order = sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1] or ""))
    want = []
    for k, (d, t) in enumerate(order):
        a, b = t or "", order[(k + 1) % len(order)][1] or ""
        m = len(a) // 4
        e = a[: len(a) - m] + b[:m]
        sa, sb, se = fp.sketch(a), fp.sketch(b), fp.sketch(e)
        want.append((d, len(a), hashlib.sha256(e.encode()).hexdigest(), fp.to_hex(sa), fp.to_hex(se), fp.likeness(sa, se), fp.likeness(sa, sb)))
    assert got == sorted(want, key=str)
    long = [w for w in want if w[1] >= 400]
    assert np.mean([w[5] for w in long]) > 0.6 and np.mean([w[6] for w in long]) < 0.1
    assert fp.edit_report(df.limit(0)).collect() == []
    lone = fp.edit_report(df.filter("doc_id = 37")).collect()
    assert len(lone) == 1 and lone[0].near_next == 1.0


def test_spans_and_extensions():
    rnd = random.Random(3)
    a, b = ("".join(rnd.choice("ab日") for _ in range(200)) for _ in range(2))
    b = b[:50] + a[20:90] + b[50:]
    x, y = fp.PrefixHash(a), fp.PrefixHash(b)
    for _ in range(300):
        i, j, n = rnd.randrange(200), rnd.randrange(260), rnd.randrange(1, 60)
        assert fp.spans_equal(x, i, y, j, n) == (a[i : i + n] == b[j : j + n] and i + n <= len(a) and j + n <= len(b))
        lcp = next((k for k in range(400) if a[i + k : i + k + 1] != b[j + k : j + k + 1] or i + k >= len(a) or j + k >= len(b)), 0)
        assert fp.common_extension(x, i, y, j) == lcp


def test_quality_shrinks_sparse_sites(spark):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.1/labels.parquet")
    from pyspark.sql import functions as F

    got = quality.quality(docs, labels, F.col("source"), F.col("lang"))
    rows = got.join(labels, "doc_id").filter(quality.held_out(F.col("doc_id"))).select("keep", "quality").collect()
    assert np.mean([r["keep"] == bool(r["quality"]) for r in rows]) > 0.97
    ev = spark.createDataFrame([("big", "p", 900_000)] * 400 + [("big", "q", 0)] + [("tiny", None, 0)] + [(None, "r", 500_000)] * 40, "host string, path string, micro long")
    post = {(r.host, r.path): r for r in quality.posteriors(ev).collect()}
    assert post["tiny", None].n == 1 and post["big", "p"].host_n == 401 and post["big", "q"].host_good == pytest.approx(360)
    assert post["tiny", None]["mean"] == pytest.approx((400 * 0.9 + 40 * 0.5) / 442)
    # Every row's posteriors leave its own evidence out.
    host = {r.doc_id: (r.source, r.lang) for r in docs.select("doc_id", "source", "lang").collect()}
    own = got.collect()
    back = spark.createDataFrame([(*host[r.doc_id], round(r.p_doc * 1e6)) for r in own], "host string, path string, micro long")
    site = {(r.host, r.path): r for r in quality.posteriors(back).collect()}
    for r in own[:500]:
        x = site[host[r.doc_id]]
        p_host = (x.host_good - r.p_doc + x.s * x["mean"]) / (x.host_n - 1 + x.s)
        assert r.p_host == pytest.approx(p_host, abs=1e-4) and r.p_path == pytest.approx((x.good - r.p_doc + x.t * p_host) / (x.n - 1 + x.t), abs=1e-4)
    odd = spark.createDataFrame([(1, None, None, "x"), (2, "", "h", None), (None, "text here", "h", "p")], "doc_id long, text string, source string, lang string")
    out = quality.quality(odd, labels.limit(0), F.col("source"), F.col("lang")).collect()
    assert len(out) == 3 and all(0 <= r.score <= 1 for r in out)
    assert quality.quality(odd.limit(0), labels.limit(0), F.col("source"), F.col("lang")).collect() == []
    url = spark.createDataFrame([("http://Www.a.org/fr/12?x",), ("https://b.net",)], "u string").select(quality.url_host(F.col("u")).alias("h"), quality.url_path(F.col("u")).alias("p")).collect()
    assert [tuple(r) for r in url] == [("www.a.org", "/fr"), ("b.net", "")]
