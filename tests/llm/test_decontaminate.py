"""Benchmark windows in documents against brute force; phrase and proximity search."""

import hashlib
import random
import re

from phonospark.llm import decontaminate as dec

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def split(t):
    return WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))


def brute(rows, items, window=10):
    wins = set()
    for i, t in items:
        w = split(t)
        if w and i is not None:
            wins |= {(i, tuple(w[s : s + window])) for s in range(max(1, len(w) - window + 1))}
    out = []
    for d, t in rows:
        w, hit, got = split(t), set(), set()
        for i, x in wins:
            for s in range(len(w) - len(x) + 1):
                if tuple(w[s : s + len(x)]) == x:
                    hit |= set(range(s, s + len(x)))
                    got.add(str(i))
        out.append((d, len(w), len(hit), len(got), hashlib.sha256(",".join(sorted(got)).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


def data():
    rnd = random.Random(2)
    vocab = ["the", "of", "Año", "x9"] + [f"w{i}" for i in range(60)]
    items = [(i, " ".join(rnd.choice(vocab) for _ in range(rnd.choice([3, 9, 10, 11, 25])))) for i in range(12)]
    items += [(40, None), (41, ""), (42, "--"), (7, items[2][1]), (None, "lonely null item words"), (50, "the the the the the the the the the the the")]
    rows = []
    for d in range(40):
        parts = [" ".join(rnd.choice(vocab) for _ in range(rnd.randint(0, 30)))]
        if d % 3 == 0:
            parts.append(rnd.choice(items)[1] or "")
        if d % 5 == 0:
            t = split(items[d % 12][1])
            parts.append(", ".join(t[:-1]).upper())
        rows.append((d, "; ".join(parts)))
    rows += [(100, None), (101, ""), (102, " !"), (3, rows[3][1]), (3, rows[3][1]), (None, items[4][1]), (103, "The " * 40)]
    return rows, items


def frames(spark):
    rows, items = data()
    docs = spark.createDataFrame([(d, t, 1, "x", 2) for d, t in rows], "doc_id long, text string, item_id int, term string, start int")
    return rows, items, docs, spark.createDataFrame([(i, t, "y") for i, t in items], "item_id long, text string, term string")


def test_report_equals_brute_force(spark):
    rows, items, docs, bench = frames(spark)
    assert sorted((tuple(r) for r in dec.report(docs, bench).collect()), key=str) == brute(rows, items)


def test_join_path_for_large_benchmarks(spark, monkeypatch):
    rows, items, docs, bench = frames(spark)
    monkeypatch.setattr(dec, "MAX_TERMS", 5)
    assert sorted((tuple(r) for r in dec.report(docs, bench).collect()), key=str) == brute(rows, items)


def test_clean_keeps_clean_rows_and_columns(spark):
    rows, items, docs, bench = frames(spark)
    want = sorted(str(r[0]) for r in brute(rows, items) if not r[5])
    got = dec.clean(docs, bench)
    assert got.columns == docs.columns and sorted(str(r.doc_id) for r in got.collect()) == want


def test_empty_tables(spark):
    rows, _, docs, bench = frames(spark)
    assert dec.report(docs.limit(0), bench).collect() == []
    assert all(r.n_hit == 0 and not r.contaminated for r in dec.report(docs, bench.limit(0)).collect())


def test_phrase_and_proximity(spark):
    docs = spark.createDataFrame([(1, "a b c a b"), (2, "b a c"), (3, "a x x b"), (4, None)], "doc_id long, text string")
    idx = dec.index(docs)
    assert {r.doc_id: r.starts for r in dec.phrase_search(idx, ["a", "b"]).collect()} == {1: [0, 3]}
    assert {r.doc_id: r.starts for r in dec.proximity_search(idx, ["a", "b"], 1).collect()} == {1: [0, 3], 2: [1]}
    assert sorted(r.doc_id for r in dec.proximity_search(idx, ["a", "b"], 3).collect()) == [1, 2, 3]
