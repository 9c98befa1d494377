"""Exact substring removal (bytes and words) against brute force."""

import hashlib
import random

import numpy as np
import pytest

from phonospark.llm import substring_dedup as words
from phonospark.llm import suffix_dedup as suffix
from phonospark.llm.common import BASES

ID_TEXT = "doc_id long, text string, lang string, body string, gid int"


def corpus(seed=3, n=60):
    rnd = random.Random(seed)
    vocab = ["a", "bé", "the", "of", "x1", "lorem", "Σ", "yes", "no"] + [f"w{i}" for i in range(40)]
    shared = [" ".join(rnd.choice(vocab) for _ in range(rnd.randint(10, 40))) for _ in range(6)]
    rows = []
    for i in range(n):
        parts = [" ".join(rnd.choice(vocab) for _ in range(rnd.randint(0, 60)))]
        if rnd.random() < 0.6:
            parts.insert(rnd.randint(0, 1), rnd.choice(shared))
        if rnd.random() < 0.2:
            parts.append("Heat " * rnd.randint(5, 60))
        rows.append((i * 3 % 61, rnd.choice([" ", "\n", "\t "]).join(parts)))
    rows += [(200, ""), (201, None), (202, rows[0][1]), (203, rows[0][1]), (204, "ab" * 300), (205, "ab" * 300 + "c"), (206, "short")]
    rows += [(7, rows[1][1]), (7, rows[1][1]), (None, rows[2][1]), (None, "é" * 90), (300, "é" * 90)]
    return rows


def brute(rows, units, join, length):
    least = {}
    cut = [(d, units(t)) for d, t in rows]
    for d, u in cut:
        if d is not None:
            for i in range(len(u) - length + 1):
                w = join(u[i : i + length])
                least[w] = min(least.get(w, d), d)
    out = []
    for d, u in cut:
        gone = [False] * len(u)
        for i in range(len(u) - length + 1):
            if d is not None and least.get(join(u[i : i + length]), d) < d:
                gone[i : i + length] = [True] * length
        kept = [x for x, g in zip(u, gone, strict=True) if not g]
        spans = sum(g and not (i and gone[i - 1]) for i, g in enumerate(gone))
        out.append((d, len(u), sum(gone), spans, kept))
    return out


key = lambda r: tuple(str(x) for x in r)


def frame(spark, rows):
    return spark.createDataFrame([(d, t, "en", "clash", 1) for d, t in rows], ID_TEXT)


@pytest.mark.parametrize("length", [50, 12])
def test_suffix_dedup_equals_brute_force(spark, length):
    rows = corpus()
    want = [(d, n, r, s, hashlib.sha256(bytes(k)).hexdigest()) for d, n, r, s, k in brute(rows, lambda t: list((t or "").encode()), bytes, length)]
    got = [tuple(r) for r in suffix.suffix_dedup(frame(spark, rows), length).collect()]
    assert sorted(got, key=key) == sorted(want, key=key)
    assert sum(r[2] for r in want) > 1000


@pytest.mark.parametrize("length", [13, 5])
def test_substring_dedup_equals_brute_force(spark, length):
    rows = corpus(5)
    want = [(d, n, r, hashlib.sha256(b" ".join(k)).hexdigest()) for d, n, r, s, k in brute(rows, lambda t: (t or "").encode().split(), b" ".join, length)]
    got = [tuple(r) for r in words.substring_dedup(frame(spark, rows), length).collect()]
    assert sorted(got, key=key) == sorted(want, key=key)
    assert sum(r[2] for r in want) > 100


def test_small_groups_and_buckets_agree(spark, monkeypatch):
    from phonospark.llm import repeats

    rows = corpus(9)
    one = sorted((tuple(r) for r in suffix.suffix_dedup(frame(spark, rows)).collect()), key=key)
    monkeypatch.setattr(repeats, "GROUP_BYTES", 700)
    monkeypatch.setattr(repeats, "BUCKET_BYTES", 900)
    monkeypatch.setattr(repeats, "CHUNK", 64)
    many = sorted((tuple(r) for r in suffix.suffix_dedup(frame(spark, rows)).collect()), key=key)
    assert one == many


def test_rows_between_groups_and_buckets_are_in_proportion():
    from phonospark.llm import repeats

    for total in (10**8, 10**9, 10**10):
        deal = repeats.Deal.of(total)
        assert deal.groups * deal.buckets <= 2 * total / repeats.ROW_BYTES + deal.groups + deal.buckets
        assert total / deal.buckets / deal.parts <= repeats.BUCKET_BYTES
    assert 10**12 / repeats.Deal.of(10**12).groups <= repeats.GROUP_BYTES * repeats.GROWTH


def test_empty_table(spark):
    none = frame(spark, []).limit(0)
    assert suffix.suffix_dedup(none).collect() == [] and words.substring_dedup(none).collect() == []


def test_kept_bytes_and_words(spark):
    rows = [(1, "one two three four five six seven"), (2, "zero one two three four five six seven eight")]
    got = {r.doc_id: r.kept for r in words.substring_dedup(frame(spark, rows), 4, with_text=True).collect()}
    assert got == {1: rows[0][1], 2: "zero eight"}
    got = {r.doc_id: bytes(r.kept) for r in suffix.suffix_dedup(frame(spark, rows), 10, with_bytes=True).collect()}
    assert got == {1: rows[0][1].encode(), 2: b"zero  eight"}


def test_merge_sort_orders_suffixes():
    rng = np.random.default_rng(1)
    buf = rng.integers(97, 99, 3000).astype(np.uint8)
    at = rng.permutation(2900)
    part = np.sort(rng.integers(0, 5, 2900))
    order = suffix.Suffixes(buf, 50).sort(at, part)
    keyed = [(int(part[i]), buf[at[i] : at[i] + 50].tobytes()) for i in order]
    assert keyed == sorted(keyed) and sorted(order.tolist()) == list(range(2900))


def test_collision_is_noticed(monkeypatch):
    buf = np.frombuffer(b"abcdefghij" * 3, np.uint8)
    s = suffix.Suffixes(buf, 5, BASES[1])
    monkeypatch.setattr(s, "whole", np.zeros_like(s.whole))
    with pytest.raises(suffix.Collision):
        s.classes(np.array([0, 1]), np.array([0, 0]))


def test_prefix_parts_split_large_prefixes():
    rng = np.random.default_rng(2)
    word = rng.integers(0, 3, 4000)
    at = np.arange(3900)
    seen = {}
    for live, node in words.deep_nodes(word, at, 6, most=50):
        for x, n in zip(live.tolist(), node.tolist(), strict=True):
            seen.setdefault(tuple(word[x : x + 6].tolist()), set()).add(x)
    want = {}
    for x in at.tolist():
        want.setdefault(tuple(word[x : x + 6].tolist()), set()).add(x)
    assert seen == {k: v for k, v in want.items() if len(v) > 1}
