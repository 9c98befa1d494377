"""SimHash links and components against all pairs."""

import random

import numpy as np
import pytest
import xxhash

from phonospark.llm import simhash_dedup as sim
from phonospark.llm import simhash_wide as wide

SCHEMA = "doc_id long, text string, fp long, key string"


def plain_print(text, k):
    t = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")
    words = [w for w in __import__("re").split(r"[\x20\x09-\x0D]+", t) if w]
    if not words:
        return 0
    sh = [" ".join(words[i : i + k]) for i in range(len(words) - k + 1)] or [" ".join(words)]
    hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def plain_components(prints, ids, radius=3):
    n = len(prints)
    parent = list(range(n))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(n):
        for j in range(i):
            if (prints[i] ^ prints[j]).bit_count() <= radius:
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    least = {}
    for i in range(n):
        r = root(i)
        if ids[i] is not None:
            least[r] = min(least.get(r, ids[i]), ids[i])
    return [least.get(root(i)) for i in range(n)]


def texts():
    rnd = random.Random(4)
    vocab = [f"w{i}" for i in range(200)] + ["É", "naïve"]
    base = [[rnd.choice(vocab) for _ in range(rnd.randint(60, 200))] for _ in range(12)]
    out = []
    for b in base:
        for _ in range(6):
            c = list(b)
            for _ in range(rnd.randint(0, 4)):
                c[rnd.randrange(len(c))] = rnd.choice(vocab)
            out.append(" ".join(c).upper() if rnd.random() < 0.2 else "\t".join(c))
    return out + ["", None, "one", "one two", "One  two\n", "a b c", " \x0b "]


def test_fingerprints_equal_definition():
    for t in texts():
        for k in (3, 5):
            assert sim.fingerprint((t or "").encode(), k) == plain_print(t, k)


def test_components_equal_all_pairs(spark):
    rows = [(i * 7 % 101, t) for i, t in enumerate(texts())]
    rows += [rows[3], (rows[5][0], rows[9][1]), (None, rows[0][1]), (None, "lonely words that stand by themselves here")]
    df = spark.createDataFrame([(d, t, 1, "x") for d, t in rows], SCHEMA)
    prints = [plain_print(t, 3) for _, t in rows]
    want = sorted(zip([d for d, _ in rows], [f"{p:016x}" for p in prints], plain_components(prints, [d for d, _ in rows]), strict=True), key=str)
    got = sorted((tuple(r) for r in sim.near_duplicates(df, 3).collect()), key=str)
    assert got == want


@pytest.mark.parametrize("hot", [4096, 20])
def test_dense_clusters_keep_all_links(spark, monkeypatch, hot):
    monkeypatch.setattr(sim, "SPLIT", 16)
    rnd = random.Random(8)
    prints = set()
    for _ in range(3):
        x = rnd.getrandbits(64)
        for _ in range(120):
            y = x
            for _ in range(rnd.randint(0, 6)):
                y ^= 1 << rnd.randrange(64)
            prints.add(y)
    prints |= {rnd.getrandbits(64) for _ in range(200)} | {0, 1, 3, 7, 15, 31, 2**64 - 1, 2**63}
    prints = sorted(prints)
    df = spark.createDataFrame([(int(np.uint64(p).astype(np.int64)),) for p in prints], "fp long")
    roots = {r.node: r.root for r in sim.components(sim.link_edges(df, 3, hot)).collect()}
    got = {}
    for i, p in enumerate(prints):
        s = int(np.uint64(p).astype(np.int64))
        got.setdefault(roots.get(s, s), set()).add(i)
    want = {}
    for i, c in enumerate(plain_components(prints, list(range(len(prints))))):
        want.setdefault(c, set()).add(i)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, want.values()))


def test_one_of_each(spark):
    t = texts()
    rows = [(5, t[0]), (2, t[0]), (2, t[0]), (9, t[20]), (None, t[20]), (11, "")]
    df = spark.createDataFrame([(d, x, 1, "x") for d, x in rows], SCHEMA)
    got = sorted(r.doc_id for r in wide.one_of_each(df).collect())
    assert got == [2, 9, 11]
    assert wide.one_of_each(df.limit(0)).collect() == []


def shingles(t, k=5):
    w = t.lower().split()
    return {" ".join(w[i : i + k]) for i in range(max(1, len(w) - k + 1))}


@pytest.mark.parametrize("hot", [2048, 8])
def test_similar_texts_meet_and_others_do_not(spark, hot, monkeypatch):
    monkeypatch.setattr(wide, "HOT", hot)
    rnd = random.Random(6)
    vocab = [f"w{i}" for i in range(900)]
    rows, truth = [], []
    for g in range(60):
        base = [rnd.choice(vocab) for _ in range(rnd.randint(80, 400))]
        rows.append((len(rows), " ".join(base)))
        truth.append(g)
        for _ in range(3):
            c = list(base)
            while True:
                d = list(c)
                d[rnd.randrange(len(d))] = rnd.choice(vocab)
                a, b = shingles(" ".join(base)), shingles(" ".join(d))
                if len(a & b) / len(a | b) < 0.85:
                    break
                c = d
            rows.append((len(rows), " ".join(c)))
            truth.append(g)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in wide.similar_groups(df).collect()}
    assert all(truth[i] == truth[c] for i, c in got.items())
    joined = sum(got[i] == truth.index(truth[i]) for i, _ in rows)
    assert joined >= 0.97 * len(rows)


def pair_at(rnd, shared, own):
    """Two texts whose shingle sets share `shared` members and have `own` further ones each (own of 5 and more)."""
    word = lambda: f"x{rnd.getrandbits(40)}"
    common = [word() for _ in range(shared + 4)]
    a, b = ([*common, *(word() for _ in range(own))] for _ in range(2))
    return " ".join(a), " ".join(b)


def linked(spark, pairs):
    df = spark.createDataFrame([(2 * i + j, t) for i, p in enumerate(pairs) for j, t in enumerate(p)], "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in wide.similar_groups(df).collect()}
    return [got[2 * i] == got[2 * i + 1] for i in range(len(pairs))]


def test_no_pair_at_the_limit_is_lost(spark):
    rnd = random.Random(11)
    pairs = [pair_at(rnd, 8 * k, k) for k in [1, 2, 3, 5, 8, 13, 20, 40] * 50]
    for a, b in pairs[:8]:
        assert len(shingles(a) & shingles(b)) * 5 == len(shingles(a) | shingles(b)) * 4
    assert all(linked(spark, pairs))


def test_texts_under_the_limit_stay(spark):
    rnd = random.Random(12)
    pairs = [pair_at(rnd, s * k, o * k) for s, o in ((15, 2), (7, 1), (6, 1), (14, 3), (14, 4), (12, 4)) for k in (1, 3, 9) for _ in range(15)]
    assert not any(linked(spark, pairs))
    template = " ".join(f"t{i}" for i in range(64))
    family = [template + " " + " ".join(f"x{rnd.getrandbits(40)}" for _ in range(10)) for _ in range(60)]
    df = spark.createDataFrame(list(enumerate(family)), "doc_id long, text string")
    assert wide.one_of_each(df).count() == 60


def variants(rnd):
    """Families of texts that differ in a few words at their end, so that links of 0.8 and pairs below it mix."""
    out = []
    for f in range(3):
        base = [f"f{f}w{i}" for i in range(80)]
        out += [" ".join([*base, *(f"x{rnd.getrandbits(40)}" for _ in range(rnd.randint(4, 18)))]) for _ in range(40)]
        out += [" ".join(base[rnd.randint(0, 14) : 80 - rnd.randint(0, 8)]) for _ in range(20)]
    return list(dict.fromkeys(out))


@pytest.mark.parametrize(("hot", "big"), [(4, 7), (16, 30), (2048, 1000)])
def test_hot_keys_and_large_components_lose_no_link(spark, monkeypatch, hot, big):
    monkeypatch.setattr(wide, "HOT", hot)
    if hasattr(wide, "set_links"):
        monkeypatch.setattr(wide.set_links, "BIG", big)
    texts = variants(random.Random(13))
    sets = [shingles(t) for t in texts]
    root = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if len(sets[i] & sets[j]) * 5 >= len(sets[i] | sets[j]) * 4 and root[i] != root[j]:
                low, high = sorted((root[i], root[j]))
                root = [low if r == high else r for r in root]
    got = {r.doc_id: r.component_id for r in wide.similar_groups(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert [got[i] for i in range(len(texts))] == root


def test_shared_or_missing_ids_remove_no_other_text(spark):
    t = texts()
    rows = [(1, t[0]), (None, t[0]), (None, t[20]), (None, t[40]), (2, t[60]), (3, t[0]), (3, t[30]), (4, t[12]), (4, t[50])]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((tuple(r) for r in wide.one_of_each(df).collect()), key=str)
    assert got == sorted([r for r in rows if r not in [(None, t[0]), (3, t[0])]], key=str)
