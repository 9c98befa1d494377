"""Work by blocks gives what the row-by-row operators give, and a block asks once for what it needs."""

import random

import pytest
from pyspark.sql import functions as F

from phonospark.operators import blocks as bk
from phonospark.operators import collocation as co
from phonospark.operators import lattice as lat
from phonospark.operators import ngrams as ng
from phonospark.operators import units as un
from phonospark.sources.io import saved


@pytest.fixture(scope="module")
def corpus(spark):
    rnd = random.Random(3)
    syl = ["on", "er", "ne", "pa", "tak", "st", "mü", "rei", "o", "pfft", "strom"]
    words = ["".join(rnd.choices(syl, k=rnd.randint(1, 4))) for _ in range(60)]
    texts = [" ".join(rnd.choices(words, k=rnd.randint(1, 30))) for _ in range(80)] + ["", "x", "pfft"]
    docs = spark.createDataFrame([(i, t, "en", "src1") for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string")
    return docs, words


@pytest.mark.parametrize("order, best, size", [(3, 1, 400_000), (3, 1, 40), (2, 1, 400_000), (3, 4, 400_000)])
def test_blocks_cut_units_as_lattices_of_rows_do(spark, corpus, monkeypatch, order, best, size):
    monkeypatch.setattr(bk, "BLOCK_CHARS", size)
    docs, _ = corpus
    train = docs.filter("doc_id % 4 <> 0")
    types = un.distinct_words(train)
    pats, excs, model = lat.patterns(types, 2), lat.exceptions(types), ng.WittenBell(un.sentences(train))
    units = un.make_units(docs, keep_spaces=False).selectExpr("unspaced AS unit").distinct().union(spark.createDataFrame([("zzzz",), ("q",), ("onx" * 50,)], "unit string"))
    want = lat.decode(lat.edges(units, pats, excs), model, order, best)
    got = bk.decode(units, pats, excs, model, lambda df, name: saved(spark, df, name), order, best)
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and want.count() >= units.count()


def test_a_block_asks_once_for_a_form(spark):
    units = spark.createDataFrame([("ba" * k,) for k in range(1, 60)], "unit string").repartition(1)
    blocks = saved(spark, bk.block_rows(units, "unit"), "b").selectExpr("*", "array('CV') AS pats")
    rows = blocks.mapInArrow(bk.each(bk.form_questions), "block long, form string").collect()
    assert len(rows) == len(set(rows)) and {r.form for r in rows} == {"b", "a", "ba"} and len(rows) == 3 * blocks.count()


@pytest.mark.parametrize("bits", [1 << 26, 8])
def test_blocks_group_syllables_as_gaps_of_rows_do(spark, corpus, monkeypatch, bits):
    """With the filter of words and without it (one that lets everything through), with a user dictionary and without."""
    monkeypatch.setattr(bk, "FILTER_BITS", bits)
    docs, words = corpus
    sents = un.sentences(docs).select("raw", "syls", "n").persist()
    coll = co.strengths(sents.filter("length(raw) % 3 > 0")).persist()
    lex = spark.createDataFrame([(w,) for w in sorted(set(words))[::2]], "word string")
    user = spark.createDataFrame([(w,) for w in sorted(set(words))[1::5]] + [("on",)], "word string")
    key = lambda r: (r.raw, r.strength, r.words, r.syls)
    for own in (None, user):
        want = co.group_lexicon(co.gaps(sents, coll), lex, own)
        got = bk.group_lexicon(sents, coll, lex, lambda df, name: saved(spark, df, name), own)
        assert sorted(map(key, got.collect())) == sorted(map(key, want.collect())) and want.count() == sents.count()


@pytest.mark.parametrize("bits", [1 << 26, 8])
def test_longest_words_are_read_from_the_left(spark, monkeypatch, bits):
    """Boundaries against a plain loop; words of any length, also over the 20 letters that were looked up before."""
    monkeypatch.setattr(bk, "FILTER_BITS", bits)
    lex = ["a", "ab", "abba", "c" * 33, "bac", "st"]
    raws = ["abba ab", "ab bac st", "x", "c" * 33 + " a", "cc abst xx", "ba c abbac"]
    tp = found = true = 0
    for raw in raws:
        text, at, cuts = raw.replace(" ", ""), 0, set()
        while at < len(text):
            at += max([len(w) for w in lex if text.startswith(w, at)] + [1])
            cuts.add(at)
        ends, n = set(), 0
        for w in raw.split(" "):
            n += len(w)
            ends.add(n)
        cuts, ends = cuts - {len(text)}, ends - {len(text)}
        tp, found, true = tp + len(cuts & ends), found + len(cuts), true + len(ends)
    got = bk.longest_words(spark.createDataFrame([(r,) for r in raws], "raw string"), spark.createDataFrame([(w,) for w in lex], "word string"), lambda df, name: saved(spark, df, name))
    assert tuple(got.selectExpr("sum(tp)", "sum(found)", "sum(`true`)").head()) == (tp, found, true)


@pytest.mark.parametrize("query, table", [("published_arithmetic", "events"), ("source_inventory", "conversations")])
def test_tables_are_read(spark, query, table):
    import __spark_entry__ as entry

    df = entry.queries()[query](spark, "/root/testdata/sf0.001")
    assert any(f.endswith(f"{table}.parquet") for f in df.inputFiles())


def test_published_percentages(spark):
    from phonospark.plans import evaluation as ev

    rows = spark.createDataFrame(list(ev.PUBLISHED) + [(1, 0, None), (0, 7, 0)], "c long, t long, h long")
    assert rows.filter(~ev.hundredths(rows.c, rows.t).eqNullSafe(rows.h)).count() == 0


def test_rescored_paths_equal_a_loop_over_their_syllables(spark):
    paths_of = [("abcd", 1, 10, ["a", "b", "cd"]), ("abcd", 2, 12, ["ab", "cd"]), ("x", 1, 7, ["x"]), ("zzab", 1, 5, ["zz", "ab"])]
    strength = {("a", "b"): 40, ("b", "cd"): -5, ("ab", "cd"): 3}
    cost = lambda prev, cur, nxt: 100 * len(prev) + 10 * len(cur) + len(nxt) + 1000 * (prev == "#")
    want = {}
    for unit, place, base, syls in paths_of:
        won = [0] + [max(0, strength.get(p, 0)) for p in zip(syls, syls[1:], strict=False)] + [0]
        near = [(syls[i - 1] if won[i] else "#", x, syls[i + 1] if won[i + 1] else "#") for i, x in enumerate(syls)]
        want[unit, place] = base - sum(won) + sum(cost(*c) for c in near)
    coll = spark.createDataFrame([(*k, v) for k, v in strength.items()], "x string, y string, strength long")
    size = lambda c: F.length(c).cast("long")
    priced = lambda x: x.withColumn("pcost", 100 * size("prev") + 10 * size("cur") + size("nxt") + F.when(F.col("prev") == "#", 1000).otherwise(0))
    got = bk.rescored(spark.createDataFrame(paths_of, "unit string, place int, cost long, syls array<string>"), coll, priced, lambda df, name: df.localCheckpoint()).collect()
    assert {(r.unit, r.place): r.total for r in got} == want and all("".join(r.syls) == r.unit for r in got)
