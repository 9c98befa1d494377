"""Methods against brute force on small fixtures, the worked numbers, and invariants."""

import itertools
import math

import pytest
from pyspark.sql import functions as F

from phonospark.functions import latin as la
from phonospark.functions import thai
from phonospark.operators import collocation as co
from phonospark.operators import lattice as lat
from phonospark.operators import ngrams as ng
from phonospark.operators import pronunciation as pr
from phonospark.operators import units as un
from phonospark.plans import baselines as bl
from phonospark.plans import evaluation as ev
from phonospark.plans import romanisation as rom


def docs(spark, texts):
    return spark.createDataFrame([(i, t, "en", "src1") for i, t in enumerate(texts)], "doc_id long, text string, lang string, source string")


@pytest.fixture(scope="module")
def toy(spark):
    """Sequences a b c, a b d, a c b as one-letter words."""
    rows = [("r1", 1, ["a", "b", "c"]), ("r2", 1, ["a", "b", "d"]), ("r3", 1, ["a", "c", "b"])]
    return spark.createDataFrame(rows, "raw string, n long, syls array<string>")


def test_units_and_syllables(spark):
    d = docs(spark, ["String on, er  Ünder x1y", None, "", "pfft"])
    rows = {(r.doc_id, r.ord): r.raw for r in un.chunk_rows(d).collect()}
    assert rows == {(0, 0): "string on", (0, 1): "er", (0, 2): "ünder x", (0, 3): "y", (3, 0): "pfft"}
    got = {r.word: r.syls for r in un.distinct_words(d).collect()}
    assert got["string"] == ["string"] and got["ünder"] == ["ün", "der"] and got["pfft"] == ["pfft"]
    assert all("".join(s) == w for w, s in got.items())


def test_long_chunks_are_cut_and_kept(spark):
    text = " ".join(["abcd"] * 5000) + " " + "x" * 1200
    u = un.make_units(docs(spark, [text]), keep_spaces=False).collect()
    assert "".join(r.unspaced for r in sorted(u, key=lambda r: r.piece)) == text.replace(" ", "") and max(len(r.unspaced) for r in u) <= la.MAX_CHARS


def test_witten_bell_sums_to_one_and_merges(spark, toy):
    m = ng.WittenBell(toy)
    outcomes = [r.w for r in m.uni.collect()] + ["never seen"]
    for h1, h2 in (("<s>", "a"), ("a", "b"), ("x", "y"), ("<s>", "<s>")):
        g = spark.createDataFrame([(h1, h2, w) for w in outcomes], "h1 string, h2 string, w string")
        assert sum(math.exp(-r.cost / 1e6) for r in m.price(g).collect()) == pytest.approx(1, abs=1e-4)
    half = toy.filter("raw = 'r1'"), toy.filter("raw <> 'r1'")
    for k in (1, 2, 3):
        both = ng.merge(ng.counts(half[0], k), ng.counts(half[1], k))
        assert sorted(map(tuple, both.collect())) == sorted(map(tuple, ng.counts(toy, k).select(*both.columns).collect()))


def test_viterbi_is_the_cheapest_of_all_paths(spark):
    train = docs(spark, ["on er oner ono near neon rone noreen " * 3, "one nor neo era"])
    words = spark.createDataFrame([(w,) for w in ("oner", "noreen", "onero", "xq", "rone")], "unit string")
    e = lat.edges(words, lat.patterns(un.distinct_words(train), 1), lat.exceptions(un.distinct_words(train))).persist()
    m = ng.WittenBell(un.sentences(train))
    best = {r.unit: (r.cost, r.syls) for r in lat.viterbi(e, m).collect()}
    more = lat.decode(e, m, 3, 4).collect()
    native = {r.unit: (r.cost, r.syls) for r in lat.viterbi_native(e, m).collect()}
    pairs = {r.unit: (r.cost, r.syls) for r in lat.viterbi(e, m, 2).collect()}
    odd = {(r.unit, r.form) for r in e.filter("kind = 'fallback'").collect()}
    paths = lat.segmentations(e).collect()
    counts = {r.unit: r.n_paths for r in lat.path_counts(lat.rows(e)).collect()}
    for unit in best:
        own = [p.syls for p in paths if p.unit == unit]
        assert len(own) == counts[unit] and all("".join(p) == unit for p in own)
        priced = ng.trigram_rows(spark.createDataFrame([("-".join(p), 1, p) for p in own], "raw string, n long, syls array<string>"))
        cost = {r.raw: r.c for r in priced.join(m.price(priced.select("h1", "h2", "w").distinct()), ["h1", "h2", "w"]).groupBy("raw").agg(F.sum("cost").alias("c")).collect()}
        ranked = sorted((cost["-".join(p)] + la.UNKNOWN_COST * sum((unit, f) in odd for f in p), p) for p in own)
        assert best[unit] == ranked[0]
        assert [(c, p) for _, c, p in sorted((r.place, r.cost, r.syls) for r in more if r.unit == unit)] == ranked[:4]
        two = {r.raw: r.c for r in priced.join(m.price(priced.select("h1", "h2", "w").distinct(), 2), ["h1", "h2", "w"]).groupBy("raw").agg(F.sum("cost").alias("c")).collect()}
        assert native[unit] == pairs[unit] == min((two["-".join(p)] + la.UNKNOWN_COST * sum((unit, f) in odd for f in p), p) for p in own)


def test_long_units_keep_the_order_of_ties(spark):
    """Cuts of a long unit take several words of bits; paths of equal cost still sort by their syllables."""
    train = docs(spark, ["ba be bi bo bu " * 4])
    unit = "babebibobu" * 15
    e = lat.edges(spark.createDataFrame([(unit,), ("zu",)], "unit string"), lat.patterns(un.distinct_words(train), 1), lat.exceptions(un.distinct_words(train)))
    got = {r.unit: r.syls for r in lat.viterbi(e, ng.WittenBell(un.sentences(train))).collect()}
    assert "".join(got[unit]) == unit and len(got[unit]) == 75 and got["zu"] == ["zu"]


def test_ranked_groupings_equal_enumeration(spark, toy):
    g = co.gaps(toy, co.strengths(toy)).persist()
    every = {}
    for r in co.groupings(g).collect():
        every.setdefault(r.raw, []).append((-r.strength, r.words))
    for r in co.ranked_groupings(g, 3).collect():
        assert sorted(every[r.raw])[r.place - 1] == (-r.strength, r.words)


def test_product_of_pronunciations(spark):
    opts = spark.createDataFrame([("w", 0, [(5, "a"), (1, "b")]), ("w", 1, [(2, "c"), (2, "d"), (9, "e")])], "word string, pos int, opts array<struct<cost:long,pron:string>>")
    want = sorted((x[0] + y[0], [x[1], y[1]]) for x in ((5, "a"), (1, "b")) for y in ((2, "c"), (2, "d"), (9, "e")))
    full = [(r.cost, r.pron.split("-")) for r in pr.product(opts, ["word"]).orderBy("k").collect()]
    assert full == want and [(r.cost, r.pron.split("-")) for r in pr.product(opts, ["word"], 2).orderBy("k").collect()] == want[:2]


def test_collocation_numbers(spark, toy):
    c = {(r.x, r.y): r for r in co.strengths(toy).collect()}
    assert (c["a", "b"].n_adj, c["a", "b"].n_skip) == (2, 1) and (c["a", "c"].n_adj, c["a", "c"].n_skip) == (1, 1)
    assert c["a", "b"].strength == round(math.log(2.5 / 1.5) * 1e6) and c["a", "c"].strength == 0
    strict = {(r.x, r.y): r.strength for r in co.strengths(toy, "strict").collect()}
    assert strict["a", "b"] == round(math.log(2) * 1e6) and strict["b", "c"] is None


def test_free_grouping_equals_best_of_all(spark, toy):
    g = co.gaps(toy, co.strengths(toy)).persist()
    free = {}
    for r in co.group_free(g).orderBy("raw", "word_no").collect():
        free.setdefault(r.raw, []).append((r.word, r.strength))
    every = co.groupings(g).collect()
    for raw, ws in free.items():
        assert sum(s for _, s in ws) == max(r.strength for r in every if r.raw == raw)
        assert len([r for r in every if r.raw == raw]) == 4
    lex = spark.createDataFrame([("abc",), ("bd",)], "word string")
    best = {r.raw: (r.strength, r.words) for r in co.group_lexicon(g, lex).collect()}
    for raw, got in best.items():
        allowed = [(-r.strength, r.words.split(" ")) for r in every if r.raw == raw and all(len(w) == 1 or w in ("abc", "bd") for w in r.words.split(" "))]
        assert (-got[0], got[1]) == min(allowed)
    user = spark.createDataFrame([("bd",)], "word string")
    assert {r.raw: r.words for r in co.group_lexicon(g, lex, user).collect()}["r2"] == ["a", "bd"]


def test_pronunciation_argmax_equals_product(spark):
    train = docs(spark, ["cat catler caster sail sais", "les mets cats ras rase"])
    ctx = pr.context_counts(pr.aligned(train))
    rows = pr.aligned(docs(spark, ["catler rase unseenish"]))
    got = pr.decode(rows, ctx).collect()
    table = {}
    for r in ctx.collect():
        table.setdefault((r.prev, r.cur, r.nxt), {})[r.pron] = r.n
    for word, own in itertools.groupby(sorted(got, key=lambda r: (r.word, r.pos)), key=lambda r: r.word):
        own = list(own)
        if any(r.level != 1 for r in own):
            continue
        options = [sorted(table[r.prev, r.cur, r.nxt].items()) for r in own]
        best = max(itertools.product(*options), key=lambda p: math.prod(n for _, n in p))
        assert math.prod(n for _, n in best) == math.prod(table[r.prev, r.cur, r.nxt][r.pred] for r in own)


def test_word_context_is_isolated(spark):
    a, b = pr.aligned(docs(spark, ["catler here"])), pr.aligned(docs(spark, ["other catler there"]))
    pick = lambda x: sorted((r.pos, r.pron) for r in x.filter("word = 'catler'").collect())
    assert pick(a) == pick(b)


def test_linking_needs_one_word(spark):
    p = {r.word: r.pron for r in rom._word_prons(pr.aligned(docs(spark, ["catler", "cat ler"]))).collect()}
    assert "+" in p["catler"] and "+" not in p["cat"]


def test_thai_examples(spark):
    want = {("raat2+cha3-thee0-wii0", "word"): "ratchathewi", ("raat2 thee0-wii0", "text"): "rat thewi", ("pha3+nat3 ni3-khom0", "text"): "phanat nikhom", ("pha3+nat3+sa1-ni3-khom0", "word"): "phanatsanikhom", ("kɛŋ1 haŋ4 mɛw0", "person"): "Kaenghangmaeo", ("kɛŋ1 haŋ4 mɛw0", "place"): "Kaeng Hang Maeo", ("sam4-?aŋ0", "word"): "sam-ang", ("sa1-?aat1", "word"): "sa-at", ("pra1-sop1 khwaam0 sam4-ret1", "text"): "prasop khwam samret"}
    got = {(r.pron, r.kind): r.roman for r in spark.createDataFrame(list(thai.EXAMPLES), "pron string, kind string").select("pron", "kind", thai.layout(F.col("pron"), F.col("kind")).alias("roman")).collect()}
    assert want.items() <= got.items()


def test_join_rule_and_roman(spark):
    one = lambda c: spark.range(1).select(c.alias("c")).head().c
    arr = lambda *x: F.array(*(F.lit(v) for v in x))
    assert one(la.join_syllables(arr("sam", "ang"))) == "sam-ang" and one(la.join_syllables(arr("sa", "nga"))) == "sa-nga" and one(la.join_syllables(arr("sa", "ta"))) == "sata"
    assert one(la.roman(F.lit("kaaw0"))) == "kao" and one(la.roman(F.lit("lEEN2"))) == "laeng"


def test_findings_of_the_experiments(spark):
    """Running text beats place names; added names with one-word mode help names; context beats the syllable alone; the
    cascade beats rules alone; causes add up."""
    d = "/root/testdata/sf0.001"
    text = ev.accuracy(ev.judged_text(spark, d)).head()
    places = {r.kind: r for r in ev.accuracy_names(spark, d).collect()}["place"]
    assert text.basis_points > places.basis_points
    words = {r.model: r.basis_points for r in ev.ablation_grid(spark, d).collect()}
    assert words["full"] >= words["centre only"] and words["full"] > text.basis_points
    moved = {r.outcome: r.names for r in ev.retest_delta(spark, d).groupBy("outcome").agg(F.sum("names").alias("names")).collect()}
    assert moved.get("fixed", 0) > moved.get("broken", 0)
    rules = bl.rules_only_baseline(spark, d).agg(F.sum("correct").alias("c"), F.sum("n").alias("n")).head()
    assert rules.n == text.n and rules.c < text.correct
    causes = {r.cause: r.tokens for r in ev.error_taxonomy(spark, d).collect()}
    assert sum(causes.values()) == text.n and causes["correct"] == text.correct


def test_plans(spark):
    d = "/root/testdata/sf0.001"
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    from phonospark.plans import relational as rel

    assert "Cartesian" not in plan(rel.join_star(spark, d)) and "BroadcastHashJoin" in plan(rel.join_broadcast(spark, d))
    scan = plan(rel.scan_parquet(spark, d))
    assert "text" not in scan.split("ReadSchema")[1]
    assert "PushedFilters: [In(lang" in plan(rel.filter_letters(spark, d)) or "In(lang" in plan(rel.filter_letters(spark, d))


def test_rules_alone_need_no_trained_model(spark, tmp_path):
    from phonospark.sources import io

    own = tmp_path / "sf0.001"
    own.symlink_to("/root/testdata/sf0.001")
    assert bl.rules_only_baseline(spark, str(own)).count() > 0
    made = {name for _, source, name in io._STORED if source == str(own)}
    assert "true_units" in made and not made & {"trigrams", "collocations", "contexts", "cascade", "judged_units"}


def test_boundaries_need_no_sounds(spark, tmp_path):
    from phonospark.sources import io

    own = tmp_path / "sf0.001"
    own.symlink_to("/root/testdata/sf0.001")
    assert {r.kind for r in ev.boundary_f1_running(spark, str(own)).collect()} == {"word", "syllable"}
    made = {name for _, source, name in io._STORED if source == str(own)}
    assert "words_found" in made and not made & {"contexts", "cascade", "judged_units", "true_units"}


def test_spoken_cuts_a_form_once(spark):
    form = F.col("form")
    assert str(la.spoken(form, short=True, link=True, lead=True)).count("regexp_extract") <= 3
    assert spark.createDataFrame([("strang",)], "form string").select(la.spoken(form, short=True, link=True, lead=True).alias("p")).head().p == "sa1+traN1+Na1"
