"""The cascade with parts left out, sounds by characters, and streams that end in files."""

from collections import Counter

from pyspark.sql import functions as F

from phonospark.plans import ablation, models, romanisation
from phonospark.streaming import queries as streaming

DIR = "/root/testdata/sf0.001"


def test_characters_stand_for_all_sounds(spark):
    rows = romanisation.aligned_test(spark, DIR)
    whole = lambda k, c: F.array_join(F.transform(F.array_sort(F.collect_list(F.struct(k, c.alias("x")))), lambda y: y["x"]), "")
    a = ablation.sound_rows(rows).groupBy("word", "lang").agg(whole("i", F.col("sound")).alias("a"), F.count("*").alias("n"))
    b = rows.groupBy("word", "lang").agg(whole("pos", ablation.bare_sounds("pron")).alias("b"))
    j = a.join(b, ["word", "lang"])
    assert j.count() == models.word_counts(spark, DIR).count() > 0
    assert j.filter((F.col("a") != F.col("b")) | (F.col("n") != F.length("word"))).count() == 0


def test_usual_sound_of_a_window(spark):
    rows = [("ab", "x"), ("ab", "y"), ("ab", "y"), ("cd", "q"), ("cd", "p")]
    got = ablation._usual(spark.createDataFrame(rows, "w3 string, sound string"), "w3").collect()
    assert {r[0]: r[1] for r in got} == {"ab": "y", "cd": "p"}


def test_parts_left_out(spark):
    got = {r["model"]: r for r in ablation.ablation_text(spark, DIR).collect()}
    assert set(got) == set(ablation.PARTS)
    assert len({r["n"] for r in got.values()}) == 1 and got["full"]["n"] > 0
    assert got["full"]["correct"] > got["no collocations"]["correct"]
    assert got["full"]["correct"] >= got["centre only"]["correct"]


def test_registry_of_words(spark):
    got = {r["word"]: r["n"] for r in streaming.stream_state_lexicon(spark, DIR).collect()}
    words = romanisation.table(spark, DIR, "conversations", "text").select(F.explode(romanisation.la.words(F.col("text"))))
    assert got == Counter(r[0] for r in words.collect())
