"""Tables that training leaves behind: read from the text once for a session and an input folder, then read as tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import latin as la
from ..operators import collocation as co
from ..operators import lattice as lat
from ..operators import ngrams as ng
from ..operators import packed as pk
from ..operators import pronunciation as pr
from ..operators import units as un
from ..sources.io import stored
from ..sources.tables import documents, spread


def train(s, d) -> DataFrame:
    return documents(s, d, "train")


def test(s, d) -> DataFrame:
    return documents(s, d, "test")


def _counted(s, d, part) -> DataFrame:
    """(word, lang, n) of a part."""
    return stored(s, d, f"words_{part}", lambda: un.counted_words(documents(s, d, part)))


def train_words(s, d) -> DataFrame:
    """(word, lang, n) of the training documents."""
    return _counted(s, d, "train")


def word_counts(s, d, part: str = "test") -> DataFrame:
    """(word, lang, n)."""
    return _counted(s, d, part)


def train_types(s, d) -> DataFrame:
    """(word, n, syls) of the training documents."""
    return un.dealt(train_words(s, d).groupBy("word").agg(F.sum("n").alias("n"))).withColumn("syls", la.syllables(F.col("word")))


def train_sentences(s, d) -> DataFrame:
    """(raw, n, syls): distinct training chunks with the syllables of their words, cut once."""

    def build():
        return un.chunk_rows(train(s, d)).groupBy("raw").agg(F.count("*").alias("n")).withColumn("syls", la.chunk_syllables(F.col("raw")))

    return spread(stored(s, d, "sentences_train", build))


def lexicon(s, d) -> DataFrame:
    return train_words(s, d).select("word").distinct()


def patterns(s, d) -> DataFrame:
    return stored(s, d, "patterns", lambda: lat.patterns(train_types(s, d)))


def exceptions(s, d) -> DataFrame:
    return stored(s, d, "exceptions", lambda: lat.exceptions(train_types(s, d)))


def language_model(s, d) -> ng.WittenBell:
    return ng.WittenBell(train_sentences(s, d), lambda name, build: stored(s, d, name, build))


def packed_model(s, d) -> pk.Model:
    """The same statistics for the decoder, counted from the text without a row for a syllable."""
    store = stored(s, d, "packed_trigrams", lambda: pk.store_of_text(train(s, d).select("text")))
    return pk.Model(store, lambda df, name: stored(s, d, name, lambda: df))


def cut_collocations(s, d) -> DataFrame:
    """(x, y, strength) of collocations between forms that a cut can have, counted from the text without a row for a pair."""
    return stored(s, d, "cut_collocations", lambda: pk.neighbours_of_text(train(s, d).select("text")).select("x", "y", co.strength().alias("strength")))


def collocations(s, d) -> DataFrame:
    return stored(s, d, "collocations", lambda: co.strengths(train_sentences(s, d)))


def aligned_train(s, d) -> DataFrame:
    return pr.aligned_words(spread(train_words(s, d)).select("word", "lang"))


def contexts(s, d) -> DataFrame:
    """(prev, cur, nxt, pron, n) of the training word types."""
    return stored(s, d, "contexts", lambda: pr.word_contexts(spread(train_words(s, d)).select("word", "lang")))
