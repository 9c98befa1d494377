"""Text units: words, chunks and their syllables; distinct units carry their counts, so each is decoded once."""

from __future__ import annotations

import re
from collections import Counter, defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import latin as la

#: Words that a worker counts before it passes them on; bounds its memory, not what is counted.
HELD_WORDS = 300_000


def dealt(df: DataFrame, *key: str) -> DataFrame:
    """The same rows (by a key) in as many parts as a shuffle has: few rows with much work behind them are not packed together."""
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), *key)


def word_rows(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source, pos, word: one row per letter run."""
    return docs.select("doc_id", "lang", "source", F.posexplode(la.words(F.col("text"))).alias("pos", "word"))


def counted_words(docs: DataFrame) -> DataFrame:
    """(word, lang, n): the words of word_rows, counted before they are rows."""

    def count(batches):
        held, words = defaultdict(Counter), re.compile(la.WORD)

        def rows():
            for lang, own in held.items():
                yield pa.RecordBatch.from_arrays([pa.array(list(own), pa.string()), pa.array([lang] * len(own), pa.string()), pa.array(list(own.values()), pa.int64())], ["word", "lang", "n"])
            held.clear()

        for batch in batches:
            for text, lang in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                held[lang].update(words.findall(text))
                if sum(map(len, held.values())) > HELD_WORDS:
                    yield from rows()
        yield from rows()

    x = docs.select(F.lower(F.coalesce("text", F.lit(""))).alias("text"), "lang").mapInArrow(count, "word string, lang string, n long")
    return x.groupBy("word", "lang").agg(F.sum("n").alias("n"))


def chunk_rows(docs: DataFrame) -> DataFrame:
    """doc_id, lang, ord, raw: letter runs joined by single spaces."""
    return docs.select("doc_id", "lang", F.posexplode(la.chunks(F.col("text"))).alias("ord", "raw"))


def make_units(docs: DataFrame, keep_spaces: bool = True, max_chars: int = la.MAX_CHARS) -> DataFrame:
    """doc_id, lang, ord, piece, raw, unspaced, truncated: chunks; one over max_chars is cut at a space, or hard without one."""
    rows = chunk_rows(docs)
    cut = F.regexp_extract_all("raw", F.lit(rf"(\S.{{0,{max_chars - 1}}})(?: |$)|(\S{{1,{max_chars}}})"), F.lit(0))
    pieces = F.when(F.length("raw") <= max_chars, F.array("raw")).otherwise(F.transform(cut, lambda s: F.trim(s)))
    out = rows.select("doc_id", "lang", "ord", F.posexplode(pieces).alias("piece", "part"), (F.length("raw") > max_chars).alias("truncated"))
    plain = F.replace(F.col("part"), F.lit(" "), F.lit(""))
    return out.select("doc_id", "lang", "ord", "piece", (F.col("part") if keep_spaces else plain).alias("raw"), plain.alias("unspaced"), "truncated")


def distinct_words(docs: DataFrame) -> DataFrame:
    """word, n, syls: each distinct word with its count and syllables."""
    return dealt(word_rows(docs).groupBy("word").agg(F.count("*").alias("n"))).withColumn("syls", la.syllables(F.col("word")))


def sentences(docs: DataFrame) -> DataFrame:
    """raw, n, syls: each distinct chunk with its count and the syllables of its spaced words."""
    return dealt(chunk_rows(docs).groupBy("raw").agg(F.count("*").alias("n"))).withColumn("syls", la.chunk_syllables(F.col("raw")))


def syllable_rows(docs: DataFrame) -> DataFrame:
    """doc_id, lang, source, word_no, word, pos, form: one row per syllable token."""
    w = word_rows(docs).withColumnRenamed("pos", "word_no")
    return w.select("doc_id", "lang", "source", "word_no", "word", F.posexplode(la.syllables(F.col("word"))).alias("pos", "form"))


def told(rows: DataFrame, items: str, table: DataFrame, on: list[str]) -> DataFrame:
    """(id, told): for every row (id, list `items` of structs with the columns `on`) what `table` has of its items, in order.

    Only ids and items are shuffled, not what else a row holds; items that the table lacks are left out.
    """
    each = rows.select("id", F.posexplode(items).alias("k", "x")).select("id", "k", *(F.col(f"x.{c}").alias(c) for c in on))
    return each.join(table, on).groupBy("id").agg(F.array_sort(F.collect_list(F.struct("k", *table.columns))).alias("told"))
