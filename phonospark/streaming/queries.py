"""Structured Streaming over the given tables: each query runs its stream to the end of what is there and returns the result."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import latin as la
from ..sources.io import fresh
from ..sources.tables import table

QUERIES: dict = {}


def query(f):
    QUERIES[f.__name__] = f
    return f


def stream(s: SparkSession, d: str, name: str) -> DataFrame:
    """A table's files as a stream; a table of one file is picked by name from its folder."""
    whole = table(s, d, name)
    files = whole.inputFiles()
    reader = s.readStream.schema(whole.schema)
    if len(files) == 1 and files[0].endswith(f"/{name}.parquet"):
        return reader.option("pathGlobFilter", f"{name}.parquet").parquet(d)
    return reader.parquet(f"{d}/{name}.parquet")


def ended(s: SparkSession, df: DataFrame, mode: str, key: list[str] | None = None) -> DataFrame:
    """Runs to the end of the input, into files of the shared folder. append: all rows; complete: the last version of the result;
    update: the last version of every row by its key. A batch that is run again replaces its files."""
    check, path = fresh(s, "stream"), fresh(s, "streamed")
    if mode == "append":
        df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", check).format("parquet").start(path).awaitTermination()
        return s.read.schema(df.schema).parquet(path)
    done = []

    def put(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/version={number}")
        done.append(number)

    df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", check).foreachBatch(put).start().awaitTermination()
    if not done:
        return s.createDataFrame([], df.schema)
    if mode == "complete":
        return s.read.schema(df.schema).parquet(f"{path}/version={max(done)}")
    rest = [c for c in df.columns if c not in key]
    versions = s.read.option("basePath", path).parquet(path)
    return versions.groupBy(*key).agg(F.max_by(F.struct(*rest), "version").alias("row")).select(*key, "row.*").select(*df.columns)


@query
def stream_transcribe(s, d):
    """Words of arriving documents with the spelling that the rules give, appended."""
    docs = stream(s, d, "documents").select("doc_id", F.posexplode(la.words(F.col("text"))).alias("pos", "word"))
    spelled = la.join_syllables(F.transform(la.syllables(F.col("word")), lambda f: la.roman(la.spoken(f, short=True))))
    return ended(s, docs.select("doc_id", "pos", "word", spelled.alias("roman")), "append")


@query
def stream_ngram_counts(s, d):
    """Syllable counts kept up to date over conversations."""
    syl = stream(s, d, "conversations").select(F.explode(la.words(F.col("text"))).alias("word")).select(F.explode(la.syllables(F.col("word"))).alias("form"))
    return ended(s, syl.groupBy("form").agg(F.count("*").alias("n")), "complete")


def _label(start: str) -> Column:
    """A time as it is written, whatever the session's time zone."""
    return F.date_format(start, "yyyy-MM-dd HH:mm:ss").alias("start")


def _events(s, d, delay="1 hour"):
    return stream(s, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type").withWatermark("ts", delay)


@query
def stream_tumbling(s, d):
    g = _events(s, d).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return ended(s, g.select(_label("window.start"), "event_type", "n"), "complete")


@query
def stream_sliding(s, d):
    g = _events(s, d).groupBy(F.window("ts", "2 hours", "1 hour"), "event_type").agg(F.count("*").alias("n"))
    return ended(s, g.select(_label("window.start"), "event_type", "n"), "complete")


@query
def stream_session(s, d):
    """Sessions of a user with gaps under half an hour."""
    g = _events(s, d).groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n"))
    return ended(s, g.select(_label("session_window.start"), "user_id", "n"), "complete")


@query
def stream_dedup(s, d):
    """One row per event id, each event sent twice."""
    e = _events(s, d, "365 days").select("event_id", "ts", "event_type", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy"))
    return ended(s, e.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"), "append")


@query
def stream_interval_join(s, d):
    """Clicks and purchases of a user within an hour, two watermarks."""
    c = _events(s, d, "365 days").filter("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("t0"))
    p = _events(s, d, "365 days").filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("u"), F.col("ts").alias("t1"))
    j = c.join(p, F.expr("user_id = u AND t1 > t0 AND t1 <= t0 + interval 1 hour"))
    return ended(s, j.select("click", "purchase", "user_id"), "append")


@query
def stream_late_data(s, d):
    """Windows that the watermark has closed, appended; later rows for them are dropped."""
    g = _events(s, d, "10 minutes").groupBy(F.window("ts", "1 hour")).agg(F.count("*").alias("n"))
    return ended(s, g.select(_label("window.start"), "n"), "append")


def _registry(key, frames, state):
    """The count of one word, kept in the state."""
    n = (state.get[0] if state.exists else 0) + sum(len(pdf) for pdf in frames)
    state.update((n,))
    yield pd.DataFrame({"word": [key[0]], "n": [n]})


@query
def stream_state_lexicon(s, d):
    """Registry of the words met so far, in custom state by word."""
    w = stream(s, d, "conversations").select(F.explode(la.words(F.col("text"))).alias("word"))
    out = w.groupBy("word").applyInPandasWithState(_registry, "word string, n long", "n long", "update", "NoTimeout")
    return ended(s, out, "update", ["word"])
