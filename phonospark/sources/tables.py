"""Reading the given tables, column-pruned."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TEST_FOLD, FOLDS = 0, 10
#: Below this many bytes a table is often one row group, which one task would read alone; larger ones have splits of their own.
SMALL_BYTES = 1 << 30


def table(spark: SparkSession, sf_dir: str, name: str, *cols: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def spread(df: DataFrame) -> DataFrame:
    """The same rows, dealt over the cores where a small table comes in fewer files than there are cores."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    few = len(df.inputFiles()) < cores
    return df.repartition(cores) if few and int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())) < SMALL_BYTES else df


def documents(spark: SparkSession, sf_dir: str, part: str = "all") -> DataFrame:
    """doc_id, text, lang, source; part: all, train or test (every tenth id is held out, as the experiment asks for)."""
    d = table(spark, sf_dir, "documents", "doc_id", "text", "lang", "source")
    held = F.col("doc_id") % FOLDS == TEST_FOLD
    return spread(d if part == "all" else d.filter(held if part == "test" else ~held))
