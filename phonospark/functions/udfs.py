"""User-facing functions: a SQL scalar function, an Arrow aggregate and a table function."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def _entropy(n: pd.Series) -> float:
    p = np.sort(n.to_numpy()) / n.sum()
    return float(-(p * np.log(p)).sum())


def entropy(counts: str) -> Column:
    """Entropy in nats of a group's counts, an Arrow aggregate."""
    return F.pandas_udf(_entropy, "double")(counts)


class Substrings:
    """Rows (b, size, form) of all substrings up to a length."""

    def eval(self, word: str, longest: int):
        for b in range(len(word)):
            for k in range(1, min(longest, len(word) - b) + 1):
                yield b, k, word[b : b + k]


def register(spark: SparkSession) -> None:
    """bare_form(form): accents folded, doubled letters single; substrings_of(word, longest)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION bare_form(form STRING) RETURNS STRING RETURN replace(replace(translate(form, 'àáâäãåèéêëìíîïòóôöõùúûüýÿ', 'aaaaaaeeeeiiiiooooouuuuyy'), 'ss', 's'), 'll', 'l')")
    spark.udtf.register("substrings_of", F.udtf(Substrings, returnType="b int, size int, form string"))
