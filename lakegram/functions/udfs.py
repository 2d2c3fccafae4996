"""Scores and products as pandas functions, for plans that cannot use the built-in expressions they are checked against."""

from __future__ import annotations

import pandas as pd
from pyspark.sql.functions import pandas_udf


def udf_score():
    """(s, gamma) -> s²/gamma: a trial's gain on an empty basis, in Arrow batches."""

    @pandas_udf("double")
    def score(s: pd.Series, gamma: pd.Series) -> pd.Series:
        return (s * s / gamma).where(gamma > 0)

    return score


def udaf_gram():
    """(n, x, z) -> sum n x z over a group: a Gram entry as a grouped aggregate."""

    @pandas_udf("double")
    def gram(n: pd.Series, x: pd.Series, z: pd.Series) -> float:
        return float((n * x * z).sum())

    return gram
