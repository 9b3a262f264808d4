"""Functions that Spark has no built-in for, as vectorised UDFs, a grouped aggregate and a table function."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .student import t_below


@F.pandas_udf(T.DoubleType())
def student_cdf(t: pd.Series, df: pd.Series) -> pd.Series:
    """Share of Student's t distribution below t. Equal arguments are computed once a batch; null arguments give null."""
    rows = pd.DataFrame({"t": t.astype(float).round(12), "df": df.astype(float)})
    known = rows.dropna().drop_duplicates()
    value = {(a, b): t_below(a, b) for a, b in zip(known.t, known.df, strict=True) if b > 0}
    return pd.Series([value.get((a, b)) for a, b in zip(rows.t, rows.df, strict=True)], dtype=float)


@F.pandas_udf(T.DoubleType())
def weighted_median(value: pd.Series, weight: pd.Series) -> float:
    """Least value at which half of the weight is reached. Callers add up the weights of equal values first, so a group holds its distinct values only."""
    known = value.notna() & weight.notna() & (weight > 0)
    if not known.any():
        return None
    own = pd.DataFrame({"v": value[known], "w": weight[known]}).sort_values("v")
    reached = own.w.cumsum().to_numpy()
    return float(own.v.iloc[int(np.searchsorted(reached, reached[-1] / 2, "left"))])


@F.udtf(returnType=T.StructType([T.StructField("token", T.StringType())]))
class WordGrams:
    """Lower-case words of a text and their pairs, one row each; a null text has none."""

    def eval(self, text: str) -> Iterator[tuple[str]]:
        import re

        words = [w for w in re.split("[^a-z0-9]+", (text or "").lower()) if w]
        for w in words:
            yield (w,)
        for a, b in zip(words, words[1:], strict=False):
            yield (f"{a} {b}",)
