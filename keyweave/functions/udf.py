"""Vectorised Python functions, for tokenizers that Spark lacks. Slower than ``text.tokens``."""

from collections.abc import Callable

import pandas as pd
from pyspark.sql import functions as F


def tokenize_with(function: Callable[[str], list[str]]):
    """A pandas UDF around ``function``; null text has no token."""

    @F.pandas_udf("array<string>")
    def udf(text: pd.Series) -> pd.Series:
        return text.fillna("").map(function)

    return udf
