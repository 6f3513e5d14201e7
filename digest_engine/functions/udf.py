"""The tokeniser as a pandas UDF: only to measure what the built-in expression saves. Not used by the engine."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import functions as F

from digest_engine.query.parser import tokens_of


@F.pandas_udf("array<string>")
def tokens_udf(text: pd.Series) -> pd.Series:
    return text.map(lambda t: list(tokens_of(t or "")))
