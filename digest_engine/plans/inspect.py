"""Reading physical plans: what a query will cost before it runs."""

from __future__ import annotations

import contextlib
import io
import re
from collections import Counter

from pyspark.sql import DataFrame


def plan_text(df: DataFrame, mode: str = "formatted") -> str:
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain(mode)
    return out.getvalue()


def operators(df: DataFrame) -> Counter:
    """How often each physical operator occurs."""
    return Counter(m[1] for m in re.finditer(r"^[\s:+*\-]*(?:\(\d+\) )?(\w+)", plan_text(df, "simple").split("== Physical Plan ==")[-1], re.M))


def pushed_filters(df: DataFrame) -> list[str]:
    return re.findall(r"(?:PushedFilters|PartitionFilters): (\[[^\]]+\])", plan_text(df))


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: (struct<[^\n]*>)", plan_text(df))


def check_row_path(df: DataFrame) -> list[str]:
    """What a plan of population must not hold: products and Python."""
    return sorted(k for k in operators(df) if re.search("Cartesian|NestedLoop|Python|Pandas|Arrow", k))
