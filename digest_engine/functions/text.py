"""Text columns as tokens: lower-cased maximal runs of letters and digits."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SPLIT = r"[^\p{L}\p{N}]+"


def tokens(value: Column) -> Column:
    return F.filter(F.split(F.lower(F.coalesce(value.cast("string"), F.lit(""))), SPLIT), lambda t: t != "")


def without_tags(html: Column) -> Column:
    """The text of markup: comments, scripts, styles and tags taken out."""
    return F.regexp_replace(html, r"(?is)<!--.*?-->|<(script|style)\b.*?</\1\s*>|<[^>]*>", " ")


def holds(values: list[Column], term_tokens: tuple[str, ...]) -> Column:
    """Whether one of the values holds the tokens one after the other. Values without their letters are not taken apart."""
    wanted = " " + " ".join(term_tokens) + " "
    out = F.lit(False)
    for v in values:
        lower = F.lower(F.coalesce(v.cast("string"), F.lit("")))
        if len(term_tokens) == 1:
            inside = F.array_contains(F.split(lower, SPLIT), term_tokens[0])
        else:
            inside = F.contains(F.concat(F.lit(" "), F.array_join(tokens(v), " "), F.lit(" ")), F.lit(wanted))
        for t in term_tokens:
            inside = F.contains(lower, F.lit(t)) & inside
        out = out | ((lower == F.lit(term_tokens[0])) | inside if len(term_tokens) == 1 else inside)
    return out
