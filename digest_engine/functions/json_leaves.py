"""Values inside JSON strings, for tables whose terms hide there."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def leaf(json: Column | str, path: str, kind: str = "string") -> Column:
    """A value by path, null where the text is no JSON or lacks it."""
    return F.try_variant_get(F.try_parse_json(F.col(json) if isinstance(json, str) else json), path, kind)


def leaves(json: Column | str) -> Column:
    """All values of a flat JSON object, joined by spaces: what the index would tokenise without the field names."""
    return F.array_join(F.map_values(F.from_json(F.col(json) if isinstance(json, str) else json, "map<string,string>")), " ")
