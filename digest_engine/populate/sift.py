"""Large tables are sifted before they are sent to a join: a bitmap of hashes of the keys that the join asks for lets
pass each row that matches one, and few others; the join itself decides. The bitmap has a fixed size, so it is broadcast
whatever the number of keys."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Rows from which a relation is sifted.
SIFT_FROM = 1_000_000
#: Bits of the bitmap, in words of 64: at most 16 MB of words.
BITS = 1 << 26


def _place(key: Column) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(BITS))


def _bit(place: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), place.bitwiseAND(F.lit(63)).cast("int"))


def sifted(rows: DataFrame, col: str, keys: DataFrame, key_col: str) -> DataFrame:
    """rows without most of those whose column is no key. Keys of another type would hash otherwise: then all rows."""
    if dict(rows.dtypes)[col] != dict(keys.dtypes)[key_col] or dict(rows.dtypes)[col] not in ("int", "bigint", "string"):
        return rows
    place = F.col("place__")
    words = keys.select(_place(F.col(key_col)).alias("place__")).groupBy(F.shiftright(place, 6).alias("word__")).agg(F.bit_or(_bit(place)).alias("bits__"))
    here = _place(F.col(col))
    found = rows.join(F.broadcast(words), F.shiftright(here, 6) == F.col("word__"))
    return found.where(F.col("bits__").bitwiseAND(_bit(here)) != 0).select(*rows.columns)
