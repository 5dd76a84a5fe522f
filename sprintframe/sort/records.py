"""Sort records: (key, val, rid, home), made from any table.

key is what is sorted, rid breaks ties and makes the order total, val is the
rest of a record, and home is the logical server that holds it at the start.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def md5_key(ident: Column, length: int = 10) -> Column:
    """A uniform key of hex digits that any engine can recompute."""
    return F.substring(F.md5(ident.cast("string")), 1, length)


def bell_key(ident: Column, parts: int = 6) -> Column:
    """A bell-shaped key: the zero-padded sum of 4-digit pieces of an md5."""
    digest = F.md5(ident.cast("string"))
    pieces = [F.conv(F.substring(digest, 1 + 4 * i, 4), 16, 10).cast("long") for i in range(parts)]
    total = pieces[0]
    for p in pieces[1:]:
        total = total + p
    return F.lpad(total.cast("string"), 10, "0")


def key_prefix(key: Column, digits: int = 8) -> Column:
    """The first hex digits of a key as a number of the same order."""
    return F.conv(F.substring(key, 1, digits), 16, 10).cast("long")


def padded_value(columns: list[str], width: int = 90) -> Column:
    """The other columns as one text of fixed width."""
    return F.rpad(F.concat_ws(";", *[F.col(c).cast("string") for c in columns]), width, ".")


def prepare(df: DataFrame, key: Column, rid: Column, servers: int, val: Column | None = None, home: Column | None = None) -> DataFrame:
    """Records of df; by default a record's home is its rid modulo the number of servers."""
    where = F.pmod(rid, F.lit(servers)) if home is None else home
    cols = [key.alias("key"), rid.alias("rid"), where.cast("int").alias("home")]
    return df.select(*cols) if val is None else df.select(*cols, val.alias("val"))
