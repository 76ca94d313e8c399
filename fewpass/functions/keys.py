"""Order-preserving whole numbers for keys of any type, for the radix sorts."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Bits of each kind of ordered key; strings use their first seven bytes and finish by comparison inside a bucket.
BITS = {"int": 32, "long": 62, "cents": 40, "timestamp": 52, "string": 56, "hash32": 32, "double": 63}


def ordered_bits(col: Column, kind: str) -> Column:
    """A non-negative bigint that orders as `col` does.

    int: sign flipped. long: shifted by 2^61 (values within +-2^61). cents: hundredths of a double, shifted by 2^39.
    timestamp: microseconds since the epoch (zone-less ones are read as UTC). string: leading bytes. hash32: the first
    eight hexadecimal digits. double: through Arrow (see udf.ordered_double).
    """
    if kind == "int":
        return col.cast("long") + F.lit(1 << 31)
    if kind == "long":
        return col.cast("long") + F.lit(1 << 61)
    if kind == "cents":
        return F.round(col * 100).cast("long") + F.lit(1 << 39)
    if kind == "timestamp":
        return F.unix_micros(col.cast("timestamp"))
    if kind == "string":
        return F.coalesce(F.conv(F.rpad(F.hex(F.substring(col.cast("binary"), 1, 7)), 14, "0"), 16, 10).cast("long"), F.lit(0))
    if kind == "hash32":
        return F.conv(F.substring(col, 1, 8), 16, 10).cast("long")
    if kind == "double":
        from fewpass.functions.udf import ordered_double

        return ordered_double(col)
    raise ValueError(kind)


def row_digest(table: str) -> Column:
    """md5 of a lineitem or any row's text built from whole numbers, the same in other engines."""
    if table == "lineitem":
        parts = [F.col(c).cast("string") for c in ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber")]
        parts.append(F.round("l_quantity").cast("long").cast("string"))
        parts += [F.round(F.col(c) * 100).cast("long").cast("string") for c in ("l_extendedprice", "l_discount", "l_tax")]
        parts += [F.col("l_returnflag"), F.col("l_linestatus"), F.unix_micros(F.col("l_shipdate").cast("timestamp")).cast("string")]
        return F.md5(F.concat_ws("|", *parts).cast("binary"))
    ids = {"orders": "o_orderkey", "events": "event_id", "customer": "c_custkey", "part": "p_partkey", "documents": "doc_id", "pages": "page_id", "embeddings": "vec_id"}
    return F.md5(F.col(ids[table]).cast("string").cast("binary"))


def squared_norm(vector: Column) -> Column:
    return F.aggregate(vector, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
