"""One comparable form for values of all types.

A value's canonical form is its type family (one letter) and a text: integers, decimals and doubles compare as numbers
(3 and 3.0 are equal, -0.0 is 0), booleans, times and strings each among themselves.  NULL stays NULL; NaN is one value.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

NUMBER, TEXT, BOOLEAN, TIME, BYTES, OTHER = "n", "s", "b", "t", "x", "o"


def family(kind: T.DataType) -> str:
    """The type family whose values can be equal to each other."""
    if isinstance(kind, T.NumericType):
        return NUMBER
    if isinstance(kind, T.BooleanType):
        return BOOLEAN
    if isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
        return TIME
    if isinstance(kind, T.BinaryType):
        return BYTES
    return TEXT if isinstance(kind, (T.StringType, T.CharType, T.VarcharType)) else OTHER


def canonical(column: Column, kind: T.DataType) -> Column:
    """The canonical form as a string; NULL for NULL."""
    tag = family(kind)
    if isinstance(kind, T.IntegralType):
        text = column.cast("string")
    elif isinstance(kind, (T.FloatType, T.DoubleType)):
        x = column.cast("double")
        whole = (F.abs(x) < 1e15) & (x == F.floor(F.when(F.abs(x) < 1e15, x).otherwise(0.0)))
        text = F.when(whole, F.when(F.abs(x) < 1e15, x).otherwise(0.0).cast("long").cast("string")).otherwise(x.cast("string"))
    elif isinstance(kind, T.DecimalType):
        x = column.cast("string")
        text = F.when(x.contains("."), F.regexp_replace(x, r"\.?0+$", "")).otherwise(x)
        text = F.when(text == "-0", "0").otherwise(text)
    elif tag == TIME:
        text = F.date_format(column.cast("timestamp"), "yyyy-MM-dd'T'HH:mm:ss.SSSSSS")
    elif tag == BYTES:
        text = F.hex(column)
    elif tag == OTHER:
        text = F.to_json(F.struct(column.alias("v")))
    else:
        text = column.cast("string")
    return F.when(column.isNotNull(), F.concat(F.lit(tag), text))


def value_hash(canon: Column) -> Column:
    """64-bit stand-in of a canonical value; NULL keeps a number of its own."""
    return F.xxhash64(F.coalesce(canon, F.lit("")))
