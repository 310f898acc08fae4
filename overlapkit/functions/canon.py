"""Canonical strings: the same value of any type becomes the same string."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T


def canon(col: Column, dtype: T.DataType, lower: bool = False) -> Column:
    """Type-independent string of a scalar column; null and empty become null.

    Integral numbers of any type give the same digits, so an id kept as a string elsewhere still
    matches. Doubles that are not integral are cut to six decimals; timestamps are microseconds.
    """
    if isinstance(dtype, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        out = col.cast("string")
    elif isinstance(dtype, (T.FloatType, T.DoubleType)):
        d = col.cast("double")
        whole = (d == F.floor(d)) & (F.abs(d) < 1e15)
        text = d.cast("string")  # the shortest digits; where six decimals hold them, the decimal has the same
        plain = F.abs(d).between(1e-3, 9999999.0) & (F.length(text) - F.instr(text, ".") <= 6)
        out = F.when(plain, text).otherwise(F.rtrim(d.cast("decimal(18,6)").cast("string"), F.lit("0")))
        out = F.when(whole, F.when(whole, d).cast("bigint").cast("string")).when(F.isnan(d), F.lit("nan")).otherwise(out)
    elif isinstance(dtype, T.DecimalType):
        text = col.cast("string")
        out = F.when(text.contains("."), F.regexp_replace(F.regexp_replace(text, "0+$", ""), r"\.$", "")).otherwise(text)
    elif isinstance(dtype, T.BooleanType):
        out = F.when(col, "true").when(~col, "false")
    elif isinstance(dtype, T.DateType):
        out = F.date_format(col, "yyyy-MM-dd")
    elif isinstance(dtype, T.TimestampNTZType):
        out = F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), col).cast("string")
    elif isinstance(dtype, T.TimestampType):
        out = F.unix_micros(col).cast("string")
    elif isinstance(dtype, T.BinaryType):
        out = F.hex(col)
    else:
        out = F.trim(col.cast("string"))
        out = F.lower(out) if lower else out
    return F.when(out != "", out)


def is_scalar(dtype: T.DataType) -> bool:
    return not isinstance(dtype, (T.ArrayType, T.MapType, T.StructType))


def leaf_columns(schema: T.StructType, prefix: str = "") -> list[tuple[str, T.DataType]]:
    """(path, type) of scalar leaves; structs are entered, other nested types are left to their own set."""
    out: list[tuple[str, T.DataType]] = []
    for f in schema.fields:
        path = f"{prefix}{f.name}"
        out += leaf_columns(f.dataType, path + ".") if isinstance(f.dataType, T.StructType) else [(path, f.dataType)]
    return out
