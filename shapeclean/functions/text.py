"""Canonical text of any column, and the shape of a value."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def to_text(df: DataFrame, name: str) -> Column:
    """The column as the text that structures are inferred on: dates as yyyy/MM/dd, timestamps with seconds, doubles with two decimals."""
    kind = df.schema[name].dataType
    if isinstance(kind, T.DateType):
        return F.date_format(F.col(name), "yyyy/MM/dd")
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return F.date_format(F.col(name), "yyyy/MM/dd HH:mm:ss")
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return F.expr(f"format_string('%.2f', `{name}`)")
    if isinstance(kind, (T.ArrayType, T.MapType, T.StructType)):
        return F.to_json(F.col(name))
    return F.col(name).cast("string")


def shape(value: Column) -> Column:
    """Runs of capitals, small letters and digits as A, a and 9 with + for runs of two or more; all other characters as they are."""
    # Control characters stand for runs until all classes are done, so that a sign isn't taken for a letter.
    for k, run in enumerate(("[A-Z]", "[a-z]", "[0-9]")):
        value = F.regexp_replace(value, f"{run}{run}+", chr(1 + 2 * k))
        value = F.regexp_replace(value, run, chr(2 + 2 * k))
    for k, sign in enumerate("Aa9"):
        value = F.regexp_replace(value, chr(1 + 2 * k), f"{sign}+")
        value = F.regexp_replace(value, chr(2 + 2 * k), sign)
    return value


def shape_profile(df: DataFrame, column: str) -> DataFrame:
    """shape, n and the smallest example: one shuffle of partial counts, however many rows there are."""
    value = to_text(df, column)
    return df.where(value.isNotNull()).groupBy(shape(value).alias("shape")).agg(F.count("*").alias("n"), F.min(value).alias("example"))
