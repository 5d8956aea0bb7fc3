"""Sort keys as single ordered values.

An encoded key is one column whose order is the wanted order: numbers, dates and timestamps become
longs or doubles, strings stay strings, several columns become a struct. A falling order is negated.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Stands before or after every encoded long.
LEAST, MOST = -(2**62), 2**62


def cents(c: str | Column) -> Column:
    return F.round(F.col(c) * 100 if isinstance(c, str) else c * 100).cast("long")


def micros(c: str) -> Column:
    return F.unix_micros(F.col(c).cast("timestamp"))


def encode(df: DataFrame, column: str, ascending: bool = True, nulls: str = "first") -> Column:
    """One ordered value for a column of the type it has in df.

    NaN sorts after all numbers and -0.0 equals 0.0, as Spark's own sort has it.
    """
    kind, c = df.schema[column].dataType, F.col(column)
    if isinstance(kind, (T.DateType,)):
        c = F.datediff(c, F.lit("1970-01-01").cast("date")).cast("long")
    elif isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        c = micros(column)
    elif isinstance(kind, T.DayTimeIntervalType):
        c = (F.extract(F.lit("DAY"), c) * 86_400_000_000).cast("long")
    elif isinstance(kind, T.DecimalType):
        c = (c * 10**kind.scale).cast("long")
    elif isinstance(kind, (T.FloatType, T.DoubleType)):
        c = F.when(F.isnan(c), F.lit(float("inf"))).otherwise(c.cast("double") + F.lit(0.0))
        c = c if ascending else -c
        return F.coalesce(c, F.lit(float("-inf") if nulls == "first" else float("inf")))
    elif isinstance(kind, T.IntegralType):
        c = c.cast("long")
    elif isinstance(kind, T.StringType):
        if not ascending:
            raise TypeError("a falling string key needs rank() first; encode it as a number")
        return F.concat(F.when(c.isNull(), F.lit("0" if nulls == "first" else "2")).otherwise(F.lit("1")), F.coalesce(c, F.lit("")))
    else:
        raise TypeError(f"{column} of type {kind.simpleString()} is no sort key")
    c = c if ascending else -c
    return F.coalesce(c, F.lit(LEAST if nulls == "first" else MOST))


def distance_key(df: DataFrame, column: str) -> None:
    """Distances need numbers; this fails before any job runs."""
    if isinstance(df.schema[column].dataType, (T.StringType, T.BinaryType, T.StructType)):
        raise TypeError("the min_distance release rule needs a numeric key")
