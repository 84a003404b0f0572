"""Key types: what Spark has, what segments order by, what the directory prints."""

from __future__ import annotations

import datetime as dt
import math
from decimal import Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

EPOCH = dt.datetime(1970, 1, 1)


def kind_of(t: T.DataType) -> str:
    """long, string or double; dates, timestamps and booleans are longs, decimals unscaled longs."""
    if isinstance(t, (T.IntegralType, T.DateType, T.TimestampType, T.TimestampNTZType, T.BooleanType)):
        return "long"
    if isinstance(t, T.DecimalType) and t.precision <= 18:
        return "long"
    if isinstance(t, (T.StringType,)):
        return "string"
    if isinstance(t, (T.DoubleType, T.FloatType)):
        return "double"
    raise TypeError(f"{t.simpleString()} has no total order that an index can use")


def key_column(c: Column, t: T.DataType) -> Column:
    """The key of a column, in a type whose order is that of the segments. Null stays null. -0.0 is 0.0."""
    if isinstance(t, T.DateType):
        return F.unix_date(c).cast("long")
    if isinstance(t, T.TimestampNTZType):
        return _ntz_micros(c)
    if isinstance(t, T.TimestampType):
        return F.unix_micros(c)
    if isinstance(t, T.DecimalType):
        return (c * (10**t.scale)).cast("long")
    if isinstance(t, (T.DoubleType, T.FloatType)):
        return F.when(c == 0, F.lit(0.0)).otherwise(c.cast("double"))
    return c.cast("long") if kind_of(t) == "long" else c.cast("string")


def _ntz_micros(c: Column) -> Column:
    day = F.datediff(c.cast("date"), F.lit("1970-01-01").cast("date")).cast("long") * 86_400_000_000
    return day + (F.hour(c) * 3600 + F.minute(c) * 60).cast("long") * 1_000_000 + (F.extract(F.lit("SECOND"), c) * 1_000_000).cast("long")


def encode(value, t: T.DataType):
    """A Python value as the key that key_column() gives."""
    if value is None:
        return None
    if isinstance(t, T.DateType):
        return (value - dt.date(1970, 1, 1)).days
    if isinstance(t, (T.TimestampType, T.TimestampNTZType)):
        value = value.astimezone(dt.timezone.utc).replace(tzinfo=None) if value.tzinfo else value
        return (value - EPOCH) // dt.timedelta(microseconds=1)
    if isinstance(t, T.DecimalType):
        return int(Decimal(value).scaleb(t.scale))
    kind = kind_of(t)
    return int(value) if kind == "long" else float(value) + 0.0 if kind == "double" else str(value)


def order(key):
    """Sort key: strings by code point, NaN after all numbers."""
    return (1, 0.0) if isinstance(key, float) and math.isnan(key) else (0, key) if isinstance(key, float) else key


def printed(key) -> str:
    return repr(key) if isinstance(key, float) else str(key)


def parsed(text: str, kind: str):
    return int(text) if kind == "long" else float(text) if kind == "double" else text


ARROW = {"long": pa.int64(), "string": pa.string(), "double": pa.float64()}


def hashes(keys: list, kind: str) -> np.ndarray:
    """64-bit hashes of keys for Bloom filters."""
    from pandas.util import hash_array

    return hash_array(np.array(keys, {"long": np.int64, "double": np.float64}.get(kind, object)), categorize=False)
