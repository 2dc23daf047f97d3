"""Canonical text form of search keys, the same for columns and for literals of a probe."""

from __future__ import annotations

import datetime as dt
import math
from decimal import Decimal

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Types that can be search keys; everything else is rejected when a feed is declared.
PRIMITIVE = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.DecimalType, T.BooleanType, T.StringType, T.BinaryType, T.DateType, T.TimestampType, T.TimestampNTZType)


def check_indexable(name: str, kind: T.DataType) -> None:
    if not isinstance(kind, PRIMITIVE):
        raise TypeError(f"column {name} of type {kind.simpleString()} cannot be a search key; promote an element of it first")


def encode_column(column: Column, kind: T.DataType) -> Column:
    """Null stays null: a missing attribute has no index entry."""
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        wide = column.cast("double")
        return F.when(wide.isNull(), None).when(F.isnan(wide), "NaN").otherwise(F.when(wide == 0, F.lit(0.0)).otherwise(wide).cast("string"))
    if isinstance(kind, T.TimestampNTZType):
        # the wall clock's microseconds, whatever the session's zone
        parts = F.make_timestamp(F.year(column), F.month(column), F.dayofmonth(column), F.hour(column), F.minute(column), F.date_format(column, "ss.SSSSSS").cast("decimal(8,6)"), F.lit("UTC"))
        return F.unix_micros(parts).cast("string")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(column).cast("string")
    if isinstance(kind, T.DateType):
        return F.date_format(column, "yyyy-MM-dd")
    if isinstance(kind, T.BinaryType):
        return F.hex(column)
    return column.cast("string")


def _java_double(x: float) -> str:
    """Text of a double as the JVM prints it."""
    if math.isnan(x):
        return "NaN"
    if math.isinf(x):
        return "Infinity" if x > 0 else "-Infinity"
    if x == 0:
        return "0.0"
    if 1e-3 <= abs(x) < 1e7:
        text = repr(x) if "e" not in repr(x) else format(Decimal(repr(x)), "f")
        return text if "." in text else text + ".0"
    digits, exponent = f"{Decimal(repr(x)):e}".lower().split("e")
    digits = digits.rstrip("0").rstrip(".") if "." in digits else digits
    return f"{digits if '.' in digits else digits + '.0'}E{int(exponent)}"


def encode_literal(value: object, kind: T.DataType) -> str | None:
    """The key of a Python literal once cast to the column's type; None if nothing can equal it."""
    if value is None:
        return None
    try:
        if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
            number = Decimal(str(value).strip())
            return str(int(number)) if number == number.to_integral_value() else None
        if isinstance(kind, T.FloatType):
            import numpy as np

            return _java_double(float(np.float32(float(value))))
        if isinstance(kind, T.DoubleType):
            return _java_double(float(value))
        if isinstance(kind, T.DecimalType):
            number = Decimal(str(value))
            scaled = number.quantize(Decimal(1).scaleb(-kind.scale))
            return format(scaled, "f") if scaled == number else None
        if isinstance(kind, T.BooleanType):
            truth = {"true": True, "false": False}.get(str(value).lower())
            return None if truth is None else str(truth).lower()
        if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
            moment = value if isinstance(value, dt.datetime) else dt.datetime.fromisoformat(str(value))
            moment = moment.replace(tzinfo=dt.timezone.utc) if moment.tzinfo is None else moment
            return str((moment - dt.datetime(1970, 1, 1, tzinfo=dt.timezone.utc)) // dt.timedelta(microseconds=1))
        if isinstance(kind, T.DateType):
            day = value.date() if isinstance(value, dt.datetime) else value if isinstance(value, dt.date) else dt.date.fromisoformat(str(value))
            return day.isoformat()
        if isinstance(kind, T.BinaryType):
            return (value if isinstance(value, (bytes, bytearray)) else str(value).encode()).hex().upper()
        return str(value)
    except (ValueError, ArithmeticError):
        return None
