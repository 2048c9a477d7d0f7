"""Constants as tagged text: ``1`` and ``"1"`` differ, and equality is a comparison of strings."""

from __future__ import annotations

import datetime
import decimal
import math

from pyspark.sql import Column, functions as F, types as T


def tag(value: object) -> str | None:
    """Tagged text of a Python constant; None and NaN are absent."""
    if value is None or isinstance(value, float) and math.isnan(value):
        return None
    if isinstance(value, bool):
        return f"b:{str(value).lower()}"
    if isinstance(value, int):
        return f"i:{value}"
    if isinstance(value, float):
        return f"d:{value!r}"
    if isinstance(value, decimal.Decimal):
        return f"n:{value.normalize():f}"
    if isinstance(value, datetime.datetime):
        return f"t:{value.isoformat(timespec='microseconds')}"
    if isinstance(value, datetime.date):
        return f"y:{value.isoformat()}"
    return f"s:{value}"


def tagged(column: Column, kind: T.DataType) -> Column:
    """Tagged text of a column of type ``kind``; null and NaN become null."""
    if isinstance(kind, T.BooleanType):
        return F.concat(F.lit("b:"), column.cast("string"))
    if isinstance(kind, T.IntegralType):
        return F.concat(F.lit("i:"), column.cast("string"))
    if isinstance(kind, (T.DoubleType, T.FloatType)):
        return F.when(~F.isnan(column), F.concat(F.lit("d:"), column.cast("double").cast("string")))
    if isinstance(kind, T.DecimalType):
        text = column.cast("string")
        return F.concat(F.lit("n:"), F.when(text.contains("."), F.regexp_replace(text, r"\.?0+$", "")).otherwise(text))
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return F.concat(F.lit("t:"), F.date_format(column, "yyyy-MM-dd'T'HH:mm:ss.SSSSSS"))
    if isinstance(kind, T.DateType):
        return F.concat(F.lit("y:"), F.date_format(column, "yyyy-MM-dd"))
    return F.concat(F.lit("s:"), column.cast("string"))
