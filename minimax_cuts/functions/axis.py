"""The axis: order-preserving codes in BIGINT for every ordered type, and places among sorted values."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.LongType())
def _double_code(values: pd.Series) -> pd.Series:
    """Bits of a double in the order of its value; -0.0 is 0.0."""
    x = values.to_numpy(dtype=np.float64, na_value=0.0) + 0.0
    if np.isnan(x).any():
        raise ValueError("NaN has no place on the axis")
    bits = x.view(np.int64)
    code = np.where(bits < 0, np.int64(-(2**63)) - bits, bits)
    return pd.Series(code).where(values.notna().to_numpy(), None).astype("Int64")


def double_of(code: int) -> float:
    bits = code if code >= 0 else -(2**63) - code
    return float(np.array([bits], np.int64).view(np.float64)[0])


def to_axis(df: DataFrame, column: str) -> Column:
    """The column as BIGINT: microseconds of timestamps, days of dates, unscaled decimals, bits of doubles."""
    kind, col = df.schema[column].dataType, F.col(column)
    if isinstance(kind, T.TimestampNTZType):
        return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', `{column}`)")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(col)
    if isinstance(kind, T.DateType):
        return F.unix_date(col).cast("long")
    if isinstance(kind, T.DecimalType):
        if kind.precision > 18:
            raise ValueError(f"{column}: {kind.simpleString()} does not fit BIGINT")
        return (col * F.lit(10**kind.scale)).cast("long")
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return _double_code(col.cast("double"))
    if isinstance(kind, T.IntegralType):
        return col.cast("long")
    raise TypeError(f"{column}: no axis of {kind.simpleString()}")


def from_axis(code: Column, kind: T.DataType) -> Column:
    """Inverse of ``to_axis`` for types with built-in inverses."""
    if isinstance(kind, T.TimestampNTZType):
        return F.expr("TIMESTAMP_NTZ'1970-01-01 00:00:00'") + F.make_dt_interval(secs=code / 1_000_000)
    if isinstance(kind, T.TimestampType):
        return F.timestamp_micros(code)
    if isinstance(kind, T.DateType):
        return F.date_from_unix_date(code.cast("int"))
    if isinstance(kind, T.DecimalType):
        return (code.cast("decimal(18,0)") / F.lit(10**kind.scale)).cast(kind)
    if isinstance(kind, T.IntegralType):
        return code.cast(kind)
    raise TypeError(f"no inverse for {kind.simpleString()}")


#: Up to so many bounds are counted one by one in generated code; beyond, a row costs as many steps as their number has bits.
COUNTED = 32


def place_in(value: Column, bounds: Sequence[int], strict: bool = False) -> Column:
    """How many of the sorted bounds are at most the value (below it, if strict): no join, no Python."""
    bounds = [int(b) for b in bounds]
    if not bounds:
        return F.when(value.isNotNull(), F.lit(0))
    under = (lambda b: b < value) if strict else (lambda b: b <= value)
    array = F.array(*[F.lit(b).cast("long") for b in bounds]) if len(bounds) <= COUNTED else F.lit(np.array(bounds, np.int64))
    if len(bounds) <= COUNTED:
        found = F.size(F.filter(array, under))
    else:
        steps = F.array(*[F.lit(1 << i) for i in range(len(bounds).bit_length() - 1, -1, -1)])
        found = F.aggregate(steps, F.lit(0), lambda at, step: F.when(under(F.get(array, at + step - 1)), at + step).otherwise(at))
    return F.when(value.isNotNull(), found)
