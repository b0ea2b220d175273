"""Monotone maps of column types to BIGINT ordinals.

A map may be many-to-one but never reverses an order, so it can widen ranges and add false positives, never lose a match.  Nulls stay
null: they lie outside the universe and are tracked by a flag of each partition.
"""

from __future__ import annotations

import datetime
import decimal
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

EPOCH = "1970-01-01 00:00:00"
KINDS = ("int", "date", "timestamp", "timestamp_ntz", "decimal", "grid", "double", "string", "boolean", "interval")


def _double_bits(x: pa.Array) -> pa.Array:
    raw = x.to_numpy(zero_copy_only=False).astype(np.float64) + 0.0  # one zero
    bits = np.where(np.isnan(raw), np.float64(np.nan), raw).view(np.int64)
    out = np.where(bits < 0, np.int64(-(2**63)) - bits, bits)
    # Every NaN stands above infinity, as in Spark's order.
    out = np.where(np.isnan(raw), np.float64(np.inf).view(np.int64) + 1, out)
    return pa.array(out, pa.int64(), mask=x.is_null().to_numpy(zero_copy_only=False))


def encode(col: Column, kind: str, quantum: float | None = None, scale: int | None = None) -> Column:
    """Ordinal of ``col``.

    int: itself.  date: days.  timestamp(_ntz): microseconds.  decimal: the unscaled value at ``scale``.  grid: ``col`` over ``quantum``,
    rounded.  double: order-preserving bits, through Arrow since Spark has no function for them.  string: first seven bytes, big-endian.
    boolean: 0 or 1.  interval (day-time): microseconds.
    """
    if kind == "int":
        return col.cast("bigint")
    if kind == "date":
        return F.unix_date(col).cast("bigint")
    if kind == "timestamp":
        return F.unix_micros(col)
    if kind == "timestamp_ntz":
        return F.timestamp_diff("MICROSECOND", F.lit(EPOCH).cast("timestamp_ntz"), col)
    if kind == "interval":
        start = F.lit(EPOCH).cast("timestamp_ntz")
        return F.timestamp_diff("MICROSECOND", start, start + col)
    if kind == "decimal":
        return (col * F.lit(decimal.Decimal(10) ** int(scale or 0))).cast("bigint")
    if kind == "grid":
        return F.round(col * F.lit(1.0 / float(quantum or 1.0))).cast("bigint")
    if kind == "double":
        return F.arrow_udf(_double_bits, T.LongType())(col.cast("double"))
    if kind == "string":
        return F.conv(F.rpad(F.hex(F.substring(col.cast("string").cast("binary"), 1, 7)), 14, "0"), 16, 10).cast("bigint")
    if kind == "boolean":
        return col.cast("int").cast("bigint")
    raise ValueError(f"no ordinal for {kind}; nested columns need one of their leaves")


def bounds(value: object, kind: str, quantum: float | None = None, scale: int | None = None) -> tuple[int, int, bool]:
    """(lowest, highest) ordinal that ``value`` may have, and whether equal ordinals mean equal values.

    Predicates round outward with these: a lower bound uses the first, an upper bound the second.
    """
    if kind == "string":
        raw = str(value).encode()[:7]
        at = int.from_bytes(raw.ljust(7, b"\0"), "big")
        return at, at, False
    if kind == "double":
        bits = int(np.float64(float(value) + 0.0).view(np.int64))  # type: ignore[arg-type]
        at = bits if bits >= 0 else -(2**63) - bits
        return (at, at, True) if not math.isnan(float(value)) else (int(np.float64(np.inf).view(np.int64)) + 1,) * 2 + (True,)  # type: ignore[arg-type,return-value]
    if kind in ("grid", "decimal"):
        exact = decimal.Decimal(str(value)) / (decimal.Decimal(str(quantum)) if kind == "grid" else decimal.Decimal(10) ** -int(scale or 0))
        return math.floor(exact), math.ceil(exact), exact == exact.to_integral_value()
    if kind == "date":
        day = value if isinstance(value, datetime.date) else datetime.date.fromisoformat(str(value))
        at = (day - datetime.date(1970, 1, 1)).days
        return at, at, True
    if kind in ("timestamp", "timestamp_ntz"):
        at = value if isinstance(value, datetime.datetime) else datetime.datetime.fromisoformat(str(value))
        micros = (at.replace(tzinfo=None) - datetime.datetime(1970, 1, 1)) // datetime.timedelta(microseconds=1)
        return micros, micros, True
    at = float(value) if isinstance(value, float) else int(value)  # type: ignore[call-overload]
    return math.floor(at), math.ceil(at), float(at).is_integer()
