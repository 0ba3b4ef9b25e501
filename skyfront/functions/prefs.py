"""Preferences, constraint boxes and dominance as Spark columns and as arrays.

Every chosen column becomes an oriented working column, smaller being better, in a type of its own:
whole numbers, dates, timestamps and decimals as long, others as double. No blanket cast to double,
which would merge whole numbers beyond 2^53.
"""

from __future__ import annotations

import datetime as dt
import decimal
import re
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..runtime import c


@dataclass(frozen=True)
class Pref:
    col: str
    sense: str = "min"

    def __post_init__(self) -> None:
        if self.sense not in ("min", "max"):
            raise ValueError(f"sense is min or max, not {self.sense!r}")


def parse_prefs(text: str | list[Pref]) -> list[Pref]:
    """From ``"price min, quality max"``; the sense may be left out for min."""
    if not isinstance(text, str):
        return list(text)
    found = [re.fullmatch(r"\s*(\S+)(?:\s+(min|max))?\s*", p, re.I) for p in text.split(",")]
    if not all(found):
        raise ValueError(f"not a list of preferences: {text!r}")
    return [Pref(m[1], (m[2] or "min").lower()) for m in found]


def d_cols(d: int) -> list[str]:
    return [f"__d{i}" for i in range(d)]


def _is_long(kind: T.DataType) -> bool:
    return isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.DateType, T.TimestampType, T.TimestampNTZType, T.DecimalType))


def oriented(kind: T.DataType, col: Column, sense: str) -> Column:
    """The working column; for max, bits inverted (long) or sign changed (double), both of which reverse the order."""
    if isinstance(kind, T.DateType):
        x = F.unix_date(col).cast("long")
    elif isinstance(kind, T.TimestampType):
        x = F.unix_micros(col)
    elif isinstance(kind, T.TimestampNTZType):
        x = F.unix_micros(F.convert_timezone(F.lit("UTC"), F.lit("UTC"), col).cast("timestamp"))
    elif isinstance(kind, T.DecimalType):
        if kind.scale > 9:
            raise ValueError(f"decimals of at most 9 places, not {kind.scale}")
        x = (col * F.lit(10**kind.scale)).cast("long")
    elif _is_long(kind):
        x = col.cast("long")
    elif isinstance(kind, (T.FloatType, T.DoubleType)):
        x = col.cast("double")
    else:
        raise TypeError(f"no order to prefer by in {kind.simpleString()}")
    if sense == "min":
        return x
    return F.bitwise_not(x) if _is_long(kind) else -x


def orient_value(kind: T.DataType, value: object, sense: str) -> float | int:
    """A constant of the column's type as its working value."""
    if isinstance(value, (float, int)) and np.isinf(value):
        return -value if sense == "max" else value
    if isinstance(kind, T.DateType) and isinstance(value, dt.date):
        value = (value - dt.date(1970, 1, 1)).days
    elif isinstance(value, dt.datetime):
        value = int((value.replace(tzinfo=dt.timezone.utc) - dt.datetime(1970, 1, 1, tzinfo=dt.timezone.utc)) / dt.timedelta(microseconds=1))
    elif isinstance(kind, T.DecimalType):
        value = int(decimal.Decimal(str(value)).scaleb(kind.scale))
    if _is_long(kind) and float(value) == int(value):
        return ~int(value) if sense == "max" else int(value)
    return -float(value) if sense == "max" else float(value)


@dataclass
class Bound:
    """A frame bound to preferences: its rows have __d0.. besides their own columns."""

    df: DataFrame
    prefs: list[Pref]
    kinds: list[T.DataType]
    payload: list[str]

    @property
    def d(self) -> int:
        return len(self.prefs)


def bind(df: DataFrame, prefs: str | list[Pref], box: dict | None = None, nulls: str = "drop") -> Bound:
    """Resolve and orient the preference columns, filter by ``box`` on raw columns (which reach the scan).

    ``box`` maps columns, preferred or not, to inclusive (low, high); None leaves an end open. Rows
    with a null or NaN in a preferred column do not compete and are not returned (``nulls="drop"``), or
    raise an error (``"error"``).
    """
    prefs = parse_prefs(prefs)
    if not prefs:
        raise ValueError("no preference given")
    kinds = [df.select(c(p.col)).schema[0].dataType for p in prefs]
    for name, (low, high) in (box or {}).items():
        if low is not None:
            df = df.where(c(name) >= F.lit(low))
        if high is not None:
            df = df.where(c(name) <= F.lit(high))
    missing = F.lit(False)
    for p, k in zip(prefs, kinds):
        missing = missing | c(p.col).isNull() | (F.isnan(c(p.col)) if isinstance(k, (T.FloatType, T.DoubleType)) else F.lit(False))
    if nulls == "drop":
        df = df.where(~missing)
    payload = [x for x in df.columns if x != "__zone"]  # a zoned layout's own column
    working = [oriented(k, c(p.col), p.sense) for p, k in zip(prefs, kinds)]
    if nulls == "error":
        working = [F.when(missing, F.raise_error(F.lit("null or NaN in a preferred column"))).otherwise(w) for w in working]
    return Bound(df.select("*", *[w.alias(n) for w, n in zip(working, d_cols(len(prefs)))]), prefs, kinds, payload)


def dominance_expr(prefs: str | list[Pref], left: str, right: str) -> Column:
    """Row ``left`` dominates row ``right`` (aliases): nowhere worse, somewhere better."""
    no_worse, better = F.lit(True), F.lit(False)
    for p in parse_prefs(prefs):
        a, b = F.col(f"{left}.{p.col}"), F.col(f"{right}.{p.col}")
        no_worse = no_worse & (a <= b if p.sense == "min" else a >= b)
        better = better | (a < b if p.sense == "min" else a > b)
    return no_worse & better


def dominates(p, q) -> bool:
    """For tuples, smaller being better."""
    return all(a <= b for a, b in zip(p, q)) and any(a < b for a, b in zip(p, q))


def expected_size(n: int, d: int) -> float:
    """Expected frontier of n tuples with d independent continuous dimensions: the generalised harmonic number."""
    h = np.ones(n)
    for _ in range(d - 1):
        h = np.cumsum(h / np.arange(1, n + 1))
    return float(h[-1]) if n else 0.0
