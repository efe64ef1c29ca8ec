"""Intervals over any ordered domain, and the order of their end points.

A point has the key (value, code). The code makes ties decide rightly for any mix of bounds: an open end
comes before a closed start, that before a closed end, that before an open start. Two intervals match if
each starts before the other ends; start and end keys are never equal. Exact domains (integers, dates,
timestamps, decimals of up to 18 digits) pack the key into one long, 4 * value + code; others use a struct.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Beginning of the names of the columns that plans put beside a user's own; no column of an input may begin so.
RESERVED = "_oc_"
START, END = f"{RESERVED}s", f"{RESERVED}e"
CODES = {")": 0, "[": 1, "]": 2, "(": 3}
EPOCH = "TIMESTAMP_NTZ'1970-01-01 00:00:00'"
INTEGERS = (T.ByteType, T.ShortType, T.IntegerType, T.LongType)
INVALID, OPEN_ENDED = ("error", "drop", "swap", "null_result"), ("infinity", "reject")


@dataclass(frozen=True)
class IntervalSpec:
    """Which columns hold an interval's start, end and id; ``bounds`` is one of [] [) (] (). ``wide`` keys take any long."""

    start: str
    end: str
    id: str | None = None
    bounds: str = "[]"
    wide: bool = False

    def __post_init__(self) -> None:
        if len(self.bounds) != 2 or self.bounds[0] not in "[(" or self.bounds[1] not in "])":
            raise ValueError(f"bounds must be one of [] [) (] (), not {self.bounds!r}")

    def domain(self, frame: DataFrame) -> str:
        """Name of the domain of both columns; raises if they are missing or don't compare."""
        kinds = []
        for c in (self.start, self.end):
            if c not in frame.columns:
                raise ValueError(f"no column {c!r} in {frame.columns}")
            kind = frame.schema[c].dataType
            kinds.append("integer" if isinstance(kind, INTEGERS) else kind.simpleString().replace("float", "double"))
        if kinds[0] != kinds[1]:
            raise ValueError(f"{self.start} is {kinds[0]} and {self.end} is {kinds[1]}")
        allowed = ("integer", "double", "date", "timestamp", "timestamp_ntz", "string", "decimal")
        if not kinds[0].startswith(allowed):
            raise ValueError(f"intervals over {kinds[0]} have no order here")
        return kinds[0]

    def packs(self, frame: DataFrame) -> bool:
        """Whether keys are longs; raises like ``domain``."""
        self.domain(frame)
        kind = frame.schema[self.start].dataType
        exact = isinstance(kind, (*INTEGERS, T.DateType, T.TimestampType, T.TimestampNTZType)) or isinstance(kind, T.DecimalType) and kind.precision <= 18
        return exact and not self.wide


def ordinal(frame: DataFrame, name: str) -> Column:
    """A value of an exact domain as a long of the same order."""
    kind, col = frame.schema[name].dataType, F.col(f"`{name}`")
    if isinstance(kind, T.DateType):
        return F.unix_date(col).cast("bigint")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(col)
    if isinstance(kind, T.TimestampNTZType):
        return F.expr(f"timestampdiff(MICROSECOND, {EPOCH}, `{name}`)")
    if isinstance(kind, T.DecimalType):
        return (col * F.lit(10**kind.scale)).cast("bigint")
    return col.cast("bigint")


def _key(frame: DataFrame, spec: IntervalSpec, name: str, code: int) -> tuple[Column, Column, Column]:
    """The key of a point, and the keys of minus and plus infinity."""
    if spec.packs(frame):
        low, high = F.lit(-(2**63)), F.lit(2**63 - 1)
        return ordinal(frame, name) * 4 + code, low, high
    value = F.col(f"`{name}`")
    key = lambda beyond, v: F.struct(F.lit(beyond).alias("beyond"), v.alias("v"), F.lit(code).alias("code"))
    none = F.lit(None).cast(frame.schema[name].dataType)
    return key(0, value), key(-1, none), key(1, none)


def normalise(frame: DataFrame, spec: IntervalSpec, on_invalid: str = "error", open_ended: str = "infinity", probe: bool = True) -> DataFrame:
    """The rows with the keys of their start and end as START and END.

    A null bound is unbounded (``open_ended="infinity"``) or invalid (``"reject"``). Invalid rows (inverted,
    NaN, rejected null) raise an error, are dropped, are swapped (inverted ones; others raise), or keep null
    keys. Of the counted side (``probe=False``) empty intervals and rows with null keys go.
    """
    if on_invalid not in INVALID or open_ended not in OPEN_ENDED:
        raise ValueError(f"on_invalid is one of {INVALID}, open_ended one of {OPEN_ENDED}")
    spec.domain(frame)
    if taken := [c for c in frame.columns if c.lower().startswith(RESERVED)]:
        raise ValueError(f"columns {taken} begin with {RESERVED}, which is reserved")
    start, end = F.col(f"`{spec.start}`"), F.col(f"`{spec.end}`")
    if on_invalid == "swap":
        turned = F.coalesce(start > end, F.lit(False))
        frame = frame.withColumns({spec.start: F.when(turned, end).otherwise(start), spec.end: F.when(turned, start).otherwise(end)})
    low, below, _ = _key(frame, spec, spec.start, CODES[spec.bounds[0]])
    high, _, above = _key(frame, spec, spec.end, CODES[spec.bounds[1]])
    bad = F.coalesce(start > end, F.lit(False))
    if isinstance(frame.schema[spec.start].dataType, (T.DoubleType, T.FloatType)):
        bad = bad | F.coalesce(F.isnan(start), F.lit(False)) | F.coalesce(F.isnan(end), F.lit(False))
    if open_ended == "reject":
        bad = bad | start.isNull() | end.isNull()
    if on_invalid == "drop":
        frame = frame.filter(~bad)
    low, high = F.when(start.isNull(), below).otherwise(low), F.when(end.isNull(), above).otherwise(high)
    if on_invalid == "null_result":
        low, high = F.when(~bad, low), F.when(~bad, high)
    elif on_invalid != "drop":
        fail = F.raise_error(F.concat(F.lit("invalid interval: "), F.coalesce(start.cast("string"), F.lit("null")), F.lit(" .. "), F.coalesce(end.cast("string"), F.lit("null"))))
        low = F.when(bad, fail.cast("bigint") if spec.packs(frame) else fail.cast(_struct(frame, spec))).otherwise(low)
    out = frame.withColumns({START: low, END: high})
    return out if probe else out.filter(F.col(START) < F.col(END))


def _struct(frame: DataFrame, spec: IntervalSpec) -> str:
    return f"struct<beyond:int,v:{frame.schema[spec.start].dataType.simpleString()},code:int>"


def overlaps(a: tuple[Column, Column], b: tuple[Column, Column], a_bounds: str = "[]", b_bounds: str = "[]") -> Column:
    """Whether two non-empty intervals share a value, for any mix of bounds."""
    first = a[0] <= b[1] if a_bounds[0] + b_bounds[1] == "[]" else a[0] < b[1]
    second = b[0] <= a[1] if b_bounds[0] + a_bounds[1] == "[]" else b[0] < a[1]
    return first & second


def contains(outer: tuple[Column, Column], inner: tuple[Column, Column]) -> Column:
    """Whether a closed interval holds another one whole."""
    return (outer[0] <= inner[0]) & (inner[1] <= outer[1])


def meets(a: tuple[Column, Column], b: tuple[Column, Column]) -> Column:
    """Whether one interval ends where the other starts."""
    return a[1] == b[0]


def clip(a: tuple[Column, Column], window: tuple[Column, Column]) -> tuple[Column, Column]:
    """The part of a closed interval within a window; start beyond end if there is none."""
    return F.greatest(a[0], window[0]), F.least(a[1], window[1])


def duration(frame: DataFrame, spec: IntervalSpec) -> Column:
    """End less start in ordinals of an exact domain."""
    return ordinal(frame, spec.end) - ordinal(frame, spec.start)


def parse(text: Column, kind: str) -> tuple[Column, Column, Column]:
    """(start, end, bounds) of texts such as ``[3,7)``; an empty side is null."""
    pattern = r"^\s*([\[(])\s*([^,]*?)\s*,\s*([^,]*?)\s*([\])])\s*$"
    part = lambda i: F.nullif(F.regexp_extract(text, pattern, i), F.lit(""))
    return part(2).cast(kind), part(3).cast(kind), F.concat(part(1), part(4))
