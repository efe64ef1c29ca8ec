"""Span finding with built-in string functions: every match of a pattern, with code-point offsets.

Spark has no function that returns the offsets of all matches. Here each match is wrapped in a mark
(one ``regexp_replace``), the text is cut at the marks and the running length of the pieces gives the
offsets. ``length`` of a Spark string counts code points, so the offsets do too.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

MARK, STAND_IN = "\u0001", "\u0002"
SPAN = "array<struct<kind:string,start:int,end:int,hit:string>>"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of ``value``, which is worked out once."""
    return F.transform(F.array(value), body)[0]


def find_spans(text: Column, kind: str, pattern: str) -> Column:
    """Leftmost non-overlapping matches of ``pattern`` as an array of (kind, start, end, hit).

    A mark that the text itself holds is exchanged for another control character first, so a pattern
    must not match U+0001 or U+0002. Null or empty text gives an empty array.
    """
    safe = F.replace(F.coalesce(text, F.lit("")), F.lit(MARK), F.lit(STAND_IN))
    parts = F.split(F.regexp_replace(safe, F.lit(pattern), F.lit(f"{MARK}$0{MARK}")), MARK)
    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("starts"))

    # the offsets grow in a string: appending to an array would copy it, struct by struct, at each step
    def step(acc: Column, part: Column) -> Column:
        starts = F.concat(acc["starts"], F.lit(","), acc["at"].cast("string"))
        return F.struct((acc["at"] + F.length(part)).alias("at"), starts.alias("starts"))

    def spans(parts: Column) -> Column:
        starts = F.split(F.substring(F.aggregate(parts, start, step, lambda acc: acc["starts"]), 2, 2**31 - 1), ",")
        pairs = F.filter(F.arrays_zip(parts.alias("hit"), starts.alias("start")), lambda x, i: i % 2 == 1)

        def span(x: Column) -> Column:
            at = x["start"].cast("int")
            return F.struct(F.lit(kind).alias("kind"), at.alias("start"), (at + F.length(x["hit"])).alias("end"), x["hit"].alias("hit"))

        return F.transform(pairs, span)

    return let(parts, lambda p: F.when(F.size(p) > 1, spans(p)).otherwise(F.array().cast(SPAN)))


def joined(spans: Column) -> Column:
    """``kind:start:end`` of each span, comma-joined in the order given."""
    return F.array_join(
        F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ","
    )


def by_start(spans: Column, kinds: list[str]) -> Column:
    """Spans ordered by start, ties in the order of ``kinds``."""
    rank = F.array(*[F.lit(k) for k in kinds])
    keyed = F.transform(
        spans, lambda s: F.struct(s["start"].alias("a"), F.array_position(rank, s["kind"]).alias("b"), s["end"].alias("c"), s.alias("s"))
    )
    return F.transform(F.array_sort(keyed), lambda x: x["s"])
