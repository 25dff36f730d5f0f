"""Spans of regular expressions in DataFrame expressions alone, in code points."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = "array<struct<kind:int,start:long,end:long,value:string>>"


def spans(text: Column, pattern: str, kind: int, keep: Callable[[Column], Column], group: int = 0) -> Column:
    """Leftmost non-overlapping matches of a Java pattern whose group passes ``keep``; dropped ones still take their place.

    What lies between the matches comes from splitting at them, so starts are sums of lengths. The pattern must not match
    the empty string.
    """
    between, matches = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    parts = [between.alias("gap"), matches.alias("all")]
    if group:
        parts.append(F.regexp_extract_all(text, F.lit(pattern), F.lit(group)).alias("part"))
    zipped = F.arrays_zip(*parts)
    begin = F.struct(F.lit(0).cast("long").alias("at"), F.array().cast(SPAN).alias("out"))

    def step(acc: Column, x: Column) -> Column:
        start = acc["at"] + F.char_length(x["gap"])
        end = start + F.coalesce(F.char_length(x["all"]), F.lit(0))
        one = F.struct(F.lit(kind).alias("kind"), start.cast("long").alias("start"), end.cast("long").alias("end"), x["part" if group else "all"].alias("value"))
        good = x["all"].isNotNull() & keep(x["part" if group else "all"])
        return F.struct(end.cast("long").alias("at"), F.when(good, F.concat(acc["out"], F.array(one))).otherwise(acc["out"]).cast(SPAN).alias("out"))

    return F.aggregate(zipped, begin, step, lambda acc: acc["out"])


def within(text: Column, has: Column, found: Column) -> Column:
    """``found`` where the cheap test ``has`` holds, else no spans."""
    return F.when(has, found).otherwise(F.array().cast(SPAN))


def listed(found: Column, names: tuple[str, ...], by_kind: bool = False) -> Column:
    """``kind:start:end`` of spans, comma-joined by start and then kind, or by kind and then start."""
    keys = (lambda s: F.struct(s["kind"], s["start"], s["end"])) if by_kind else (lambda s: F.struct(s["start"], s["kind"], s["end"]))
    label = F.array(*(F.lit(n) for n in names))
    ordered = F.array_sort(F.transform(found, keys))
    return F.array_join(F.transform(ordered, lambda s: F.concat_ws(":", F.element_at(label, s["kind"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def number(found: Column, kind: int) -> Column:
    return F.size(F.filter(found, lambda s: s["kind"] == kind)).cast("long")
