"""Spans of regular expressions as column expressions: no Python runs on executors.

Positions follow from the lengths of the pieces between matches, so each text
is scanned a fixed number of times however many matches it has.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = "array<struct<start:int,order:int,end:int,kind:string>>"


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once, however often the body names it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def running_starts(lengths: Column) -> Column:
    """For each element of an int array, the sum of all before it; in blocks, so the cost grows as n * sqrt(n) at most."""

    def starts(values: Column) -> Column:
        zero = F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("out"))
        return F.aggregate(values, zero, lambda s, v: F.struct((s["at"] + v).alias("at"), F.concat(s["out"], F.array(s["at"])).alias("out")), lambda s: s["out"])

    def in_blocks(lengths: Column) -> Column:
        width = F.ceil(F.sqrt(F.size(lengths))).cast("int")
        blocks = F.transform(F.sequence(F.lit(0), F.ceil(F.size(lengths) / width).cast("int") - 1), lambda b: F.slice(lengths, b * width + 1, width))
        return let(blocks, lambda bs: F.flatten(F.zip_with(starts(F.transform(bs, lambda b: F.aggregate(b, F.lit(0), lambda s, v: s + v))), bs, lambda at, b: F.transform(starts(b), lambda x: x + at))))

    return let(lengths, lambda v: F.when(F.size(v) > 64, in_blocks(v)).otherwise(starts(v)))


#: What ``found_in`` gives: code points, the match, the chosen group, and the end of what stands before it.
FOUND = "array<struct<start:int,end:int,value:string,shown:string,before:string>>"


def found_in(text: Column, pattern: str, group: int = 0, context: int = 0) -> Column:
    """All leftmost non-overlapping matches as ``FOUND``.

    ``before`` has up to ``context`` characters that stand between the previous
    match and this one. Patterns are Java's, must not match the empty string,
    and should use possessive repeats: those run in a loop, whatever the text's length.
    """

    def placed(values: Column) -> Column:
        shown = values if group == 0 else F.regexp_extract_all(text, F.lit(pattern), F.lit(group))
        pieces = F.transform(F.slice(F.split(text, pattern, -1), F.lit(1), F.size(values)), lambda g: F.struct(F.length(g).alias("n"), (F.right(g, F.lit(context)) if context else F.lit("")).alias("end")))

        def spans(gaps: Column) -> Column:
            at = running_starts(F.zip_with(gaps, values, lambda g, v: g["n"] + F.length(v)))
            rows = F.arrays_zip(at.alias("at"), gaps.alias("gap"), values.alias("value"), shown.alias("shown"))
            return F.transform(rows, lambda z: F.struct((z["at"] + z["gap"]["n"]).alias("start"), (z["at"] + z["gap"]["n"] + F.length(z["value"])).alias("end"), z["value"].alias("value"), z["shown"].alias("shown"), z["gap"]["end"].alias("before")))

        return F.when(F.size(values) > 0, let(pieces, spans)).otherwise(F.array().cast(FOUND))

    return let(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), placed)


def as_kind(spans: Column, kind: str, order: int) -> Column:
    return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), F.lit(order).alias("order"), s["end"].alias("end"), F.lit(kind).alias("kind")))


def told(spans: Column) -> Column:
    """``kind:start:end`` by start, then by the kinds' order, comma-joined."""
    return F.array_join(F.transform(F.array_sort(spans), lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")
