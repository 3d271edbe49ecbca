"""Spans of a regular expression inside a text column, with DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def pieces(text: Column, pattern: str) -> tuple[Column, Column]:
    """(gaps, matches): the stretches between leftmost non-overlapping matches, one more than matches, and the matches."""
    return F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))


def placed(gaps: Column, matches: Column) -> Column:
    """array<struct<start, stop, value>> in code points, from `pieces`."""
    steps = F.zip_with(F.slice(gaps, F.lit(1), F.size(matches)), matches, lambda g, m: F.struct(F.length(g).alias("g"), m.alias("m")))
    none = F.array().cast("array<struct<start:int,stop:int,value:string>>")
    start = F.struct(F.lit(0).alias("at"), none.alias("out"))

    def step(acc: Column, x: Column) -> Column:
        begin = acc["at"] + x["g"]
        end = begin + F.length(x["m"])
        return F.struct(end.alias("at"), F.array_append(acc["out"], F.struct(begin.alias("start"), end.alias("stop"), x["m"].alias("value"))).alias("out"))

    return F.when(F.size(matches) > 0, F.aggregate(steps, start, step)["out"]).otherwise(none)
