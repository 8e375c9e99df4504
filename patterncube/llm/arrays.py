"""Array expressions whose work grows near linearly: values named once, running values, many substrings.

DataFrame functions only. Appending to an array copies it, so running values are made
in blocks: within a block by appending, over the blocks by their totals.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

BLOCK = 128


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def blocks(values: Column, size: int = BLOCK) -> Column:
    """An array cut into arrays of at most ``size``; none for an empty one."""
    n = F.ceil(F.size(values) / size).cast("int")
    places = F.slice(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0))), F.lit(1), F.greatest(n, F.lit(0)))
    return F.transform(places, lambda b: F.slice(values, b * size + 1, F.lit(size)))


def running(values: Column, step: Callable[[Column, Column], Column], zero: int = 0) -> Column:
    """array<bigint>: for each value the result of ``step`` over all values so far; ``step`` must be associative, ``zero`` its neutral value."""
    none = F.lit(zero).cast("bigint")
    whole = lambda b: F.aggregate(b, none, lambda a, x: step(a, x.cast("bigint")).cast("bigint"))

    def along(b: Column, start: Column) -> Column:
        first = F.struct(start.cast("bigint").alias("at"), F.expr("cast(array() as array<bigint>)").alias("out"))

        def add(acc: Column, x: Column) -> Column:
            now = step(acc["at"], x.cast("bigint")).cast("bigint")
            return F.struct(now.alias("at"), F.concat(acc["out"], F.array(now)).alias("out"))

        return F.aggregate(b, first, add, lambda acc: acc["out"])

    def over(bs: Column) -> Column:
        totals = along(F.transform(bs, whole), none)
        return let(totals, lambda ends: F.flatten(F.transform(bs, lambda b, i: along(b, F.coalesce(F.get(ends, i - 1), none)))))

    return let(blocks(values), over)


def running_sum(values: Column) -> Column:
    return running(values, lambda a, b: a + b)


def running_max(values: Column) -> Column:
    """Of values that are not negative."""
    return running(values, lambda a, b: F.greatest(a, b))


def substrings(text: Column, spans: Column) -> Column:
    """array<string>: the text at each span (start, end: code points, end exclusive), of spans in order of their starts.

    A place in a string is found by counting from its beginning, so a block of spans
    is cut out first.
    """

    def of(block: Column) -> Column:
        low = F.element_at(block, 1)["start"]
        high = F.array_max(F.transform(block, lambda x: x["end"]))
        part = text.substr((low + 1).cast("int"), (high - low).cast("int"))
        return let(part, lambda p: F.transform(block, lambda x: p.substr((x["start"] - low + 1).cast("int"), (x["end"] - x["start"]).cast("int"))))

    return F.flatten(F.transform(blocks(spans), of))
