"""Column expressions that the native operators share."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Running sums are built in blocks, so that a row of n steps costs about n * BLOCK / 2 + (n / BLOCK) ** 2 / 2 additions.
BLOCK = 128


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def total(steps: Column) -> Column:
    return F.aggregate(steps, F.lit(0), lambda a, x: a + x)


def running(steps: Column) -> Column:
    """For each element of an array of ints, the sum of those before it."""
    size = F.size(steps)
    short = F.transform(steps, lambda _, i: total(F.slice(steps, F.lit(1), i)))
    blocks = F.sequence(F.lit(0), F.floor((size - 1) / BLOCK).cast("int"))
    sums = F.transform(blocks, lambda b: total(F.slice(steps, b * BLOCK + 1, F.lit(BLOCK))))
    long = let(
        sums,
        lambda sums: F.flatten(
            F.transform(
                blocks,
                lambda b: let(
                    F.struct(total(F.slice(sums, F.lit(1), b)).alias("base"), F.slice(steps, b * BLOCK + 1, F.lit(BLOCK)).alias("part")),
                    lambda x: F.transform(x["part"], lambda _, i: x["base"] + total(F.slice(x["part"], F.lit(1), i))),
                ),
            )
        ),
    )
    return F.when(size <= BLOCK, short).otherwise(long)


def highest(steps: Column) -> Column:
    return F.coalesce(F.array_max(steps), F.lit(0))


def running_highest(steps: Column) -> Column:
    """For each element of an array of ints, the highest of those before it and 0, in blocks as running sums are."""
    size = F.size(steps)
    short = F.transform(steps, lambda _, i: highest(F.slice(steps, F.lit(1), i)))
    blocks = F.sequence(F.lit(0), F.floor((size - 1) / BLOCK).cast("int"))
    tops = F.transform(blocks, lambda b: highest(F.slice(steps, b * BLOCK + 1, F.lit(BLOCK))))
    long = let(
        tops,
        lambda tops: F.flatten(
            F.transform(
                blocks,
                lambda b: let(
                    F.struct(highest(F.slice(tops, F.lit(1), b)).alias("base"), F.slice(steps, b * BLOCK + 1, F.lit(BLOCK)).alias("part")),
                    lambda x: F.transform(x["part"], lambda _, i: F.greatest(x["base"], highest(F.slice(x["part"], F.lit(1), i)))),
                ),
            )
        ),
    )
    return F.when(size <= BLOCK, short).otherwise(long)


def chunks(text: Column, size: int) -> Column:
    """The text in pieces of so many code points, found in one pass."""
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{size}}}"), F.lit(0))


def between(pieces: Column, size: int, start: Column, end: Column) -> Column:
    """Code points from start to end of a text in pieces; only the pieces that hold them are walked."""
    first, last = F.floor(start / size).cast("int"), F.floor((F.greatest(end, start + 1) - 1) / size).cast("int")
    return F.when(end <= start, F.lit("")).otherwise(F.substring(F.array_join(F.slice(pieces, first + 1, last - first + 1), ""), start - first * size + 1, end - start))


def lower_ascii(text: Column) -> Column:
    """A-Z in lower case, all else as it is."""
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
