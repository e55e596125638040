"""Column helpers for operators that stay inside DataFrame expressions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

#: A word is a run of characters other than these: space and U+0009 to U+000D.
WORD = "[^\\x20\\x09-\\x0D]+"


def let(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use(value)`` with ``value`` evaluated once a row, however often ``use`` names it."""
    return F.element_at(F.transform(F.array(value), use), 1)


def words(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(WORD), F.lit(0))


def chars_of(text: Column, chars: str) -> Column:
    """How many of the text's characters lie in a regular-expression class."""
    return F.length(text) - F.length(F.regexp_replace(text, f"[{chars}]+", ""))


#: Code points of a text's block.
BLOCK = 1024


def blocks(text: Column) -> Column:
    """The text cut into blocks of ``BLOCK`` code points, so that a piece of it is found without reading it from its start."""
    return F.regexp_extract_all(text, F.lit(f"(?s).{{1,{BLOCK}}}"), F.lit(0))


def piece(cut: Column, start: Column, length: Column) -> Column:
    """``length`` code points of a text cut by ``blocks``, from ``start`` on (counted from 0)."""
    first, last = F.floor(start / BLOCK).cast("int"), F.floor((start + length - 1) / BLOCK).cast("int")
    at = F.pmod(start, F.lit(BLOCK)).cast("int") + 1
    inner = F.substr(F.get(cut, first), at, length)
    middle = F.array_join(F.slice(cut, first + 2, F.greatest(last - first - 1, F.lit(0))), "")
    across = F.concat(F.substr(F.get(cut, first), at), middle, F.substr(F.get(cut, last), F.lit(1), F.pmod(start + length - 1, F.lit(BLOCK)).cast("int") + 1))
    return F.when(length <= 0, F.lit("")).when(first == last, inner).otherwise(across)


def scanned(values: Column, state: Column, kind: str, step: Callable[[Column, Column], tuple[Column, Column]]) -> Column:
    """Outputs (arrays of ``kind``, joined) of ``step(state, value) -> (state, outputs)`` over an array, in order.

    An array that grows inside ``aggregate`` is copied for every value; so values are worked through in runs of
    about the square root of their number, and work grows with its power of 1.5.
    """
    none = F.array().cast(f"array<{kind}>")

    def of(all_: Column) -> Column:
        width = F.greatest(F.lit(1), F.ceil(F.sqrt(F.size(all_))).cast("int"))

        def each(acc: Column, x: Column) -> Column:
            after, out = step(acc["state"], x)
            return F.struct(after.alias("state"), F.concat(acc["out"], out).alias("out"))

        def run(acc: Column, k: Column) -> Column:
            part = F.aggregate(F.slice(all_, k * width + 1, width), F.struct(acc["state"].alias("state"), none.alias("out")), each)
            return let(part, lambda p: F.struct(p["state"].alias("state"), F.array_append(acc["out"], p["out"]).alias("out")))

        zero = F.struct(state.alias("state"), F.array().cast(f"array<array<{kind}>>").alias("out"))
        runs = F.sequence(F.lit(0), F.greatest(F.lit(0), F.ceil(F.size(all_) / width).cast("int") - 1))
        return F.flatten(F.aggregate(runs, zero, run, lambda acc: acc["out"]))

    return let(values, of)
