"""Text statistics as Spark columns, for the quality operators.

All are built-in functions over one text column; null texts count as empty.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BLANK

_BLANKS = " \t\n\x0b\x0c\r"
#: Places of words in the packed array below; texts with more words take the plain path.
_PLACE_BITS = 24


def words(text: Column) -> Column:
    """Runs of characters other than ASCII white space, in order."""
    bare = F.btrim(text, F.lit(_BLANKS))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, f"[{BLANK}]+"))


def count_of(text: Column, characters: str) -> Column:
    """Code points of a text that a regex character-class body names."""
    return F.char_length(F.regexp_replace(text, f"[^{characters}]++", "")).cast("long")


def lines(text: Column) -> Column:
    """Lines that hold a word."""
    return F.filter(F.split(text, "\n"), lambda line: F.btrim(line, F.lit(_BLANKS)) != "")


def repeated_lines(held: Column) -> Column:
    """How many lines equal an earlier one."""
    return (F.size(held) - F.size(F.array_distinct(held))).cast("long")


def with_repeated_words(frame: DataFrame, tokens: str, name: str) -> DataFrame:
    """Add how many words lie in a three-word window that the same text holds twice or more.

    Windows are hashed and sorted with their places packed into the low bits; neighbours with equal
    high bits are candidates, and only those are compared as strings, so the count is exact. Each step
    is a column of its own because lambdas evaluate outer expressions again for every element.
    """
    n, span = F.size(tokens), 1 << _PLACE_BITS
    at = lambda i: F.get(F.col(tokens), i)
    window = lambda i: F.concat_ws(" ", at(i), at(i + 1), at(i + 2))
    place = lambda x: x.bitwiseAND(F.lit(span - 1)).cast("int")
    starts = F.when(n >= 3, F.sequence(F.lit(0), n - 3)).otherwise(F.array().cast("array<int>"))
    packed = F.transform(
        starts, lambda i: F.xxhash64(at(i), at(i + 1), at(i + 2)).bitwiseAND(F.lit(-span)).bitwiseOR(i.cast("long"))
    )
    frame = frame.withColumn("__packed", F.sort_array(packed))
    near = _linked("__packed", lambda x, y: F.shiftright(x, _PLACE_BITS) == F.shiftright(y, _PLACE_BITS), place)
    frame = frame.withColumn("__maybe", F.when(n < span, near).otherwise(starts))
    ordered = F.transform("__maybe", lambda i: F.struct(window(i).alias("w"), i.alias("i")))
    frame = frame.withColumn("__ordered", F.sort_array(ordered))
    same = _linked("__ordered", lambda x, y: x.w == y.w, lambda x: x.i)
    frame = frame.withColumn("__places", F.sort_array(same))
    gaps = _neighbours("__places", lambda p, q: F.least(F.lit(3), q - p))
    total = F.aggregate(gaps, F.lit(0), lambda acc, g: acc + g) + F.when(F.size("__places") > 0, 3).otherwise(0)
    return frame.withColumn(name, total.cast("long")).drop("__packed", "__maybe", "__ordered", "__places")


def _neighbours(column: str, pair) -> Column:
    """What ``pair`` makes of each element and the next."""
    shorter = F.greatest(F.size(column) - 1, F.lit(0))
    return F.zip_with(F.slice(column, F.lit(1), shorter), F.slice(column, F.lit(2), shorter), pair)


def _linked(column: str, alike, take) -> Column:
    """Distinct ``take`` of all elements that are alike to a neighbour."""
    pairs = _neighbours(column, lambda x, y: F.when(alike(x, y), F.array(take(x), take(y))))
    return F.array_distinct(F.flatten(F.filter(pairs, lambda p: p.isNotNull())))
