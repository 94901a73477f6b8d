"""Stream sets as bit masks and families of them.

A set of at most ``WORD`` streams is one bigint; of more streams an array of bigints of
``WORD`` bits each, as many as the collection's largest stream ordinal asks for. The two
forms have the same functions; ``wide`` says which one a column has, ``is_wide`` reads it
off a table's schema.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

WORD = 62
MAX_WORDS = 64


def words_for(cells: DataFrame) -> int:
    """Words that the stream ordinals (column sid) of a collection need, by one aggregate."""
    low, high = cells.agg(F.min("sid"), F.max("sid")).first()
    if low is not None and low < 0:
        raise ValueError(f"stream ordinals start at 0, got {low}")
    words = 1 if high is None else high // WORD + 1
    if words > MAX_WORDS:
        raise ValueError(f"{high + 1} streams need {words} words, over {MAX_WORDS}; use incremental.replay, which has no such bound")
    return words


def is_wide(patterns: DataFrame, name: str = "mask") -> bool:
    return isinstance(patterns.schema[name].dataType, T.ArrayType)


def bits(sid: Column, words: int) -> list[Column]:
    """The words of the set that holds one stream."""
    bit = F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod(sid, F.lit(WORD)).cast("int"))
    return [bit] if words == 1 else [F.when(F.floor(sid / WORD) == j, bit).otherwise(F.lit(0).cast("long")) for j in range(words)]


def union(sid: Column, words: int, frame=None) -> Column:
    """Aggregate: the set of all streams of a group, or of a window frame."""
    parts = [F.bit_or(b) if frame is None else F.bit_or(b).over(frame) for b in bits(sid, words)]
    return parts[0] if words == 1 else F.array(*parts)


def both(a: Column, b: Column, wide: bool = False) -> Column:
    return F.zip_with(a, b, lambda x, y: x.bitwiseAND(y)) if wide else a.bitwiseAND(b)


def within(a: Column, b: Column, wide: bool = False) -> Column:
    """Whether a is part of b."""
    return both(a, b, wide) == a


def size(mask: Column, wide: bool = False) -> Column:
    return F.aggregate(mask, F.lit(0), lambda n, x: n + F.bit_count(x)) if wide else F.bit_count(mask)


def members(mask: Column, wide: bool = False) -> Column:
    """Stream ordinals of a set, ascending."""
    places = F.sequence(F.lit(0), F.lit(WORD - 1))
    if not wide:
        return F.filter(places, lambda i: F.getbit(mask, i) == 1)
    return F.flatten(F.transform(mask, lambda x, j: F.transform(F.filter(places, lambda i: F.getbit(x, i) == 1), lambda i: i + j * WORD)))


def members_text(mask: Column, wide: bool = False) -> Column:
    return F.array_join(members(mask, wide), ",")


def drop_dominated(family: Column, wide: bool = False) -> Column:
    """Members of a family that no other member contains."""
    return F.filter(family, lambda x: ~F.exists(family, lambda y: (x != y) & within(x, y, wide)))


def intersect_families(a: Column, b: Column, nr: int, wide: bool = False) -> Column:
    """All pairwise intersections of at least ``nr`` streams, once each."""
    pairs = F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: both(x, y, wide))))
    return F.filter(F.array_distinct(pairs), lambda x: size(x, wide) >= nr)
