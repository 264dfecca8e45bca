"""Attribute sets as BIGINT masks: attribute 1 is the highest of the n used bits.

So the numeric order of masks is the lectic order, and all set algebra stays in
generated code. Arrays of attribute numbers convert both ways.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

MOST_ATTRIBUTES = 62


def full(n: int) -> int:
    return (1 << n) - 1


def bit(attr: int, n: int) -> int:
    """The mask of attribute ``attr`` (1..n)."""
    return 1 << (n - attr)


def contains(outer: Column, inner: Column) -> Column:
    """Is ``inner`` a subset of ``outer``?"""
    return outer.bitwiseAND(inner) == inner


def minus(a: Column, b: Column) -> Column:
    return a.bitwiseAND(F.bitwise_not(b))


def size(mask: Column) -> Column:
    return F.bit_count(mask).cast("int")


def to_items(mask: Column, n: int) -> Column:
    """The attribute numbers of a mask, ascending."""
    return F.filter(F.sequence(F.lit(1), F.lit(n)), lambda a: F.getbit(mask, F.lit(n) - a) == 1)


def from_items(items: Column, n: int) -> Column:
    return F.aggregate(F.array_distinct(items), F.lit(0).cast("long"), lambda m, a: m.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), (F.lit(n) - a).cast("int"))))


def names(mask: Column, attrs: list[str]) -> Column:
    """The attribute names of a mask, joined by commas."""
    return F.concat_ws(",", *[F.when(mask.bitwiseAND(F.lit(bit(i, len(attrs)))) != 0, F.lit(a)) for i, a in enumerate(attrs, 1)])


def single_bits(mask: Column, n: int) -> Column:
    """One mask for each attribute in ``mask``."""
    return F.filter(F.array(*[F.lit(1 << p).cast("long") for p in range(n)]), lambda b: mask.bitwiseAND(b) != 0)


def absent_bits(mask: Column, n: int) -> Column:
    return single_bits(F.bitwise_not(mask), n)


def lower_covers(mask: Column, n: int) -> Column:
    """All subsets with one attribute less."""
    return F.transform(single_bits(mask, n), lambda b: mask.bitwiseXOR(b))


def lectic_less(a: Column, b: Column) -> Column:
    """The first attribute in which they differ belongs to ``b``: numeric order."""
    return a < b


def lectic_less_at(a: Column, b: Column, attr: int, n: int) -> Column:
    """They agree before ``attr``, which only ``b`` has."""
    p = n - attr
    return (F.shiftright(a, p + 1) == F.shiftright(b, p + 1)) & (F.getbit(b, F.lit(p)) == 1) & (F.getbit(a, F.lit(p)) == 0)


def oplus(a: Column, attr: int, n: int) -> Column:
    """The attributes of ``a`` before ``attr``, and ``attr``."""
    p = n - attr
    return F.shiftleft(F.shiftright(a, p + 1), p + 1).bitwiseOR(F.lit(1 << p).cast("long"))
