"""Attribute sets as bit masks: bit i stands for the i-th attribute of a catalog (63 at most, one signed long)."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

from pyspark.sql import Column
from pyspark.sql import functions as F

WIDEST = 63


def bits_of(mask: int) -> Iterator[int]:
    while mask:
        low = mask & -mask
        yield low.bit_length() - 1
        mask ^= low


def mask_of(bits: Iterable[int]) -> int:
    out = 0
    for b in bits:
        out |= 1 << b
    return out


def bit(i: Column | str) -> Column:
    """1 << i for an integer column."""
    name = i if isinstance(i, str) else None
    return F.expr(f"shiftleft(1L, {name})") if name else F.element_at(F.array(*(F.lit(1 << k).cast("long") for k in range(WIDEST))), (i + 1).cast("int"))


def has_bit(mask: Column, i: Column) -> Column:
    return mask.bitwiseAND(bit(i)) != 0


def subset(a: Column, b: Column) -> Column:
    """a is a subset of b."""
    return a.bitwiseAND(b) == a


def names_of(mask: Column, names: list[str]) -> Column:
    """The attribute names of a mask, in catalog order."""
    every = F.array(*(F.struct(F.lit(1 << i).cast("long").alias("m"), F.lit(n).alias("n")) for i, n in enumerate(names)))
    return F.transform(F.filter(every, lambda x: mask.bitwiseAND(x["m"]) != 0), lambda x: x["n"])
