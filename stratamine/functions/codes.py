"""Hierarchy codes: one bit field a level in a long, the top level highest, 0 for "none"."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Layout:
    """Bit widths of the levels."""

    widths: tuple[int, ...]

    def __post_init__(self):
        if sum(self.widths) > 63:
            raise ValueError(f"codes of {sum(self.widths)} bits don't fit a long; leave levels out or merge siblings")

    @classmethod
    def even(cls, levels: int) -> "Layout":
        return cls((63 // levels if levels > 2 else 30,) * levels)

    @property
    def depth(self) -> int:
        return len(self.widths)

    def shift(self, level: int) -> int:
        return sum(self.widths[level:])

    def field(self, level: int) -> int:
        return ((1 << self.widths[level - 1]) - 1) << self.shift(level)

    def mask(self, level: int) -> int:
        """Keeps the fields of levels 1 to ``level``."""
        return sum(self.field(i) for i in range(1, level + 1))

    def view(self, levels) -> int:
        """Keeps the fields of any set of levels."""
        return sum(self.field(i) for i in set(levels))

    def code(self, *digits: int) -> int:
        return sum(d << self.shift(i) for i, d in enumerate(digits, 1))

    def digits(self, code: int) -> tuple[int, ...]:
        return tuple((code & self.field(i)) >> self.shift(i) for i in range(1, self.depth + 1))


def digit(code: Column, layout: Layout, level: int) -> Column:
    return F.shiftrightunsigned(code.bitwiseAND(F.lit(layout.field(level)).cast("long")), layout.shift(level))


def generalise(code: Column, mask: int) -> Column:
    return code.bitwiseAND(F.lit(mask).cast("long"))


def pack_digits(digits: list[Column], layout: Layout) -> Column:
    out = F.lit(0).cast("long")
    for i, d in enumerate(digits, 1):
        out = out.bitwiseOR(F.shiftleft(F.coalesce(d, F.lit(0)).cast("long"), layout.shift(i)))
    return out


def own_mask(code: Column, layout: Layout) -> Column:
    """The mask of a node's own level: down to its deepest field in use."""
    out = F.lit(0).cast("long")
    for level in range(1, layout.depth + 1):
        out = F.when(generalise(code, layout.field(level)) != 0, F.lit(layout.mask(level)).cast("long")).otherwise(out)
    return out


def node_level(code: Column, layout: Layout) -> Column:
    out = F.lit(0)
    for level in range(1, layout.depth + 1):
        out = F.when(generalise(code, layout.field(level)) != 0, F.lit(level)).otherwise(out)
    return out


def related(a: Column, b: Column, layout: Layout) -> Column:
    """Whether one of two nodes is the other or an ancestor of it."""
    return (a.bitwiseAND(own_mask(b, layout)) == b) | (b.bitwiseAND(own_mask(a, layout)) == a)


def pattern(itemset: Column) -> Column:
    """An itemset as text: codes in their order, joined by a bar."""
    return F.array_join(F.transform(itemset, lambda x: x.cast("string")), "|")


def dotted(code: Column, layout: Layout) -> Column:
    """A code as digits by level, a star where there is none."""
    return F.concat_ws(".", *(F.when(digit(code, layout, i) == 0, "*").otherwise(digit(code, layout, i).cast("string")) for i in range(1, layout.depth + 1)))
