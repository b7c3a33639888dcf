"""Edit distance over strings of concepts, as column expressions.

Unit costs: each distinct symbol of the pair becomes one character, and Spark's own ``levenshtein`` does the work. Other costs: the rows of
the dynamic program are folded with ``aggregate``. Replacing may not cost more than deleting plus inserting.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Code points from here on stand for symbols; all lie below the surrogates.
FIRST_POINT, LAST_POINT = 0x4E00, 0xD7FF


@dataclass(frozen=True)
class Costs:
    insert: float = 1.0
    delete: float = 1.0
    replace: float = 1.0

    def __post_init__(self):
        for name in ("insert", "delete", "replace"):
            object.__setattr__(self, name, float(getattr(self, name)))
        if min(self.insert, self.delete, self.replace) < 0 or self.replace > self.insert + self.delete:
            raise ValueError("costs must be non-negative, and a replacement at most a deletion plus an insertion")

    @property
    def unit(self) -> bool:
        return self.insert == self.delete == self.replace == 1.0


def char_edit(a: Column, b: Column, threshold: int | None = None) -> Column:
    return F.levenshtein(a, b) if threshold is None else F.levenshtein(a, b, threshold)


def as_text(x: Column, axis: Column) -> Column:
    """Symbols as characters, by their position in ``axis``."""
    point = lambda s: F.decode(F.unhex(F.lpad(F.hex(F.array_position(axis, s) + FIRST_POINT - 1), 4, "0")), "UTF-16BE")
    return F.concat_ws("", F.transform(x, point))


def seq_edit(x: Column, y: Column) -> Column:
    """Insertions, removals and replacements between two arrays of strings; pairs of more distinct symbols than code points use the fold."""
    axis = F.array_distinct(F.concat(x, y))
    return F.when(F.size(axis) <= LAST_POINT - FIRST_POINT + 1, F.levenshtein(as_text(x, axis), as_text(y, axis)).cast("double")).otherwise(_folded(x, y, Costs()))


def seq_edit_cost(x: Column, y: Column, costs: Costs = Costs()) -> Column:
    """Cheapest transformation of x into y under any admissible costs."""
    return seq_edit(x, y) if costs.unit else _folded(x, y, costs)


def _folded(x: Column, y: Column, costs: Costs) -> Column:
    """The rows of the dynamic program, one symbol of x after the other."""
    first = F.transform(F.sequence(F.lit(0), F.size(y)), lambda i: i * F.lit(costs.insert))

    def row(prev: Column, a: Column) -> Column:
        start = F.array(prev[0] + F.lit(costs.delete))

        def cell(done: Column, j: Column) -> Column:
            swap = prev[j - 1] + F.when(a == y[j - 1], 0.0).otherwise(costs.replace)
            return F.concat(done, F.array(F.least(swap, prev[j] + F.lit(costs.delete), F.element_at(done, -1) + F.lit(costs.insert))))

        places = F.when(F.size(y) > 0, F.sequence(F.lit(1), F.size(y))).otherwise(F.array().cast("array<int>"))
        return F.aggregate(places, start, cell)

    return F.element_at(F.aggregate(x, first, row), -1)


def seq_worst_cost(nx: Column, ny: Column, costs: Costs = Costs()) -> Column:
    """Replace the common length, then delete or insert the remainder."""
    return F.least(nx, ny) * costs.replace + F.greatest(nx - ny, F.lit(0)) * costs.delete + F.greatest(ny - nx, F.lit(0)) * costs.insert


def sequence_distance(x: Column, y: Column, costs: Costs = Costs()) -> Column:
    """Cost over worst cost (0 for equal inputs; two empty sequences are equal)."""
    return F.coalesce(F.try_divide(seq_edit_cost(x, y, costs), seq_worst_cost(F.size(x), F.size(y), costs).cast("double")), F.lit(0.0))


def seq_similarity(x: Column, y: Column, costs: Costs = Costs()) -> Column:
    return F.lit(1.0) - sequence_distance(x, y, costs)
