"""Point estimates from what has been read."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def total(found: float, read: int, population: int) -> float | None:
    """Mean occurrences in a document read, times the population."""
    return found / read * population if read else None


def stratified(cells: list[tuple[float, int, int]]) -> tuple[float | None, int]:
    """Of (found, read, size) by cell: the sum of the cells' totals, and the cells not read.

    A cell that no read block holds gets the pooled rate of the others.
    """
    read = sum(n for _, n, _ in cells)
    if not read:
        return None, len(cells)
    found = sum(f for f, _, _ in cells)
    return sum(f * size / n if n else found * size / read for f, n, size in cells), sum(n == 0 for _, n, _ in cells)


def literal_ratio(found: float, weights_selected: float) -> float | None:
    """The printed form: divide by the summed weights of the rows that pass. Kept to show its bias under a filter."""
    return found / weights_selected if weights_selected else None


def total_column(found: Column, read: Column, population: Column) -> Column:
    return F.try_divide(found * population, read)
