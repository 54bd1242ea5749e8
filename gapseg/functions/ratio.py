"""Column functions for shares of boundaries, kept as integer pairs wherever possible."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def share(n1: Column | str, n: Column | str) -> Column:
    """``n1 / n`` as a double; null if there is nothing to divide."""
    c = lambda x: F.col(x) if isinstance(x, str) else x
    return F.try_divide(c(n1).cast("double"), c(n).cast("double"))


def at_least(n1: Column, n: Column, limit: Column, strict: bool = False) -> Column:
    """Whether the share reaches ``limit`` per mille, by integers."""
    return n1 * 1000 > limit * n if strict else n1 * 1000 >= limit * n


def at_most(n1: Column, n: Column, limit: Column, strict: bool = False) -> Column:
    return n1 * 1000 < limit * n if strict else n1 * 1000 <= limit * n


def total(names: list[str]) -> Column:
    out = F.col(names[0])
    for n in names[1:]:
        out = out + F.col(n)
    return out
