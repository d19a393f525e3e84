"""Naming an intermediate value inside one expression."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F


def let(value: Column, then: Callable[[Column], Column]) -> Column:
    """then(value) with the value computed once.

    An expression that a lambda refers to from outside is computed again for each element; bound as a lambda's own
    variable it is computed once per row.
    """
    return F.element_at(F.transform(F.array(value), then), 1)
