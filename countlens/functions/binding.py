"""Binding a value to a name inside a column expression."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with the value worked out once a row.

    A column that a higher-order function's lambda refers to may be inlined into it by the optimizer
    and then be worked out again for every element; a lambda's own variable never is.
    """
    return F.get(F.transform(F.array(value), body), F.lit(0))


def normalised(log_weights: Column) -> Column:
    """array<double>: exp of an array of logarithms, scaled to the sum of 1."""

    def scaled(logs: Column) -> Column:
        return let(
            F.array_max(logs),
            lambda top: let(
                F.transform(logs, lambda x: F.exp(x - top)),
                lambda w: let(F.aggregate(w, F.lit(0.0), lambda s, x: s + x), lambda z: F.transform(w, lambda x: x / z)),
            ),
        )

    return let(log_weights, scaled)
