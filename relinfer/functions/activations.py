"""Activations as column expressions, as SQL text and as array functions."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def _relu(x: Column) -> Column:
    # not a number stays; negative zero becomes zero
    return F.when((x > 0) | F.isnan(x), x).when(x.isNotNull(), F.lit(0.0))


ACTIVATIONS: dict[str, Callable[[Column], Column]] = {
    "linear": lambda x: x,
    "relu": _relu,
    "sigmoid": lambda x: 1.0 / (1.0 + F.exp(-x)),
    "tanh": F.tanh,
}

SQL_ACTIVATIONS: dict[str, Callable[[str, str], str]] = {
    "linear": lambda x, dialect: x,
    "relu": lambda x, dialect: f"CASE WHEN {x} > 0 OR isnan({x}) THEN {x} WHEN {x} IS NOT NULL THEN 0.0 END",
    "sigmoid": lambda x, dialect: f"1.0 / (1.0 + exp(-({x})))",
    "tanh": lambda x, dialect: f"tanh({x})",
}


def register_activation(name: str, column: Callable[[Column], Column], sql: Callable[[str, str], str], array: Callable[[np.ndarray], None]) -> None:
    """Adds an activation for all variants. array works in place."""
    from ..operators import kernels
    from ..plans import spec

    ACTIVATIONS[name], SQL_ACTIVATIONS[name], kernels.ACT[name] = column, sql, array
    if name not in spec.ACTIVATION_NAMES:
        spec.ACTIVATION_NAMES = (*spec.ACTIVATION_NAMES, name)
