"""Monotone scores of joined rows."""

from __future__ import annotations

import math
import operator
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Score:
    """``kind``: sum, min, max, product or user; weights apply to sum only.

    ``strict`` says that a larger value of one participant always gives a
    larger score; where it does not hold, dominance has to look at ids too.
    A user score comes as two functions of equal meaning and is promised to be
    monotone: one on Columns, one on plain numbers.
    """

    kind: str = "sum"
    weights: tuple[float, ...] = ()
    on_columns: Callable[[list[Column]], Column] | None = field(default=None, compare=False)
    on_values: Callable[[list[float]], float] | None = field(default=None, compare=False)

    def __post_init__(self):
        if self.kind not in ("sum", "min", "max", "product", "user"):
            raise ValueError(f"no such score: {self.kind}")
        if any(w < 0 for w in self.weights):
            raise ValueError("weights must not be negative")

    @property
    def strict(self) -> bool:
        return self.kind == "sum" and all(w > 0 for w in self.weights)

    def column(self, values: list[Column]) -> Column:
        if self.kind == "user":
            return self.on_columns(values)
        if self.kind == "sum":
            return reduce(operator.add, (v * w for v, w in zip(values, self.weights)) if self.weights else values)
        if self.kind == "product":
            return reduce(operator.mul, values)
        return values[0] if len(values) == 1 else (F.least if self.kind == "min" else F.greatest)(*values)

    def value(self, values: list[float]) -> float:
        if self.kind == "user":
            return self.on_values(values)
        if self.kind == "sum":
            return sum(v * w for v, w in zip(values, self.weights)) if self.weights else sum(values)
        if self.kind == "product":
            return math.prod(values)
        return min(values) if self.kind == "min" else max(values)

    def array(self, values: list[np.ndarray]) -> np.ndarray:
        """``value`` over arrays of like or stretchable shapes."""
        if self.kind == "sum":
            return reduce(operator.add, (v * w for v, w in zip(values, self.weights)) if self.weights else values)
        if self.kind == "product":
            return reduce(operator.mul, values)
        if self.kind in ("min", "max"):
            return reduce(np.minimum if self.kind == "min" else np.maximum, values)
        return np.vectorize(lambda *x: self.on_values(list(x)), otypes=[float])(*values)
