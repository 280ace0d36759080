"""Path algebras: how values join along a path, and which of several paths between two nodes is kept."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Algebra:
    name: str
    #: "min" or "max" over parallel paths, "sum" to count them, None if only existence matters
    keep: str | None = None
    #: "+", "*" or "min" along a path
    join: str | None = None
    acyclic_only: bool = False

    @property
    def valued(self) -> bool:
        return self.keep is not None

    def along(self, a: Column, b: Column) -> Column:
        return {"+": lambda: a + b, "*": lambda: a * b, "min": lambda: F.least(a, b)}[self.join]()

    def best(self, column: str) -> Column:
        return {"min": F.min, "max": F.max, "sum": F.sum}[self.keep](column)

    @property
    def none(self) -> float:
        """The value of "no path" in a matrix."""
        return {"min": np.inf, "max": -np.inf, "sum": 0.0}[self.keep]

    def along_np(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return {"+": np.add, "*": np.multiply, "min": np.minimum}[self.join](a, b)

    def better(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return a < b if self.keep == "min" else a > b


REACH = Algebra("reach")
SHORTEST = Algebra("shortest", "min", "+")
HOPS = Algebra("hops", "min", "+")
RELIABLE = Algebra("reliable", "max", "*")
BOTTLENECK = Algebra("bottleneck", "max", "min")
CRITICAL = Algebra("critical", "max", "+", acyclic_only=True)
COUNT_PATHS = Algebra("count_paths", "sum", "*", acyclic_only=True)
ALGEBRAS = {a.name: a for a in (REACH, SHORTEST, HOPS, RELIABLE, BOTTLENECK, CRITICAL, COUNT_PATHS)}
