"""Schemas, the integer lattice, centres and typed errors."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession

#: Side of the lattice: every grid side used by the workloads divides it into even cells with integer centres.
SIDE = 1_056_000

RESIDENTS = "resident_id long, state string, x long, y long"
LOCATIONS = "loc_id long, state string, x long, y long, pop long"
CENTERS = "center_id int, cx long, cy long, target long, weight long, cz double"
ASSIGNMENT = "loc_id long, center_id int, units long"
TRACE = "iter int, cost decimal(38,0), moved long"


class PartitionError(ValueError):
    """Base of this engine's errors."""


class InfeasibleTargets(PartitionError):
    """More groups than people, or targets that do not sum to the people."""


class BadInput(PartitionError):
    """Null coordinates, negative populations and the like."""


class CapExceeded(PartitionError):
    """A driver-side object would pass its documented size; nothing is approximated silently."""


class NotSimple(PartitionError):
    """The planar program's preconditions do not hold for this map."""


@dataclass
class Centers:
    """k centres on the lattice with targets and dual weights (weights shifted so that the greatest is 0)."""

    x: np.ndarray
    y: np.ndarray
    target: np.ndarray
    weight: np.ndarray

    @classmethod
    def at(cls, x, y, target=None, weight=None) -> Centers:
        x, y = (np.asarray(v, np.int64) for v in (x, y))
        zero = np.zeros(len(x), np.int64)
        return cls(x, y, zero if target is None else np.asarray(target, np.int64), zero.copy() if weight is None else np.asarray(weight, np.int64))

    def __len__(self) -> int:
        return len(self.x)

    @property
    def height(self) -> np.ndarray:
        """Third coordinate: the power distance plus a constant is the squared distance in space to (x, y, height)."""
        return np.sqrt((self.weight.max() - self.weight).astype(float)) if len(self) else np.zeros(0)

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(i, int(a), int(b), int(t), int(w), float(h)) for i, (a, b, t, w, h) in enumerate(zip(self.x, self.y, self.target, self.weight, self.height))]
        return spark.createDataFrame(rows, CENTERS)


def shift_weights(c: Centers, by: int) -> Centers:
    """The same cells under weights that all grow by `by`."""
    return Centers(c.x, c.y, c.target, c.weight + by)


def make_targets(m: int, k: int, mode: str = "fixed", given=None) -> tuple[np.ndarray, np.ndarray]:
    """Least and greatest size of each group: equal for "fixed" (the first m mod k groups are one larger) and
    "given"; [floor, ceil] for "free"."""
    if k < 1 or m < k:
        raise InfeasibleTargets(f"{k} groups of {m} people")
    if given is not None:
        t = np.asarray(given, np.int64)
        if len(t) != k or t.sum() != m or (t < 1).any():
            raise InfeasibleTargets("given targets must be positive, one a group, and sum to all people")
        return t, t.copy()
    q, r = divmod(m, k)
    if mode == "free":
        return np.full(k, q, np.int64), np.full(k, q + (r > 0), np.int64)
    t = np.full(k, q, np.int64)
    t[:r] += 1
    return t, t.copy()
