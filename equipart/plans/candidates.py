"""Plans that prune the n x k argmin: candidate centres a tile, and rows whose margin outlasts the centres' moves.

Within a box the power values of two centres differ by a linear function, so a centre that trails another at
all four corners cannot win inside.  A tile keeps the few that can; rows meet them by the tile's number.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.nearest import power_assign
from ..model import SIDE, Centers


def tile_candidates(c: Centers, tiles: int) -> list[np.ndarray]:
    """For each of tiles x tiles squares the centres that can win somewhere in it, in order of id."""
    step = -(-(SIDE + 1) // tiles)
    out = []
    for j in range(tiles):
        for i in range(tiles):
            box = np.array([(x, y) for x in (i * step, min(SIDE, (i + 1) * step - 1)) for y in (j * step, min(SIDE, (j + 1) * step - 1))], np.int64)
            v = (box[:, :1] - c.x) ** 2 + (box[:, 1:] - c.y) ** 2 - c.weight
            rivals = np.unique(v.argmin(1))
            keep = np.ones(len(c), bool)
            for r in rivals:
                keep &= (v - v[:, [r]]).min(0) <= 0
            out.append(np.flatnonzero(keep))
    return out


def power_assign_tiled(points: DataFrame, c: Centers, tiles: int = 32) -> DataFrame:
    """The same centre and value as `power_assign`, over each tile's candidates only; one pass, no shuffle.

    A batch is sorted by tile once, so each tile's rows meet their candidates as one array."""
    step, cand = -(-(SIDE + 1) // tiles), tile_candidates(c, tiles)
    keep = points.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x, y = (b.column(n).to_numpy(zero_copy_only=False) for n in ("x", "y"))
            tile = (y // step) * tiles + x // step
            order = np.argsort(tile, kind="stable")
            best, value = np.zeros(len(x), np.int32), np.zeros(len(x), np.int64)
            cuts = np.flatnonzero(np.diff(tile[order], prepend=-1))
            for a, e in zip(cuts, np.append(cuts[1:], len(order))):
                rows = order[a:e]
                few = cand[int(tile[rows[0]])]
                v = (x[rows, None] - c.x[few]) ** 2 + (y[rows, None] - c.y[few]) ** 2 - c.weight[few]
                at = v.argmin(1)
                best[rows], value[rows] = few[at], v[np.arange(len(rows)), at]
            yield pa.RecordBatch.from_arrays([*(b.column(n) for n in keep), pa.array(best), pa.array(value)], names=[*keep, "center_id", "value"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in points.schema.fields)
    return points.mapInArrow(run, f"{fields}, center_id int, value long")


def greatest_change(old: Centers, new: Centers) -> int:
    """A bound on how much the difference of two centres' power values can change anywhere in the square."""
    change = []
    for x in (0, SIDE):
        for y in (0, SIDE):
            before = (x - old.x) ** 2 + (y - old.y) ** 2 - old.weight
            after = (x - new.x) ** 2 + (y - new.y) ** 2 - new.weight
            change.append(after - before)  # linear in the point, so extremes are at corners
    d = np.array(change)
    return int(d.max() - d.min())


def reassign(located: DataFrame, old: Centers, new: Centers) -> DataFrame:
    """`located` (with center_id and margin under `old`) under `new`: only rows whose margin the moves could
    overturn are placed again; the others keep their centre with a margin that is lower by the bound."""
    bound = greatest_change(old, new)
    points = [c for c in located.columns if c not in ("center_id", "value", "margin")]
    sure = located.where(F.col("margin") > bound).select(*points, "center_id", (F.col("margin") - bound).alias("margin"))
    return sure.unionByName(power_assign(located.where(F.col("margin") <= bound).select(*points), new).drop("value"))


def prefix_sums(rows: DataFrame, order: list[str], value: str, name: str = "running") -> DataFrame:
    """Running sum over a total order without a one-task window: range partitions, their totals, then offsets."""
    from pyspark.sql import Window

    placed = rows.repartitionByRange(*[F.col(c) for c in order]).withColumn("__part", F.spark_partition_id()).persist()
    totals = placed.groupBy("__part").agg(F.sum(value).alias("__sum"))
    before = totals.withColumn("__before", F.coalesce(F.sum("__sum").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("__part", "__before")
    w = Window.partitionBy("__part").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return placed.withColumn("__in", F.sum(value).over(w)).join(F.broadcast(before), "__part").withColumn(name, F.col("__in") + F.col("__before")).drop("__part", "__in", "__before")
