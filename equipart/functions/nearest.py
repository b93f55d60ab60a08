"""The argmin over centres: an Arrow kernel, and its twin of built-in expressions for SQL and cross-checks.

Power value of y under centre x: squared distance less the weight.  Ties go to the smallest centre id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Centers


def sq_dist(x: Column, y: Column, cx: Column, cy: Column) -> Column:
    return (x - cx) * (x - cx) + (y - cy) * (y - cy)


def power_value(x: Column, y: Column, cx: Column, cy: Column, weight: Column) -> Column:
    return sq_dist(x, y, cx, cy) - weight


def centers_literal(c: Centers) -> Column:
    """The centres as an array constant (k structs)."""
    return F.array(*[F.struct(F.lit(i).alias("id"), F.lit(int(a)).cast("long").alias("cx"), F.lit(int(b)).cast("long").alias("cy"), F.lit(int(w)).cast("long").alias("w")) for i, (a, b, w) in enumerate(zip(c.x, c.y, c.weight))])


def nearest_center(x: Column, y: Column, centers: Column) -> Column:
    """Id of the centre of least power value, by higher-order functions only."""
    value = lambda c: F.struct(power_value(x, y, c["cx"], c["cy"], c["w"]).alias("v"), c["id"].alias("id"))
    return F.array_min(F.transform(centers, value))["id"]


def argmin_kernel(c: Centers, keep: list[str], second: bool = False):
    """Arrow batches (keep.., x, y) to (keep.., center_id, value, margin); margin is second least less least.  With `second` the
    centre of the second least follows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x, y = (b.column(n).to_numpy(zero_copy_only=False) for n in ("x", "y"))
            best, value, margin = np.zeros(len(x), np.int32), np.zeros(len(x), np.int64), np.zeros(len(x), np.int64)
            other = np.zeros(len(x), np.int32)
            for a in range(0, len(x), 4096):
                z = slice(a, a + 4096)
                v = (x[z, None] - c.x) ** 2 + (y[z, None] - c.y) ** 2 - c.weight
                at = v.argmin(1)
                rows = np.arange(len(v))
                best[z], value[z] = at, v[rows, at]
                if len(c) > 1:
                    v[rows, at] = np.iinfo(np.int64).max
                    other[z] = v.argmin(1)
                    margin[z] = v[rows, other[z]] - value[z]
                else:
                    margin[z] = np.iinfo(np.int64).max
            out = {"center_id": best, "value": value, "margin": margin, **({"second": other} if second else {})}
            yield pa.RecordBatch.from_arrays([*(b.column(n) for n in keep), *map(pa.array, out.values())], names=[*keep, *out])

    return run


def power_assign(points: DataFrame, c: Centers, second: bool = False) -> DataFrame:
    """`points` (with x, y) and center_id, value, margin (and second): one pass, no shuffle; the centres travel with the task."""
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in points.schema.fields)
    return points.mapInArrow(argmin_kernel(c, points.columns, second), f"{fields}, center_id int, value long, margin long" + ", second int" * second)


def power_assign_sql(points: DataFrame, c: Centers) -> DataFrame:
    """The same assignment by built-in expressions."""
    return points.withColumn("center_id", nearest_center(F.col("x"), F.col("y"), centers_literal(c)))


def power_assign_join(points: DataFrame, centers: DataFrame) -> DataFrame:
    """The same by a broadcast nested-loop join and a grouped minimum (k rows broadcast); kept as a tested plan."""
    named = centers.select(F.col("center_id"), "cx", "cy", "weight")
    value = power_value(F.col("x"), F.col("y"), F.col("cx"), F.col("cy"), F.col("weight"))
    own = [c for c in points.columns]
    best = points.crossJoin(F.broadcast(named)).groupBy(*own).agg(F.min(F.struct(value.alias("v"), "center_id")).alias("b"))
    return best.select(*own, F.col("b.center_id").alias("center_id"))


def lift_assign(points: DataFrame, c: Centers) -> DataFrame:
    """Nearest centre in space: the point lies at height 0, each centre at the root of (greatest weight - weight).

    Squared heights are integers, so the comparison is exact."""
    square = int(c.weight.max()) - c.weight
    spatial = F.array(*[F.struct(F.lit(i).alias("id"), F.lit(int(a)).cast("long").alias("cx"), F.lit(int(b)).cast("long").alias("cy"), F.lit(int(z)).cast("long").alias("zz")) for i, (a, b, z) in enumerate(zip(c.x, c.y, square))])
    value = lambda s: F.struct((sq_dist(F.col("x"), F.col("y"), s["cx"], s["cy"]) + s["zz"]).alias("v"), s["id"].alias("id"))
    return points.withColumn("center_id", F.array_min(F.transform(spatial, value))["id"])


def register(spark: SparkSession) -> None:
    """SQL functions sq_dist, power_value and nearest_center (arrays of struct<id,cx,cy,w>)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sq_dist(x BIGINT, y BIGINT, cx BIGINT, cy BIGINT) RETURNS BIGINT RETURN (x - cx) * (x - cx) + (y - cy) * (y - cy)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION power_value(x BIGINT, y BIGINT, cx BIGINT, cy BIGINT, w BIGINT) RETURNS BIGINT RETURN (x - cx) * (x - cx) + (y - cy) * (y - cy) - w")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION nearest_center(x BIGINT, y BIGINT, centers ARRAY<STRUCT<id: INT, cx: BIGINT, cy: BIGINT, w: BIGINT>>) RETURNS INT "
        "RETURN array_min(transform(centers, c -> named_struct('v', (x - c.cx) * (x - c.cx) + (y - c.cy) * (y - c.cy) - c.w, 'id', c.id))).id"
    )
    from .polygons import clip_area_udf, polygon_area_udf, polygon_edges_udtf

    spark.udf.register("clip_area", clip_area_udf)
    spark.udf.register("polygon_area", polygon_area_udf)
    spark.udtf.register("polygon_edges", polygon_edges_udtf)


