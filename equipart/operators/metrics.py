"""Measures of plans and of the method's own results."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.polygons import Ring, is_convex
from ..model import Centers

_BIG = "decimal(38,0)"


def assignment_cost(locations: DataFrame, assignment: DataFrame, c: Centers) -> DataFrame:
    """One row: cost, the sum over people of the squared distance to the assigned centre."""
    rows = assignment.join(locations.select("loc_id", "x", "y"), "loc_id").join(F.broadcast(c.frame(locations.sparkSession)), "center_id")
    d2 = (F.col("x") - F.col("cx")) * (F.col("x") - F.col("cx")) + (F.col("y") - F.col("cy")) * (F.col("y") - F.col("cy"))
    return rows.agg(F.sum((d2 * F.col("units")).cast(_BIG)).alias("cost"))


def district_moments(points: DataFrame, group: str = "center_id", weight: str = "units", coords: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """n, sums and sums of squares of each district, summed before the shuffle."""
    w = F.col(weight)
    sums = [F.sum((F.col(v) * w).cast(_BIG)).alias(f"s_{v}") for v in coords]
    square = sum((F.col(v).cast("decimal(19,0)") * F.col(v).cast("decimal(19,0)") for v in coords[1:]), F.col(coords[0]).cast("decimal(19,0)") * F.col(coords[0]).cast("decimal(19,0)"))
    return points.groupBy(group).agg(F.sum(w).alias("n"), *sums, F.sum((square * w.cast("decimal(10,0)")).cast(_BIG)).alias("ss"))


def dispersion(points: DataFrame, group: str = "center_id", weight: str = "units", coords: tuple[str, ...] = ("x", "y"), ordered: bool = False) -> DataFrame:
    """One row: the sum over districts and pairs of their people of the squared distance, by n * sum|y|^2 - |sum y|^2.

    The whole is scaled down only for pairs counted twice (`ordered`)."""
    m = district_moments(points, group, weight, coords)
    n = F.col("n").cast("decimal(12,0)")
    inner = (n * F.col("ss").cast("decimal(25,0)")).cast(_BIG)
    outer = sum(((F.col(f"s_{v}").cast("decimal(19,0)") * F.col(f"s_{v}").cast("decimal(19,0)")).cast(_BIG) for v in coords[1:]), (F.col(f"s_{coords[0]}").cast("decimal(19,0)") * F.col(f"s_{coords[0]}").cast("decimal(19,0)")).cast(_BIG))
    return m.agg((F.sum((inner - outer).cast(_BIG)) * (2 if ordered else 1)).cast(_BIG).alias("dispersion"))


def dispersion_by_pairs(points: DataFrame, group: str = "center_id", weight: str = "units") -> DataFrame:
    """The definition itself, by a self-join within districts: the oracle of tests, quadratic."""
    a, b = points.alias("a"), points.alias("b")
    d2 = (F.col("a.x") - F.col("b.x")) * (F.col("a.x") - F.col("b.x")) + (F.col("a.y") - F.col("b.y")) * (F.col("a.y") - F.col("b.y"))
    rows = a.join(b, (F.col(f"a.{group}") == F.col(f"b.{group}")) & (F.col("a.loc_id") < F.col("b.loc_id")))
    return rows.agg(F.coalesce(F.sum((d2 * F.col(f"a.{weight}") * F.col(f"b.{weight}")).cast(_BIG)), F.lit(0).cast(_BIG)).alias("dispersion"))


def dispersion_growth(before: DataFrame, after: DataFrame) -> DataFrame:
    """One row: dispersion_one, dispersion_two and their ratio `growth` (1 where the first is 0), of assignments with
    x, y and units; rows without people count nothing."""
    one, two = (dispersion(v.where("units > 0")).withColumnRenamed("dispersion", name) for v, name in ((before, "dispersion_one"), (after, "dispersion_two")))
    ratio = F.col("dispersion_two").cast("double") / F.col("dispersion_one").cast("double")
    return one.crossJoin(F.broadcast(two)).withColumn("growth", F.when(F.col("dispersion_one") > 0, ratio).otherwise(1.0))


def relative_proximity(plan_dispersion: DataFrame, least_dispersion: DataFrame) -> DataFrame:
    """One row: the plan's dispersion over the least one known.  The least is NP-hard to find, so with one from a
    search this is a lower bound of the index; under 1 the plan beats the search."""
    return plan_dispersion.crossJoin(F.broadcast(least_dispersion.withColumnRenamed("dispersion", "least"))).select((F.col("dispersion").cast("double") / F.col("least").cast("double")).alias("rpi_estimate"))


def sizes(plan: DataFrame, group: str = "center_id", weight: str | None = "units") -> DataFrame:
    return plan.groupBy(group).agg((F.sum(weight) if weight else F.count(F.lit(1))).cast("long").alias("n"))


def balance(plan: DataFrame, group: str = "center_id", weight: str | None = "units") -> DataFrame:
    """One row: groups, total, least, greatest, spread (people), balanced, spread_pct (greatest over least) and
    deviation_pct (from the ideal), the last two in percent."""
    s = sizes(plan, group, weight)
    one = s.agg(F.count(F.lit(1)).alias("groups"), F.sum("n").alias("total"), F.min("n").alias("least"), F.max("n").alias("greatest"))
    ideal = F.col("total") / F.col("groups")
    return one.select(
        "groups", "total", "least", "greatest", (F.col("greatest") - F.col("least")).alias("spread"),
        (F.col("greatest") - F.col("least") <= F.when(F.col("total") % F.col("groups") == 0, 0).otherwise(1)).alias("balanced"),
        (100.0 * (F.col("greatest") - F.col("least")) / F.col("least")).alias("spread_pct"),
        (100.0 * F.greatest(F.col("greatest") - ideal, ideal - F.col("least")) / ideal).alias("deviation_pct"),
    )


def max_discrepancy(before: DataFrame, after: DataFrame, group: str = "center_id", weight: str = "units") -> DataFrame:
    """One row: the greatest change of a district's people from one assignment to another."""
    a, b = sizes(before, group, weight).withColumnRenamed("n", "n0"), sizes(after, group, weight).withColumnRenamed("n", "n1")
    return a.join(b, group, "full_outer").agg(F.max(F.abs(F.coalesce("n0", F.lit(0)) - F.coalesce("n1", F.lit(0)))).alias("lam"))


def churn(before: DataFrame, after: DataFrame, weight: str = "units") -> DataFrame:
    """One row: blocks whose district changes, and the people in them."""
    b = before.select("loc_id", "center_id", F.col(weight).alias("w0"))
    a = after.select("loc_id", "center_id", F.col(weight).alias("w1"))
    both = b.join(a, ["loc_id", "center_id"], "full_outer")
    moved = both.where("coalesce(w0, 0) <> coalesce(w1, 0)")
    return moved.agg(F.count_distinct("loc_id").alias("blocks"), F.coalesce(F.sum(F.greatest(F.coalesce("w1", F.lit(0)) - F.coalesce("w0", F.lit(0)), F.lit(0))), F.lit(0)).cast("long").alias("people"))


def split_blocks(assignment: DataFrame) -> DataFrame:
    """One row: locations in more than one district; at most k - 1 in a basic optimum."""
    return assignment.groupBy("loc_id").agg(F.count(F.lit(1)).alias("c")).agg(F.count(F.when(F.col("c") > 1, 1)).alias("split"))


def centroid_residual(assignment: DataFrame, locations: DataFrame, c: Centers) -> DataFrame:
    """Per district the distance of the centre from its people's centroid, by axis (at most half a lattice unit)."""
    rows = assignment.join(locations.select("loc_id", "x", "y"), "loc_id").groupBy("center_id").agg(*[(F.sum((F.col(v) * F.col("units")).cast(_BIG)) / F.sum("units")).alias(v) for v in ("x", "y")])
    named = F.broadcast(c.frame(locations.sparkSession))
    return rows.join(named, "center_id").select("center_id", F.abs(F.col("x") - F.col("cx")).cast("double").alias("dx"), F.abs(F.col("y") - F.col("cy")).cast("double").alias("dy"))


def unit_splits(plan: DataFrame, unit: str = "unit_id", group: str = "center_id") -> DataFrame:
    """One row: larger units that lie in more than one district, and the units' districts counted."""
    per = plan.groupBy(unit).agg(F.count_distinct(group).alias("d"))
    return per.agg(F.count(F.when(F.col("d") > 1, 1)).alias("split_units"), F.sum("d").cast("long").alias("pieces"))


def scorecard(plan: DataFrame, group: str, by: list[str], weight: Column | None = None) -> DataFrame:
    """Sizes by every combination of the columns `by` (cube), with their grouping number."""
    return plan.cube(*by).agg((F.sum(weight) if weight is not None else F.count(F.lit(1))).cast("long").alias("n"), F.count_distinct(group).alias("groups"), F.grouping_id().cast("long").alias("level"))


def perimeter(plan: DataFrame, edges: DataFrame) -> DataFrame:
    """Per pair of districts the border they share, and per district the isoperimetric ratio's denominator."""
    p = plan.select("block_id", "center_id")
    e = edges.join(p.withColumnRenamed("block_id", "src").withColumnRenamed("center_id", "a"), "src").join(p.withColumnRenamed("block_id", "dst").withColumnRenamed("center_id", "b"), "dst")
    cut = e.where("a <> b")
    return cut.select(F.explode(F.array("a", "b")).alias("center_id"), "shared_len").groupBy("center_id").agg(F.sum("shared_len").alias("inner_border"))


def isoperimetric(area: float, border: float) -> float:
    """4 pi area / perimeter^2: 1 for a disc."""
    import math

    return 4 * math.pi * area / border**2 if border else 0.0


def mean_sides(neighbours: list[list[int]]) -> float:
    """Average number of sides shared with other cells; under six for planar maps."""
    counts = [len({n for n in of if n >= 0}) for of in neighbours]
    return sum(counts) / max(1, len(counts))


def cells_convex(rings: list[Ring]) -> bool:
    return all(is_convex(r) for r in rings if r)


def plan_report(points: DataFrame, plan_col: str, weight: str | None = None) -> DataFrame:
    """Balance and dispersion of an existing plan given as a column."""
    w = F.col(weight) if weight else F.lit(1).cast("long")
    rows = points.select(F.col(plan_col).alias("center_id"), "x", "y", w.alias("units"))
    return balance(rows).crossJoin(dispersion(rows))
