"""Balanced centroidal power diagrams: seeds, targets, the balanced step by several methods, the centroid step.

State between iterations is k rows.  Up to the solver's cap the compacted locations are solved on the driver;
beyond it the band method keeps all rows in Spark and solves only those near a border, and one pass over all
rows proves the result.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.nearest import power_assign
from ..model import CapExceeded, Centers, InfeasibleTargets, make_targets
from . import flow

#: Compacted rows, and rows times cells, up to which the driver solves the whole problem.
DRIVER_ROWS = 100_000
DRIVER_CELLS = 6_000_000


@dataclass
class PhaseOneResult:
    centers: Centers
    assignment: DataFrame
    trace: list[tuple[int, int, int]]
    converged: bool
    exact: bool = True
    rows: dict = field(default_factory=dict)

    def trace_frame(self) -> DataFrame:
        spark = self.assignment.sparkSession
        return spark.createDataFrame([(i, str(c), m) for i, c, m in self.trace], "iter int, cost string, moved long").withColumn("cost", F.col("cost").cast("decimal(38,0)"))


def init_centers(locations: DataFrame, k: int, seed: int = 1, how: str = "population", given=None) -> Centers:
    """k starting centres: "uniform" over locations, "population" (each with chance by its people), "bbox",
    "spread" (each next one with chance by its squared distance to those before) or "given".  Hash-based, so a retry gives the same."""
    if how == "given":
        return Centers.at(*zip(*given))
    u = (F.pmod(F.xxhash64(F.lit(seed), "x", "y"), F.lit(1 << 52)) + 1) / float(1 << 52)
    if how == "bbox":
        lo_x, hi_x, lo_y, hi_y = locations.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
        rng = np.random.default_rng(seed)
        return Centers.at(rng.integers(lo_x, hi_x + 1, k), rng.integers(lo_y, hi_y + 1, k))
    some = locations.where("pop > 0")
    if how == "spread":
        picked = [some.orderBy(u, "x", "y").select("x", "y").first()]
        while len(picked) < k:
            near = F.least(*[(F.col("x") - p.x) * (F.col("x") - p.x) + (F.col("y") - p.y) * (F.col("y") - p.y) for p in picked]) if len(picked) > 1 else (F.col("x") - picked[0].x) * (F.col("x") - picked[0].x) + (F.col("y") - picked[0].y) * (F.col("y") - picked[0].y)
            draw = (F.pmod(F.xxhash64(F.lit(seed + len(picked)), "x", "y"), F.lit(1 << 52)) + 1) / float(1 << 52)
            picked.append(some.orderBy((-F.log(draw) / (near * F.col("pop") + F.lit(1e-9))), "x", "y").select("x", "y").first())
        return Centers.at([p.x for p in picked], [p.y for p in picked])
    key = u if how == "uniform" else -F.log(u) / F.col("pop")
    got = some.orderBy(key, "x", "y").select("x", "y").limit(k).collect()
    if len(got) < k:
        got = got + got[:1] * (k - len(got))  # co-located people: centres may coincide
    return Centers.at([r.x for r in got], [r.y for r in got])


def centroid_step(cx: int, sum_x: int, n: int) -> int:
    """Lattice coordinate nearest to sum_x / n; of two equally near the old one if it is among them."""
    low, rest = divmod(sum_x, n)
    if 2 * rest == n:
        return cx if cx in (low, low + 1) else low
    return low + (2 * rest > n)


def move_centers(c: Centers, sums: dict[int, tuple[int, int, int]]) -> Centers:
    """Centres at the lattice points nearest to their groups' centroids; an empty group keeps its centre."""
    x, y = c.x.copy(), c.y.copy()
    for i, (sx, sy, n) in sums.items():
        if n:
            x[i], y[i] = centroid_step(int(x[i]), int(sx), int(n)), centroid_step(int(y[i]), int(sy), int(n))
    return Centers(x, y, c.target, c.weight)


def group_sums(assignment: DataFrame, locations: DataFrame) -> dict[int, tuple[int, int, int]]:
    """Sums of each group by one aggregation: k rows reach the driver."""
    joined = assignment.join(locations.select("loc_id", "x", "y"), "loc_id")
    rows = joined.groupBy("center_id").agg(*[F.sum((F.col(v) * F.col("units")).cast("decimal(38,0)")).alias(v) for v in ("x", "y")], F.sum("units").alias("n")).collect()
    return {r.center_id: (int(r.x), int(r.y), int(r.n)) for r in rows}


def _gather(locations: DataFrame) -> tuple[np.ndarray, ...]:
    rows = locations.select("loc_id", "x", "y", "pop").orderBy("x", "y", "loc_id").toArrow()
    return tuple(rows.column(c).to_numpy().astype(np.int64) for c in ("loc_id", "x", "y", "pop"))


def _bounds(c: Centers, m: int, mode: str) -> tuple[np.ndarray, np.ndarray]:
    if mode == "given" or (mode == "fixed" and int(c.target.sum()) == m and (c.target > 0).all()):
        return make_targets(m, len(c), given=c.target)
    return make_targets(m, len(c), mode)


def choose_method(n: int, k: int) -> str:
    return "flow" if n <= DRIVER_ROWS and n * k <= DRIVER_CELLS else "band"


def solve_balanced(locations: DataFrame, c: Centers, method: str | None = None, mode: str = "fixed", dist: DataFrame | None = None, **options) -> tuple[DataFrame, Centers, int]:
    """Least-cost assignment with balanced sizes: (loc_id, center_id, units), the centres with targets and weights, the cost.

    Methods: "flow" (driver, exact), "band" (Spark, exact), "augment" (Spark, exact, one job a path),
    "dual_ascent" (Spark, approximate); by default "flow" up to the driver's share and "band" beyond it.
    `dist` (loc_id, center_id, cost) stands for another metric (flow only).
    """
    method = method or ("flow" if dist is not None else choose_method(locations.count(), len(c)))
    if method == "flow":
        ids, x, y, pop = _gather(locations)
        if dist is None:
            cost = flow.squared_distances(x, y, c.x, c.y)
        else:
            place = {v: n for n, v in enumerate(ids.tolist())}
            cost = np.full((len(ids), len(c)), 1 << 50, np.int64)
            for r in dist.collect():
                if r[0] in place:
                    cost[place[r[0]], r[1]] = r[2]
        lower, upper = _bounds(c, int(pop.sum()), mode)
        s = flow.solve(cost, pop, lower, upper, c.weight)
        size = np.bincount(s.cell, weights=s.units, minlength=len(c)).astype(np.int64)
        rows = list(zip(ids[s.loc].tolist(), s.cell.tolist(), s.units.tolist()))
        frame = locations.sparkSession.createDataFrame(rows, "loc_id long, center_id int, units long")
        return frame, Centers(c.x, c.y, size, s.weight), s.cost
    from . import scale

    return {"band": scale.band, "augment": scale.augment, "dual_ascent": scale.approximate}[method](locations, c, mode, **options)


def phase_one(locations: DataFrame, k: int, seed: int = 1, init: str = "population", method: str | None = None, mode: str = "fixed", max_iter: int = 500, given=None, restarts: int = 1) -> PhaseOneResult:
    """Alternate the balanced step and the centroid step until no centre moves.

    Every iteration but the last lowers an integer cost, so it ends.  `restarts` keeps the best of several seeds.
    """
    if restarts > 1:
        runs = [phase_one(locations, k, seed + i, init, method, mode, max_iter, given) for i in range(restarts)]
        return min(runs, key=lambda r: r.trace[-1][1])
    n = locations.count()
    m = int(locations.agg(F.sum("pop")).first()[0] or 0)
    if k < 1 or k > m:
        raise InfeasibleTargets(f"{k} groups of {m} people")
    c = init_centers(locations, k, seed, init, given)
    method = method or choose_method(n, k)
    if method != "flow":
        return _phase_one_spark(locations, c, method, mode, max_iter)
    ids, x, y, pop = _gather(locations)
    lower, upper = make_targets(m, k, mode)
    trace, weight, converged, last = [], None, False, None
    for it in range(max_iter):
        s = flow.solve(flow.squared_distances(x, y, c.x, c.y), pop, lower, upper, weight)
        weight = s.weight
        sx, sy, size = (np.zeros(k, np.int64) for _ in range(3))
        np.add.at(sx, s.cell, x[s.loc] * s.units)
        np.add.at(sy, s.cell, y[s.loc] * s.units)
        np.add.at(size, s.cell, s.units)
        new = move_centers(c, {i: (int(sx[i]), int(sy[i]), int(size[i])) for i in range(k)})
        moved = int(((new.x != c.x) | (new.y != c.y)).sum())
        trace.append((it, s.cost, moved))
        c, last = Centers(c.x, c.y, size, s.weight), s
        if not moved:
            converged = True
            break
        c = Centers(new.x, new.y, size, s.weight)
    rows = list(zip(ids[last.loc].tolist(), last.cell.tolist(), last.units.tolist()))
    frame = locations.sparkSession.createDataFrame(rows, "loc_id long, center_id int, units long")
    return PhaseOneResult(c, frame, trace, converged)


def _phase_one_spark(locations: DataFrame, c: Centers, method: str, mode: str, max_iter: int) -> PhaseOneResult:
    trace, converged, frame = [], False, None
    for it in range(max_iter):
        frame, c, cost = solve_balanced(locations, c, method, mode)
        new = move_centers(c, group_sums(frame, locations))
        moved = int(((new.x != c.x) | (new.y != c.y)).sum())
        trace.append((it, cost, moved))
        if not moved:
            converged = True
            break
        c = new
    return PhaseOneResult(c, frame, trace, converged, method != "dual_ascent")


def certify(locations: DataFrame, assignment: DataFrame, c: Centers) -> tuple[int, int]:
    """(violations, duality gap) over all rows: units not on a centre of least power value, and the primal cost
    less the dual value.  Both zero prove the least cost for these sizes."""
    value = F.col("value").cast("decimal(38,0)")
    best = power_assign(locations.select("loc_id", "x", "y", "pop"), c).select("loc_id", "x", "y", "pop", "value")
    joined = assignment.join(best, "loc_id").join(F.broadcast(c.frame(locations.sparkSession)), "center_id")
    here = (F.col("x") - F.col("cx")) * (F.col("x") - F.col("cx")) + (F.col("y") - F.col("cy")) * (F.col("y") - F.col("cy"))
    primal = F.sum(here.cast("decimal(19,0)") * F.col("units").cast("decimal(19,0)"))
    got = joined.agg(F.sum(F.when(here - F.col("weight") > F.col("value"), F.col("units")).otherwise(0)), primal).first()
    dual = best.agg(F.sum(value * F.col("pop"))).first()[0] or 0
    return int(got[0] or 0), int(got[1] or 0) - int(dual) - int((c.target.astype(object) * c.weight.astype(object)).sum())


def local_min_audit(locations: DataFrame, r: PhaseOneResult) -> tuple[bool, bool]:
    """Whether the assignment is optimal for the centres, and the centres for the assignment."""
    _, _, cost = solve_balanced(locations, Centers(r.centers.x, r.centers.y, r.centers.target, r.centers.weight), "flow", "given")
    moved = move_centers(r.centers, group_sums(r.assignment, locations))
    return cost == r.trace[-1][1], bool((moved.x == r.centers.x).all() and (moved.y == r.centers.y).all())


def phase_one_dims(points: DataFrame, k: int, seed: int = 1, max_iter: int = 100) -> tuple[list[list[int]], DataFrame, list[int]]:
    """The same alternation in any dimension: `points` has loc_id, coords ARRAY<BIGINT>, pop.  No polygons."""
    if points.count() * k > flow.CELLS:
        raise CapExceeded("too many rows for the driver")
    rows = points.orderBy(F.xxhash64(F.lit(seed), "loc_id"), "loc_id").collect()
    at = np.array([r.coords for r in rows], np.int64)
    pop = np.array([r.pop for r in rows], np.int64)
    lower, upper = make_targets(int(pop.sum()), k)
    centers, costs, weight = at[:k].copy(), [], None
    while True:
        cost = np.stack([((at - x) ** 2).sum(1) for x in centers], 1)
        s = flow.solve(cost, pop, lower, upper, weight)
        weight = s.weight
        costs.append(s.cost)
        new = centers.copy()
        for i in range(k):
            mine = s.cell == i
            total, n = (at[s.loc[mine]] * s.units[mine][:, None]).sum(0), int(s.units[mine].sum())
            new[i] = [centroid_step(int(o), int(t), n) for o, t in zip(centers[i], total)]
        if (new == centers).all() or len(costs) >= max_iter:
            frame = points.sparkSession.createDataFrame([(rows[i].loc_id, int(c), int(u)) for i, c, u in zip(s.loc.tolist(), s.cell.tolist(), s.units.tolist())], "loc_id long, center_id int, units long")
            return centers.tolist(), frame, costs
        centers = new
