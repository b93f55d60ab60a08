"""The balanced step when the locations stay in Spark."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.nearest import power_assign
from ..model import BadInput, CapExceeded, Centers, make_targets
from . import flow

#: Rows near a border that the driver takes at most.
BAND_ROWS = 500_000
#: Rows near a border that the band has at first, and what its start may hold: squares times cells, and squares.
BAND_START = 40_000
COARSE, COARSE_SQUARES = 4_000_000, 60_000
#: Passes in which the borders are narrowed by strips before rows are gathered.
NARROWING = 6


def _sizes(located: DataFrame, k: int) -> np.ndarray:
    out = np.zeros(k, np.int64)
    for r in located.groupBy("center_id").agg(F.sum("pop").alias("n")).collect():
        out[r.center_id] = r.n
    return out


def ascend(locations: DataFrame, c: Centers, target: np.ndarray, rounds: int = 40, tol: float = 0.01) -> Centers:
    """Weights by dual ascent: a pass and k rows a round."""
    k = len(c)
    w = c.weight.astype(float)
    mean = locations.agg(F.stddev_pop("x"), F.stddev_pop("y")).first()
    step = np.full(k, max(1.0, ((mean[0] or 1.0) ** 2 + (mean[1] or 1.0) ** 2) * 0.1 / k))
    last, good, least = np.zeros(k), w.copy(), np.inf
    for _ in range(rounds):
        now = Centers(c.x, c.y, target, np.round(w).astype(np.int64))
        off = (target - _sizes(power_assign(locations, now), k)) / np.maximum(target, 1)
        worst = float(np.abs(off).max())
        if worst < least:
            good, least = w.copy(), worst
        if worst <= tol:
            break
        step = np.where(off * last > 0, step * 1.4, np.where(off * last < 0, step * 0.5, step))
        w += np.clip(off, -1, 1) * step
        last = off
    return Centers(c.x, c.y, target, np.round(good - good.max()).astype(np.int64))


def _m(locations: DataFrame) -> int:
    return int(locations.agg(F.sum("pop")).first()[0] or 0)


def approximate(locations: DataFrame, c: Centers, mode: str = "fixed", rounds: int = 40, tol: float = 0.01) -> tuple[DataFrame, Centers, int]:
    """Dual ascent only: neither exactly balanced nor of least cost, by design."""
    lower, _ = make_targets(_m(locations), len(c), mode)
    now = ascend(locations, c, lower, rounds, tol)
    out = power_assign(locations.select("loc_id", "x", "y", "pop"), now)
    i = F.col("center_id")
    at = lambda v: F.element_at(F.array(*[F.lit(int(x)).cast("long") for x in v]), i + 1)
    cost = out.agg(F.sum((F.col("value") + at(now.weight)).cast("decimal(38,0)") * F.col("pop"))).first()[0]
    return out.where("pop > 0").select("loc_id", "center_id", F.col("pop").alias("units")), now, int(cost or 0)


def coarse(locations: DataFrame, c: Centers, target: np.ndarray, most: np.ndarray, entries: int = COARSE) -> Centers:
    """Weights of the exact solution over squares: all people are summed into at most `entries` / k squares, each at its people's mean."""
    side = max(1, int((min(entries / len(c), COARSE_SQUARES)) ** 0.5))
    ends = locations.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    square = [F.expr(f"(`{v}` - {lo}L) div {max(1, (hi - lo) // side + 1)}L").alias(f"q{v}") for v, lo, hi in (("x", ends[0], ends[1]), ("y", ends[2], ends[3]))]
    mean = lambda v: F.expr(f"cast(sum(cast(`{v}` as decimal(19,0)) * pop) / sum(pop) as bigint)").alias(v)
    rows = locations.groupBy(*square).agg(F.sum("pop").alias("n"), mean("x"), mean("y")).orderBy("qx", "qy").toArrow()
    x, y, pop = (rows.column(v).to_numpy() for v in ("x", "y", "n"))
    weight = c.weight if (target == most).all() else None
    return Centers(c.x, c.y, target, flow.solve(flow.squared_distances(x, y, c.x, c.y), pop, target, most, weight).weight)


def _margins(located: DataFrame, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Greatest margin, rows and each cell's people by steps of the margin (16 a doubling), in one pass."""
    step = F.when(F.col("margin") <= 0, 0).otherwise(F.ceil(F.log2(F.col("margin").cast("double")) * 16) + 1).cast("int")
    rows = located.groupBy(step.alias("step"), "center_id").agg(F.max("margin").alias("top"), F.count(F.lit(1)).alias("n"), F.sum("pop").alias("pop")).collect()
    steps = sorted({r.step for r in rows})
    top, n, pop = np.zeros(len(steps), np.int64), np.zeros(len(steps), np.int64), np.zeros((len(steps), k), np.int64)
    place = {v: i for i, v in enumerate(steps)}
    for r in rows:
        i = place[r.step]
        top[i], n[i] = max(top[i], r.top), n[i] + r.n
        pop[i, r.center_id] = r["pop"]
    return top, n, pop


def narrow(base: DataFrame, now: Centers, target: np.ndarray, most: np.ndarray, enough: int, entries: int = COARSE) -> tuple[Centers, bool]:
    """Weights nearer to the exact ones, and whether `enough` rows near the borders can already mend the sizes.

    People near a border are summed by their cell, the cell beyond the border and strips along it, each at its people's mean, and solved
    exactly with what the others leave of the targets.  A strip is a small part of what must move, so borders come that much nearer."""
    k = len(now)
    located = power_assign(base, now, second=True)
    top, count, people = _margins(located, k)
    upto, near = np.cumsum(count), np.cumsum(people, 0)
    held = near[-1] - near
    fits = ((most - held >= 0).all(1)) & (np.maximum(target - held, 0).sum(1) <= near.sum(1)) & (near.sum(1) <= (most - held).sum(1))
    last = int(np.flatnonzero(fits)[0])
    if upto[last] <= enough:
        return now, True
    # twice as far as the sizes tell, for people may have to go round by a third cell
    last = min(len(top) - 1, int(np.searchsorted(top, 2 * int(top[last]) + 1)))
    tau, left, room = int(top[last]), np.maximum(target - held[last], 0), most - held[last]
    # a map of k cells has fewer than 3 k borders, each with two sides
    strips = max(16, int(min(entries / k, COARSE_SQUARES)) // (6 * k))
    mean = lambda v: F.expr(f"cast(sum(cast(`{v}` as decimal(19,0)) * pop) / sum(pop) as bigint)").alias(v)
    strip = F.expr(f"margin div {tau // strips + 1}L").alias("strip")
    rows = located.where(F.col("margin") <= tau).groupBy("center_id", "second", strip).agg(F.sum("pop").alias("n"), mean("x"), mean("y")).orderBy("center_id", "second", "strip").toArrow()
    x, y, pop = (rows.column(v).to_numpy() for v in ("x", "y", "n"))
    s = flow.solve_classes(flow.squared_distances(x, y, now.x, now.y), pop, left, room, now.weight, warm=False)
    return Centers(now.x, now.y, target, s.weight), False


def band(locations: DataFrame, c: Centers, mode: str = "fixed", cap: int = BAND_ROWS, rounds: int = 40, start: int = BAND_START) -> tuple[DataFrame, Centers, int]:
    """Exact: rows far from every border keep their cell, the band near the borders (about `start` rows first) is solved by
    flow with what is left of the targets, and the new weights are tested on every fixed row; after a violation
    the band is laid again along the new borders, and wider."""
    from .phase_one import _bounds

    k, spark = len(c), locations.sparkSession
    base = locations.where("pop > 0").select("loc_id", "x", "y", "pop").persist()
    try:
        m, n = (int(v or 0) for v in base.agg(F.sum("pop"), F.count(F.lit(1))).first())
        target, most = _bounds(c, m, mode)
        now = coarse(base, c, target, most)
        want, stuck = min(start, cap), 0
        for _ in range(NARROWING if k > 1 else 0):
            now, done = narrow(base, now, target, most, want)
            if done:
                break
        while True:
            located = power_assign(base, now)
            top, count, people = _margins(located, k)
            upto = np.cumsum(count)
            # whole steps: as many as hold the wanted rows, one at least
            last = len(upto) - 1 if n <= want else max(0, int(np.searchsorted(upto, want, side="right")) - 1)
            if upto[last] > cap:
                raise CapExceeded(f"more than {cap} rows near borders")
            tau, held = int(top[last]), people[last + 1 :].sum(0)
            left, room = np.maximum(target - held, 0), most - held
            near_people = int(people[: last + 1].sum())
            if (room >= 0).all() and left.sum() <= near_people <= room.sum():
                rows = located.where(F.col("margin") <= tau).select("loc_id", "x", "y", "pop").orderBy("x", "y", "loc_id").toArrow()
                ids, x, y, pop = (rows.column(v).to_numpy() for v in ("loc_id", "x", "y", "pop"))
                s = flow.solve_classes(flow.squared_distances(x, y, c.x, c.y), pop, left, room, now.weight, warm=False)
                new = Centers(c.x, c.y, held + np.bincount(s.cell, weights=s.units, minlength=k).astype(np.int64), s.weight)
                fixed = located.where(F.col("margin") > tau)
                again = power_assign(fixed.select("loc_id", "x", "y", "pop", F.col("center_id").alias("old")), new)
                old = F.col("old")
                at = lambda v: F.element_at(F.array(*[F.lit(int(a)).cast("long") for a in v]), old + 1)
                here = (F.col("x") - at(c.x)) * (F.col("x") - at(c.x)) + (F.col("y") - at(c.y)) * (F.col("y") - at(c.y))
                bad, cost = again.agg(F.sum(F.when(here - at(new.weight) > F.col("value"), 1).otherwise(0)), F.sum(here.cast("decimal(38,0)") * F.col("pop"))).first()
                if not bad:
                    banded = spark.createDataFrame(pa.table({"loc_id": ids[s.loc].astype(np.int64), "center_id": s.cell.astype(np.int32), "units": s.units.astype(np.int64)}))
                    out = fixed.select("loc_id", "center_id", F.col("pop").alias("units")).unionByName(banded)
                    return out, new, s.cost + int(cost or 0)
                now = Centers(c.x, c.y, target, s.weight)
            elif stuck < rounds and want >= cap:
                # a surplus beyond what a band may hold
                now, stuck = ascend(base, now, target, rounds, 0.001), rounds
            if last == len(upto) - 1:
                raise CapExceeded("the whole problem is within the band, yet a row violates: widen the cap")
            if want >= cap and stuck:
                raise CapExceeded(f"more than {cap} rows near borders")
            stuck += want >= cap
            want = min(cap, want * 2)
    finally:
        base.unpersist()


def augment(locations: DataFrame, c: Centers, mode: str = "fixed", max_paths: int = 10_000) -> tuple[DataFrame, Centers, int]:
    """Exact, for a band that is too large for the driver: the cheapest move between each two cells comes from
    one aggregation over all rows, and one path is pushed a job."""
    import math

    from .phase_one import _bounds

    k = len(c)
    target, most = _bounds(c, _m(locations), mode)
    if (target != most).any():
        raise BadInput("paths need fixed or given targets; free ones are for the methods flow and band")
    base = locations.where("pop > 0").select("loc_id", "x", "y", "pop")
    rows = power_assign(base, Centers(c.x, c.y, target, np.zeros(k, np.int64))).select("loc_id", "x", "y", "center_id", F.col("pop").alias("units"))
    w = np.zeros(k, np.int64)
    table = F.array(*[F.struct(F.lit(i).alias("to"), F.lit(int(a)).cast("long").alias("tx"), F.lit(int(b)).cast("long").alias("ty")) for i, (a, b) in enumerate(zip(c.x, c.y))])
    cx, cy = (F.element_at(F.array(*[F.lit(int(v)).cast("long") for v in a]), F.col("center_id") + 1) for a in (c.x, c.y))
    moves: dict[tuple[int, int], int] = {}  # (loc, cell) -> change of units
    for _ in range(max_paths):
        changed = locations.sparkSession.createDataFrame([(i, x, u) for (i, x), u in moves.items()] or [(0, -1, 0)], "loc_id long, center_id int, du long").where("center_id >= 0")
        touched = changed.join(base.select("loc_id", "x", "y"), "loc_id")
        now = rows.join(F.broadcast(changed), ["loc_id", "center_id"], "full_outer").select("loc_id", "center_id", (F.coalesce("units", F.lit(0)) + F.coalesce("du", F.lit(0))).alias("units")).where("units > 0").join(base.select("loc_id", "x", "y"), "loc_id") if moves else rows
        gain = now.withColumn("t", F.explode(table)).where("t.to <> center_id")
        delta = (F.col("x") - F.col("t.tx")) * (F.col("x") - F.col("t.tx")) + (F.col("y") - F.col("t.ty")) * (F.col("y") - F.col("t.ty")) - (F.col("x") - cx) * (F.col("x") - cx) - (F.col("y") - cy) * (F.col("y") - cy)
        arcs = {(r.center_id, r.to): r.b for r in gain.groupBy("center_id", F.col("t.to").alias("to")).agg(F.min(F.struct(delta.alias("g"), "loc_id", "units")).alias("b")).collect()}
        size = {r.center_id: r.n for r in now.groupBy("center_id").agg(F.sum("units").alias("n")).collect()}
        extra = [size.get(i, 0) - int(target[i]) for i in range(k)]
        if not any(e > 0 for e in extra):
            out = now.select("loc_id", "center_id", "units")
            cost = now.agg(F.sum(((F.col("x") - cx) * (F.col("x") - cx) + (F.col("y") - cy) * (F.col("y") - cy)).cast("decimal(38,0)") * F.col("units"))).first()[0]
            return out, Centers(c.x, c.y, target, w - w.max()), int(cost or 0)
        dist, prev, todo = [0 if e > 0 else math.inf for e in extra], [-1] * k, set(range(k))
        goal = -1
        while todo:
            x = min(todo, key=lambda i: dist[i])
            todo.discard(x)
            if extra[x] < 0:
                goal = x
                break
            for z in todo:
                if (x, z) in arcs and dist[x] + arcs[x, z].g + int(w[x] - w[z]) < dist[z]:
                    dist[z], prev[z] = dist[x] + arcs[x, z].g + int(w[x] - w[z]), x
        w = w + np.array([int(min(d, dist[goal])) for d in dist], np.int64)
        way = [goal]
        while prev[way[0]] >= 0:
            way.insert(0, prev[way[0]])
        amount = min(extra[way[0]], -extra[goal], *[arcs[a, b].units for a, b in zip(way, way[1:])])
        for a, b in zip(way, way[1:]):
            i = arcs[a, b].loc_id
            moves[i, a] = moves.get((i, a), 0) - amount
            moves[i, b] = moves.get((i, b), 0) + amount
        del touched
    raise CapExceeded(f"not balanced after {max_paths} paths")
