"""Whole blocks: choose one overlapping cell a boundary block, keep districts connected, change people least.

The model is a driver object of the size of the boundary; everything that grows with the map stays in Spark.
Solvers: exact branch and bound for small models, a tree of subset sums with local repair, the planar dynamic
program (module planar).
"""

from __future__ import annotations

import heapq
import random
from collections import defaultdict
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import CapExceeded, Centers, PartitionError
from . import maps
from .phase_one import PhaseOneResult, phase_one

#: Options (block, cell) of the model at most.
OPTIONS = 2_000_000
#: Trees tried and search nodes opened at most where nothing is proved: counts, so that a plan never depends on the machine.
SWEEPS, NODES = 1_500, 1_000_000


@dataclass
class Model:
    """Options of each boundary block, what it must follow, and what is already in each cell."""

    k: int
    pop: dict[int, int]
    options: dict[int, list[int]]
    units: dict[tuple[int, int], int]
    dep: dict[tuple[int, int], int]
    hops: dict[tuple[int, int], int] = field(default_factory=dict)
    unit_of: dict[int, object] = field(default_factory=dict)
    fixed_units: set = field(default_factory=set)
    forced: dict[int, int] = field(default_factory=dict)

    def base(self) -> list[int]:
        """Change of each cell when its shares of the boundary blocks are taken out."""
        d = [0] * self.k
        for (_, x), u in self.units.items():
            d[x] -= u
        return d

    def change(self, g: dict[int, int]) -> list[int]:
        d = self.base()
        for b, x in g.items():
            d[x] += self.pop[b]
        return d

    def valid(self, g: dict[int, int]) -> bool:
        return all(x in self.options[b] and (g.get(self.dep.get((b, x), b), x) == x) for b, x in g.items())

    def size(self) -> dict[str, int]:
        """Rows, binaries and non-zeros of the integer program."""
        binaries = sum(map(len, self.options.values()))
        rows = len(self.options) + len(self.dep) + 2 * self.k
        return {"rows": rows, "binaries": binaries, "nonzeros": binaries + 2 * len(self.dep) + 2 * (binaries + self.k)}

    def triplets(self) -> list[tuple[str, str, float]]:
        """(row, column, coefficient) of the program's matrix."""
        out = []
        for b, xs in self.options.items():
            out += [(f"one_{b}", f"g_{b}_{x}", 1.0) for x in xs]
        for (b, x), d in self.dep.items():
            out += [(f"dep_{b}_{x}", f"g_{b}_{x}", 1.0), (f"dep_{b}_{x}", f"g_{d}_{x}", -1.0)]
        for sign, name in ((1.0, "over"), (-1.0, "under")):
            for x in range(self.k):
                out.append((f"{name}_{x}", "lam", -1.0))
            out += [(f"{name}_{x}", f"g_{b}_{x}", sign * self.pop[b]) for b, xs in self.options.items() for x in xs]
        return out

    def lp_text(self) -> str:
        """The program in LP format, for an outside solver."""
        base = self.base()
        lines = ["Minimize", " obj: lam", "Subject To"]
        for b, xs in self.options.items():
            lines.append(f" one_{b}: " + " + ".join(f"g_{b}_{x}" for x in xs) + " = 1")
        lines += [f" dep_{b}_{x}: g_{b}_{x} - g_{d}_{x} <= 0" for (b, x), d in self.dep.items()]
        per = defaultdict(list)
        for b, xs in self.options.items():
            for x in xs:
                per[x].append(f"{self.pop[b]} g_{b}_{x}")
        for x in range(self.k):
            terms = " + ".join(per[x]) or "0 lam"
            lines += [f" over_{x}: {terms} - lam <= {-base[x]}", f" under_{x}: {terms} + lam >= {-base[x]}"]
        return "\n".join([*lines, "Binary", *(f" g_{b}_{x}" for b, xs in self.options.items() for x in xs), "End"])


@dataclass
class PhaseTwoResult:
    plan: DataFrame
    lam: int
    optimal: bool
    report: dict
    model: Model


def split_pieces(g: dict[int, int], unit_of: dict[int, object]) -> int:
    """Extra pieces of larger units: districts a unit lies in, less one, over the model's blocks."""
    of = defaultdict(set)
    for b, x in g.items():
        if b in unit_of:
            of[unit_of[b]].add(x)
    return sum(len(v) - 1 for v in of.values())


def build_model(inc: DataFrame, deps: DataFrame | None, blocks: DataFrame, assignment: DataFrame, k: int, force: dict[int, int] | None = None, unit_col: str | None = None) -> Model:
    """Collects the boundary only."""
    edge = inc.where("kind = 'boundary'")
    if edge.count() > OPTIONS:
        raise CapExceeded(f"more than {OPTIONS} boundary options")
    cols = ["block_id", "pop"] + ([unit_col] if unit_col else [])
    rows = edge.select("block_id", "center_id", "area").join(blocks.select(*cols), "block_id").collect()
    options, areas, pop, unit_of = defaultdict(list), {}, {}, {}
    for r in rows:
        options[r.block_id].append(r.center_id)
        areas[r.block_id, r.center_id] = r.area
        pop[r.block_id] = r.pop
        if unit_col:
            unit_of[r.block_id] = r[unit_col]
    ids = edge.select("block_id").distinct()
    units = {(r.block_id, r.center_id): r.units for r in assignment.withColumnRenamed("loc_id", "block_id").join(ids, "block_id", "left_semi").collect()}
    for (b, x) in units:
        if x not in options[b]:
            options[b].append(x)  # people at a point outside the block's part of the cell
    dep, hops = {}, {}
    if deps is not None:
        reach = {(r.block_id, r.center_id): r for r in deps.collect()}
        anchored = {x for _, x in reach} | {r.center_id for r in inc.where("kind = 'interior'").select("center_id").distinct().collect()}
        for b in list(options):
            keep = [x for x in options[b] if (b, x) in reach or x not in anchored]
            if not keep:
                raise PartitionError(f"block {b} cannot be joined to any cell that it overlaps")
            options[b] = keep
        for x in set(range(k)) - anchored:
            own = [(areas.get((b, x), 0.0), -b) for b in options if x in options[b]]
            if own:
                anchor = -max(own)[1]
                force = {**(force or {}), anchor: x}  # a cell without an interior block keeps its largest part
                for b in options:
                    if b != anchor and x in options[b] and len(options[b]) > 1:
                        options[b] = [y for y in options[b] if y != x]
        for (b, x), r in reach.items():
            if r.binding and x in options.get(b, ()) and r.dependee_id in options:
                dep[b, x] = r.dependee_id
            hops[b, x] = r.hops
    for b, x in (force or {}).items():
        if x in options.get(b, ()):
            options[b] = [x]
    # an option whose dependee has lost the cell is lost too
    changed = True
    while changed:
        changed = False
        for (b, x), d in list(dep.items()):
            if x in options[b] and x not in options[d]:
                if len(options[b]) == 1:
                    raise PartitionError(f"block {b} must follow block {d}, which is held elsewhere")
                options[b] = [y for y in options[b] if y != x]
                changed = True
            if x not in options[b]:
                del dep[b, x]
    return Model(k, pop, {b: sorted(set(v)) for b, v in options.items()}, units, dep, hops, unit_of, set(), force or {})


def start_plan(m: Model) -> dict[int, int]:
    """Each block to its largest share, then broken dependencies mended by pulling in the dependee or moving the block."""
    g = {b: max(xs, key=lambda x: (m.units.get((b, x), 0), -m.hops.get((b, x), 0), -x)) for b, xs in m.options.items()}
    order = sorted(m.dep, key=lambda e: m.hops.get(e, 0))
    for _ in range(len(g) + 1):
        broken = [(b, x) for b, x in order if g[b] == x and g[m.dep[b, x]] != x]
        if not broken:
            return g
        for b, x in broken:
            if g[b] == x and g[m.dep[b, x]] != x:
                other = [y for y in m.options[b] if y != x and ((b, y) not in m.dep or g[m.dep[b, y]] == y)]
                if other:
                    g[b] = max(other, key=lambda y: (m.units.get((b, y), 0), -y))
                else:
                    while (b, x) in m.dep and g[m.dep[b, x]] != x:
                        b = m.dep[b, x]
                        g[b] = x
    return _forest_plan(m)


def _forest_plan(m: Model) -> dict[int, int]:
    """A valid plan for sure: blocks in order of their least hops, each to an option that is already open."""
    g: dict[int, int] = {}
    left = dict(m.options)
    while left:
        ready = [(m.hops.get((b, x), 0), b, x) for b, xs in left.items() for x in xs if (b, x) not in m.dep or g.get(m.dep[b, x]) == x]
        if not ready:
            raise PartitionError("no plan honours the dependencies")
        _, b, x = min(ready)
        g[b] = x
        del left[b]
    return g


def _group(m: Model, g: dict[int, int], followers: dict, b: int, to: int, most: int = 8) -> set[int] | None:
    """Blocks that must go together when b goes from its cell to cell `to`: those that follow it where it is, and
    those that it must follow there.  None if one of them cannot, or they are more than `most`."""
    x, group, todo = g[b], {b}, [b]
    while todo:
        c = todo.pop()
        more = [f for f in followers.get((c, x), ()) if g[f] == x]
        d = m.dep.get((c, to))
        if d is not None and g[d] != to:
            more.append(d)
        for f in more:
            if f not in group:
                if g[f] != x or to not in m.options[f] or len(group) >= most:
                    return None
                group.add(f)
                todo.append(f)
    return group


def _followers(m: Model) -> dict[tuple[int, int], list[int]]:
    out = defaultdict(list)
    for (b, x), d in m.dep.items():
        out[d, x].append(b)
    return out


def _subset(items: list[tuple[int, tuple]], goal: int, most: int = 400) -> list[tuple]:
    """Items whose signed sum comes nearest to `goal`, by reachable sums (kept near the goal)."""
    reach: dict[int, tuple | None] = {0: None}
    span = abs(goal) + 4 * max((abs(v) for v, _ in items), default=0)
    for v, what in items[:most]:
        for s in list(reach):
            t = s + v
            if t not in reach and abs(t) <= span:
                reach[t] = (s, what)
        if goal in reach:
            break
    at = min(reach, key=lambda s: (abs(s - goal), abs(s)))
    out = []
    while reach[at] is not None:
        at, what = reach[at]
        out.append(what)
    return out


def solve_tree(m: Model, sweeps: int = SWEEPS) -> tuple[int, dict[int, int]]:
    """Leaf to root of a spanning tree of the cells' adjacency, cancel each leaf's change through its parent's border by
    a subset of independent moves; other trees and single moves follow until nothing is left to cancel."""
    g = start_plan(m)
    followers = _followers(m)
    worth = lambda g: (max(map(abs, m.change(g)), default=0), sum(map(abs, m.change(g))))
    best, least = dict(g), worth(g)
    shared = defaultdict(int)
    for xs in m.options.values():
        for x in xs:
            for y in xs:
                if x < y:
                    shared[x, y] += 1
    near = defaultdict(set)
    for x, y in shared:
        near[x].add(y)
        near[y].add(x)
    border = defaultdict(list)
    for b, xs in m.options.items():
        for x in xs:
            border[x].append(b)
    for sweep in range(sweeps):
        if least[0] == 0:
            break
        if sweep % 3 == 2:
            g = dict(best)
        d = m.change(g)
        roots = sorted(near, key=lambda x: (-len(near[x]), x))
        if not roots:
            break
        # spanning forest grown over the longest borders first, a little differently each sweep
        rng = random.Random(sweep)
        order, parent = [], {}
        for r in [roots[(sweep * 7) % len(roots)], *roots]:
            if r in parent:
                continue
            parent[r] = None
            order.append(r)
            heap = [(-shared[min(r, y), max(r, y)] * rng.uniform(0.6, 1.0), y, r) for y in near[r]]
            heapq.heapify(heap)
            while heap:
                _, y, x = heapq.heappop(heap)
                if y not in parent:
                    parent[y] = x
                    order.append(y)
                    for z in near[y]:
                        if z not in parent:
                            heapq.heappush(heap, (-shared[min(z, y), max(z, y)] * rng.uniform(0.6, 1.0), z, y))
        judged: set[int] = set()
        for x in reversed(order):
            judged.add(x)
            if parent[x] is None or d[x] == 0:
                continue
            for turn in range(4):
                items, used = [], set()
                for b in sorted(border[x], key=lambda b: (b * 2654435761 + (sweep * 4 + turn) * 40503) % 65537):
                    # to or from a cell whose turn is still to come; the parent is one
                    ways = [y for y in m.options[b] if y not in judged] if g[b] == x else [x] if g[b] not in judged else []
                    for to in sorted(ways, key=lambda y: (y + sweep) % m.k):
                        group = _group(m, g, followers, b, to)
                        if group is None:
                            continue
                        y = to if g[b] == x else g[b]
                        related = {r for c in group for r in (c, m.dep.get((c, x), c), m.dep.get((c, y), c), *followers.get((c, x), ()), *followers.get((c, y), ()))}
                        people = sum(m.pop[c] for c in group)
                        if related & used or not people:
                            continue
                        used |= group
                        items.append((people if to == x else -people, (tuple(sorted(group)), to)))
                        break
                items.sort(key=lambda i: (-abs(i[0]), i[1]))
                chosen = _subset(items, -d[x])
                for group, to in chosen:
                    for b in group:
                        d[g[b]] -= m.pop[b]
                        d[to] += m.pop[b]
                        g[b] = to
                if d[x] == 0 or not chosen:
                    break
        for g in (g, improve(m, g, followers)):
            now = worth(g)
            if now < least:
                best, least = dict(g), now
            if now[0] == 0:
                break
    return least[0], best


def improve(m: Model, g: dict[int, int], followers: dict | None = None, rounds: int = 2000) -> dict[int, int]:
    """Moves of closed groups that lower the sum of squared changes."""
    followers = followers or _followers(m)
    g, d = dict(g), m.change(g)
    for _ in range(rounds):
        moved = False
        for b in g:
            if len(m.options[b]) < 2:
                continue
            x = g[b]
            for y in m.options[b]:
                group = _group(m, g, followers, b, y) if y != x else None
                p = sum(m.pop[c] for c in group or ())
                if p and (d[x] - p) ** 2 + (d[y] + p) ** 2 < d[x] ** 2 + d[y] ** 2:
                    d[x] -= p
                    d[y] += p
                    g.update(dict.fromkeys(group, y))
                    moved = True
                    break
        if not moved:
            break
    return g


def solve_bnb(m: Model, nodes: int = NODES, unit_cost: int = 0) -> tuple[int, dict[int, int], bool]:
    """Exact: depth first over blocks with what is left to place as bound.  The objective is the greatest change,
    then (with a unit cost) the splits of larger units.  The flag says whether the search was exhausted."""
    bound, best = solve_tree(m, sweeps=100)
    worth = lambda lam, g: (lam, unit_cost * split_pieces(g, m.unit_of))
    top = worth(bound, best)
    blocks = sorted(m.options, key=lambda b: (-m.pop[b], m.hops.get((b, m.options[b][0]), 0), b))
    d = m.base()
    can = [[0] * m.k for _ in range(len(blocks) + 1)]
    for i in range(len(blocks) - 1, -1, -1):
        can[i] = list(can[i + 1])
        for x in m.options[blocks[i]]:
            can[i][x] += m.pop[blocks[i]]
    g: dict[int, int] = {}
    followers, opened, complete = _followers(m), 0, True

    def fits(b: int, x: int) -> bool:
        up = m.dep.get((b, x))
        if up is not None and g.get(up, x) != x:
            return False
        return not any(g.get(f) == y for y in m.options[b] if y != x for f in followers.get((b, y), ()))

    def go(i: int) -> None:
        nonlocal best, top, opened, complete
        if top <= (0, 0):
            return
        if opened >= nodes:
            complete = False
            return
        opened += 1
        reachable = max(max(0, d[x], -(d[x] + can[i][x])) for x in range(m.k))
        if reachable > top[0] or (reachable == top[0] and not unit_cost):
            return
        if i == len(blocks):
            now = worth(max(map(abs, d), default=0), g)
            if now < top:
                top, best = now, dict(g)
            return
        b = blocks[i]
        for x in sorted(m.options[b], key=lambda x: d[x]):
            if fits(b, x):
                g[b] = x
                d[x] += m.pop[b]
                go(i + 1)
                d[x] -= m.pop[b]
                del g[b]

    import sys

    sys.setrecursionlimit(max(sys.getrecursionlimit(), 4 * len(blocks) + 1000))
    go(0)
    return top[0], best, complete


def bridges(inc: DataFrame, edges: DataFrame) -> dict[int, int]:
    """Boundary blocks to hold in a cell whose interior blocks fall into several pieces: those on shortest paths
    between the pieces inside the cell's blocks."""
    inner = inc.where("kind = 'interior'").select("block_id", "center_id")
    pieces = maps.district_components(inner, edges).where("pieces > 1").collect()
    if not pieces:
        return {}
    cells = [r.center_id for r in pieces]
    rows = inc.where(F.col("center_id").isin(cells)).select("block_id", "center_id", "kind").collect()
    near = defaultdict(set)
    ids = inc.where(F.col("center_id").isin(cells)).select("block_id").distinct()
    for r in edges.join(ids, edges.src == ids.block_id, "left_semi").join(ids, edges.dst == ids.block_id, "left_semi").collect():
        near[r.src].add(r.dst)
        near[r.dst].add(r.src)
    out: dict[int, int] = {}
    for x in cells:
        kind = {r.block_id: r.kind for r in rows if r.center_id == x}
        inside = {b for b, k in kind.items() if k == "interior"}
        while True:
            start = min(inside)
            own, queue = {start}, [start]
            for b in queue:
                for n in near[b]:
                    if n in inside and n not in own:
                        own.add(n)
                        queue.append(n)
            if own == inside:
                break
            prev, queue, hit = {b: None for b in own}, sorted(own), None
            for b in queue:
                for n in sorted(near[b]):
                    if n in kind and n not in prev and out.get(n, x) == x:
                        prev[n] = b
                        queue.append(n)
                        if n in inside:
                            hit = n
                            break
                if hit is not None:
                    break
            if hit is None:
                break  # not joined even through boundary blocks
            b = prev[hit]
            while b is not None and b not in own:
                out[b] = x
                inside.add(b)
                b = prev[b]
    return out


def phase_two(blocks: DataFrame, one: PhaseOneResult, edges: DataFrame | None = None, solver: str = "auto", dependencies: bool = True, force_bridges: bool = True, unit_cost: int = 0, unit_col: str | None = None, sweeps: int = SWEEPS, nodes: int = NODES) -> PhaseTwoResult:
    """Whole-block plan near Phase One's result: (block_id, center_id) for every block, the greatest change, whether it is proved least."""
    maps.ensure_checkpoints(blocks.sparkSession)
    c: Centers = one.centers
    edges = (maps.block_graph(blocks) if edges is None else edges).persist()
    inc = maps.incidence(blocks, c).persist()
    force = bridges(inc, edges) if force_bridges and dependencies else {}
    deps = maps.dependees(inc, edges) if dependencies else None
    m = build_model(inc, deps, blocks, one.assignment, len(c), force, unit_col)
    if solver == "dp":
        from . import planar

        lam, g = planar.min_lambda(planar.structure(c, m, blocks), m)
        optimal = True
    elif solver == "bnb" or unit_cost:
        lam, g, optimal = solve_bnb(m, nodes, unit_cost)
    else:
        lam, g = solve_tree(m, sweeps)
        optimal = lam == 0
        if not optimal and solver == "auto" and len(m.options) <= 40:
            lam, g, optimal = solve_bnb(m, nodes)
    if dependencies and not m.valid(g):
        raise PartitionError("the plan breaks a dependency")
    interior = inc.where("kind = 'interior'").select("block_id", "center_id")
    chosen = blocks.sparkSession.createDataFrame(sorted(g.items()), "block_id long, center_id int") if g else interior.limit(0)
    plan = interior.unionByName(chosen)
    report = {**m.size(), "boundary": len(m.options), "dependencies": len(m.dep), "forced": len(m.forced), "lam": lam, "optimal": optimal, "splits": split_pieces(g, m.unit_of)}
    return PhaseTwoResult(plan, lam, optimal, report, m)


def round_largest_share(assignment: DataFrame) -> DataFrame:
    """Each block whole to the district with its largest share: free rounding, which may disconnect."""
    best = assignment.groupBy("loc_id").agg(F.min(F.struct((-F.col("units")).alias("u"), "center_id")).alias("b"))
    return best.select(F.col("loc_id").alias("block_id"), F.col("b.center_id").alias("center_id"))


@dataclass
class DistrictingResult:
    phase_one: PhaseOneResult
    phase_two: PhaseTwoResult
    scorecard: dict


def district(blocks: DataFrame, k: int, seed: int = 1, **options) -> DistrictingResult:
    """Both phases over a block map (block_id, x, y, pop, ring), with a scorecard."""
    from . import metrics

    locations = blocks.where("pop > 0").select(F.col("block_id").alias("loc_id"), "x", "y", "pop")
    one = phase_one(locations, k, seed)
    edges = maps.block_graph(blocks).persist()
    two = phase_two(blocks, one, edges, **options)
    whole = two.plan.join(blocks.select("block_id", "x", "y", "pop"), "block_id").select(F.col("block_id").alias("loc_id"), "center_id", F.col("pop").alias("units"), "x", "y")
    before = one.assignment.join(locations, "loc_id").select("loc_id", "center_id", "units", "x", "y")
    b = metrics.balance(whole.where("units > 0")).first().asDict()
    d = metrics.dispersion_growth(before, whole).first().asDict()
    pieces = maps.district_components(two.plan, edges).agg(F.max("pieces")).first()[0]
    return DistrictingResult(one, two, {**b, **d, "most_pieces": pieces, "lam": two.lam, "optimal": two.optimal})
