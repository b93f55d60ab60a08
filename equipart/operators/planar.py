"""The planar dynamic program: least greatest change of people over assignments of boundary blocks.

The power diagram's corners and the blocks along its borders form a planar graph.  A breadth-first tree of the
dual, from the outer face, leaves a spanning tree of the graph itself; cutting one of its edges separates blocks
that share only the cells on one short cycle of the dual.  Labels are the changes of those cells that the blocks
below can make; they are joined from the leaves to the root.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.polygons import inside, power_cell
from ..model import CapExceeded, Centers, NotSimple

OUTSIDE = -1
#: Labels of one vertex at most.
LABELS = 400_000


@dataclass
class Structure:
    """Vertices own blocks; tree edges lead to the root; `cut[u]` are the cells on the cycle above u."""

    owned: list[list[int]]
    edges: list[tuple[int, int, int, int]]
    tree_dual: dict[int, tuple[int, int]]
    depth: dict[int, int]
    parent: dict[int, int]
    order: list[int]
    cut: dict[int, tuple[int, ...]]
    in_cotree: set[int] = field(default_factory=set)

    @property
    def dual_depth(self) -> int:
        return max(self.depth.values(), default=0)

    def below(self) -> dict[int, list[int]]:
        """Vertices under each vertex, itself too."""
        out = {u: [u] for u in range(len(self.owned))}
        for u in self.order:
            if u in self.parent:
                out[self.parent[u]] += out[u]
        return out

    def decomposition(self, spark: SparkSession) -> DataFrame:
        """vid, how many vertices lie under it, and the cells that both sides share."""
        return spark.createDataFrame([(u, len(v), [int(c) for c in self.cut.get(u, ())]) for u, v in self.below().items()], "vid long, under long, cells array<int>")


def structure(c: Centers, m, blocks: DataFrame, near: float = 0.5) -> Structure:
    """The planar structure of a diagram and of the model's boundary blocks; refuses maps that it does not fit."""
    ids = blocks.sparkSession.createDataFrame([(int(b),) for b in m.options] or [(-1,)], "block_id long")
    rows = blocks.join(ids, "block_id").select("block_id", "x", "y", "ring").collect()
    ring = {r.block_id: [(p.x, p.y) for p in r.ring] for r in rows}
    corners: list[tuple[float, float]] = []

    def corner(p: tuple[float, float]) -> int:
        for i, q in enumerate(corners):
            if abs(p[0] - q[0]) <= near and abs(p[1] - q[1]) <= near:
                return i
        corners.append(p)
        return len(corners) - 1

    segments: list[tuple[int, int, int, int]] = []
    touch = defaultdict(set)
    for x in range(len(c)):
        cell, across = power_cell(c, x)
        ends = [corner(p) for p in cell]
        for i, o in enumerate(across):
            a, b = ends[i], ends[(i + 1) % len(ends)]
            if a != b:
                touch[a].add(x)
                touch[b].add(x)
                if o == OUTSIDE or x < o:
                    segments.append((a, b, x, o))
    owned: list[list[int]] = [[] for _ in corners]
    along = defaultdict(list)
    border = defaultdict(list)
    for n, (a, b, x, o) in enumerate(segments):
        if o != OUTSIDE:
            border[x, o].append(n)
    for b, xs in sorted(m.options.items()):
        if len(xs) < 2:
            continue
        shape = ring[b]
        wide = [(p[0], p[1]) for p in shape]
        mid = (sum(p[0] for p in wide) / len(wide), sum(p[1] for p in wide) / len(wide))
        at = [i for i in range(len(corners)) if set(xs) <= touch[i] and (len(xs) > 2 or (len(touch[i]) > 2 and inside(*corners[i], wide)))]
        if len(xs) > 2 or (at and any(inside(*corners[i], wide) for i in at)):
            if not at:
                raise NotSimple(f"block {b} overlaps cells {xs} that meet in no corner")
            owned[min(at, key=lambda i: (corners[i][0] - mid[0]) ** 2 + (corners[i][1] - mid[1]) ** 2)].append(b)
            continue
        x, o = sorted(xs)
        if (x, o) not in border:
            raise NotSimple(f"block {b} overlaps cells {xs} that share no border")
        n = border[x, o][0]
        (ax, ay), (bx, by) = corners[segments[n][0]], corners[segments[n][1]]
        t = ((mid[0] - ax) * (bx - ax) + (mid[1] - ay) * (by - ay)) / ((bx - ax) ** 2 + (by - ay) ** 2)
        along[n].append((t, b))
    edges: list[tuple[int, int, int, int]] = []
    for n, (a, b, x, o) in enumerate(segments):
        last = a
        for _, block in sorted(along[n]):
            owned.append([block])
            edges.append((last, len(owned) - 1, x, o))
            last = len(owned) - 1
        edges.append((last, b, x, o))
    # breadth-first tree of the dual from the outer face; of parallel dual edges one is used
    faces = defaultdict(list)
    for n, (_, _, x, o) in enumerate(edges):
        faces[x].append((o, n))
        faces[o].append((x, n))
    depth, up, used, queue = {OUTSIDE: 0}, {}, set(), [OUTSIDE]
    for f in queue:
        for g, n in faces[f]:
            if g not in depth:
                depth[g], up[g] = depth[f] + 1, (f, n)
                used.add(n)
                queue.append(g)
    cotree = [n for n in range(len(edges)) if n not in used]
    links = defaultdict(list)
    for n in cotree:
        a, b, _, _ = edges[n]
        links[a].append((b, n))
        links[b].append((a, n))
    live = [v for v in range(len(owned)) if links[v] or owned[v]]
    if not live:
        return Structure(owned, edges, up, depth, {}, list(range(len(owned))), {}, set(cotree))
    root = next((v for v in live if len(links[v]) == 1), live[0])
    parent, cut, order, queue = {}, {}, [], [root]
    seen = {root}
    for v in queue:
        order.append(v)
        for w, n in links[v]:
            if w not in seen:
                seen.add(w)
                parent[w] = v
                cut[w] = tuple(sorted(cycle_cells(up, depth, edges[n][2], edges[n][3])))
                queue.append(w)
    if len(cotree) != len(seen) - 1 or len(seen) != len({v for e in edges for v in e[:2]}):
        raise NotSimple("the complement of the dual tree does not span the graph")
    return Structure(owned, edges, up, depth, parent, order[::-1], cut, set(cotree))


def cycle_cells(up: dict[int, tuple[int, int]], depth: dict[int, int], a: int, b: int) -> set[int]:
    """Cells on the fundamental cycle that the dual edge a-b closes with the tree."""
    out = {a, b}
    while a != b:
        if depth[a] >= depth[b]:
            a = up[a][0]
        else:
            b = up[b][0]
        out |= {a, b}
    return out - {OUTSIDE}


def decide(s: Structure, m, lam: int, cap: int = LABELS) -> dict[int, int] | None:
    """A choice for every block with no cell changing by more than lam, or None.  Dependencies are kept by
    carrying the choices of blocks that one outside the subtree still depends on, or follows."""
    base = m.base()
    fixed = {b: xs[0] for b, xs in m.options.items() if len(xs) == 1}
    for b, x in fixed.items():
        base[x] += m.pop[b]
    mass = [0] * m.k
    for b, xs in m.options.items():
        if len(xs) > 1:
            for x in xs:
                mass[x] += m.pop[b]
    rules = defaultdict(set)
    for (b, x), d in m.dep.items():
        rules[b].add((b, x, d))
        rules[d].add((b, x, d))
    place: dict[int, int] = {b: v for v, bs in enumerate(s.owned) for b in bs}
    children = defaultdict(list)
    for u, v in s.parent.items():
        children[v].append(u)
    done: dict[int, dict] = {}
    held: dict[int, set[int]] = {}
    closed: dict[int, set[int]] = {}  # cells judged at a vertex or below

    def fits(choice: dict[int, int], b: int) -> bool:
        for f, x, d in rules[b]:
            cf, cd = choice.get(f, fixed.get(f)), choice.get(d, fixed.get(d))
            if cf == x and cd is not None and cd != x:
                return False
        return True

    for b in fixed:
        if not fits({}, b):
            return None
    for u in s.order:
        # a label: changes by cell, open choices; with the labels below it and own choices to trace back
        now: dict[tuple, tuple] = {((), ()): ()}
        inside_blocks: set[int] = set()
        below_mass = [0] * m.k

        def grow(labels: dict, more) -> dict:
            out: dict[tuple, tuple] = {}
            for (delta, opened), back in labels.items():
                for (add, choices), tag in more:
                    d = dict(delta)
                    for x, v in add:
                        d[x] = d.get(x, 0) + v
                    choice = dict(opened)
                    choice.update(choices)
                    if any(base[x] + v > lam or base[x] + v + mass[x] - below_mass[x] < -lam for x, v in d.items()):
                        continue
                    if not all(fits(choice, b) for b, _ in choices):
                        continue
                    out[tuple(sorted(d.items())), tuple(sorted(choice.items()))] = (*back, tag)
                    if len(out) > cap:
                        raise CapExceeded(f"more than {cap} labels at a vertex")
            return out

        for w in children[u]:
            for b in held[w]:
                inside_blocks.add(b)
                for x in m.options[b]:
                    below_mass[x] += m.pop[b]
            now = grow(now, [((delta, opened), ("label", w, (delta, opened))) for delta, opened in done[w]])
        for b in s.owned[u]:
            inside_blocks.add(b)
            for x in m.options[b]:
                below_mass[x] += m.pop[b]
            now = grow(now, [((((x, m.pop[b]),), ((b, x),)), ("block", b, x)) for x in m.options[b]])
        cut = set(s.cut.get(u, ()))
        complete = {x for x in range(m.k) if x not in cut and below_mass[x] and below_mass[x] == mass[x]}
        before = set().union(*(closed[w] for w in children[u])) if children[u] else set()
        final, closed[u] = complete - before, complete | before
        kept: dict[tuple, tuple] = {}
        for (delta, opened), back in now.items():
            d = dict(delta)
            if any(abs(base[x] + d.get(x, 0)) > lam for x in final):
                continue
            if any(x not in cut and x not in final for x in d):
                raise NotSimple("a cell beyond the cycle is not complete below it")
            rest = tuple((x, v) for x, v in delta if x in cut)
            still = tuple((b, x) for b, x in opened if any((f not in inside_blocks and f in place) or (e not in inside_blocks and e in place) for f, _, e in rules[b]))
            kept.setdefault((rest, still), back)
        done[u], held[u] = kept, inside_blocks
        if not kept:
            return None
    if any(abs(base[x]) > lam for x in range(m.k) if not mass[x]):
        return None
    g = dict(fixed)
    roots = [u for u in s.order if u not in s.parent]
    for r in roots:
        if not done[r]:
            return None
        todo = [(r, next(iter(done[r])))]
        while todo:
            u, label = todo.pop()
            for kind, a, b in done[u][label]:
                if kind == "block":
                    g[a] = b
                else:
                    todo.append((a, b))
    return g


def min_lambda(s: Structure, m) -> tuple[int, dict[int, int]]:
    """Least lambda with an assignment: doubling, then bisection."""
    return least_true(lambda lam: decide(s, m, lam))


def least_true(test) -> tuple:
    """Least number whose `test` is not None, and the test's answer: doubling, then bisection."""
    low, high, best = 0, 0, test(0)
    while best is None:
        low, high = high + 1, max(1, 2 * high)
        best = test(high)
    while low < high:
        mid = (low + high) // 2
        got = test(mid)
        if got is None:
            low = mid + 1
        else:
            high, best = mid, got
    return high, best


def _all_bases(m) -> tuple[list[int], list[int]]:
    """Each cell's change by blocks without a choice, and the people of the blocks that may join it."""
    base = m.base()
    for b, xs in m.options.items():
        if len(xs) == 1:
            base[xs[0]] += m.pop[b]
    return base, [sum(m.pop[b] for b, xs in m.options.items() if len(xs) > 1 and x in xs) for x in range(m.k)]


def greedy_bound(m) -> int:
    """Greatest change of one assignment (no dependencies): blocks by size, each to its cell that lacks most."""
    change, _ = _all_bases(m)
    for b in sorted((b for b, xs in m.options.items() if len(xs) > 1), key=lambda b: (-m.pop[b], b)):
        change[min(m.options[b], key=lambda x: (change[x], x))] += m.pop[b]
    return int(max(map(abs, change), default=0))


def min_lambda_spark(spark: SparkSession, s: Structure, m) -> int:
    """Least lambda (no dependencies) by one sweep in Spark, with labels up to a greedy assignment's change."""
    return sweep_spark(spark, s, m, greedy_bound(m))


def decide_spark(spark: SparkSession, s: Structure, m, lam: int) -> bool:
    """The same decision as `decide` with the labels in Spark (no dependencies)."""
    return sweep_spark(spark, s, m, lam) is not None


def sweep_spark(spark: SparkSession, s: Structure, m, lam: int) -> int | None:
    """Least greatest change if it is at most lam, else None.  A level of the tree is a job; rows are (vid, label map, worst), worst the
    greatest change of the cells complete below, least among equal labels."""
    from .maps import ensure_checkpoints

    ensure_checkpoints(spark)
    base, mass = _all_bases(m)
    floor = max((abs(base[x]) for x in range(m.k) if not mass[x]), default=0)
    if floor > lam:
        return None
    level = {}
    for u in s.order[::-1]:
        level[u] = level[s.parent[u]] + 1 if u in s.parent else 0
    children = defaultdict(list)
    for u, v in s.parent.items():
        children[v].append(u)
    empty = F.create_map().cast("map<int,bigint>")
    add = lambda a, b: F.map_zip_with(a, b, lambda k, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))
    done = None
    bases = F.create_map(*[F.lit(v) for x in range(m.k) for v in (x, int(base[x]))]).cast("map<int,bigint>")
    for depth in range(max(level.values(), default=0), -1, -1):
        here = [u for u in level if level[u] == depth]
        rows = spark.createDataFrame([(u, [(b, [int(x) for x in m.options[b]], int(m.pop[b])) for b in s.owned[u]], [int(x) for x in s.cut.get(u, ())], sorted(children[u])) for u in here], "vid long, own array<struct<b:bigint,xs:array<int>,pop:bigint>>, cut array<int>, kids array<bigint>")
        labels = rows.withColumn("label", empty).withColumn("worst", F.lit(0).cast("long"))
        for i in range(max((len(children[u]) for u in here), default=0)):
            kid = done.select(F.col("vid").alias("kid"), F.col("label").alias("kid_label"), F.col("worst").alias("kid_worst"))
            labels = labels.withColumn("kid", F.get("kids", F.lit(i))).join(kid, "kid", "left").where("kid is null or kid_label is not null").withColumn("label", F.when(F.col("kid_label").isNotNull(), add("label", "kid_label")).otherwise(F.col("label"))).withColumn("worst", F.greatest("worst", "kid_worst")).drop("kid", "kid_label", "kid_worst")
        for i in range(max((len(s.owned[u]) for u in here), default=0)):
            mine = F.get("own", F.lit(i))
            # cells that the block does not join are told too, for their change counts
            share = F.transform(mine["xs"], lambda y: F.when(y == F.col("x"), F.get("own", F.lit(i))["pop"]).otherwise(F.lit(0).cast("long")))  # noqa: B023
            labels = labels.withColumn("x", F.explode(F.coalesce(mine["xs"], F.array(F.lit(-1))))).withColumn("label", F.when(F.col("x") >= 0, add("label", F.map_from_arrays(mine["xs"], share))).otherwise(F.col("label")))
        # a cell off the cycle is complete below, so its change is final
        final = F.map_filter("label", lambda k, v: ~F.array_contains("cut", k))
        most = F.aggregate(F.map_entries(final), F.lit(0).cast("long"), lambda a, e: F.greatest(a, F.abs(e["value"] + F.element_at(bases, e["key"]))))
        kept = labels.withColumn("worst", F.greatest("worst", most)).where(F.col("worst") <= lam).select("vid", F.map_filter("label", lambda k, v: F.array_contains("cut", k)).alias("label"), "worst")
        unique = kept.withColumn("key", F.to_json(F.sort_array(F.map_entries("label")))).groupBy("vid", "key").agg(F.first("label").alias("label"), F.min("worst").alias("worst")).drop("key")
        done = (unique if done is None else unique.unionByName(done.where(~F.col("vid").isin([k for u in here for k in children[u]])))).checkpoint()
    if done is None:
        return floor
    roots = {u for u in s.order if u not in s.parent}
    least = {r.vid: r.worst for r in done.groupBy("vid").agg(F.min("worst").alias("worst")).collect()}
    return max(floor, *(least[u] for u in roots)) if roots <= least.keys() else None
