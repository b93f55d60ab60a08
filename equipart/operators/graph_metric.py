"""The method over a graph with edge lengths: distances, the balanced step, best centres at vertices or on edges."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import BadInput, CapExceeded, make_targets
from . import flow
from .maps import ensure_checkpoints

#: Arcs (an edge counts twice) up to which each task gets the whole graph, and bytes of them: 5 an arc with lengths under 256, else 6 or 8.
LOCAL_ARCS, LOCAL_BYTES = 100_000_000, 500_000_000
#: Arcs that a search looks at in one step.
STEP_ARCS = 2_000_000
#: Greatest length of a path there, so that distances are 4 bytes.
LOCAL_REACH = 1 << 30


def with_lengths(edges: DataFrame, length: Column, barrier: Column | None = None) -> DataFrame:
    """(u, v, len) with any positive whole length; edges behind a barrier are gone."""
    out = edges.withColumn("len", length.cast("long"))
    if barrier is not None:
        out = out.where(~barrier)
    if out.where("len is null or len <= 0").limit(1).count():
        raise BadInput("an edge length is null or not positive")
    return out.select("u", "v", "len")


def both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("u", "v", "len").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"), "len")).groupBy("u", "v").agg(F.min("len").alias("len"))


def graph_distances(edges: DataFrame, centers: DataFrame, max_rounds: int = 500) -> DataFrame:
    """(node, center_id, dist) from centres (center_id, node): relaxation of the nodes that changed, all centres at once, a
    job a round; lineage is cut each round.  Nodes that a centre can't reach are absent."""
    ensure_checkpoints(edges.sparkSession)
    arcs = both_ways(edges).persist()
    best = centers.select("node", "center_id", F.lit(0).cast("long").alias("dist")).checkpoint()
    front = best
    for _ in range(max_rounds):
        step = front.join(arcs, front.node == arcs.u).select(F.col("v").alias("node"), "center_id", (F.col("dist") + F.col("len")).alias("dist"))
        new = best.unionByName(step).groupBy("node", "center_id").agg(F.min("dist").alias("dist")).checkpoint()
        front = new.join(best, ["node", "center_id", "dist"], "left_anti")
        best = new
        if front.isEmpty():
            return best
    raise CapExceeded(f"distances did not settle in {max_rounds} rounds")


def within_hops(starts: DataFrame, assignment: DataFrame, edges: DataFrame, hops: int) -> DataFrame:
    """(center_id, node): nodes of each group at most `hops` edges from its start (center_id, node), people or none on the way."""
    arcs = both_ways(edges).select("u", "v").persist()
    near = starts.select("center_id", "node")
    for _ in range(hops):
        step = near.join(arcs, near.node == arcs.u).select("center_id", F.col("v").alias("node"))
        near = near.unionByName(step).distinct()
    return near.join(assignment.where("units > 0").select("center_id", "node").distinct(), ["center_id", "node"], "left_semi")


def best_vertex(assignment: DataFrame, edges: DataFrame, candidates: DataFrame | None = None) -> DataFrame:
    """Per centre the vertex of least sum of people times squared distance: (center_id, node, cost); ties to the least node.

    `assignment` has node, center_id, units; candidates (center_id, node) default to the group's own nodes."""
    cand = (assignment.where("units > 0").select("center_id", "node").distinct() if candidates is None else candidates).withColumn("cand", F.struct("center_id", "node"))
    ids = cand.select("node").distinct()
    dist = graph_distances(edges, ids.select(F.col("node"), F.col("node").alias("center_id"))).withColumnRenamed("center_id", "from_node")
    pairs = cand.select("center_id", F.col("node").alias("from_node")).join(assignment.select("center_id", "node", "units"), "center_id")
    cost = pairs.join(dist, ["from_node", "node"]).groupBy("center_id", "from_node").agg(F.sum((F.col("dist") * F.col("dist") * F.col("units")).cast("decimal(38,0)")).alias("cost"), F.sum("units").alias("reached"))
    total = assignment.groupBy("center_id").agg(F.sum("units").alias("all"))
    whole = cost.join(total, "center_id").where("reached = all")
    return whole.groupBy("center_id").agg(F.min(F.struct("cost", F.col("from_node").alias("node"))).alias("b")).select("center_id", F.col("b.node").alias("node"), F.col("b.cost").alias("cost"))


def edge_optimum(length: int, people: list[tuple[int, int, int]]) -> tuple[float, float]:
    """Best place t in [0, length] on an edge and its cost; people are (units, distance to one end, to the other).

    A resident's distance is the smaller of two lines, so the cost is quadratic between breakpoints."""
    breaks = sorted({0.0, float(length), *(min(float(length), max(0.0, (length + b - a) / 2)) for _, a, b in people)})
    best = (float("inf"), 0.0)
    for lo, hi in zip(breaks, breaks[1:]):
        mid, p, q, r = (lo + hi) / 2, 0.0, 0.0, 0.0
        for u, a, b in people:
            # (a + t)^2 or (b + length - t)^2
            s, o = (1.0, a) if a + mid <= b + length - mid else (-1.0, b + length)
            p, q, r = p + u, q + 2 * u * s * o, r + u * o * o
        t = min(hi, max(lo, -q / (2 * p))) if p else lo
        for z in (lo, t, hi):
            best = min(best, (p * z * z + q * z + r, z))
    return best[1], best[0]


def cost_at(length: int, people: list[tuple[int, int, int]], t: int) -> int:
    """Sum of people times squared distance to the place t on an edge; people as in `edge_optimum`."""
    return sum(int(u) * min(int(a) + t, int(b) + length - t) ** 2 for u, a, b in people)


def best_on_edge(assignment: DataFrame, edges: DataFrame, candidates: DataFrame | None = None, whole: bool = False) -> DataFrame:
    """Per centre the best place on an edge inside its group: (center_id, u, v, len, t, cost).

    Edges have both ends in the group, and among `candidates` (center_id, node) if given; with `whole`, t is the better of the
    whole numbers around the best place of each edge, and its cost is exact."""
    own = assignment.where("units > 0").select("center_id", "node", "units")
    at = own if candidates is None else own.join(candidates.select("center_id", "node"), ["center_id", "node"], "left_semi")
    inner = edges.select("u", "v", "len").join(at.select(F.col("center_id"), F.col("node").alias("u")), "u").join(at.select(F.col("center_id"), F.col("node").alias("v")), ["center_id", "v"])
    ends = inner.select(F.explode(F.array("u", "v")).alias("node")).distinct()
    dist = graph_distances(edges, ends.select("node", F.col("node").alias("center_id"))).withColumnRenamed("center_id", "from_node")
    far = own.join(dist, "node")
    joined = inner.join(far.select(F.col("center_id"), F.col("from_node").alias("u"), "node", "units", F.col("dist").alias("du")), ["center_id", "u"]).join(far.select("center_id", F.col("from_node").alias("v"), "node", F.col("dist").alias("dv")), ["center_id", "v", "node"])
    # a person out of reach makes no place a centre
    size = own.groupBy("center_id").agg(F.count(F.lit(1)).alias("n_own"))
    joined = joined.join(size, "center_id")

    def place(pdf: pd.DataFrame) -> pd.DataFrame:
        first, people = pdf.iloc[0], list(zip(pdf["units"], pdf["du"], pdf["dv"]))
        if len(people) < first["n_own"]:
            return pd.DataFrame({"center_id": [], "u": [], "v": [], "len": [], "t": [], "cost": []})
        length = int(first["len"])
        t, cost = edge_optimum(length, people)
        if whole:
            cost, t = min((cost_at(length, people, z), z) for z in {int(t), min(int(t) + 1, length)})
        return pd.DataFrame({"center_id": [first["center_id"]], "u": [first["u"]], "v": [first["v"]], "len": [length], "t": [float(t)], "cost": [float(cost)]})

    each = joined.groupBy("center_id", "u", "v", "len").applyInPandas(place, "center_id int, u long, v long, len long, t double, cost double")
    return each.groupBy("center_id").agg(F.min(F.struct("cost", "u", "v", "len", "t")).alias("b")).select("center_id", "b.u", "b.v", "b.len", "b.t", "b.cost")


@dataclass
class LocalGraph:
    """A graph in rows of arcs: the arcs of node ids[i] are head[first[i]:first[i + 1]], with their lengths."""

    ids: np.ndarray
    first: np.ndarray
    head: np.ndarray
    length: np.ndarray
    step: int

    @classmethod
    def gather(cls, edges: DataFrame, cap: int | None = None) -> LocalGraph | None:
        """The whole graph, or None where its arcs or lengths pass what a task may hold.

        Edges come to the driver a partition at a time, each end as its place in `ids`, and go where the nodes' numbers of arcs tell."""
        rows = edges.select("u", "v", "len").persist(StorageLevel.DISK_ONLY)
        try:
            n, longest = rows.agg(F.count(F.lit(1)), F.max("len")).first()
            kind = np.uint8 if (longest or 0) < 1 << 8 else np.uint16 if longest < 1 << 16 else np.int32
            if not n or 2 * n > (LOCAL_ARCS if cap is None else cap) or 2 * n * (4 + np.dtype(kind).itemsize) > LOCAL_BYTES or longest >= LOCAL_REACH:
                return None
            nodes = rows.select(F.explode(F.array("u", "v")).alias("node")).groupBy("node").agg(F.count(F.lit(1)).alias("n")).orderBy("node").toArrow()
            ids, first = nodes.column("node").to_numpy(), np.concatenate([[0], np.cumsum(nodes.column("n").to_numpy())])
            sent = rows.sparkSession.sparkContext.broadcast(ids)

            def placed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                for b in batches:
                    ends = [np.searchsorted(sent.value, b.column(i).to_numpy()).astype(np.int32).tobytes() for i in (0, 1)]
                    yield pa.RecordBatch.from_arrays([pa.array([x], pa.binary()) for x in (*ends, b.column(2).to_numpy().astype(kind).tobytes())], names=["u", "v", "len"])

            head, length, free = np.empty(2 * n, np.int32), np.empty(2 * n, kind), first[:-1].copy()
            for r in rows.mapInArrow(placed, "u binary, v binary, len binary").toLocalIterator(prefetchPartitions=True):
                u, v, far = np.frombuffer(r.u, np.int32), np.frombuffer(r.v, np.int32), np.frombuffer(r.len, kind)
                for tail, to in ((u, v), (v, u)):
                    by = np.argsort(tail, kind="stable")
                    own, start, count = np.unique(tail[by], return_index=True, return_counts=True)
                    at = np.repeat(free[own] - start, count) + np.arange(len(by))
                    head[at], length[at] = to[by], far[by]
                    free[own] += count
            sent.destroy()
        finally:
            rows.unpersist()
        # no path is longer than the longest lengths, one a node
        if int(longest) * len(ids) >= LOCAL_REACH and int(np.sort(length)[-len(ids) :].sum(dtype=np.int64)) >= LOCAL_REACH:
            return None
        return cls(ids, first, head, length, int(length.mean()) // 4)

    def arcs_of(self, nodes: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """The nodes (places) in parts of about STEP_ARCS arcs: which of them, and their arcs."""
        n = self.first[nodes + 1] - self.first[nodes]
        part = np.cumsum(n) // STEP_ARCS
        for z in np.split(np.arange(len(nodes)), np.flatnonzero(part[1:] != part[:-1]) + 1):
            yield z, np.repeat(self.first[nodes[z]] - np.cumsum(n[z]) + n[z], n[z]) + np.arange(n[z].sum())

    def within(self, starts: np.ndarray, hops: int) -> np.ndarray:
        """Places of the nodes at most `hops` edges from the starts (places)."""
        seen = np.zeros(len(self.ids), bool)
        seen[starts] = True
        front = np.flatnonzero(seen)
        for _ in range(hops):
            before = seen.copy()
            for _, arc in self.arcs_of(front):
                seen[self.head[arc]] = True
            front = np.flatnonzero(seen & ~before)
        return np.flatnonzero(seen)

    def distances(self, node: int, targets: np.ndarray | None = None) -> np.ndarray:
        """Distance of every node (by its place in ids) from `node`, -1 where there is no path: relaxation of those that changed,
        nearest first.  With `targets` (places) it ends when no shorter path to one can be left."""
        at = int(np.searchsorted(self.ids, node))
        none = np.iinfo(np.int32).max
        dist = np.full(len(self.ids), none, np.int32)
        if at < len(self.ids) and self.ids[at] == node:
            dist[at] = 0
            front = np.array([at])
            while len(front):
                # those far beyond the nearest wait, for they may yet fall
                d = dist[front]
                if targets is not None and d.min() >= dist[targets].max():
                    break
                now = d <= d.min() + self.step
                fallen, front, d = [front[~now]], front[now], d[now]
                n = self.first[front + 1] - self.first[front]
                for z, arc in self.arcs_of(front):
                    to, via = self.head[arc], np.repeat(d[z], n[z]) + self.length[arc]
                    better = via < dist[to]
                    to, via = to[better], via[better]
                    np.minimum.at(dist, to, via)
                    fallen.append(to)
                front = np.unique(np.concatenate(fallen))
        return np.where(dist == none, -1, dist)


def places(ids: np.ndarray, nodes: np.ndarray) -> np.ndarray:
    """Places of the nodes in the sorted ids, -1 for those that are not there."""
    at = np.minimum(np.searchsorted(ids, nodes), len(ids) - 1)
    return np.where(ids[at] == nodes, at, -1)


def best_vertex_local(spark, graph: LocalGraph, groups: dict[int, tuple[np.ndarray, np.ndarray]], candidates: DataFrame) -> DataFrame:
    """`best_vertex` where every task holds the graph: a candidate's distances stay in its task, and only its cost leaves it.

    `groups` has each centre's nodes (places in the graph, -1 for none) and their people."""
    sent = spark.sparkContext.broadcast((graph, groups))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        graph, groups = sent.value
        for b in batches:
            out = []
            for c, node in zip(b.column("center_id").to_pylist(), b.column("node").to_pylist()):
                own, units = groups[c]
                if len(own) > 1 and (own < 0).any():
                    continue
                # a candidate is a node of its group
                d = graph.distances(node, own)[own].astype(object) if len(own) > 1 else np.zeros(1, object)
                if (d >= 0).all():
                    out.append((c, node, str(sum((d**2 * units).tolist()))))
            cols = list(zip(*out)) if out else [[]] * 3
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(cols, (pa.int32(), pa.int64(), pa.string()))], names=["center_id", "node", "cost"])

    each = candidates.select("center_id", "node").mapInArrow(run, "center_id int, node long, cost string").withColumn("cost", F.col("cost").cast("decimal(38,0)"))
    return each.groupBy("center_id").agg(F.min(F.struct("cost", "node")).alias("b")).select("center_id", F.col("b.node").alias("node"), F.col("b.cost").alias("cost"))


@dataclass
class GraphResult:
    centers: list[int | tuple[int, int, int, int]]
    assignment: DataFrame
    costs: list[int]
    converged: bool


def phase_one_graph(edges: DataFrame, people: DataFrame, k: int, seed: int = 1, max_iter: int = 30, hops: int | None = 2, on_edges: bool = False) -> GraphResult:
    """Balanced centroidal groups of the nodes `people` (node, pop) by squared graph distance; centres are vertices or, with
    `on_edges`, also places inside edges: (u, v, len, t), at the whole distance t from u.

    A centre moves to the best vertex of its group at most `hops` edges away (None: anywhere in it), so that a step's distances
    grow with the centres' surroundings and not with the square of a group.  An old centre stays on ties, so the cost falls until it ends.  Costs of unreachable pairs are prohibitive."""
    spark = edges.sparkSession
    own = people.where("pop > 0")
    if own.count() * k > flow.CELLS:
        raise CapExceeded("too many nodes with people for the driver")
    rows = own.orderBy(F.xxhash64(F.lit(seed), "node"), "node").collect()
    nodes, place = [r.node for r in rows], {r.node: i for i, r in enumerate(rows)}
    pop = np.array([r.pop for r in rows], np.int64)
    lower, upper = make_targets(int(pop.sum()), k)
    centers, costs, frame = nodes[:k], [], None
    graph = LocalGraph.gather(edges)
    spots = None if graph is None else places(graph.ids, np.array(nodes, np.int64))
    for _ in range(max_iter):
        # a place inside an edge is reached through either end
        ends = [(node, c, off) for c, p in enumerate(centers) for node, off in (((p[0], p[3]), (p[1], p[2] - p[3])) if isinstance(p, tuple) else ((p, 0),))]
        starts = spark.createDataFrame([(node, i) for i, (node, _, _) in enumerate(ends)], "node long, center_id int")
        cost = np.full((len(nodes), k), 1 << 44, np.int64)
        for node, c, off in ends if graph is not None else ():
            far = graph.distances(node)[spots]
            far = np.where((spots >= 0) & (far >= 0), far.astype(np.int64), -1)
            far[place[node] if node in place else []] = 0
            cost[:, c] = np.where(far >= 0, np.minimum(cost[:, c], (far + off) ** 2), cost[:, c])
        # nodes without people stay in Spark; the others were counted above
        dist = graph_distances(edges, starts).join(own.select("node"), "node", "left_semi").collect() if graph is None else ()
        for r in dist:
            if r.node in place:
                _, c, off = ends[r.center_id]
                cost[place[r.node], c] = min(cost[place[r.node], c], (r.dist + off) ** 2)
        s = flow.solve_classes(cost, pop, lower, upper)
        costs.append(s.cost)
        frame = spark.createDataFrame([(nodes[i], int(c), int(u)) for i, c, u in zip(s.loc.tolist(), s.cell.tolist(), s.units.tolist())], "node long, center_id int, units long")
        here = {r.center_id: int((s.units[s.cell == r.center_id].astype(object) * cost[s.loc[s.cell == r.center_id], r.center_id]).sum()) for r in frame.select("center_id").distinct().collect()}
        new = list(centers)
        near = None
        if hops is not None and (graph is None or on_edges):
            near = within_hops(spark.createDataFrame([(node, c) for node, c, _ in ends], "node long, center_id int").distinct(), frame, edges, hops)
        if graph is None:
            best = best_vertex(frame, edges, near)
        else:
            groups = {int(c): (spots[s.loc[s.cell == c]], s.units[s.cell == c]) for c in np.unique(s.cell)}
            cand = frame.select("center_id", "node").distinct()
            if hops is not None:
                start = {c: places(graph.ids, np.array([node for node, o, _ in ends if o == c], np.int64)) for c in groups}
                mine = {c: np.intersect1d(graph.within(at[at >= 0], hops), groups[c][0]) for c, at in start.items()}
                # a start without an edge is near itself alone
                lone = [(c, node) for node, c, _ in ends if c in groups and (start[c] < 0).all() and node in {nodes[i] for i in s.loc[s.cell == c].tolist()}]
                cand = spark.createDataFrame(lone + [(c, int(node)) for c, at in mine.items() for node in graph.ids[at].tolist()], "center_id int, node long")
            best = best_vertex_local(spark, graph, groups, cand.repartition(spark.sparkContext.defaultParallelism * 2, "node"))
        for r in best.collect():
            if int(r.cost) < here[r.center_id]:
                new[r.center_id], here[r.center_id] = r.node, int(r.cost)
        for r in best_on_edge(frame, edges, near, whole=True).collect() if on_edges else ():
            if int(r.cost) < here[r.center_id]:
                new[r.center_id] = (r.u, r.v, r.len, int(r.t))
        if new == centers:
            return GraphResult(centers, frame, costs, True)
        centers = new
    return GraphResult(centers, frame, costs, False)
