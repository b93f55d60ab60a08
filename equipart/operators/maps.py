"""Block maps: rings, the block graph, interior and boundary blocks, overlaps, dependees, components."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.polygons import area, clip_to_cell
from ..model import SIDE, CapExceeded, Centers

RINGS = "array<struct<x:bigint,y:bigint>>"


def grid_rings(blocks: DataFrame, grid: int, brick: bool = False) -> DataFrame:
    """`blocks` (block_id, i, j) with a rectangle each; a brick map shifts odd rows by half a block to the right
    (the first and last block of such a row are longer and shorter)."""
    step = SIDE // grid
    left, right = F.col("i") * step, (F.col("i") + 1) * step
    if brick:
        odd = F.col("j") % 2 == 1
        left = F.when(odd & (F.col("i") > 0), left + step // 2).otherwise(left)
        right = F.when(odd & (F.col("i") < grid - 1), right + step // 2).otherwise(right)
    low, high = F.col("j") * step, (F.col("j") + 1) * step
    point = lambda x, y: F.struct(x.cast("long").alias("x"), y.cast("long").alias("y"))
    return blocks.withColumn("ring", F.array(point(left, low), point(right, low), point(right, high), point(left, high)))


def merge_blocks(blocks: DataFrame, grid: int, seed: int = 3) -> DataFrame:
    """Non-convex blocks: in some 2 x 2 squares (by a hash) three rectangles become one L, so its centroid may lie outside.

    Returns block_id, parts as rings of the L or rectangle, x, y (middle of the box) and pop."""
    step = SIDE // grid
    square = (F.expr("j div 2") * grid + F.expr("i div 2")).alias("sq")
    chosen = F.pmod(F.xxhash64(F.lit(seed), square), F.lit(3)) == 0
    corner = F.pmod(F.xxhash64(F.lit(seed + 1), square), F.lit(4))
    mine = (F.col("i") % 2) + 2 * (F.col("j") % 2)
    head = F.expr("(j div 2) * 2") * grid + F.expr("(i div 2) * 2")
    merged = blocks.withColumn("owner", F.when(chosen & (mine != corner), head * 2 + 1).otherwise(F.col("block_id") * 2)).withColumn("gap", F.when(chosen & (mine != corner), corner))
    out = merged.groupBy("owner").agg(F.sum("pop").alias("pop"), F.min("i").alias("i"), F.min("j").alias("j"), F.max("i").alias("i2"), F.max("j").alias("j2"), F.first("gap").alias("gap"))
    x, y = F.col("i") * step, F.col("j") * step
    pt = lambda a, b: F.struct((x + a * step).cast("long").alias("x"), (y + b * step).cast("long").alias("y"))
    ells = {0: [(1, 0), (2, 0), (2, 2), (0, 2), (0, 1), (1, 1)], 1: [(0, 0), (1, 0), (1, 1), (2, 1), (2, 2), (0, 2)], 2: [(0, 0), (2, 0), (2, 2), (1, 2), (1, 1), (0, 1)], 3: [(0, 0), (2, 0), (2, 1), (1, 1), (1, 2), (0, 2)]}
    ring = F.array(*[pt(a, b) for a, b in ((0, 0), (1, 0), (1, 1), (0, 1))])
    for g, path in ells.items():
        ring = F.when(F.col("gap") == g, F.array(*[pt(a, b) for a, b in path])).otherwise(ring)
    # the people of an L sit at its centroid: 5/6 or 7/6 of a step from the box's corner, outside for no L of this shape
    third = lambda low: F.when(F.col("gap").isNull(), F.lit(step // 2)).when(low, F.lit(7 * step // 6)).otherwise(F.lit(5 * step // 6))
    cx, cy = x + third(F.col("gap").isin(0, 2)), y + third(F.col("gap").isin(0, 1))
    return out.withColumn("ring", ring).select(F.col("owner").alias("block_id"), "i", "j", cx.cast("long").alias("x"), cy.cast("long").alias("y"), "pop", "ring")


def ring_edges(blocks: DataFrame) -> DataFrame:
    """block_id and its ring's edges, ends in lexicographic order."""
    nxt = F.concat(F.slice("ring", 2, F.size("ring") - 1), F.slice("ring", 1, 1))
    e = blocks.select("block_id", F.explode(F.arrays_zip(F.col("ring").alias("a"), nxt.alias("b"))).alias("e"))
    swap = (F.col("e.a.x") > F.col("e.b.x")) | (F.col("e.a.x") == F.col("e.b.x")) & (F.col("e.a.y") > F.col("e.b.y"))
    pick = lambda p, q, v: F.when(swap, F.col(f"e.{p}.{v}")).otherwise(F.col(f"e.{q}.{v}"))
    return e.select("block_id", pick("b", "a", "x").alias("x1"), pick("b", "a", "y").alias("y1"), pick("a", "b", "x").alias("x2"), pick("a", "b", "y").alias("y2"))


def block_graph(blocks: DataFrame, contact: str = "rook", tile: int | None = None) -> DataFrame:
    """(src, dst, shared_len), src < dst: blocks that share border of positive length ("rook") or any point of
    their axis-parallel border ("queen").  Segments meet by an equality join on supporting line and tile, then by overlap."""
    e = ring_edges(blocks)
    flat = F.col("y1") == F.col("y2")
    lines = e.select("block_id", flat.alias("flat"), F.when(flat, F.col("y1")).otherwise(F.col("x1")).alias("line"), F.when(flat, F.col("x1")).otherwise(F.col("y1")).alias("lo"), F.when(flat, F.col("x2")).otherwise(F.col("y2")).alias("hi"))
    if tile is None:
        tile = int(lines.agg(F.max(F.col("hi") - F.col("lo"))).first()[0] or 1)
    tiled = lines.withColumn("tile", F.explode(F.expr(f"sequence(lo div {tile}L, hi div {tile}L)")))
    a, b = tiled.alias("a"), tiled.alias("b")
    over = F.least("a.hi", "b.hi") - F.greatest("a.lo", "b.lo")
    test = over > 0 if contact == "rook" else over >= 0
    meet = a.join(b, (F.col("a.flat") == F.col("b.flat")) & (F.col("a.line") == F.col("b.line")) & (F.col("a.tile") == F.col("b.tile")) & (F.col("a.block_id") < F.col("b.block_id")) & test)
    seen = meet.select(F.col("a.block_id").alias("src"), F.col("b.block_id").alias("dst"), F.col("a.line").alias("line"), F.greatest("a.lo", "b.lo").alias("lo"), over.alias("n")).distinct()
    return seen.groupBy("src", "dst").agg(F.sum("n").cast("double").alias("shared_len"))


def classify_blocks(blocks: DataFrame, c: Centers) -> DataFrame:
    """block_id, kind, center_id: interior if one centre wins strictly at every vertex (cells are convex), else
    boundary with no centre.  Exact integers, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rings = b.column("ring").to_pylist()
            at = np.array([(p["x"], p["y"]) for r in rings for p in r], np.int64).reshape(-1, 2)
            v = (at[:, :1] - c.x) ** 2 + (at[:, 1:] - c.y) ** 2 - c.weight
            best = v.argmin(1)
            low = v[np.arange(len(v)), best]
            strict = (v == low[:, None]).sum(1) == 1
            ends = np.cumsum([len(r) for r in rings])
            kind, own = [], []
            for a, e in zip(ends - [len(r) for r in rings], ends):
                whole = bool(strict[a:e].all() and (best[a:e] == best[a]).all())
                kind.append("interior" if whole else "boundary")
                own.append(int(best[a]) if whole else None)
            yield pa.RecordBatch.from_arrays([b.column("block_id"), pa.array(kind), pa.array(own, pa.int32())], names=["block_id", "kind", "center_id"])

    return blocks.select("block_id", "ring").mapInArrow(run, "block_id long, kind string, center_id int")


def incidence(blocks: DataFrame, c: Centers, least_area: float = 1e-3) -> DataFrame:
    """block_id, center_id, kind, area: every cell that a block overlaps with positive area.

    Candidate cells of a block are those that can win somewhere in its bounding box."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[tuple] = []
            for block, ring in zip(b.column("block_id").to_pylist(), b.column("ring").to_pylist()):
                pts = [(p["x"], p["y"]) for p in ring]
                xs, ys = np.array([p[0] for p in pts]), np.array([p[1] for p in pts])
                v = (xs[:, None] - c.x) ** 2 + (ys[:, None] - c.y) ** 2 - c.weight
                best = v.argmin(1)
                strict = (v == v.min(1)[:, None]).sum(1) == 1
                if strict.all() and (best == best[0]).all():
                    out.append((block, int(best[0]), "interior", abs(area(pts))))
                    continue
                # over the box, power values differ by linear functions: a cell whose least lead over some vertex-best cell stays positive cannot meet it
                box = np.array([(x, y) for x in (xs.min(), xs.max()) for y in (ys.min(), ys.max())])
                u = (box[:, :1] - c.x) ** 2 + (box[:, 1:] - c.y) ** 2 - c.weight
                rivals = np.unique(best)
                maybe = [x for x in range(len(c)) if all((u[:, x] - u[:, r]).min() <= 0 for r in rivals)]
                for x in maybe:
                    part = clip_to_cell(pts, c, x, maybe)
                    if part and abs(area(part)) > least_area:
                        out.append((block, x, "boundary", abs(area(part))))
            cols = list(zip(*out)) if out else [[]] * 4
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(cols, (pa.int64(), pa.int32(), pa.string(), pa.float64()))], names=["block_id", "center_id", "kind", "area"])

    return blocks.select("block_id", "ring").mapInArrow(run, "block_id long, center_id int, kind string, area double")


def dependees(inc: DataFrame, edges: DataFrame, max_hops: int = 200) -> DataFrame:
    """block_id, center_id, dependee_id, hops, binding for each boundary block and cell that it overlaps: the next block
    (least id) on a shortest path to an interior block within the blocks that overlap the cell.

    All cells' searches advance together, a job a hop; options without a path are absent.
    """
    both = edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).persist()
    nodes = inc.select("block_id", "center_id", "kind").persist()
    front = nodes.where("kind = 'interior'").select("block_id", "center_id")
    waiting, found = nodes.where("kind = 'boundary'").select("block_id", "center_id"), []
    for hop in range(1, max_hops + 1):
        step = front.join(both, front.block_id == both.src).select(F.col("dst").alias("block_id"), "center_id", F.col("src").alias("via"))
        new = waiting.join(step, ["block_id", "center_id"]).groupBy("block_id", "center_id").agg(F.min("via").alias("dependee_id")).withColumn("hops", F.lit(hop)).checkpoint()
        if new.isEmpty():
            break
        found.append(new)
        front = new.select("block_id", "center_id")
        waiting = waiting.join(front, ["block_id", "center_id"], "left_anti").checkpoint()
    else:
        raise CapExceeded(f"paths of more than {max_hops} hops: raise max_hops")
    if not found:
        return inc.sparkSession.createDataFrame([], "block_id long, center_id int, dependee_id long, hops int, binding boolean")
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return out.withColumn("binding", F.col("hops") > 1)


def ensure_checkpoints(spark: SparkSession) -> None:
    """checkpoint() needs a folder: the cluster's if it is named, else one of our own."""
    if not spark.conf.get("spark.checkpoint.dir", None) and not spark.sparkContext.getConf().get("spark.checkpoint.dir") and spark.sparkContext.getCheckpointDir() is None:
        import tempfile

        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="equipart-"))


def components(nodes: DataFrame, edges: DataFrame, max_rounds: int = 100) -> DataFrame:
    """node, root: least node reachable, by least labels of neighbours and pointer jumping; lineage is cut each round."""
    ensure_checkpoints(nodes.sparkSession)
    both = edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).persist()
    now = nodes.select("node", F.col("node").alias("root")).checkpoint()
    for _ in range(max_rounds):
        near = both.join(now.withColumnRenamed("node", "dst"), "dst").groupBy("src").agg(F.min("root").alias("r"))
        step = now.join(near, now.node == near.src, "left").select("node", F.least("root", F.coalesce("r", "root")).alias("root"))
        step = step.join(now.select("node", F.col("root").alias("old")), "node")
        jump = step.alias("s").join(now.select(F.col("node").alias("at"), F.col("root").alias("up")), F.col("s.root") == F.col("at")).select("s.node", F.least("s.root", "up").alias("root"), "s.old")
        new = jump.checkpoint()
        still = new.where("root <> old").isEmpty()
        now = new.drop("old")
        if still:
            return now
    raise CapExceeded(f"components did not settle in {max_rounds} rounds")


def district_components(plan: DataFrame, edges: DataFrame) -> DataFrame:
    """center_id and the number of its connected pieces."""
    p = plan.select("block_id", "center_id")
    inner = edges.join(p.withColumnRenamed("block_id", "src").withColumnRenamed("center_id", "a"), "src").join(p.withColumnRenamed("block_id", "dst").withColumnRenamed("center_id", "b"), "dst").where("a = b")
    comp = components(p.select(F.col("block_id").alias("node")), inner.select("src", "dst"))
    return p.join(comp, p.block_id == comp.node).groupBy("center_id").agg(F.count_distinct("root").alias("pieces"))
