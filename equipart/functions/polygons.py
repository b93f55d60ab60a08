"""Polygon kernels on rings of (x, y): area, centroid, clipping by half-planes, power cells, text formats."""

from __future__ import annotations

import re

import pandas as pd
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, StructField, StructType

from ..model import SIDE, Centers

Ring = list[tuple[float, float]]
BOX: Ring = [(0.0, 0.0), (float(SIDE), 0.0), (float(SIDE), float(SIDE)), (0.0, float(SIDE))]


def area(ring: Ring) -> float:
    """Signed: positive counter-clockwise."""
    return sum(a[0] * b[1] - b[0] * a[1] for a, b in zip(ring, ring[1:] + ring[:1])) / 2


def centroid(ring: Ring) -> tuple[float, float]:
    s = area(ring)
    if not s:
        return ring[0]
    x = sum((a[0] + b[0]) * (a[0] * b[1] - b[0] * a[1]) for a, b in zip(ring, ring[1:] + ring[:1]))
    y = sum((a[1] + b[1]) * (a[0] * b[1] - b[0] * a[1]) for a, b in zip(ring, ring[1:] + ring[:1]))
    return x / (6 * s), y / (6 * s)


def inside(x: float, y: float, ring: Ring) -> bool:
    hit = False
    for a, b in zip(ring, ring[1:] + ring[:1]):
        if (a[1] > y) != (b[1] > y) and x < (b[0] - a[0]) * (y - a[1]) / (b[1] - a[1]) + a[0]:
            hit = not hit
    return hit


def clip(ring: list, p: float, q: float, r: float, tag=None) -> list:
    """The part of `ring` where p x + q y <= r.  Points may carry the tag of the edge that follows them; a new edge gets `tag`."""
    out = []
    for a, b in zip(ring, ring[1:] + ring[:1]):
        va, vb = p * a[0] + q * a[1] - r, p * b[0] + q * b[1] - r
        if va <= 0:
            out.append(a)
        if va < 0 < vb or vb < 0 < va:
            t = va / (va - vb)
            out.append((a[0] + t * (b[0] - a[0]), a[1] + t * (b[1] - a[1]), tag if va < 0 else (a[2] if len(a) > 2 else None)))
        elif va == 0 < vb and out:
            out[-1] = (a[0], a[1], tag)
    return out


def _clean(ring: list, eps: float = 1e-6) -> list:
    out = [p for p, q in zip(ring, ring[1:] + ring[:1]) if abs(p[0] - q[0]) > eps or abs(p[1] - q[1]) > eps]
    return out if len(out) > 2 else []


def power_cell(c: Centers, x: int, outline: Ring = BOX) -> tuple[Ring, list[int]]:
    """Ring of cell x within a convex outline, and for each edge the neighbour across it (-1 outside)."""
    ring: list = [(*p[:2], -1) for p in outline]
    order = sorted((i for i in range(len(c)) if i != x), key=lambda i: (int(c.x[i] - c.x[x]) ** 2 + int(c.y[i] - c.y[x]) ** 2, i))
    for o in order:
        p, q = 2 * int(c.x[o] - c.x[x]), 2 * int(c.y[o] - c.y[x])
        r = int(c.x[o]) ** 2 + int(c.y[o]) ** 2 - int(c.x[x]) ** 2 - int(c.y[x]) ** 2 - int(c.weight[o]) + int(c.weight[x])
        if p == q == 0:
            if r < 0 or (r == 0 and o < x):
                return [], []
            continue
        ring = clip(ring, p, q, r, o)
        if not ring:
            return [], []
    ring = _clean(ring)
    return [(a[0], a[1]) for a in ring], [a[2] for a in ring]


def clip_to_cell(ring: Ring, c: Centers, x: int, others: list[int] | None = None) -> list:
    """The part of a ring (convex or not) inside cell x."""
    out = list(ring)
    for o in range(len(c)) if others is None else others:
        if o != x and out:
            p, q = 2 * int(c.x[o] - c.x[x]), 2 * int(c.y[o] - c.y[x])
            out = clip(out, p, q, int(c.x[o]) ** 2 + int(c.y[o]) ** 2 - int(c.x[x]) ** 2 - int(c.y[x]) ** 2 - int(c.weight[o]) + int(c.weight[x]))
    return out


def cut(ring: Ring, p: float, q: float, r: float) -> list[Ring]:
    """The parts of a simple ring, convex or not, where p x + q y <= r: one ring each.  Parts that touch only on the line are apart."""
    n, value = len(ring), [p * x + q * y - r for x, y in ring]
    if all(v <= 0 for v in value):
        return [list(ring)] if n else []
    enters = [i for i in range(n) if value[i] >= 0 > value[(i + 1) % n]]

    def crossing(i: int, j: int) -> tuple[float, float]:
        t = value[i] / (value[i] - value[j])
        return ring[i][0] + t * (ring[j][0] - ring[i][0]), ring[i][1] + t * (ring[j][1] - ring[i][1])

    chains, ends = [], []
    for i in enters:
        j = (i + 1) % n
        chain = [crossing(i, j)]
        while value[j] < 0:
            chain.append(ring[j])
            i, j = j, (j + 1) % n
        chain.append(crossing(i, j))
        along = lambda a: p * a[1] - q * a[0]
        ends += [(along(chain[0]), len(chains), 0), (along(chain[-1]), len(chains), 1)]
        chains.append(chain)
    # along the line the ring is entered and left in turn: each end goes on at the other end of its stretch
    ends.sort()
    follow = {}
    for a, b in zip(ends[::2], ends[1::2]):
        for out, back in ((a, b), (b, a)):
            if out[2] == 1:
                follow[out[1]] = back[1] if back[2] == 0 else out[1]
    out, left = [], set(range(len(chains)))
    while left:
        at, part = min(left), []
        while at in left:
            left.remove(at)
            part += chains[at]
            at = follow[at]
        out.append(part)
    return out


def district_rings(c: Centers, x: int, outline: Ring) -> list[Ring]:
    """The parts of cell x inside a simple outline that need not be convex; parts without area are left out."""
    rings = [list(outline)]
    for o in range(len(c)):
        if o == x:
            continue
        p, q = 2 * int(c.x[o] - c.x[x]), 2 * int(c.y[o] - c.y[x])
        r = int(c.x[o]) ** 2 + int(c.y[o]) ** 2 - int(c.x[x]) ** 2 - int(c.y[x]) ** 2 - int(c.weight[o]) + int(c.weight[x])
        if p == q == 0:
            if r < 0 or (r == 0 and o < x):
                return []
            continue
        rings = [part for ring in rings for part in cut(ring, p, q, r)]
    return [ring for ring in map(_clean, rings) if ring and abs(area(ring)) > 1e-6]


def is_convex(ring: Ring, eps: float = 1e-3) -> bool:
    turns = [(b[0] - a[0]) * (d[1] - b[1]) - (b[1] - a[1]) * (d[0] - b[0]) for a, b, d in zip(ring, ring[1:] + ring[:1], ring[2:] + ring[:2])]
    return all(t >= -eps for t in turns) or all(t <= eps for t in turns)


def to_wkt(ring: Ring) -> str:
    return "POLYGON((" + ", ".join(f"{x:g} {y:g}" for x, y in [*ring, *ring[:1]]) + "))"


def from_wkt(text: str) -> list[Ring]:
    """Rings of a POLYGON text; the closing point is dropped."""
    rings = re.findall(r"\(([^()]+)\)", text)
    return [[tuple(map(float, p.split()[:2])) for p in r.split(",")][:-1] for r in rings]


def to_geojson(ring: Ring, **properties) -> dict:
    return {"type": "Feature", "properties": properties, "geometry": {"type": "Polygon", "coordinates": [[list(p) for p in [*ring, *ring[:1]]]]}}


def to_svg(rings: list[Ring], size: int = 600) -> str:
    paths = "".join('<polygon fill="none" stroke="black" points="' + " ".join(f"{x * size / SIDE:.1f},{size - y * size / SIDE:.1f}" for x, y in r) + '"/>' for r in rings)
    return f'<svg xmlns="http://www.w3.org/2000/svg" width="{size}" height="{size}">{paths}</svg>'


@pandas_udf(DoubleType())
def polygon_area_udf(wkt: pd.Series) -> pd.Series:
    return wkt.map(lambda t: abs(area(from_wkt(t)[0])))


@pandas_udf(DoubleType())
def clip_area_udf(wkt: pd.Series, p: pd.Series, q: pd.Series, r: pd.Series) -> pd.Series:
    """Area of the part of each polygon where p x + q y <= r."""
    return pd.Series([abs(area(clip(from_wkt(t)[0], a, b, c))) for t, a, b, c in zip(wkt, p, q, r)])


@udtf(returnType=StructType([StructField("edge", IntegerType()), *(StructField(n, DoubleType()) for n in ("x1", "y1", "x2", "y2"))]))
class polygon_edges_udtf:  # noqa: N801
    """Edges of a polygon text, one row each."""

    def eval(self, wkt: str):
        n = 0
        for ring in from_wkt(wkt):
            for a, b in zip(ring, ring[1:] + ring[:1]):
                yield n, a[0], a[1], b[0], b[1]
                n += 1
