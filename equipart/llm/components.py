"""Connected components of a link table, distributed: alternating large-star and small-star rounds.

Each round replaces links by links to smaller nodes until all point at their component's smallest node.
Every step is a grouped minimum (summed before the shuffle) and a join on a node, which Spark may split.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import drop_table, keep_table


def _print(e: DataFrame) -> tuple:
    return tuple(e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("u", "v"))).first())


#: Links up to which one task joins them (some 100 bytes each); more take the distributed rounds.
ONE_TASK = 1_000_000


def _union(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    up: dict = {}

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    kind = None
    for b in batches:
        kind = b.column(0).type
        for u, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            a, z = find(up.setdefault(u, u)), find(up.setdefault(v, v))
            if a != z:
                up[max(a, z)] = min(a, z)
    if up:
        nodes = list(up)
        yield pa.RecordBatch.from_arrays([pa.array(nodes, kind), pa.array([find(x) for x in nodes], kind)], names=["node", "root"])


def components(links: DataFrame, max_rounds: int = 50, one_task: int = ONE_TASK) -> DataFrame:
    """(node, root) for every node of `links` (u, v), of any ordered type; root is the smallest node reachable.

    Few links (a checked count) are joined by one task; any number by the rounds, with the same result."""
    pair = F.struct(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    e = keep_table(links.where("u <> v").select(pair.alias("p")).select("p.u", "p.v").distinct(), "links")
    seen = _print(e)
    if 0 < seen[0] <= one_task:
        kind = e.schema["u"].dataType.simpleString()
        return e.coalesce(1).mapInArrow(_union, f"node {kind}, root {kind}")
    for _ in range(max_rounds):
        if not seen[0]:
            break
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u and v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        hung = large.join(low, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        new = keep_table(hung.unionByName(low.select("u", F.col("m").alias("v"))).distinct(), "links")
        drop_table(e)
        e, before, seen = new, seen, _print(new)
        if seen == before:
            break
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = e.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct()
    return e.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(roots)
