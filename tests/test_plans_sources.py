"""Pruned plans against the full ones; readers, sinks and the data source."""

import json

import numpy as np
import pytest
from pyspark.sql import functions as F

from equipart.functions.nearest import power_assign
from equipart.functions.polygons import power_cell
from equipart.model import SIDE, BadInput, Centers
from equipart.operators import graph_metric, maps, metrics, phase_one
from equipart.plans import candidates
from equipart.sources import files, tessellation
from equipart.sources import workloads as W

TABLES = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def centers():
    rng = np.random.default_rng(12)
    return Centers.at(rng.integers(0, SIDE, 40), rng.integers(0, SIDE, 40), weight=rng.integers(-(10**10), 0, 40))


@pytest.fixture(scope="module")
def points(spark):
    return W.synthetic_residents(spark, 5000).select("resident_id", "x", "y").persist()


def test_tiles_change_nothing(points, centers):
    full = sorted(map(tuple, power_assign(points, centers).drop("margin").collect()))
    assert sorted(map(tuple, candidates.power_assign_tiled(points, centers, 16).collect())) == full
    few = [len(c) for c in candidates.tile_candidates(centers, 32)]
    assert np.mean(few) < 10


def test_margins_outlast_small_moves(points, centers):
    near = Centers(centers.x + 300, centers.y - 200, centers.target, centers.weight + np.arange(40) * 1_000_000)
    located = power_assign(points, centers)
    want = sorted((r.resident_id, r.center_id) for r in power_assign(points, near).collect())
    got = candidates.reassign(located, centers, near)
    assert sorted((r.resident_id, r.center_id) for r in got.collect()) == want
    assert located.where(F.col("margin") > candidates.greatest_change(centers, near)).count() > 2500


def test_prefix_sums(spark):
    rows = [(i * 7919 % 1000, i % 13) for i in range(1000)]
    got = {r.k: r.running for r in candidates.prefix_sums(spark.createDataFrame(rows, "k long, v long"), ["k"], "v").collect()}
    total, want = 0, {}
    for k, v in sorted(rows):
        total += v
        want[k] = total
    assert got == want


def test_data_source(spark):
    spark.dataSource.register(tessellation.TessellationSource)
    for kind in ("grid", "brick"):
        got = spark.read.format("tessellation").option("grid", 8).option("kind", kind).load()
        base = spark.range(64).selectExpr("id AS block_id", "id % 8 AS i", "id div 8 AS j")
        want = maps.grid_rings(base, 8, brick=kind == "brick")
        assert sorted(map(str, got.select("block_id", "ring").collect())) == sorted(map(str, want.select("block_id", "ring").collect()))


def test_files(spark, tmp_path):
    rows = spark.createDataFrame([(1, 2, 3, 4), (2, 5, 6, 0)], files.POINTS)
    for kind in ("parquet", "orc", "json", "csv"):
        rows.write.format(kind).option("header", "true").save(str(tmp_path / kind))
        assert sorted(map(tuple, files.read_points(spark, str(tmp_path / kind), kind).collect())) == [(1, 2, 3, 4), (2, 5, 6, 0)]
    (tmp_path / "bad.json").write_text('{"loc_id": 1, "x": 1, "y": 1, "pop": 1}\n{"loc_id": "z"\n')
    assert files.read_points(spark, str(tmp_path / "bad.json"), "json", "drop").count() == 1
    assert files.read_points(spark, str(tmp_path / "bad.json"), "json", "keep").cache().where("_corrupt_record is not null").count() == 1
    wkt = spark.createDataFrame([("POLYGON((0 0, 4 0, 4 4, 0 0))",), ("MULTIPOLYGON(((0 0, 1 0, 1 1, 0 0)), ((5 5, 6 5, 6 6, 5 5)))",)], "wkt string").withColumn("pop", F.lit(9).cast("long"))
    got = files.multipart(files.rings_from_wkt(wkt)).collect()
    assert [(p.x, p.y) for p in got[0].ring] == [(0, 0), (4, 0), (4, 4)] and (got[0]["pop"], got[1]["pop"]) == (9, 0)
    assert files.with_lattice(files.rings_from_wkt(wkt), 600).first().ring[1].x == 600  # the rings read span 0 to 4
    geo = spark.createDataFrame([('{"type": "Polygon", "coordinates": [[[0, 0], [2, 0], [2, 2], [0, 0]]]}',)], "geometry string")
    assert len(files.rings_from_geojson(geo).first().ring) == 3
    with pytest.raises(BadInput):
        files.multipart(wkt, "other")


def test_sinks(spark, centers, tmp_path):
    plan = spark.createDataFrame([(1, 0, "a"), (2, 1, "b")], "block_id long, center_id int, state string")
    files.write_plan(plan, str(tmp_path / "plan"))
    files.write_plan(spark.createDataFrame([(3, 2, "a")], plan.schema), str(tmp_path / "plan"))
    assert sorted(r.block_id for r in spark.read.parquet(str(tmp_path / "plan")).collect()) == [2, 3]
    files.write_text(spark, "Minimize\n obj: lam\nEnd", str(tmp_path / "lp"))
    assert spark.read.text(str(tmp_path / "lp")).count() == 3
    rings = [power_cell(centers, x)[0] for x in range(len(centers))]
    assert len(json.loads(files.cells_geojson(centers, rings))["features"]) == sum(bool(r) for r in rings)
    assert files.cells_svg(rings).count("<polygon") == sum(bool(r) for r in rings)


def test_further_workloads(spark):
    ragged = W.ragged_conversations(spark, TABLES)
    blocks = maps.grid_rings(ragged, 32)
    edges = maps.block_graph(blocks)
    assert blocks.count() == ragged.select("block_id").distinct().count() and edges.count() > 0
    loc = W.orders_blocks(spark, TABLES)
    r = phase_one.phase_one(loc, 8)
    assert r.converged and metrics.balance(r.assignment).first().balanced and phase_one.certify(loc.where("pop > 0"), r.assignment, r.centers) == (0, 0)
    grid = W.state_blocks(spark, TABLES, "s2_supplier", 6)
    lengths = W.graph_blocks(grid, maps.block_graph(maps.grid_rings(grid, 6)))
    g = graph_metric.phase_one_graph(lengths, grid.select(F.col("block_id").alias("node"), "pop"), 2)
    assert g.costs == sorted(g.costs, reverse=True)
    for s in ("pages_state", "documents_heavy"):
        r = phase_one.phase_one(W.locations(W.residents(spark, TABLES, s)), W.WORKLOADS[s].k)
        assert r.converged and metrics.balance(r.assignment).first().balanced
    assert phase_one.phase_one(W.locations(W.labelled_documents(spark, TABLES)), 3, init="spread").converged
    assert phase_one.phase_one(W.locations(W.labelled_documents(spark, TABLES)), 3, init="bbox", mode="free").converged
    assert phase_one.phase_one(W.locations(W.labelled_documents(spark, TABLES)), 3, restarts=2).converged
