"""Worked cases, closed forms, certificates and invariants of the partition engine."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from equipart.functions import polygons
from equipart.functions.nearest import lift_assign, power_assign, power_assign_sql, register
from equipart import contract
from equipart.model import SIDE, BadInput, CapExceeded, Centers, InfeasibleTargets, make_targets, shift_weights
from equipart.operators import baselines, flow, graph_metric, maps, metrics, phase_one, phase_two, planar
from equipart.sources import workloads as W


def solve(points, pops, centers, lower, upper=None):
    p, c = np.array(points, np.int64), np.array(centers, np.int64)
    cost = flow.squared_distances(p[:, 0], p[:, 1], c[:, 0], c[:, 1])
    return flow.solve(cost, np.array(pops, np.int64), np.array(lower), np.array(lower if upper is None else upper)), cost


def locations(spark, rows):
    return spark.createDataFrame([(i, int(x), int(y), int(p)) for i, (x, y, p) in enumerate(rows)], "loc_id long, x long, y long, pop long")


def test_splitting_a_block():
    s, _ = solve([(0, 0), (10, 0), (20, 0)], [3, 4, 3], [(0, 0), (20, 0)], [5, 5])
    assert s.cost == 400 and sorted(zip(s.loc, s.cell, s.units)) == [(0, 0, 3), (1, 0, 2), (1, 1, 2), (2, 1, 3)]


def test_line_of_three_blocks(spark):
    r = phase_one.phase_one(locations(spark, [(0, 0, 3), (10, 0, 4), (20, 0, 3)]), 2, init="given", given=[(0, 0), (20, 0)])
    assert r.converged and r.trace[-1][1] == 240 and sorted(r.centers.x) == [4, 16]
    points = r.assignment.join(locations(spark, [(0, 0, 3), (10, 0, 4), (20, 0, 3)]), "loc_id")
    assert metrics.dispersion(points).first()[0] == 1200 == metrics.dispersion_by_pairs(points).first()[0]


def test_swap_search_sticks_where_flow_does_not():
    p, c = [(4, 0), (6, 8), (1, 2)], [(8, 3), (5, 3), (3, 7)]
    _, cost = baselines.swap_exchange(*zip(*p), *zip(*c), [1, 0, 2])
    assert cost == 68 and solve(p, [1, 1, 1], c, [1, 1, 1])[0].cost == 52


@pytest.mark.parametrize("seed", range(30))
def test_flow_against_enumeration(seed):
    rng = random.Random(seed)
    p = [(rng.randint(0, 12), rng.randint(0, 12)) for _ in range(7)]
    c = [(rng.randint(0, 12), rng.randint(0, 12)) for _ in range(3)]
    s, cost = solve(p, [1] * 7, c, [3, 2, 2])
    d = {a: sum(cost[i, x] for i, x in enumerate(a)) for a in itertools.product(range(3), repeat=7)}
    assert s.cost == min(v for a, v in d.items() if [a.count(x) for x in range(3)] == [3, 2, 2])
    free, _ = solve(p, [1] * 7, c, [2, 2, 2], [3, 3, 3])
    assert free.cost == min(v for a, v in d.items() if min(a.count(x) for x in range(3)) >= 2)
    value = cost - s.weight
    assert all(value[i, x] == value[i].min() for i, x in zip(s.loc, s.cell))


@pytest.mark.parametrize("seed", range(10))
def test_weighted_flow_is_certified_and_splits_little(seed):
    rng = np.random.default_rng(seed)
    p, pop, c = rng.integers(0, 9, (60, 2)), rng.integers(0, 12, 60), rng.integers(0, 9, (6, 2))
    lower, upper = make_targets(int(pop.sum()), 6)
    s, cost = solve(p, pop, c, lower)
    value = cost - s.weight
    assert all(value[i, x] == value[i].min() for i, x in zip(s.loc, s.cell))
    assert (np.bincount(s.cell, weights=s.units, minlength=6) == lower).all() and s.weight.max() == 0
    assert (np.bincount(s.loc) > 1).sum() <= 5
    z = value.min(1)
    assert s.cost == int((lower * s.weight).sum() + (z * pop).sum())


def test_ties_and_one_point(spark):
    r = phase_one.phase_one(locations(spark, [(5, 5, 7)]), 3)
    assert r.converged and r.trace[-1][1] == 0 and sorted(r.centers.target) == [2, 2, 3]


def test_targets_and_refusals(spark):
    assert list(make_targets(10, 3)[0]) == [4, 3, 3] and [list(v) for v in make_targets(10, 3, "free")] == [[3] * 3, [4] * 3]
    for k in (0, 4):
        with pytest.raises(InfeasibleTargets):
            make_targets(3, k)
    with pytest.raises(InfeasibleTargets):
        make_targets(3, 2, given=[1, 1])
    with pytest.raises(BadInput):
        W.locations(spark.createDataFrame([(1, None)], "x long, y long"))
    with pytest.raises(BadInput):
        W.locations(spark.createDataFrame([(1, 2, -1)], "x long, y long, pop long"))
    with pytest.raises(CapExceeded):
        flow.solve(np.zeros((10_000_000, 7), np.int8), np.ones(10_000_000), np.zeros(7), np.zeros(7))
    r = phase_one.phase_one(locations(spark, [(1, 1, 1), (5, 5, 1)]), 1)
    assert (r.centers.x[0], r.centers.y[0]) in {(3, 3)}


def test_unbalanced_nearest_centers(spark):
    loc = locations(spark, [(i % 3, i // 3, 1) for i in range(9)] + [(100, 0, 1)])
    f, c, costs = baselines.voronoi_iterate(loc, 2, centers=Centers.at([0, 100], [0, 0]))
    assert sorted(r.n for r in metrics.sizes(f).collect()) == [1, 9] and costs == sorted(costs, reverse=True)
    r = phase_one.phase_one(loc, 2, init="given", given=[(0, 0), (100, 0)])
    assert sorted(r.centers.target) == [5, 5]


@pytest.fixture(scope="module")
def customers(spark):
    return W.locations(W.residents(spark, "/root/testdata/sf0.01", "s18_customer")).persist()


def test_methods_agree_and_certify(spark, customers):
    c = phase_one.init_centers(customers, 5)
    costs = {}
    for method in ("flow", "band"):
        frame, now, costs[method] = phase_one.solve_balanced(customers, c, method)
        assert phase_one.certify(customers, frame, now) == (0, 0)
    assert costs["flow"] == costs["band"]
    frame, now, cost = phase_one.solve_balanced(customers, c)
    assert metrics.assignment_cost(customers, frame, now).first()[0] == cost
    # exchanging two people of different cells must break the certificate or leave the cost
    rows = frame.collect()
    a = next(r for r in rows if r.center_id == 0)
    b = next(r for r in rows if r.center_id == 3)
    worse = spark.createDataFrame([(r.loc_id, {0: 3, 3: 0}[r.center_id] if r in (a, b) else r.center_id, r.units) for r in rows], frame.schema)
    more = metrics.assignment_cost(customers, worse, now).first()[0]
    assert more >= cost and (phase_one.certify(customers, worse, now)[0] > 0) == (more > cost)


def test_augment_by_jobs(spark):
    rng = random.Random(4)
    loc = locations(spark, {(rng.randint(0, 30), rng.randint(0, 30)): 0 for _ in range(40)} and [(x, y, 1) for x, y in sorted({(rng.randint(0, 30), rng.randint(0, 30)) for _ in range(40)})])
    c = Centers.at([3, 10, 25], [3, 20, 8])
    frame, now, cost = phase_one.solve_balanced(loc, c, "augment")
    assert cost == phase_one.solve_balanced(loc, c)[2] and phase_one.certify(loc, frame, now) == (0, 0)


def test_weight_shift_lift_and_expression_twin(spark, customers):
    c = Centers.at([100_000, 500_000, 900_000], [200_000, 800_000, 400_000], weight=[0, -50_000_000_000, 9_000_000_000])
    point = customers.select("x", "y")
    want = sorted(map(tuple, power_assign(point, c).select("x", "y", "center_id").collect()))
    for other in (power_assign(point, shift_weights(c, 12345)), power_assign_sql(point, c), lift_assign(point, c)):
        assert sorted(map(tuple, other.select("x", "y", "center_id").collect())) == want
    assert np.allclose(c.height, shift_weights(c, 999).height)


def test_cells_tile_the_square():
    rng = np.random.default_rng(8)
    c = Centers.at(rng.integers(0, 1_056_000, 15), rng.integers(0, 1_056_000, 15), weight=rng.integers(-10**10, 0, 15))
    cells = [polygons.power_cell(c, x) for x in range(15)]
    assert abs(sum(abs(polygons.area(r)) for r, _ in cells if r) / 1_056_000**2 - 1) < 1e-9
    assert metrics.cells_convex([r for r, _ in cells]) and metrics.mean_sides([n for _, n in cells]) < 6
    for x, (ring, near) in enumerate(cells):
        assert all(x in cells[o][1] for o in near if o >= 0)
        if ring:
            px, py = polygons.centroid(ring)
            v = (c.x - px) ** 2 + (c.y - py) ** 2 - c.weight
            assert v.argmin() == x


@pytest.mark.parametrize("turn", [1, -1])
def test_cells_inside_an_outline_that_is_not_convex(turn):
    u = [(0.0, 0.0), (9.0, 0.0), (9.0, 9.0), (6.0, 9.0), (6.0, 3.0), (3.0, 3.0), (3.0, 9.0), (0.0, 9.0)][::turn]
    low, high = Centers.at([4, 4], [2, 10]), Centers.at([2, 8], [4, 4])
    assert [len(polygons.district_rings(low, x, u)) for x in (0, 1)] == [1, 2]  # the border y = 6 cuts both arms off
    assert sorted(abs(polygons.area(r)) for r in polygons.district_rings(low, 1, u)) == [9, 9]
    assert [len(polygons.district_rings(high, x, u)) for x in (0, 1)] == [1, 1]
    assert polygons.cut(u, 0.0, 1.0, -1.0) == [] and polygons.cut(u, 0.0, 1.0, 9.0) == [u]
    assert sorted(abs(polygons.area(r)) for r in polygons.cut(u, 0.0, -1.0, -3.0)) == [18, 18]  # along an edge of the outline


def test_cells_inside_random_outlines_tile_them():
    rng = np.random.default_rng(17)
    for _ in range(40):
        angles = np.sort(rng.uniform(0, 2 * np.pi, 14))
        far = rng.uniform(50, 500, 14)
        star = [(500 + float(f * np.cos(a)), 500 + float(f * np.sin(a))) for a, f in zip(angles, far)]
        c = Centers.at(rng.integers(0, 1000, 5), rng.integers(0, 1000, 5), weight=rng.integers(-10_000, 10_000, 5))
        rings = {x: polygons.district_rings(c, x, star) for x in range(5)}
        assert abs(sum(abs(polygons.area(r)) for v in rings.values() for r in v) - abs(polygons.area(star))) < 1e-3
        for px, py in rng.uniform(0, 1000, (60, 2)):
            own = int(((c.x - px) ** 2 + (c.y - py) ** 2 - c.weight).argmin())
            assert sum(polygons.inside(px, py, r) for r in rings[own]) == polygons.inside(px, py, star)


def test_dispersion_growth_against_pairs(spark):
    at = locations(spark, [(0, 0, 1), (4, 0, 1), (9, 3, 1), (2, 7, 1), (5, 5, 0)])
    one, two = (at.withColumn("center_id", F.element_at(F.array(*map(F.lit, g)), F.col("loc_id").cast("int") + 1)).withColumn("units", F.col("pop")) for g in ([0, 0, 1, 1, 0], [0, 1, 1, 0, 1]))
    row = metrics.dispersion_growth(one, two).first()
    pairs = [metrics.dispersion_by_pairs(v).first().dispersion for v in (one, two)]
    assert [row.dispersion_one, row.dispersion_two] == pairs and row.growth == float(pairs[1]) / float(pairs[0])
    assert metrics.dispersion_growth(one.where("loc_id = 0"), two).first().growth == 1.0


def test_searches_that_prove_nothing_depend_on_counts_alone():
    rng = random.Random(4)
    pop = {b: rng.randint(3, 40) for b in range(30)}
    m = model(pop, {b: [0, 1, 2] for b in pop}, {(b, b % 3): p for b, p in pop.items()}, {}, k=3)
    lam, g, done = phase_two.solve_bnb(m, nodes=5)
    assert (lam, g) == phase_two.solve_bnb(m, nodes=5)[:2] and m.valid(g) and done == (lam == 0)
    assert phase_two.solve_tree(m, sweeps=9) == phase_two.solve_tree(m, sweeps=9)


def model(pop, options, units, dep, k=2, hops=None):
    return phase_two.Model(k, pop, options, units, dep, hops or {})


def test_dependencies_forbid_the_cut_off_chain():
    pop, options = {1: 1, 2: 1, 3: 1}, {1: [0, 1], 2: [0, 1], 3: [0, 1]}
    m = model(pop, options, {(1, 0): 1, (2, 1): 1, (3, 0): 1}, {(3, 0): 2, (2, 0): 1})
    assert not m.valid({1: 0, 2: 1, 3: 0}) and m.valid({1: 0, 2: 0, 3: 0})
    lam, g, done = phase_two.solve_bnb(m)
    brute = min(max(map(abs, m.change(dict(zip((1, 2, 3), a))))) for a in itertools.product((0, 1), repeat=3) if m.valid(dict(zip((1, 2, 3), a))))
    assert done and lam == brute and m.valid(g)


@pytest.mark.parametrize("seed", range(15))
def test_exact_search_against_enumeration(seed):
    rng = random.Random(seed)
    blocks = range(8)
    pop = {b: rng.randint(0, 6) for b in blocks}
    options = {b: sorted(rng.sample(range(3), rng.choice([2, 2, 3]))) for b in blocks}
    units = {}
    for b in blocks:
        left = pop[b]
        for x in options[b][:-1]:
            units[b, x] = rng.randint(0, left)
            left -= units[b, x]
        units[b, options[b][-1]] = left
    dep = {(b, x): b - 1 for b in blocks for x in options[b] if b and x in options[b - 1] and rng.random() < 0.4}
    hops = {(b, x): b for b in blocks for x in options[b]}
    m = model(pop, options, units, dep, 3, hops)
    plans = [dict(zip(blocks, a)) for a in itertools.product(*options.values())]
    best = min(max(map(abs, m.change(g))) for g in plans if m.valid(g))
    lam, g, done = phase_two.solve_bnb(m)
    assert done and lam == best and m.valid(g)
    tree, h = phase_two.solve_tree(m, sweeps=200)
    assert tree >= best and m.valid(h) and tree == max(map(abs, m.change(h)))
    assert m.lp_text().startswith("Minimize") and len(m.triplets()) == m.size()["nonzeros"]


@pytest.fixture(scope="module")
def small_map(spark):
    rng = random.Random(2)
    blocks = spark.createDataFrame([(b, b % 8, b // 8, (b % 8) * 132_000 + 66_000, (b // 8) * 132_000 + 66_000, rng.randint(0, 5)) for b in range(64)], "block_id long, i long, j long, x long, y long, pop long")
    return maps.grid_rings(blocks, 8).persist()


@pytest.mark.parametrize("deps", [False, True])
def test_planar_program_against_exact_search(spark, small_map, deps):
    loc = small_map.withColumnRenamed("block_id", "loc_id")
    frame, c, _ = phase_one.solve_balanced(loc, Centers.at([200_003, 850_007, 500_009], [250_001, 300_007, 860_011]))
    maps.ensure_checkpoints(spark)
    inc = maps.incidence(small_map, c)
    d = maps.dependees(inc, maps.block_graph(small_map)) if deps else None
    m = phase_two.build_model(inc, d, small_map, frame, 3)
    s = planar.structure(c, m, small_map)
    assert s.dual_depth >= 1 and all(len(v) <= 2 * s.dual_depth for v in s.cut.values())
    lam, g = planar.min_lambda(s, m)
    exact, _, done = phase_two.solve_bnb(m, nodes=3_000_000)
    assert m.valid(g) and max(map(abs, m.change(g)), default=0) == lam
    assert lam <= exact and (not done or lam == exact)
    under = s.below()
    for u, p in s.parent.items():
        assert set(under[u]) < set(under[p])


@pytest.mark.parametrize("kind", ["grid", "brick", "merged"])
def test_two_phases_keep_blocks_whole_and_connected(spark, small_map, kind):
    blocks = {"grid": lambda: small_map, "brick": lambda: maps.grid_rings(small_map.drop("ring"), 8, brick=True), "merged": lambda: maps.merge_blocks(small_map.drop("ring"), 8)}[kind]()
    r = phase_two.district(blocks, 3)
    card = r.scorecard
    assert card["most_pieces"] == 1 and r.phase_two.plan.count() == blocks.count() == r.phase_two.plan.select("block_id").distinct().count()
    assert card["lam"] == metrics.max_discrepancy(r.phase_one.assignment, r.phase_two.plan.join(blocks, "block_id").select("center_id", F.col("pop").alias("units"))).first()[0]
    assert r.phase_two.model.valid({row.block_id: row.center_id for row in r.phase_two.plan.collect() if row.block_id in r.phase_two.model.options})


def test_disconnected_interior_is_bridged(spark):
    # a row of blocks: interior 1 and 5 of cell 0, joined only by the boundary blocks 2, 3, 4
    inc = spark.createDataFrame([(1, 0, "interior", 1.0), (2, 0, "boundary", 1.0), (2, 1, "boundary", 1.0), (3, 0, "boundary", 1.0), (3, 1, "boundary", 1.0), (4, 0, "boundary", 1.0), (4, 1, "boundary", 1.0), (5, 0, "interior", 1.0)], "block_id long, center_id int, kind string, area double")
    edges = spark.createDataFrame([(i, i + 1, 1.0) for i in range(1, 5)], "src long, dst long, shared_len double")
    maps.ensure_checkpoints(spark)
    assert phase_two.bridges(inc, edges) == {2: 0, 3: 0, 4: 0}


def test_unit_costs_prefer_whole_units():
    pop, options = {1: 1, 2: 1}, {1: [0, 1], 2: [0, 1]}
    m = model(pop, options, {(1, 0): 1, (2, 1): 1}, {})
    m.unit_of = {1: "u", 2: "u"}
    lam, g, _ = phase_two.solve_bnb(m, unit_cost=1)
    assert (lam, phase_two.split_pieces(g, m.unit_of)) == (0, 1)
    m.units = {(1, 0): 1, (2, 0): 1}
    lam, g, _ = phase_two.solve_bnb(m, unit_cost=1)
    assert (lam, phase_two.split_pieces(g, m.unit_of)) == (0, 0)


def test_graph_metric(spark):
    edges = graph_metric.with_lengths(spark.createDataFrame([(1, 2, 1), (2, 3, 3)], "u long, v long, q long"), F.col("q"))
    group = spark.createDataFrame([(n, 0, 1) for n in (1, 2, 3)], "node long, center_id int, units long")
    best = graph_metric.best_on_edge(group, edges).first()
    assert (best.u, best.v) == (2, 3) and abs(best.t - 2 / 3) < 1e-9 and abs(best.cost - 26 / 3) < 1e-9
    with pytest.raises(BadInput):
        graph_metric.with_lengths(spark.createDataFrame([(1, 2, 0)], "u long, v long, q long"), F.col("q"))
    path = spark.createDataFrame([(i, i + 1, 1) for i in range(9)], "u long, v long, len long")
    r = graph_metric.phase_one_graph(path, spark.createDataFrame([(i, 1) for i in range(10)], "node long, pop long"), 2)
    assert r.converged and r.costs == sorted(r.costs, reverse=True) and sorted(x.n for x in metrics.sizes(r.assignment).collect()) == [5, 5]


def test_graph_centres_inside_edges(spark):
    # two far clumps whose people sit at the ends of long edges: the best places are inside these
    ends = [(1, 2, 10), (2, 3, 100), (3, 4, 6), (4, 5, 3)]
    path = spark.createDataFrame(ends, "u long, v long, len long")
    pops = {1: 1, 2: 3, 3: 2, 4: 1, 5: 1}
    people = spark.createDataFrame(list(pops.items()), "node long, pop long")
    vertex = graph_metric.phase_one_graph(path, people, 2)
    inside = graph_metric.phase_one_graph(path, people, 2, on_edges=True)
    assert inside.converged and inside.costs == sorted(inside.costs, reverse=True) and inside.costs[-1] < vertex.costs[-1]
    # enumeration over all whole places of a line: 1-2 | 3-4-5
    at = {1: 0, 2: 10, 3: 110, 4: 116, 5: 119}
    least = sum(min(sum(pops[n] * (at[n] - t) ** 2 for n in g) for t in range(120)) for g in ((1, 2), (3, 4, 5)))
    assert inside.costs[-1] == least
    assert sorted(c[:2] if isinstance(c, tuple) else c for c in inside.centers) == [(1, 2), (3, 4)]
    # a cycle, where people reach a place both ways round
    ring = [(i, (i + 1) % 6, 4) for i in range(6)]
    own = spark.createDataFrame([(i, 0, 1) for i in range(6)], "node long, center_id int, units long")
    best = graph_metric.best_on_edge(own, spark.createDataFrame(ring, "u long, v long, len long"), whole=True).first()
    place = lambda i, t: sum(min(abs(4 * i + t - 4 * n), 24 - abs(4 * i + t - 4 * n)) ** 2 for n in range(6))
    assert best.cost == min(place(i, t) for i in range(6) for t in range(5))


def test_sql_functions(spark):
    register(spark)
    row = spark.sql("SELECT sq_dist(0, 0, 3, 4) AS d, power_value(0, 0, 3, 4, 5) AS p, nearest_center(1L, 1L, array(named_struct('id', 0, 'cx', 9L, 'cy', 9L, 'w', 0L), named_struct('id', 1, 'cx', 2L, 'cy', 2L, 'w', 0L))) AS c, polygon_area('POLYGON((0 0, 2 0, 2 2, 0 2, 0 0))') AS a").first()
    assert (row.d, row.p, row.c, row.a) == (25, 20, 1, 4.0)
    assert spark.sql("SELECT * FROM polygon_edges('POLYGON((0 0, 2 0, 2 2, 0 0))')").count() == 3


def test_dimension_free_alternation(spark):
    rng = np.random.default_rng(6)
    rows = [(i, [int(v) for v in rng.integers(0, 100, 5)], 1) for i in range(40)]
    _, frame, costs = phase_one.phase_one_dims(spark.createDataFrame(rows, "loc_id long, coords array<long>, pop long"), 4)
    assert costs == sorted(costs, reverse=True) and sorted(r.n for r in metrics.sizes(frame).collect()) == [10] * 4


def test_same_result_under_other_partitionings(spark, customers):
    out = set()
    for n in ("1", "7"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        r = phase_one.phase_one(customers, 4)
        out.add((tuple(r.centers.x), tuple(r.centers.y), r.trace[-1][1]))
    spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert len(out) == 1


def test_plans_stay_without_cross_products(spark):
    c = Centers.at([1, 2], [3, 4])
    points = spark.range(10).selectExpr("id AS x", "id AS y")  # a bare input: the plan shows this operator only
    plan = power_assign(points, c)._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and "Exchange" not in plan and "CartesianProduct" not in plan and "BatchEvalPython" not in plan
    scan = W.residents(spark, "/root/testdata/sf0.01", "s36_orders")._jdf.queryExecution().executedPlan().toString()
    assert "o_orderdate" in scan and "o_comment" not in scan


@pytest.mark.parametrize("mode", ["fixed", "free", "given"])
def test_band_keeps_the_bounds_of_its_mode(spark, mode):
    rng = np.random.default_rng(17)
    rows = [(i, int(x), int(y), 1) for i, (x, y) in enumerate(rng.integers(0, 2000, (200, 2)))]
    loc = spark.createDataFrame(rows, "loc_id long, x long, y long, pop long")
    c = Centers.at([200, 900, 1700], [300, 1500, 600])
    if mode == "given":
        c = Centers(c.x, c.y, np.array([20, 30, 150]), c.weight)
    want = phase_one.solve_balanced(loc, c, "flow", mode)
    got = phase_one.solve_balanced(loc, c, "band", mode)
    assert got[2] == want[2]
    if mode == "free":
        with pytest.raises(BadInput):
            phase_one.solve_balanced(spark.createDataFrame(rows[:199], loc.schema), c, "augment", mode)
    else:
        assert got[1].target.tolist() == want[1].target.tolist()


def test_balanced_step_against_all_assignments(spark):
    from itertools import product

    rng = np.random.default_rng(23)
    p, c = rng.integers(0, 100, (8, 2)), Centers.at([10, 50, 90], [20, 80, 40])
    loc = spark.createDataFrame([(i, int(x), int(y), 1) for i, (x, y) in enumerate(p)], "loc_id long, x long, y long, pop long")
    d = flow.squared_distances(p[:, 0], p[:, 1], c.x, c.y)
    best = min(sum(d[i, a] for i, a in enumerate(way)) for way in product(range(3), repeat=8) if sorted(map(way.count, range(3))) == [2, 3, 3] and way.count(0) == 3 and way.count(1) == 3)
    assert int(phase_one.solve_balanced(loc, c)[2]) == best


def test_graph_distances_and_hops_against_plain_search(spark):
    import heapq

    rng = np.random.default_rng(5)
    edges = [(int(a), int(b), int(w)) for a, b, w in zip(rng.integers(0, 40, 90), rng.integers(0, 40, 90), rng.integers(1, 20, 90)) if a != b]
    e = spark.createDataFrame(edges, "u long, v long, len long")
    got = {(r.node, r.center_id): r.dist for r in graph_metric.graph_distances(e, spark.createDataFrame([(0, 0), (7, 1)], "node long, center_id int")).collect()}
    want = {}
    for c, start in ((0, 0), (1, 7)):
        heap = [(0, start)]
        while heap:
            dist, n = heapq.heappop(heap)
            if (n, c) in want:
                continue
            want[n, c] = dist
            for a, b, w in edges:
                for x, y in ((a, b), (b, a)):
                    if x == n and (y, c) not in want:
                        heapq.heappush(heap, (dist + w, y))
    assert got == want
    all_of = spark.createDataFrame([(n, 0, 1) for n in range(40)], "node long, center_id int, units long")
    near = {r.node for r in graph_metric.within_hops(spark.createDataFrame([(0, 0)], "node long, center_id int"), all_of, e, 1).collect()}
    assert near == {0} | {b for a, b, _ in edges if a == 0} | {a for a, b, _ in edges if b == 0}
    with pytest.raises(CapExceeded):
        graph_metric.graph_distances(e, spark.createDataFrame([(0, 0)], "node long, center_id int"), max_rounds=1)


def test_components_of_large_ids_settle(spark):
    big = (1 << 62) + 12345
    nodes = spark.createDataFrame([(big + i,) for i in range(30)], "node long")
    edges = spark.createDataFrame([(big + i, big + i + 1) for i in range(29) if i != 10], "src long, dst long")
    got = {r.node: r.root for r in maps.components(nodes, edges).collect()}
    assert got == {big + i: big if i <= 10 else big + 11 for i in range(30)}


@pytest.mark.parametrize("pop", [1, 60])
def test_balanced_step_leaves_many_rows_in_spark(spark, monkeypatch, pop):
    """Beyond the driver's share the rows stay in Spark, whatever their people and however small the first band."""
    rng = np.random.default_rng(23)
    at = sorted({(int(x), int(y)) for x, y in rng.integers(0, 5000, (3000, 2))})
    loc = spark.createDataFrame([(i, x, y, pop) for i, (x, y) in enumerate(at)], "loc_id long, x long, y long, pop long")
    for c in (Centers.at([700, 4100], [900, 3900]), Centers.at([(2 * i + 1) * 500 for i in range(5)], [2500] * 5)):
        want = phase_one.solve_balanced(loc, c, "flow")
        with monkeypatch.context() as patch:
            patch.setattr(phase_one, "DRIVER_ROWS", 1000)
            patch.setattr(phase_one, "_gather", None)
            got = phase_one.solve_balanced(loc, c)
        narrow = phase_one.solve_balanced(loc, c, "band", start=100)
        for frame, now, cost in (got, narrow):
            assert cost == want[2] and now.target.tolist() == want[1].target.tolist()
            assert phase_one.certify(loc, frame, now) == (0, 0)


def test_planar_program_in_spark_finds_the_least_change(spark, small_map):
    """One sweep, however large the change; a cell that no block joins counts as well."""
    many = small_map.withColumn("pop", F.col("pop") * 61 + F.col("block_id") % 3).persist()
    frame, c, _ = phase_one.solve_balanced(many.withColumnRenamed("block_id", "loc_id"), Centers.at([200_003, 850_007], [250_001, 300_007]))
    m = phase_two.build_model(maps.incidence(many, c), None, many, frame, 2)
    s = planar.structure(c, m, many)
    lam = planar.min_lambda(s, m)[0]
    asked = []
    sweep = planar.sweep_spark
    planar.sweep_spark = lambda *a: asked.append(a[3]) or sweep(*a)
    try:
        assert planar.min_lambda_spark(spark, s, m) == lam and len(asked) == 1
    finally:
        planar.sweep_spark = sweep
    assert planar.decide_spark(spark, s, m, lam) and not (lam and planar.decide_spark(spark, s, m, lam - 1))


def test_dispersion_beyond_a_bigint(spark, tmp_path):
    rows = [(i, i % 2, 0.0 if i % 4 < 2 else 1000.0) for i in range(16_000)]
    spark.createDataFrame(rows, "c_custkey long, c_nationkey int, c_acctbal double").withColumn("c_mktsegment", F.lit("A")).write.parquet(f"{tmp_path}/customer.parquet")
    got = contract.QUERIES["dispersion_nation_customer"](spark, str(tmp_path)).first().dispersion
    assert int(got) == 2 * 4000 * 4000 * SIDE**2 > 1 << 63


def test_targets_count_positions_of_the_table(spark, tmp_path):
    rows = [(1, 2, 5.0), (2, 3, None)]
    spark.createDataFrame(rows, "s_suppkey long, s_nationkey int, s_acctbal double").write.parquet(f"{tmp_path}/supplier.parquet")
    with pytest.raises(BadInput):
        contract.QUERIES["targets_s2_supplier"](spark, str(tmp_path)).collect()


def test_block_graphs_follow_the_table(spark, tmp_path):
    """Three suppliers in the corners: bricks and their borders are those of the rows there are."""
    rows = [(1, 0, 0.0), (2, 24, 1000.0), (3, 1, 0.0)]
    spark.createDataFrame(rows, "s_suppkey long, s_nationkey int, s_acctbal double").write.parquet(f"{tmp_path}/supplier.parquet")
    assert contract.QUERIES["block_graph_brick"](spark, str(tmp_path)).count() == 0
    rows.append((4, 3, 0.0))
    spark.createDataFrame(rows, "s_suppkey long, s_nationkey int, s_acctbal double").write.parquet(f"{tmp_path}/more/supplier.parquet")
    assert [(r.src, r.dst) for r in contract.QUERIES["block_graph_brick"](spark, f"{tmp_path}/more").collect()] == [(0, 1)]


def test_graph_held_by_tasks_against_relaxation_in_spark(spark, monkeypatch):
    """The same centres and costs where every task holds the graph; pieces out of reach and nodes without edges too."""
    rng = random.Random(6)
    rows = [(u, rng.randrange(u), rng.randint(1, 50)) for u in range(1, 60)] + [(rng.randrange(60), rng.randrange(60), rng.randint(1, 50)) for _ in range(80)] + [(100, 101, 3), (101, 102, 4)]
    edges = spark.createDataFrame([r for r in rows if r[0] != r[1]], "u long, v long, len long").persist()
    graph = graph_metric.LocalGraph.gather(edges)
    want = {(r.center_id, r.node): r.dist for r in graph_metric.graph_distances(edges, spark.createDataFrame([(0, 0), (101, 101)], "node long, center_id int")).collect()}
    for c in (0, 101):
        assert {(c, int(n)): int(d) for n, d in zip(graph.ids, graph.distances(c)) if d >= 0} == {k: v for k, v in want.items() if k[0] == c}
    assert (graph.distances(7_000) < 0).all()
    people = spark.createDataFrame([(n, 1 + n % 3) for n in [*range(0, 60, 3), 100, 102, 500]], "node long, pop long")
    relax = graph_metric.graph_distances
    monkeypatch.setattr(graph_metric, "graph_distances", None)
    local = graph_metric.phase_one_graph(edges, people, 3)
    monkeypatch.setattr(graph_metric, "graph_distances", relax)
    monkeypatch.setattr(graph_metric.LocalGraph, "gather", classmethod(lambda *a: None))
    far = graph_metric.phase_one_graph(edges, people, 3, max_iter=3)
    assert local.costs[: len(far.costs)] == far.costs


def test_borders_are_narrowed_until_a_band_may_hold_their_rows(spark, monkeypatch):
    """Twenty columns of squares for twelve cells in a row: what lies between a square's middle and the border is far more than the band's cap."""
    from equipart.operators import scale

    monkeypatch.setattr(scale, "COARSE_SQUARES", 400)
    rng, k = np.random.default_rng(3), 12
    x, y = np.sort(rng.integers(0, SIDE, 20_000)), rng.integers(0, SIDE, 20_000)
    loc = spark.createDataFrame(list(zip(range(len(x)), x.tolist(), y.tolist(), [1] * len(x))), "loc_id long, x long, y long, pop long").repartition(4)
    c = Centers.at([(2 * i + 1) * SIDE // (2 * k) for i in range(k)], [SIDE // 2] * k)
    lower, _ = make_targets(len(x), k)
    at = np.repeat(np.arange(k), lower)
    got, after, cost = scale.band(loc, c, cap=40, start=40)
    assert cost == int(((x - c.x[at]) ** 2 + (y - c.y[at]) ** 2).sum()) and (after.target == lower).all()
    assert sorted((r.center_id, r.n) for r in got.groupBy("center_id").agg(F.sum("units").alias("n")).collect()) == list(enumerate(lower.tolist()))
    weights = scale.coarse(loc, c, lower, lower)
    assert not scale.narrow(loc, weights, lower, lower, 40)[1]


@pytest.mark.parametrize("seed", range(5))
def test_classes_of_equal_differences_solve_as_their_rows_do(seed):
    rng = np.random.default_rng(seed)
    x, y, pop = rng.integers(0, 9, 300), rng.integers(0, 1000, 300), rng.integers(0, 4, 300)
    c, k = np.array([1, 4, 5, 8]), 4
    cost = flow.squared_distances(x, y, c, np.full(k, 500))
    lower, upper = make_targets(int(pop.sum()), k, ("fixed", "free")[seed % 2])
    s, rows = flow.solve_classes(cost, pop, lower, upper), flow.solve(cost, pop, lower, upper)
    assert s.cost == rows.cost == int((cost[s.loc, s.cell] * s.units).sum()) and s.paths < 100
    assert (np.bincount(s.loc, weights=s.units, minlength=300) == pop).all() and len(s.loc) < (pop > 0).sum() + k
    size = np.bincount(s.cell, weights=s.units, minlength=k)
    assert (lower <= size).all() and (size <= upper).all()
    value = cost - s.weight
    assert all(value[i, j] == value[i].min() for i, j in zip(s.loc, s.cell))


@pytest.mark.parametrize("longest, kind", [(200, np.uint8), (300, np.uint16), (70_000, np.int32)])
def test_gathered_graph_takes_few_bytes_and_no_shuffle_of_arcs(spark, monkeypatch, longest, kind):
    """Edges repeat, in both directions and at other lengths; nodes are far apart, and one person lives at no edge."""
    rng = random.Random(longest)
    rows = [(rng.randrange(40) * 10**12, rng.randrange(40) * 10**12 + 1, rng.randint(1, longest)) for _ in range(150)]
    rows += [(v, u, rng.randint(1, longest)) for u, v, _ in rows[:20]] + [(7, 8, longest)]
    edges = spark.createDataFrame(rows, "u long, v long, len long").repartition(3)
    ends = sorted({n for u, v, _ in rows for n in (u, v)})
    people = spark.createDataFrame([(n, 1) for n in ends[::2]] + [(5, 1)], "node long, pop long")
    starts = spark.createDataFrame([(n, i) for i, n in enumerate(ends)], "node long, center_id int")
    want = {(r.node, ends[r.center_id]): r.dist for r in graph_metric.graph_distances(edges, starts).collect()}
    all_of = spark.createDataFrame([(0, n) for n in ends], "center_id int, node long").withColumn("units", F.lit(1))
    near = {n: {r.node for r in graph_metric.within_hops(spark.createDataFrame([(0, n)], "center_id int, node long"), all_of, edges, 2).collect()} for n in ends[:3]}
    with monkeypatch.context() as patch:
        patch.setattr(graph_metric, "STEP_ARCS", 7)
        for name in ("both_ways", "within_hops", "graph_distances"):
            patch.setattr(graph_metric, name, None)
        graph = graph_metric.LocalGraph.gather(edges)
        assert graph.ids.tolist() == ends and graph.head.dtype == np.int32 and graph.length.dtype == kind
        for n in ends:
            assert {(int(m), n): int(d) for m, d in zip(graph.ids, graph.distances(n)) if d >= 0} == {k: d for k, d in want.items() if k[1] == n}
        assert near == {n: set(graph.ids[graph.within(np.searchsorted(graph.ids, [n]), 2)].tolist()) for n in near}
        got = graph_metric.phase_one_graph(edges, people, 3)
    monkeypatch.setattr(graph_metric.LocalGraph, "gather", classmethod(lambda *a: None))
    assert graph_metric.phase_one_graph(edges, people, 3).costs == got.costs
