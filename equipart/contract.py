"""Queries over the given tables, with the SQL that must give the same rows."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.nearest import lift_assign, power_assign, power_assign_join, power_assign_sql
from .functions.polygons import power_cell
from .model import SIDE, Centers, make_targets
from .operators import baselines, graph_metric, maps, metrics, phase_one, phase_two, planar
from .sources import workloads as W
from .streaming import monitor

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

FIVE = Centers.at([100_003, 300_007, 520_021, 760_013, 950_009], [900_001, 200_003, 500_009, 850_021, 150_001], weight=[0, -20_000_000_000, 15_000_000_000, -7_000_000_000, 3_000_000_000])
FIVE_FLAT = Centers.at(FIVE.x, FIVE.y)
THREE = Centers.at([250_007, 800_011, 500_029], [300_017, 350_003, 850_019], weight=[0, -9_000_000_000, 4_000_000_000])
TWO = Centers.at([200_003, 800_029], [330_017, 710_009], weight=[0, 5_000_000_000])


def query(name: str, sql: str | None = None):
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def _sql_centers(c: Centers) -> str:
    rows = ", ".join(f"({i}, {x}, {y}, {w})" for i, (x, y, w) in enumerate(zip(c.x, c.y, c.weight)))
    return f"(SELECT * FROM (VALUES {rows}) AS t(center_id, cx, cy, w))"


def _located(points: str, c: Centers) -> str:
    """DuckDB: each row of `points` (x, y and more) with the centre of least power value, least id on ties."""
    return f"""(SELECT p.*, (SELECT c.center_id FROM {_sql_centers(c)} c ORDER BY (p.x - c.cx) * (p.x - c.cx) + (p.y - c.cy) * (p.y - c.cy) - c.w, c.center_id LIMIT 1) AS center_id FROM {points} p)"""


def _ringed(spark: SparkSession, d: str, state: str, grid: int | None = None, brick: bool = False) -> DataFrame:
    g = grid or W.WORKLOADS[state].grid
    return maps.grid_rings(W.state_blocks(spark, d, state, g, brick), g, brick)


def _inhabited(spark: SparkSession, d: str, state: str, grid: int | None = None, brick: bool = False) -> DataFrame:
    """The blocks that hold a row of the state's table."""
    return _ringed(spark, d, state, grid, brick).where("pop > 0")


_runs: dict[tuple, phase_one.PhaseOneResult] = {}


def _phase_one(spark: SparkSession, d: str, state: str) -> tuple[DataFrame, phase_one.PhaseOneResult]:
    """Phase One on the state's block map, run once a session and folder; fewer groups where people are too few."""
    loc = W.state_blocks(spark, d, state).where("pop > 0").select(F.col("block_id").alias("loc_id"), "x", "y", "pop")
    key = (spark.sparkContext.applicationId, d, state)
    if key not in _runs:
        _runs[key] = phase_one.phase_one(loc, W.WORKLOADS[state].k)
    return loc, _runs[key]


def _one_row(spark: SparkSession, schema: str, *values) -> DataFrame:
    return spark.createDataFrame([values], schema)


# ---------------------------------------------------------------- the workloads
def _points(state, spark, d):
    return W.locations(W.residents(spark, d, state)).select("x", "y", "pop")


def _blocks(state, spark, d):
    return W.state_blocks(spark, d, state).select("block_id", "x", "y", "pop")


def _targets(state, spark, d):
    low, _ = make_targets(W.people(W.residents(spark, d, state)), W.WORKLOADS[state].k)
    return spark.createDataFrame([(i, int(t)) for i, t in enumerate(low)], "center_id int, target long")


def _certificate(state, spark, d):
    loc, r = _phase_one(spark, d, state)
    bad, gap = phase_one.certify(loc, r.assignment, r.centers)
    b = metrics.balance(r.assignment).first()
    split = metrics.split_blocks(r.assignment).first().split
    return _one_row(spark, "state string, k int, m long, least long, greatest long, violations long, gap long, few_splits int", state, len(r.centers), int(b.total), int(b.least), int(b.greatest), bad, gap, int(split < len(r.centers)))


def _centroidal(state, spark, d):
    loc, r = _phase_one(spark, d, state)
    f_best, c_best = phase_one.local_min_audit(loc, r)
    near = metrics.centroid_residual(r.assignment, loc, r.centers).agg(F.max(F.greatest("dx", "dy"))).first()[0]
    falls = all(a[1] > b[1] for a, b in zip(r.trace, r.trace[1:]))
    return _one_row(spark, "state string, assignment_optimal int, centers_optimal int, within_half int, cost_falls int, converged int", state, int(f_best), int(c_best), int(near <= 0.5), int(falls), int(r.converged))


def _cells(state, spark, d):
    _, r = _phase_one(spark, d, state)
    cells = [power_cell(r.centers, x) for x in range(len(r.centers))]
    total = sum(abs(_area(ring)) for ring, _ in cells)
    sides = metrics.mean_sides([n for _, n in cells])
    return _one_row(spark, "state string, convex int, under_six int, covers int", state, int(metrics.cells_convex([ring for ring, _ in cells])), int(sides < 6), int(abs(total / SIDE**2 - 1) < 1e-9))


def _area(ring):
    from .functions.polygons import area

    return area(ring) if ring else 0.0


_plans: dict[tuple, phase_two.PhaseTwoResult] = {}


def _phase_two(spark: SparkSession, d: str, state: str):
    """Blocks, their graph, Phase One and Phase Two, solved once a session and folder."""
    blocks = _ringed(spark, d, state).persist()
    _, r = _phase_one(spark, d, state)
    edges = maps.block_graph(blocks).persist()
    key = (spark.sparkContext.applicationId, d, state)
    if key not in _plans:
        _plans[key] = phase_two.phase_two(blocks, r, edges)
    return blocks, edges, r, _plans[key]


def _measures(state, spark, d):
    """What Phase Two costs: the greatest change, whether it is proved least, the growth of the dispersion."""
    blocks, _, r, two = _phase_two(spark, d, state)
    at = blocks.select("block_id", "x", "y", "pop")
    before = r.assignment.withColumnRenamed("loc_id", "block_id").join(at, "block_id")
    after = two.plan.join(at, "block_id").withColumn("units", F.col("pop"))
    found = metrics.max_discrepancy(r.assignment, after.select("center_id", "units")).first()[0]
    growth = metrics.dispersion_growth(before, after).first().growth
    return _one_row(spark, "state string, lam long, found long, optimal int, growth double", state, int(two.lam), int(found), int(two.optimal), float(growth))


def _summary(state, spark, d):
    blocks, edges, r, two = _phase_two(spark, d, state)
    plan = two.plan.join(blocks.select("block_id", "pop"), "block_id").persist()
    one = plan.agg(F.count(F.lit(1)).alias("n"), F.count_distinct("block_id").alias("u"), F.sum("pop").alias("m")).first()
    pieces = maps.district_components(two.plan, edges).where("pieces > 1").count()
    return _one_row(spark, "state string, blocks long, whole int, people long, disconnected long", state, int(one.u), int(one.n == one.u), int(one.m), pieces)


for _s in W.MAIN:
    _w, _p = W.WORKLOADS[_s], W.duck_points(_s)
    query(f"points_{_s}", f"SELECT x, y, count(*) AS pop FROM {_p} GROUP BY x, y")(partial(_points, _s))
    query(f"blocks_{_s}", f"SELECT block_id, x, y, pop FROM {W.duck_blocks(_s)}")(partial(_blocks, _s))
    query(f"targets_{_s}", f"SELECT CAST(c AS INTEGER) AS center_id, m // {_w.k} + CASE WHEN c < m % {_w.k} THEN 1 ELSE 0 END AS target FROM (SELECT count(*) AS m FROM {_w.table}), (SELECT unnest(range({_w.k})) AS c)")(partial(_targets, _s))
    query(f"phase_one_certificate_{_s}", f"SELECT '{_s}' AS state, {_w.k} AS k, m, m // {_w.k} AS least, (m + {_w.k - 1}) // {_w.k} AS greatest, CAST(0 AS BIGINT) AS violations, CAST(0 AS BIGINT) AS gap, 1 AS few_splits FROM (SELECT count(*) AS m FROM {_w.table})")(partial(_certificate, _s))
    query(f"phase_one_centroidal_{_s}", f"SELECT '{_s}' AS state, 1 AS assignment_optimal, 1 AS centers_optimal, 1 AS within_half, 1 AS cost_falls, 1 AS converged")(partial(_centroidal, _s))
    query(f"power_cells_{_s}", f"SELECT '{_s}' AS state, 1 AS convex, 1 AS under_six, 1 AS covers")(partial(_cells, _s))
    query(f"phase_two_summary_{_s}", f"SELECT '{_s}' AS state, CAST({_w.grid**2} AS BIGINT) AS blocks, 1 AS whole, count(*) AS people, CAST(0 AS BIGINT) AS disconnected FROM {_w.table}")(partial(_summary, _s))
    query(f"phase_two_measures_{_s}")(partial(_measures, _s))


# ---------------------------------------------------------------- assignments under given centres
_SUMS = "SELECT center_id, count(*) AS n, CAST(sum(x) AS BIGINT) AS sum_x, CAST(sum(y) AS BIGINT) AS sum_y FROM {} GROUP BY center_id"


def _center_sums(df: DataFrame) -> DataFrame:
    return df.groupBy("center_id").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("sum_x"), F.sum("y").alias("sum_y"))


@query("power_assign_orders", _SUMS.format(_located(W.duck_points("s36_orders"), FIVE)))
def power_assign_orders(spark, d):
    return _center_sums(power_assign(W.residents(spark, d, "s36_orders").select("x", "y"), FIVE))


@query("power_assign_sql_events", _SUMS.format(_located(W.duck_points("s27_events"), FIVE)))
def power_assign_sql_events(spark, d):
    return _center_sums(power_assign_sql(W.residents(spark, d, "s27_events"), FIVE))


@query("power_assign_join_customer", _SUMS.format(_located(f"(SELECT DISTINCT x, y FROM {W.duck_points('s18_customer')})", FIVE)))
def power_assign_join_customer(spark, d):
    return _center_sums(power_assign_join(W.locations(W.residents(spark, d, "s18_customer")).select("x", "y"), FIVE.frame(spark)))


@query("voronoi_assign_part", _SUMS.format(_located(W.duck_points("s27_part"), FIVE_FLAT)))
def voronoi_assign_part(spark, d):
    return _center_sums(power_assign(W.residents(spark, d, "s27_part").select("x", "y"), FIVE_FLAT))


@query("lift_matches_power", _SUMS.format(_located(W.duck_points("s53_lineitem"), FIVE)))
def lift_matches_power(spark, d):
    return _center_sums(lift_assign(W.residents(spark, d, "s53_lineitem"), FIVE))


@query("init_centers_table", f"SELECT CAST(row_number() OVER (ORDER BY x, y) - 1 AS INTEGER) AS center_id, x AS cx, y AS cy FROM (SELECT DISTINCT x, y FROM {W.duck_points('s18_customer')} ORDER BY x, y LIMIT 18)")
def init_centers_table(spark, d):
    rows = W.locations(W.residents(spark, d, "s18_customer")).orderBy("x", "y").limit(18).collect()
    c = phase_one.init_centers(None, len(rows), how="given", given=[(r.x, r.y) for r in rows])
    return c.frame(spark).select("center_id", "cx", "cy")


_CLASSES = """WITH c AS (SELECT * FROM {c}), b AS (SELECT block_id, x, y FROM {b}{some}),
 v AS (SELECT block_id, x + dx * {h} AS x, y + dy * {h} AS y, dx * 2 + dy AS corner FROM b, (VALUES (-1), (1)) AS a(dx), (VALUES (-1), (1)) AS e(dy)),
 g AS (SELECT block_id, corner, center_id, (x - cx) * (x - cx) + (y - cy) * (y - cy) - w AS v FROM v, c),
 t AS (SELECT block_id, corner, min(v) AS low, arg_min(center_id, v) AS best FROM g GROUP BY 1, 2),
 u AS (SELECT g.block_id, g.corner, t.best, count(*) AS ties FROM g JOIN t USING (block_id, corner) WHERE g.v = t.low GROUP BY 1, 2, 3),
 k AS (SELECT block_id, max(ties) = 1 AND min(best) = max(best) AS whole, min(best) AS best FROM u GROUP BY 1)"""


def _classes(state: str, grid: int, c: Centers, inhabited: bool = False) -> str:
    return _CLASSES.format(c=_sql_centers(c), b=W.duck_blocks(state, grid), h=SIDE // grid // 2, some=" WHERE pop > 0" if inhabited else "")


@query("classify_fixed_centers", _classes("s36_orders", 50, THREE, True) + " SELECT block_id, CASE WHEN whole THEN 'interior' ELSE 'boundary' END AS kind, CASE WHEN whole THEN best END AS center_id FROM k")
def classify_fixed_centers(spark, d):
    return maps.classify_blocks(_inhabited(spark, d, "s36_orders"), THREE)


def _meets(state: str, grid: int, c: Centers, inhabited: bool = False) -> str:
    """With two centres a block meets a cell in positive area iff some corner is strictly nearer to it."""
    return _classes(state, grid, c, inhabited) + """, m AS (SELECT a.block_id, a.center_id FROM g a JOIN g b ON a.block_id = b.block_id AND a.corner = b.corner AND a.center_id <> b.center_id GROUP BY 1, 2 HAVING max(b.v - a.v) > 0),
 inc AS (SELECT m.block_id, m.center_id, CASE WHEN whole THEN 'interior' ELSE 'boundary' END AS kind FROM m JOIN k USING (block_id) WHERE NOT whole OR m.center_id = best)"""


@query("incidence_fixed_centers", _meets("s36_orders", 50, TWO, True) + " SELECT block_id, center_id, kind FROM inc")
def incidence_fixed_centers(spark, d):
    return maps.incidence(_inhabited(spark, d, "s36_orders"), TWO).select("block_id", "center_id", "kind")


def _grid_edges(g: int) -> str:
    return f"""(SELECT b AS src, b + 1 AS dst FROM (SELECT unnest(range({g * g})) AS b) WHERE b % {g} < {g - 1} UNION ALL SELECT b, b + {g} FROM (SELECT unnest(range({g * g})) AS b) WHERE b < {g * (g - 1)})"""


_LIVED = f"(SELECT block_id FROM {W.duck_blocks('s27_events', 44)} WHERE pop > 0)"


@query("block_graph_grid", f"SELECT src, dst, CAST({SIDE // 44} AS DOUBLE) AS shared_len FROM {_grid_edges(44)} WHERE src IN {_LIVED} AND dst IN {_LIVED}")
def block_graph_grid(spark, d):
    return maps.block_graph(_inhabited(spark, d, "s27_events"))


_BRICK = f"""WITH pts AS (SELECT x, least(11, y // {SIDE // 12}) AS j FROM {W.duck_points('s2_supplier')}),
 b AS (SELECT DISTINCT j * 12 + least(11, greatest(0, x - CASE WHEN j % 2 = 1 THEN {SIDE // 24} ELSE 0 END) // {SIDE // 12}) AS n, n % 12 AS i, j FROM pts),
 s AS (SELECT n, i, j, i * {SIDE // 12} + CASE WHEN j % 2 = 1 AND i > 0 THEN {SIDE // 24} ELSE 0 END AS lo, (i + 1) * {SIDE // 12} + CASE WHEN j % 2 = 1 AND i < 11 THEN {SIDE // 24} ELSE 0 END AS hi FROM b)
 SELECT a.n AS src, c.n AS dst, CAST(CASE WHEN a.j = c.j THEN {SIDE // 12} ELSE least(a.hi, c.hi) - greatest(a.lo, c.lo) END AS DOUBLE) AS shared_len FROM s a JOIN s c ON (c.j = a.j AND c.i = a.i + 1) OR (c.j = a.j + 1 AND least(a.hi, c.hi) > greatest(a.lo, c.lo))"""


@query("block_graph_brick", _BRICK)
def block_graph_brick(spark, d):
    return maps.block_graph(_inhabited(spark, d, "s2_supplier", 12, brick=True))


_BOTH = f"(SELECT src, dst FROM {_grid_edges(12)} UNION ALL SELECT dst, src FROM {_grid_edges(12)})"
_HOPS = _meets("s2_supplier", 12, TWO).replace("WITH c AS", "WITH RECURSIVE c AS", 1) + f""", e AS (SELECT src, dst FROM {_BOTH}),
 bfs AS (SELECT block_id, center_id, 0 AS hops FROM inc WHERE kind = 'interior' UNION SELECT i.block_id, i.center_id, f.hops + 1 FROM bfs f JOIN e ON e.src = f.block_id JOIN inc i ON i.block_id = e.dst AND i.center_id = f.center_id AND i.kind = 'boundary' WHERE f.hops < 12),
 h AS (SELECT block_id, center_id, min(hops) AS hops FROM bfs GROUP BY 1, 2),
 dep AS (SELECT a.block_id, a.center_id, min(b.block_id) AS dependee_id, a.hops FROM h a JOIN e ON e.src = a.block_id JOIN h b ON b.block_id = e.dst AND b.center_id = a.center_id AND b.hops = a.hops - 1 WHERE a.hops > 0 GROUP BY 1, 2, 4)"""


@query("dependees_fixed", _HOPS + " SELECT block_id, center_id, dependee_id, hops, hops > 1 AS binding FROM dep")
def dependees_fixed(spark, d):
    maps.ensure_checkpoints(spark)
    blocks = _ringed(spark, d, "s2_supplier", 12)
    return maps.dependees(maps.incidence(blocks, TWO), maps.block_graph(blocks))


@query("ilp_size_fixed", _HOPS + ", o AS (SELECT count(*) AS n, count(DISTINCT block_id) AS b FROM inc WHERE kind = 'boundary'), r AS (SELECT count(*) AS n FROM dep WHERE hops > 1) SELECT o.b + r.n + 4 AS \"rows\", o.n AS binaries, o.n + 2 * r.n + 2 * (o.n + 2) AS nonzeros FROM o, r")
def ilp_size_fixed(spark, d):
    maps.ensure_checkpoints(spark)
    blocks = _ringed(spark, d, "s2_supplier", 12)
    inc, edges = maps.incidence(blocks, TWO), maps.block_graph(blocks)
    none = spark.createDataFrame([], "loc_id long, center_id int, units long")
    s = phase_two.build_model(inc, maps.dependees(inc, edges), blocks, none, 2).size()
    return _one_row(spark, "rows long, binaries long, nonzeros long", s["rows"], s["binaries"], s["nonzeros"])


_CHECKER = "(SELECT b AS block_id, CAST(((b % 12) // 3 + (b // 12) // 4) % 2 AS INTEGER) AS center_id FROM (SELECT unnest(range(144)) AS b))"


@query("components_plan", f"""WITH RECURSIVE p AS (SELECT * FROM {_CHECKER}), e AS (SELECT s.src, s.dst FROM {_BOTH} s JOIN p a ON a.block_id = s.src JOIN p b ON b.block_id = s.dst WHERE a.center_id = b.center_id),
 r AS (SELECT block_id AS a, block_id AS b FROM p UNION SELECT r.a, e.dst FROM r JOIN e ON e.src = r.b), root AS (SELECT a, min(b) AS root FROM r GROUP BY a)
 SELECT center_id, count(DISTINCT root) AS pieces FROM p JOIN root ON root.a = p.block_id GROUP BY 1""")
def components_plan(spark, d):
    blocks = _ringed(spark, d, "s2_supplier", 12)
    plan = blocks.select("block_id", F.expr("cast(((i div 3) + (j div 4)) % 2 as int)").alias("center_id"))
    return maps.district_components(plan, maps.block_graph(blocks))


# ---------------------------------------------------------------- the balanced step against closed forms
def _k2(points: str) -> str:
    """Two centres: in order of the difference of squared distances the first ceil(m / 2) go to centre 0."""
    a, b = (f"(x - {TWO.x[i]}) * (x - {TWO.x[i]}) + (y - {TWO.y[i]}) * (y - {TWO.y[i]})" for i in (0, 1))
    return f"""SELECT CAST(sum(CASE WHEN r <= (m + 1) // 2 THEN a ELSE b END) AS BIGINT) AS cost, (max(m) + 1) // 2 AS n0, max(m) // 2 AS n1
      FROM (SELECT {a} AS a, {b} AS b, row_number() OVER (ORDER BY {a} - ({b})) AS r, count(*) OVER () AS m FROM {points})"""


def _balanced_k2(state, spark, d):
    loc = W.locations(W.residents(spark, d, state))
    _, c, cost = phase_one.solve_balanced(loc, Centers.at(TWO.x, TWO.y))
    return _one_row(spark, "cost long, n0 long, n1 long", int(cost), int(c.target[0]), int(c.target[1]))


for _s in ("s2_supplier", "s18_customer", "s53_lineitem"):
    query(f"balanced_k2_{_s}", _k2(W.duck_points(_s)))(partial(_balanced_k2, _s))


def _collinear(state, spark, d):
    k = W.WORKLOADS[state].k
    c = Centers.at([(2 * i + 1) * SIDE // (2 * k) for i in range(k)], [SIDE // 2] * k)
    _, _, cost = phase_one.solve_balanced(W.locations(W.residents(spark, d, state)), c)
    return _one_row(spark, "cost long", int(cost))


for _s in ("s36_orders", "s27_events"):
    _k = W.WORKLOADS[_s].k
    query(f"balanced_collinear_{_s}", f"""SELECT CAST(sum((x - cx) * (x - cx) + (y - {SIDE // 2}) * (y - {SIDE // 2})) AS BIGINT) AS cost FROM (SELECT x, y, (2 * c + 1) * {SIDE} // {2 * _k} AS cx
      FROM (SELECT x, y, CASE WHEN r < (m % {_k}) * (m // {_k} + 1) THEN r // (m // {_k} + 1) ELSE m % {_k} + (r - (m % {_k}) * (m // {_k} + 1)) // (m // {_k}) END AS c
      FROM (SELECT x, y, row_number() OVER (ORDER BY x) - 1 AS r, count(*) OVER () AS m FROM {W.duck_points(_s)})))""")(partial(_collinear, _s))

_D0, _D1 = (f"(x - {TWO.x[i]}) * (x - {TWO.x[i]}) + (y - {TWO.y[i]}) * (y - {TWO.y[i]})" for i in (0, 1))


def _shares(state: str, grid: int) -> str:
    """Blocks with the units that go to centre 0 in the least-cost balanced assignment to two centres."""
    return f"""(SELECT *, least(pop, greatest(0, t0 - (s - pop))) AS u0 FROM (SELECT block_id, x, y, pop, {_D0} AS a, {_D1} AS b, sum(pop) OVER (ORDER BY {_D0} - ({_D1}), block_id) AS s, (sum(pop) OVER () + 1) // 2 AS t0 FROM {W.duck_blocks(state, grid)}))"""


@query("balanced_weighted_k2", f"SELECT CAST(sum(u0 * a + (pop - u0) * b) AS BIGINT) AS cost, CAST(count(*) FILTER (WHERE u0 > 0 AND u0 < pop) AS BIGINT) AS split FROM {_shares('s36_orders', 50)}")
def balanced_weighted_k2(spark, d):
    loc = W.state_blocks(spark, d, "s36_orders").withColumnRenamed("block_id", "loc_id")
    f, _, cost = phase_one.solve_balanced(loc, Centers.at(TWO.x, TWO.y))
    return _one_row(spark, "cost long, split long", int(cost), int(metrics.split_blocks(f).first().split))


@query("transport_round_k2", f"SELECT CAST(center_id AS INTEGER) AS center_id, CAST(sum(pop) AS BIGINT) AS n FROM (SELECT pop, CASE WHEN u0 >= pop - u0 THEN 0 ELSE 1 END AS center_id FROM {_shares('s36_orders', 50)} WHERE pop > 0) GROUP BY 1")
def transport_round_k2(spark, d):
    blocks = W.state_blocks(spark, d, "s36_orders")
    plan = baselines.transport_round(blocks, 2, max_iter=1, centers=Centers.at(TWO.x, TWO.y))
    return plan.join(blocks, "block_id").groupBy("center_id").agg(F.sum("pop").alias("n"))


def _line(state, k, spark, d):
    loc = W.locations(W.line(W.residents(spark, d, state)))
    r = phase_one.phase_one(loc, k)
    runs = r.assignment.join(loc, "loc_id").groupBy("center_id").agg(F.sum("units").alias("n"), F.sum(F.col("x") * F.col("units")).alias("sum_x"))
    from pyspark.sql import Window

    return runs.select(F.row_number().over(Window.orderBy(F.col("sum_x") / F.col("n"))).cast("long").alias("run"), "n", "sum_x")


for _s, _k in (("s27_part", 20), ("s36_orders", 30)):
    query(f"phase_one_line_{_s}", f"SELECT run, count(*) AS n, CAST(sum(x) AS BIGINT) AS sum_x FROM (SELECT x, ntile({_k}) OVER (ORDER BY x) AS run FROM {W.duck_points(_s)}) GROUP BY run")(partial(_line, _s, _k))


@query("phase_one_dims_embeddings", "SELECT CAST(c AS INTEGER) AS center_id, m // 10 + CASE WHEN c < m % 10 THEN 1 ELSE 0 END AS n FROM (SELECT count(*) AS m FROM embeddings), (SELECT unnest(range(10)) AS c)")
def phase_one_dims_embeddings(spark, d):
    points = W.read(spark, d, "embeddings").select(F.col("vec_id").alias("loc_id"), F.transform("embedding", lambda v: F.floor(v.cast("double") * 10_000 + 0.5).cast("long")).alias("coords"), F.lit(1).cast("long").alias("pop"))
    _, frame, _ = phase_one.phase_one_dims(points, 10)
    return frame.groupBy("center_id").agg(F.sum("units").alias("n"))


# ---------------------------------------------------------------- measures of existing plans
def _whole(spark, measured: DataFrame) -> DataFrame:
    """The dispersion as the SQL's BIGINT; one that no BIGINT holds keeps its 38 digits (the SQL's own cast fails there)."""
    found = measured.first()[0]
    kind = "long" if found is None or found < 1 << 63 else "decimal(38,0)"
    return _one_row(spark, "dispersion decimal(38,0)", found).select(F.col("dispersion").cast(kind).alias("dispersion"))


@query("dispersion_labels_embeddings", f"""WITH p AS (SELECT label, ((px - lx) * {SIDE}) // greatest(hx - lx, 1) AS x, ((py - ly) * {SIDE}) // greatest(hy - ly, 1) AS y, row_number() OVER () AS i FROM (SELECT label, {W.WORKLOADS['s7_embeddings'].duck_x} AS px, {W.WORKLOADS['s7_embeddings'].duck_y} AS py FROM embeddings),
 (SELECT min({W.WORKLOADS['s7_embeddings'].duck_x}) AS lx, max({W.WORKLOADS['s7_embeddings'].duck_x}) AS hx, min({W.WORKLOADS['s7_embeddings'].duck_y}) AS ly, max({W.WORKLOADS['s7_embeddings'].duck_y}) AS hy FROM embeddings))
 SELECT CAST(sum((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) AS BIGINT) AS dispersion FROM p a JOIN p b ON a.label = b.label AND a.i < b.i""")
def dispersion_labels_embeddings(spark, d):
    w = W.WORKLOADS["s7_embeddings"]
    points = W.fit_lattice(W.read(spark, d, "embeddings").selectExpr("label as center_id", f"{w.x} as px", f"{w.y} as py", "1L as units"))
    return _whole(spark, metrics.dispersion(points))


_CUSTOMERS = f"""(SELECT c_nationkey, c_mktsegment, ((px - lx) * {SIDE}) // greatest(hx - lx, 1) AS x, ((py - ly) * {SIDE}) // greatest(hy - ly, 1) AS y, row_number() OVER () AS i FROM (SELECT *, {W.WORKLOADS['s18_customer'].duck_x} AS px, {W.WORKLOADS['s18_customer'].duck_y} AS py FROM customer),
 (SELECT min({W.WORKLOADS['s18_customer'].duck_x}) AS lx, max({W.WORKLOADS['s18_customer'].duck_x}) AS hx, min({W.WORKLOADS['s18_customer'].duck_y}) AS ly, max({W.WORKLOADS['s18_customer'].duck_y}) AS hy FROM customer))"""


def _customers(spark, d):
    w = W.WORKLOADS["s18_customer"]
    return W.fit_lattice(W.read(spark, d, "customer").selectExpr("c_nationkey", "c_mktsegment", f"{w.x} as px", f"{w.y} as py", "1L as units"))


@query("dispersion_nation_customer", f"WITH p AS (SELECT * FROM {_CUSTOMERS}) SELECT CAST(sum((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) AS BIGINT) AS dispersion FROM p a JOIN p b ON a.c_nationkey = b.c_nationkey AND a.i < b.i")
def dispersion_nation_customer(spark, d):
    return _whole(spark, metrics.dispersion(_customers(spark, d), "c_nationkey"))


@query("balance_nation_customer", "WITH s AS (SELECT count(*) AS n FROM customer GROUP BY c_nationkey), t AS (SELECT count(*) AS groups, CAST(sum(n) AS BIGINT) AS total, min(n) AS least, max(n) AS greatest FROM s) SELECT groups, total, least, greatest, greatest - least AS spread, greatest - least <= CASE WHEN total % groups = 0 THEN 0 ELSE 1 END AS balanced, round(100.0 * (greatest - least) / least, 6) AS spread_pct, round(100.0 * greatest(greatest - total / groups, total / groups - least) / (total / groups), 6) AS deviation_pct FROM t")
def balance_nation_customer(spark, d):
    b = metrics.balance(W.read(spark, d, "customer"), "c_nationkey", None)
    return b.withColumn("spread_pct", F.round("spread_pct", 6)).withColumn("deviation_pct", F.round("deviation_pct", 6))


_HALF = f"CAST((y * 4) // {SIDE + 1} AS INTEGER)"


@query("unit_splits_nation", f"SELECT CAST(count(*) FILTER (WHERE d > 1) AS BIGINT) AS split_units, CAST(sum(d) AS BIGINT) AS pieces FROM (SELECT c_nationkey, count(DISTINCT {_HALF}) AS d FROM {_CUSTOMERS} GROUP BY 1)")
def unit_splits_nation(spark, d):
    plan = _customers(spark, d).withColumn("center_id", F.expr(f"cast((y * 4) div {SIDE + 1} as int)"))
    return metrics.unit_splits(plan, "c_nationkey")


@query("cube_scorecard", f"SELECT c_nationkey, c_mktsegment, count(*) AS n, count(DISTINCT {_HALF}) AS groups, CAST(grouping(c_nationkey, c_mktsegment) AS BIGINT) AS level FROM {_CUSTOMERS} GROUP BY CUBE (c_nationkey, c_mktsegment)")
def cube_scorecard(spark, d):
    plan = _customers(spark, d).withColumn("center_id", F.expr(f"cast((y * 4) div {SIDE + 1} as int)"))
    return metrics.scorecard(plan, "center_id", ["c_nationkey", "c_mktsegment"])


@query("churn_orders", f"SELECT CAST(count(*) AS BIGINT) AS blocks, CAST(sum(pop) AS BIGINT) AS people FROM {W.duck_blocks('s36_orders')} WHERE pop > 0 AND (i < 25) <> (i < 30)")
def churn_orders(spark, d):
    b = W.state_blocks(spark, d, "s36_orders").where("pop > 0")
    plan = lambda cut: b.select(F.col("block_id").alias("loc_id"), F.when(F.col("i") < cut, 0).otherwise(1).alias("center_id"), F.col("pop").alias("units"))
    return metrics.churn(plan(25), plan(30))


# ---------------------------------------------------------------- Phase Two optima on small maps
def _small_model(spark, d):
    maps.ensure_checkpoints(spark)
    blocks = _ringed(spark, d, "s2_supplier", 4)
    loc = blocks.withColumnRenamed("block_id", "loc_id")
    f, c, _ = phase_one.solve_balanced(loc, Centers.at(TWO.x, TWO.y))
    flat = Centers.at(TWO.x, TWO.y, c.target)
    return blocks, phase_two.build_model(maps.incidence(blocks, flat), None, blocks, f, 2), flat


_TINY = _meets("s2_supplier", 4, Centers.at(TWO.x, TWO.y)) + f""", f AS (SELECT block_id, pop, u0 FROM {_shares('s2_supplier', 4)}),
 bb AS (SELECT f.*, row_number() OVER (ORDER BY f.block_id) - 1 AS r FROM f WHERE block_id IN (SELECT block_id FROM inc WHERE kind = 'boundary')), n AS (SELECT count(*) AS n, sum(u0) AS base FROM bb),
 s AS (SELECT a, sum(CASE WHEN (a >> r) & 1 = 1 THEN pop ELSE 0 END) AS placed FROM (SELECT unnest(range(CAST(pow(2, (SELECT n FROM n)) AS BIGINT))) AS a), bb GROUP BY a)
 SELECT CAST(min(abs(placed - base)) AS BIGINT) AS lam FROM s, n"""


@query("phase_two_tiny_optimum", _TINY)
def phase_two_tiny_optimum(spark, d):
    """Blocks on the plain border of two centres; the exact search against enumeration."""
    _, m, _ = _small_model(spark, d)
    lam, _, done = phase_two.solve_bnb(m)
    return _one_row(spark, "lam long", int(lam if done else -1))


@query("phase_two_dp_tiny", _TINY)
def phase_two_dp_tiny(spark, d):
    blocks, m, flat = _small_model(spark, d)
    return _one_row(spark, "lam long", int(planar.min_lambda(planar.structure(flat, m, blocks), m)[0]))


@query("phase_two_dp_spark_tiny", _TINY)
def phase_two_dp_spark_tiny(spark, d):
    blocks, m, flat = _small_model(spark, d)
    return _one_row(spark, "lam long", int(planar.min_lambda_spark(spark, planar.structure(flat, m, blocks), m)))


# ---------------------------------------------------------------- comparators
@query("voronoi_step_customer", _SUMS.format(_located(W.duck_points("s18_customer"), Centers.at(THREE.x, THREE.y))))
def voronoi_step_customer(spark, d):
    loc = W.locations(W.residents(spark, d, "s18_customer"))
    located = power_assign(loc, Centers.at(THREE.x, THREE.y))
    sums = baselines._sums(located)
    return spark.createDataFrame([(c, n, x, y) for c, (x, y, n) in sums.items()], "center_id int, n long, sum_x long, sum_y long")


@query("swap_step_supplier", f"""WITH p AS (SELECT *, (row_number() OVER (ORDER BY x, y) - 1) % 2 AS c, {_D0} AS a, {_D1} AS b FROM (SELECT DISTINCT x, y FROM {W.duck_points('s2_supplier')}))
 SELECT CAST(least(0, min(b - a) FILTER (WHERE c = 0) + min(a - b) FILTER (WHERE c = 1)) AS BIGINT) AS gain FROM p""")
def swap_step_supplier(spark, d):
    rows = W.residents(spark, d, "s2_supplier").select("x", "y").distinct().orderBy("x", "y").collect()
    x, y, cell = [r.x for r in rows], [r.y for r in rows], [i % 2 for i in range(len(rows))]
    import numpy as np

    cost = baselines.flow.squared_distances(np.array(x), np.array(y), TWO.x, TWO.y)
    before = int(cost[np.arange(len(x)), cell].sum())
    _, after = baselines.swap_exchange(x, y, TWO.x, TWO.y, cell, max_rounds=1)
    return _one_row(spark, "gain long", after - before)


def _comparison(state, spark, d):
    w = W.WORKLOADS[state]
    return baselines.comparison(_ringed(spark, d, state), w.k).withColumn("state", F.lit(state))


for _s in ("s2_supplier", "s7_embeddings", "s18_customer"):
    query(f"comparison_{_s}")(partial(_comparison, _s))


@query("compare_step1_customer")
def compare_step1_customer(spark, d):
    loc = W.locations(W.residents(spark, d, "s18_customer"))
    return baselines.compare_step1(loc, phase_one.init_centers(loc, 6)).drop("seconds")


@query("unit_level_tradeoff")
def unit_level_tradeoff(spark, d):
    b = W.state_blocks(spark, d, "s18_customer").withColumn("unit_id", F.expr("(j div 4) * 8 + (i div 4)"))
    return baselines.unit_level_sweep(b, "unit_id", 6)


@query("rpi_embeddings")
def rpi_embeddings(spark, d):
    loc = W.locations(W.residents(spark, d, "s7_embeddings"))
    _, least = baselines.dispersion_search(loc, 7)
    w = W.WORKLOADS["s7_embeddings"]
    plan = W.fit_lattice(W.read(spark, d, "embeddings").selectExpr("label % 7 as center_id", f"{w.x} as px", f"{w.y} as py", "1L as units"))
    return metrics.relative_proximity(metrics.dispersion(plan), _one_row(spark, "dispersion string", str(least)).select(F.col("dispersion").cast("decimal(38,0)")))


@query("approx_balanced_part")
def approx_balanced_part(spark, d):
    f, _ = baselines.approx_balanced(W.locations(W.residents(spark, d, "s27_part")), 9, iterations=2)
    return metrics.balance(f)


# ---------------------------------------------------------------- the graph metric
_SUPPLY = "(SELECT l_partkey * 2 AS u, l_suppkey * 2 + 1 AS v, CAST(min(l_quantity) AS BIGINT) AS len FROM lineitem GROUP BY 1, 2)"


@query("graph_distances_supply")
def graph_distances_supply(spark, d):
    e = W.read(spark, d, "lineitem").groupBy((F.col("l_partkey") * 2).alias("u"), (F.col("l_suppkey") * 2 + 1).alias("v")).agg(F.min("l_quantity").alias("q"))
    edges = graph_metric.with_lengths(e, F.col("q"))
    heads = edges.select(F.col("v").alias("node")).distinct().orderBy("node").limit(3).collect()
    centers = spark.createDataFrame([(r.node, i) for i, r in enumerate(heads)], "node long, center_id int")
    return graph_metric.graph_distances(edges, centers)


_BALANCES = "(SELECT c_nationkey AS center_id, CAST(c_nationkey AS BIGINT) * 100 + 50 + CAST(floor(c_acctbal / 1000) AS BIGINT) AS node, CAST(abs(floor(c_acctbal / 1000)) AS BIGINT) + 1 AS len, count(*) AS units FROM customer GROUP BY ALL)"


@query("graph_best_vertex", f"""WITH p AS {_BALANCES}, q AS (SELECT center_id, a.node, CAST(sum(CASE WHEN a.node = b.node THEN 0 ELSE (a.len + b.len) * (a.len + b.len) * b.units END) AS BIGINT) AS cost FROM p a JOIN p b USING (center_id) GROUP BY 1, 2)
 SELECT center_id, node, cost FROM q QUALIFY row_number() OVER (PARTITION BY center_id ORDER BY cost, node) = 1""")
def graph_best_vertex(spark, d):
    """A star a nation: its customers live at the ends, one for each thousand of the balance, as far from the middle as that is from 0."""
    thousand = F.floor(F.col("c_acctbal") / 1000).cast("long")
    hub = F.col("c_nationkey").cast("long") * 100
    rows = W.read(spark, d, "customer").groupBy(F.col("c_nationkey").cast("int").alias("center_id"), hub.alias("u"), (hub + 50 + thousand).alias("node"), (F.abs(thousand) + 1).alias("len")).agg(F.count(F.lit(1)).alias("units"))
    edges = graph_metric.with_lengths(rows.select("u", F.col("node").alias("v"), "len"), F.col("len"))
    return graph_metric.best_vertex(rows.select("node", "center_id", "units"), edges).withColumn("cost", F.col("cost").cast("long"))


@query("graph_phase_one_supply", "SELECT CAST(c AS INTEGER) AS center_id, m // 4 + CASE WHEN c < m % 4 THEN 1 ELSE 0 END AS n FROM (SELECT count(*) AS m FROM lineitem), (SELECT unnest(range(4)) AS c)")
def graph_phase_one_supply(spark, d):
    lines = W.read(spark, d, "lineitem")
    e = lines.groupBy((F.col("l_partkey") * 2).alias("u"), (F.col("l_suppkey") * 2 + 1).alias("v")).agg(F.min("l_quantity").alias("q"))
    people = lines.groupBy((F.col("l_suppkey") * 2 + 1).alias("node")).agg(F.count(F.lit(1)).alias("pop"))
    r = graph_metric.phase_one_graph(graph_metric.with_lengths(e, F.col("q")), people, 4)
    return r.assignment.groupBy("center_id").agg(F.sum("units").alias("n"))


# ---------------------------------------------------------------- time
@query("asof_plan", "SELECT CAST(plan_id AS BIGINT) AS plan_id, count(*) AS n FROM (SELECT event_id, CAST(ts AS TIMESTAMP) AS ts FROM events) e ASOF LEFT JOIN (SELECT i AS plan_id, lo + (hi - lo) * i / 7 AS since FROM (SELECT min(ts) AS lo, max(ts) AS hi FROM (SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS ts FROM events)), (SELECT unnest(range(1, 6)) AS i)) p ON e.ts >= p.since GROUP BY 1")
def asof_plan(spark, d):
    e = W.read(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    ends = e.agg(F.unix_micros(F.date_trunc("day", F.min("ts"))).alias("lo"), F.unix_micros(F.date_trunc("day", F.max("ts"))).alias("hi"))
    plans = ends.withColumn("plan_id", F.explode(F.sequence(F.lit(1), F.lit(5)))).select("plan_id", F.timestamp_micros(F.expr("lo + (hi - lo) * plan_id div 7")).alias("since"))
    return monitor.plan_in_force(e, plans).groupBy("plan_id").agg(F.count(F.lit(1)).alias("n"))


@query("stream_windows_batch_parity", "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, CAST(user_id % 5 AS INTEGER) AS center_id, count(*) AS n FROM events GROUP BY 1, 2")
def stream_windows_batch_parity(spark, d):
    """Daily counts by a stream run over all that is there; the same as a batch."""
    schema = W.read(spark, d, "events").schema
    e = spark.readStream.schema(schema).parquet(f"{d}/events*.parquet").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("center_id", (F.col("user_id") % 5).cast("int"))
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir") or tempfile.mkdtemp()
    out = monitor.run_to_table(monitor.window_counts(e), f"w_{uuid.uuid4().hex}", f"{base}/stream-{uuid.uuid4().hex}", "complete")
    return out.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "center_id", "n")


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Both phases on the smallest state: block, district, people."""
    blocks = _ringed(spark, d, "s2_supplier")
    r = phase_two.district(blocks, W.WORKLOADS["s2_supplier"].k)
    return r.phase_two.plan.join(blocks.select("block_id", "x", "y", "pop"), "block_id").select("block_id", "center_id", "x", "y", "pop")
