"""Point sets and block maps laid over the given tables.

Positions are integer pre-images (days, seconds, cents, millionths) mapped to the lattice [0, SIDE] by the
table's own extremes: two scalar aggregates, then one projection that stays in generated code.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import SIDE, BadInput


@dataclass(frozen=True)
class Workload:
    """A state: its table, number of groups, grid side, and the two pre-images in Spark and in DuckDB."""

    table: str
    k: int
    grid: int
    x: str
    y: str
    duck_x: str
    duck_y: str


def _cents(c: str) -> str:
    return f"cast(floor({c} * 100 + 0.5) as bigint)"


_WORDS = r"cast(regexp_count(coalesce(text, ''), '\\S+') as bigint)"

WORKLOADS = {
    "s53_lineitem": Workload("lineitem", 53, 60, "cast(unix_date(cast(l_shipdate as date)) as bigint)", _cents("l_extendedprice"), "date_diff('day', DATE '1970-01-01', cast(l_shipdate as date))", _cents("l_extendedprice")),
    "s36_orders": Workload("orders", 36, 50, "cast(unix_date(cast(o_orderdate as date)) as bigint)", _cents("o_totalprice"), "date_diff('day', DATE '1970-01-01', cast(o_orderdate as date))", _cents("o_totalprice")),
    "s27_events": Workload("events", 27, 44, "cast(floor(unix_micros(cast(ts as timestamp)) / 1000000) as bigint)", _cents("value"), "cast(floor(epoch_us(ts) / 1000000) as bigint)", _cents("value")),
    "s27_part": Workload("part", 27, 40, "cast(p_size as bigint)", _cents("p_retailprice"), "cast(p_size as bigint)", _cents("p_retailprice")),
    "s18_customer": Workload("customer", 18, 32, "cast(c_nationkey as bigint)", _cents("c_acctbal"), "cast(c_nationkey as bigint)", _cents("c_acctbal")),
    "s7_embeddings": Workload("embeddings", 7, 24, "cast(floor(cast(embedding[0] as double) * 1000000 + 0.5) as bigint)", "cast(floor(cast(embedding[1] as double) * 1000000 + 0.5) as bigint)", "cast(floor(cast(embedding[1] as double) * 1000000 + 0.5) as bigint)", "cast(floor(cast(embedding[2] as double) * 1000000 + 0.5) as bigint)"),
    "s2_supplier": Workload("supplier", 2, 12, "cast(s_nationkey as bigint)", _cents("s_acctbal"), "cast(s_nationkey as bigint)", _cents("s_acctbal")),
    "pages_state": Workload("pages", 5, 24, "cast(length(url) as bigint)", "cast(length(html) as bigint)", "cast(length(url) as bigint)", "cast(length(html) as bigint)"),
    "documents_heavy": Workload("documents", 6, 24, "n_chars", _WORDS, "n_chars", "len(regexp_extract_all(coalesce(text, ''), '\\S+'))"),
}
MAIN = tuple(n for n in WORKLOADS if n[0] == "s" and n[1].isdigit())


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def fit_lattice(raw: DataFrame, columns: tuple[str, ...] = ("px", "py")) -> DataFrame:
    """`raw` with x and y (or the columns' names without their p): pre-images scaled to the lattice.

    One row of extremes is broadcast.  An axis of one value maps to 0.
    """
    ends = raw.agg(*[f(c).alias(f"{n}_{c}") for c in columns for n, f in (("lo", F.min), ("hi", F.max))])
    out = raw.crossJoin(F.broadcast(ends))
    for c in columns:
        out = out.withColumn(c[1:], F.expr(f"((`{c}` - `lo_{c}`) * {SIDE}L) div greatest(`hi_{c}` - `lo_{c}`, 1L)"))
    return out.drop(*columns, *[f"{n}_{c}" for c in columns for n in ("lo", "hi")])


def residents(spark: SparkSession, sf_dir: str, state: str) -> DataFrame:
    """(state, x, y) of every row of the state's table; rows without a position are refused by `locations`."""
    w = WORKLOADS[state]
    raw = read(spark, sf_dir, w.table).selectExpr(f"{w.x} as px", f"{w.y} as py")
    return fit_lattice(raw).select(F.lit(state).alias("state"), "x", "y")


def locations(points: DataFrame) -> DataFrame:
    """Distinct positions with their multiplicity, summed before the shuffle: the n rows that all methods work on."""
    if "pop" not in points.columns:
        points = points.withColumn("pop", F.lit(1).cast("long"))
    bad = points.where("x is null or y is null or pop is null or pop < 0").limit(1).count()
    if bad:
        raise BadInput("a position is null, or a population is null or negative")
    return points.groupBy("x", "y").agg(F.sum("pop").alias("pop")).select(F.xxhash64("x", "y").alias("loc_id"), "x", "y", "pop")


def people(points: DataFrame) -> int:
    """How many rows have a position; one without is refused, as by `locations`.  Counts of the files' footers don't tell."""
    n, bad = points.agg(F.count(F.lit(1)), F.count(F.when(F.col("x").isNull() | F.col("y").isNull(), 1))).first()
    if bad:
        raise BadInput("a position is null")
    return int(n)


def cell_of(axis: str, grid: int) -> Column:
    return F.expr(f"least({grid - 1}L, `{axis}` div {SIDE // grid}L)")


def blocks(points: DataFrame, grid: int, brick: bool = False) -> DataFrame:
    """All grid x grid rectangles, empty ones too: block_id, i, j, x, y (centre), pop; `brick` counts people by the
    bricks of `maps.grid_rings`, whose odd rows are shifted by half a block."""
    if SIDE % (2 * grid):
        raise BadInput(f"a grid side must divide {SIDE // 2}")
    spark, step = points.sparkSession, SIDE // grid
    row, column = cell_of("y", grid), cell_of("x", grid)
    if brick:
        column = F.when(row % 2 == 1, F.expr(f"least({grid - 1}L, greatest(0L, `x` - {step // 2}L) div {step}L)")).otherwise(column)
    counts = points.groupBy((row * grid + column).alias("block_id")).agg(F.count(F.lit(1)).alias("n"))
    every = spark.range(grid * grid).withColumnRenamed("id", "block_id").withColumn("i", F.col("block_id") % grid).withColumn("j", F.expr(f"block_id div {grid}"))
    return every.join(counts, "block_id", "left").select("block_id", "i", "j", (F.col("i") * step + step // 2).alias("x"), (F.col("j") * step + step // 2).alias("y"), F.coalesce("n", F.lit(0)).cast("long").alias("pop"))


def state_blocks(spark: SparkSession, sf_dir: str, state: str, grid: int | None = None, brick: bool = False) -> DataFrame:
    return blocks(residents(spark, sf_dir, state), grid or WORKLOADS[state].grid, brick)


def line(points: DataFrame) -> DataFrame:
    """The point set pressed onto one line."""
    return points.withColumn("y", F.lit(0).cast("long"))


def duck_points(state: str) -> str:
    """DuckDB SQL of (x, y) of every row of a state's table."""
    w = WORKLOADS[state]
    return f"""(SELECT ((px - lx) * {SIDE}) // greatest(hx - lx, 1) AS x, ((py - ly) * {SIDE}) // greatest(hy - ly, 1) AS y
      FROM (SELECT {w.duck_x} AS px, {w.duck_y} AS py FROM {w.table}),
           (SELECT min({w.duck_x}) AS lx, max({w.duck_x}) AS hx, min({w.duck_y}) AS ly, max({w.duck_y}) AS hy FROM {w.table}))"""


def duck_blocks(state: str, grid: int | None = None) -> str:
    """DuckDB SQL of the state's grid blocks."""
    g = grid or WORKLOADS[state].grid
    step = SIDE // g
    return f"""(SELECT block_id, block_id % {g} AS i, block_id // {g} AS j, (block_id % {g}) * {step} + {step // 2} AS x, (block_id // {g}) * {step} + {step // 2} AS y, coalesce(n, 0) AS pop
      FROM (SELECT unnest(range({g * g})) AS block_id) LEFT JOIN
           (SELECT least({g - 1}, y // {step}) * {g} + least({g - 1}, x // {step}) AS block_id, count(*) AS n FROM {duck_points(state)} GROUP BY 1) USING (block_id))"""


def synthetic_residents(spark: SparkSession, n: int, seed: int = 1) -> DataFrame:
    """n residents made from a hash of their number, never stored: for growth tests."""
    at = lambda salt: F.pmod(F.xxhash64(F.lit(seed), F.lit(salt), "id"), F.lit(SIDE + 1))
    return spark.range(n).select(F.col("id").alias("resident_id"), at(1).alias("x"), at(2).alias("y"))


def ragged_conversations(spark: SparkSession, sf_dir: str, width: int = 32) -> DataFrame:
    """A state that is not convex: the squares (conv_id mod width, turn, folded) that exist, with the length of their texts as people."""
    c = read(spark, sf_dir, "conversations")
    rows = c.groupBy((F.col("conv_id") % width).alias("i"), ((F.col("conv_id").cast("long") / width).cast("long") % 4 * 8 + F.col("turn") % 8).alias("j")).agg(F.sum(F.coalesce(F.length("text"), F.lit(0))).cast("long").alias("pop"))
    step = SIDE // width
    return rows.select((F.col("j") * width + F.col("i")).alias("block_id"), "i", "j", (F.col("i") * step + step // 2).alias("x"), (F.col("j") * step + step // 2).alias("y"), "pop")


def orders_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Locations with true, unequal people: an order at (date, price), as many as its lines."""
    lines = read(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("pop"))
    w = WORKLOADS["s36_orders"]
    raw = read(spark, sf_dir, "orders").selectExpr("o_orderkey", f"{w.x} as px", f"{w.y} as py")
    placed = fit_lattice(raw)
    return placed.join(lines, placed.o_orderkey == lines.l_orderkey, "left").select(F.col("o_orderkey").alias("loc_id"), "x", "y", F.coalesce("pop", F.lit(0)).cast("long").alias("pop"))


def graph_blocks(blocks: DataFrame, edges: DataFrame) -> DataFrame:
    """The block graph as a metric: (u, v, len), the length the rounded distance of the blocks' points."""
    a = blocks.select(F.col("block_id").alias("src"), F.col("x").alias("x1"), F.col("y").alias("y1"))
    b = blocks.select(F.col("block_id").alias("dst"), F.col("x").alias("x2"), F.col("y").alias("y2"))
    e = edges.join(a, "src").join(b, "dst")
    return e.select(F.col("src").alias("u"), F.col("dst").alias("v"), F.greatest(F.lit(1), F.round(F.hypot(F.col("x1") - F.col("x2"), F.col("y1") - F.col("y2")) / 1000)).cast("long").alias("len"))


def labelled_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The heavy-tailed state of good documents: positions by characters and words, people 1 each."""
    docs, labels = read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels").where("quality = 1").select("doc_id")
    return fit_lattice(docs.join(labels, "doc_id", "left_semi").selectExpr("n_chars as px", f"{_WORDS} as py"))
