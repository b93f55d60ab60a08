"""Readers of users' files with fixed schemas, polygon formats, and sinks of results."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.polygons import Ring, to_geojson, to_svg
from ..model import BadInput, Centers

POINTS = "loc_id long, x long, y long, pop long"


def read_points(spark: SparkSession, path: str, kind: str = "parquet", bad: str = "fail", **options) -> DataFrame:
    """Points (loc_id, x, y, pop) from parquet, orc, csv or json.  A row that does not fit the schema stops the read
    ("fail"), is left out ("drop"), or stays with its text in _corrupt_record ("keep"; text formats)."""
    if kind in ("parquet", "orc"):
        return spark.read.schema(POINTS).format(kind).load(path)
    mode = {"fail": "FAILFAST", "drop": "DROPMALFORMED", "keep": "PERMISSIVE"}[bad]
    schema = POINTS + (", _corrupt_record string" if bad == "keep" else "")
    if kind == "csv":
        options.setdefault("header", "true")
    return spark.read.schema(schema).options(mode=mode, **options).format(kind).load(path)


def rings_from_wkt(df: DataFrame, column: str = "wkt") -> DataFrame:
    """`df` with `ring`, the outer ring of a POLYGON text in whole coordinates, by built-in functions; and `parts`,
    the number of its polygons (a MULTIPOLYGON has several)."""
    body = F.regexp_extract(F.col(column), r"\(\(+([^()]+)\)", 1)
    points = F.split(F.trim(body), r"\s*,\s*")
    pair = lambda p: F.struct(F.get(F.split(p, r"\s+"), F.lit(0)).cast("double").cast("long").alias("x"), F.get(F.split(p, r"\s+"), F.lit(1)).cast("double").cast("long").alias("y"))
    ring = F.transform(F.slice(points, 1, F.greatest(F.size(points) - 1, F.lit(0))), pair)
    return df.withColumn("ring", ring).withColumn("parts", F.regexp_count(F.col(column), F.lit(r"\(\(")))


def rings_from_geojson(df: DataFrame, column: str = "geometry") -> DataFrame:
    """`df` with `ring` from a GeoJSON Polygon text."""
    g = F.from_json(column, "type string, coordinates array<array<array<double>>>")
    outer = g["coordinates"][0]
    pair = lambda p: F.struct(p[0].cast("long").alias("x"), p[1].cast("long").alias("y"))
    return df.withColumn("ring", F.transform(F.slice(outer, 1, F.size(outer) - 1), pair))


def multipart(blocks: DataFrame, policy: str = "zero") -> DataFrame:
    """Blocks of several polygons count as empty ("zero") or keep their people ("keep")."""
    if policy not in ("zero", "keep"):
        raise BadInput(policy)
    return blocks if policy == "keep" else blocks.withColumn("pop", F.when(F.col("parts") > 1, 0).otherwise(F.col("pop")).cast("long"))


def with_lattice(blocks: DataFrame, side: int) -> DataFrame:
    """Rings and positions scaled to the lattice by the map's own extremes (both axes alike, shape kept)."""
    p = blocks.select(F.explode("ring").alias("p"))
    e = p.agg(F.min("p.x").alias("lx"), F.min("p.y").alias("ly"), F.greatest(F.max("p.x") - F.min("p.x"), F.max("p.y") - F.min("p.y"), F.lit(1)).alias("w"))
    scale = lambda v, lo: F.floor((v - F.col(lo)) * F.lit(side) / F.col("w")).cast("long")
    out = blocks.crossJoin(F.broadcast(e)).withColumn("ring", F.transform("ring", lambda q: F.struct(scale(q["x"], "lx").alias("x"), scale(q["y"], "ly").alias("y"))))
    return out.drop("lx", "ly", "w")


def write_plan(plan: DataFrame, path: str) -> None:
    """A plan, one folder a state; states written again replace only themselves."""
    plan.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("state").parquet(path)


def write_text(spark: SparkSession, text: str, path: str) -> None:
    """One text, for instance a program in LP format, as a text folder."""
    spark.createDataFrame([(line,) for line in text.splitlines()], "value string").coalesce(1).write.mode("overwrite").text(path)


def cells_geojson(c: Centers, rings: list[Ring]) -> str:
    return json.dumps({"type": "FeatureCollection", "features": [to_geojson(r, center_id=i, target=int(c.target[i])) for i, r in enumerate(rings) if r]})


def cells_svg(rings: list[Ring]) -> str:
    return to_svg([r for r in rings if r])
