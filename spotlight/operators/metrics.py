"""Sizes and other measures of cubes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import lattice
from . import sample_cube
from .query import Base, Cube


def closed_form(regions: int, m: int, kind: str) -> int:
    """Stored values of a sample cube with full samples: m scores, identifier and count per region, plus the vector or m."""
    return regions * (m + 2) + (m if kind == "tuned" else 1)


def stored_values(cube: Cube) -> int:
    """Values that a cube stores: per region or cell its scores, per region two more, and the positions."""
    m = len(cube.positions)
    if cube.kind == "banded":
        got = cube.regions.agg(F.count("*").alias("r")).first()["r"]
        cells = cube.regions.groupBy("cell_id").agg(F.max(F.size("norm")).alias("w")).agg(F.sum("w")).first()[0] or 0
        return int(cells) + 2 * got + m
    got = cube.regions.agg(F.count("*"), F.sum(F.size("sample"))).first()
    return int((got[1] or 0) + 2 * got[0] + (m if cube.kind == "tuned" else 1))


def band_summary(cube: Cube) -> DataFrame:
    """n_regions, n_cells, regions per cell."""
    return cube.regions.agg(F.count("*").alias("n_regions"), F.countDistinct("cell_id").alias("n_cells")).withColumn("per_cell", F.col("n_regions") / F.col("n_cells"))


def sizes_at(base: Base, vectors: dict[str, list[int]]) -> DataFrame:
    """(cube, m, stored_values, store_all, ratio) of sample cubes at the named vectors of positions, from the regions' sizes alone.

    A cube at positions that nobody chose (those named even...) stores their number, others store them.
    """
    spark = base.cells.sparkSession
    at = [(name, len(v), p) for name, v in vectors.items() for p in v]
    steps = spark.createDataFrame(at, "cube string, m int, position long")
    sized = base.catalog.groupBy("n_objects").agg(F.count("*").alias("regions")).withColumn("one", F.lit(1))
    full = sized.agg(F.sum(F.col("n_objects") * F.col("regions")).alias("store_all"), F.sum("regions").alias("n_regions"), F.lit(1).alias("one"))
    held = sized.join(F.broadcast(steps.withColumn("one", F.lit(1))), "one")
    per = held.groupBy("cube", "m").agg(F.sum(F.when(F.col("position") <= F.col("n_objects"), F.col("regions")).otherwise(0)).alias("samples"))
    out = per.withColumn("one", F.lit(1)).join(F.broadcast(full), "one")
    values = F.col("samples") + 2 * F.col("n_regions") + F.when(F.col("cube").startswith("even"), 1).otherwise(F.col("m"))
    return out.select("cube", "m", values.alias("stored_values"), "store_all", (F.col("store_all") / values).alias("ratio"))


def profile_card(base: Base) -> DataFrame:
    """One row: rows, cells, objects, non-empty regions, regions of the lattice, values that store-all holds."""
    held = base.cells.agg(F.sum("n").alias("n_rows") if "n" in base.cells.columns else F.count("m").alias("n_rows"), F.count("*").alias("n_cells"), F.countDistinct("object").alias("n_objects"), F.lit(1).alias("one"))
    kept = base.catalog.agg(F.count("*").alias("n_regions"), F.sum("n_objects").alias("store_all_values"), F.lit(1).alias("one"))
    out = held.join(F.broadcast(kept), "one")
    return out.select(F.col("n_rows").cast("long").alias("n_rows"), "n_cells", "n_objects", "n_regions", F.lit(lattice.count(base.spec, base.n)).cast("long").alias("lattice_regions"), "store_all_values")
