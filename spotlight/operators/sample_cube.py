"""Rank samples: the scores of each region at chosen rank positions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import lattice
from ..spec import CubeSpec


def even_positions(n: int, m: int) -> list[int]:
    """m positions from 1, evenly spaced over n; at most n distinct ones."""
    m = min(m, n)
    return sorted({1 + (j * n) // m for j in range(m)}) if m > 0 else []


def build(scores: DataFrame, catalog: DataFrame, spec: CubeSpec, n: dict, positions: list[int]) -> DataFrame:
    """(region_id, region columns, n_objects, n_tuples, sample): sample has the scores, times the order's sign, at the positions that exist.

    The filter rn <= last position lets Spark cut every partition to that many rows a region before the shuffle. catalog
    has the regions' sizes (aggs.sizes).
    """
    counts = catalog.select("region_id", "n_objects", "n_tuples")
    empty = F.array().cast(f"array<{dict(scores.dtypes)['score']}>")
    if not positions:
        return counts.select("region_id", *lattice.decoded(spec, n), "n_objects", "n_tuples", empty.alias("sample"))
    order = Window.partitionBy("region_id").orderBy(F.col("x").desc(), "object")
    top = scores.select("region_id", "object", (F.col("score") * spec.better).alias("x")).withColumn("rn", F.row_number().over(order))
    top = top.where(F.col("rn") <= max(positions)).where(F.col("rn").isin(positions))
    samples = top.groupBy("region_id").agg(F.sort_array(F.collect_list(F.struct("rn", "x"))).alias("p"))
    samples = samples.select("region_id", F.transform("p", lambda e: e["x"]).alias("sample"))
    out = counts.join(samples, "region_id", "left").withColumn("sample", F.coalesce("sample", empty))
    return out.select("region_id", *lattice.decoded(spec, n), "n_objects", "n_tuples", "sample")
