"""The two extremes: nothing stored, and every score stored."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import lattice
from . import scores
from .query import Base, shown, weighted


def scan_all(base: Base, target, k: int, weight="percentile", where: str | None = None, stats: dict | None = None) -> DataFrame:
    """Every region where the target occurs is verified."""
    spec = base.spec
    own = scores.target_scores(base.cells, spec, base.n, target).withColumnRenamed("score", "s").drop("n", "object")
    own = own.where(where) if where else own
    ranks = scores.exact_ranks(base.cells, spec, base.n, own, target=target)
    if stats is not None:
        stats |= {"survivors": (n := own.count()), "verified": n}
    out = own.join(ranks, "region_id").withColumn("value", weighted(F.col("rank"), weight)).withColumnRenamed("s", "score")
    return shown(out.orderBy("value", "region_id").limit(k), spec)


def store_all_build(base: Base, path: str) -> None:
    """Writes every score, clustered and sorted by region."""
    every = base.scores.select("region_id", "object", "n", "score")
    every.repartitionByRange("region_id").sortWithinPartitions("region_id", (F.col("score") * base.spec.better).desc()).write.mode("overwrite").parquet(path)


def store_all_query(base: Base, stored: DataFrame, target, k: int, weight="percentile", where: str | None = None) -> DataFrame:
    """Target scores against stored ones: ranks by counting, nothing to verify."""
    spec, better = base.spec, base.spec.better
    own = scores.target_scores(base.cells, spec, base.n, target).select("region_id", *spec.region_cols, F.col("score").alias("s"))
    own = own.where(where) if where else own
    small = lattice.count(spec, base.n) <= scores.MOST_BROADCAST
    marks = own.select("region_id", "s")
    joined = stored.select("region_id", "object", "n", "score").join(F.broadcast(marks) if small else marks, "region_id")
    ahead = (F.col("score") * better > F.col("s") * better) & (F.col("object") != F.lit(target))
    ranks = joined.groupBy("region_id").agg((F.count_if(ahead) + 1).alias("rank"), F.count("*").alias("n_objects"), F.sum("n").cast("long").alias("n_tuples"))
    out = own.join(ranks, "region_id").withColumn("value", weighted(F.col("rank"), weight)).withColumnRenamed("s", "score")
    return shown(out.orderBy("value", "region_id").limit(k), spec)
