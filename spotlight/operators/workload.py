"""Query workloads and the ranks of their objects."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from . import dense, scores
from .query import Base


MOST_LISTED = 1000  # objects whose ranks are told apart on the way; of more, every object's are computed
BUCKETS = 4096  # by hash of the object; what a place is looked up in


def uniform(objects: DataFrame, size: int, k_most: int, seed: int = 42) -> DataFrame:
    """(query_id, object, k, prob): objects and k uniform, by a seed; the same on every run.

    A place among all objects is found through the sizes of hash buckets, and only the buckets that hold a place are
    sorted, so objects are neither gathered nor sorted as a whole. size is the number of queries, which the driver draws.
    """
    listed = objects.select("object").distinct().withColumn("bucket", F.pmod(F.xxhash64("object"), F.lit(BUCKETS)).cast("int"))
    spark, kind = objects.sparkSession, dict(listed.dtypes)["object"]
    counts = sorted(listed.groupBy("bucket").count().collect())
    ends = np.cumsum([r["count"] for r in counts])
    if not len(ends) or not size:
        return spark.createDataFrame([], f"query_id long, object {kind}, k int, prob double")
    rng = np.random.default_rng(seed)
    places, ks = rng.integers(0, int(ends[-1]), size), rng.integers(1, k_most + 1, size)
    at = np.searchsorted(ends, places, side="right")
    drawn = [(i, counts[b]["bucket"], int(p - ends[b] + counts[b]["count"] + 1), int(k), 1.0 / size) for i, (p, b, k) in enumerate(zip(places, at, ks))]
    picks = spark.createDataFrame(drawn, "query_id long, bucket int, place int, k int, prob double")
    held = listed.join(F.broadcast(picks.select("bucket").distinct()), "bucket", "left_semi")
    numbered = held.withColumn("place", F.row_number().over(Window.partitionBy("bucket").orderBy("object")))
    return numbered.join(F.broadcast(picks), ["bucket", "place"]).select("query_id", "object", "k", "prob")


def fixed_k(objects: DataFrame, size: int, k: int, seed: int = 42) -> DataFrame:
    """As uniform, but always with this k."""
    return uniform(objects, size, 1, seed).withColumn("k", F.lit(k))


def from_log(log: DataFrame) -> DataFrame:
    """Workload of a query log (object, k): each distinct query with its share as probability."""
    counted = log.groupBy("object", "k").agg(F.count("*").alias("n"))
    total = log.count()
    return counted.select(F.xxhash64("object", "k").alias("query_id"), "object", F.col("k").cast("int").alias("k"), (F.col("n") / F.lit(float(max(total, 1)))).alias("prob"))


def ranks(base: Base, workload: DataFrame, least: int | None = None) -> DataFrame:
    """(query_id, k, prob, region_id, rank, n_objects, n_tuples, n_target) of every query object in every region where it occurs; scores are computed once.

    least: the greatest k, where only the k least ranks of a query are wanted; others may be left out.
    """
    targets = workload.select("object").distinct()
    if base.dense:
        listed = [r[0] for r in targets.limit(MOST_LISTED + 1).collect()]
        if len(listed) <= MOST_LISTED or dict(base.cells.dtypes)["object"] in dense.WHOLE:
            found = dense.ranks(base.cells, base.spec, base.n, base.objects, listed if len(listed) <= MOST_LISTED else None, base.blocks, least)
            # where a workload may be sent to all, ranks stay with the tasks that told those of their object
            small = workload.limit(scores.MOST_BROADCAST + 1).count() <= scores.MOST_BROADCAST
            out = found.withColumnRenamed("n", "n_target").join(F.broadcast(workload) if small else workload, "object")
            return out.select("query_id", "k", "prob", "region_id", "rank", "n_objects", "n_tuples", "n_target")
    found = scores.ranks_of(base.cells, base.spec, base.n, targets, targets.count())
    sized = base.catalog.select("region_id", "n_objects", "n_tuples")
    out = found.withColumnRenamed("n", "n_target").join(workload, "object").join(sized, "region_id")
    return out.select("query_id", "k", "prob", "region_id", "rank", "n_objects", "n_tuples", "n_target")
