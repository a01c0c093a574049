"""Similarity of regions and the diverse spotlight query."""

from __future__ import annotations

import heapq

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import lattice
from . import query, scores
from .query import Cube, check_weight, weighted

SIMILARITIES = {
    "jaccard": lambda both, a, b: both / (a + b - both),
    "dice": lambda both, a, b: 2 * both / (a + b),
    "cosine": lambda both, a, b: both / F.sqrt(a.cast("double") * b),
    "overlap": lambda both, a, b: both / F.least(a, b),
}


def similarity(rows: DataFrame, catalog: DataFrame, cube: Cube, left: str, right: str, kind: str = "jaccard") -> DataFrame:
    """rows, holding two regions by column prefixes with their n_tuples, plus sim.

    The intersection of two regions is a region, so its tuples are looked up in the catalog; facts are not read.
    """
    spec, n = cube.base.spec, cube.base.n
    cols, empty = lattice.intersection(spec, left, right)
    both = lattice.region_id(spec, n, col=lambda c: cols[c])
    rows = rows.withColumn("both_id", F.when(~empty, both))
    sizes = catalog.select(F.col("region_id").alias("both_id"), F.col("n_tuples").alias("n_both"))
    rows = rows.join(sizes, "both_id", "left").withColumn("n_both", F.coalesce("n_both", F.lit(0).cast("long")))
    sim = SIMILARITIES[kind](F.col("n_both"), F.col(f"{left}n_tuples"), F.col(f"{right}n_tuples"))
    return rows.withColumn("sim", sim.cast("double")).drop("both_id", "n_both")


MOST_WAVE = 2048  # regions verified at once


def top_regions(cube: Cube, target, k: int, theta: float | None, weight="percentile", where: str | None = None, sim: str = "jaccard", wave: int = 64, stats: dict | None = None) -> DataFrame:
    """As query.top_regions, but no two answers are theta or more similar: best first, similar regions leave.

    Regions are verified in waves by their best bound, each once, and those like an answer not at all; a verified region
    is the next answer when no unverified bound is below its value. Similarities to the answers are looked up for the
    regions at hand only. theta=None is the plain query.
    """
    if theta is None:
        return query.top_regions(cube, target, k, weight, where, stats=stats)
    base, spec = cube.base, cube.base.spec
    catalog = cube.regions.select("region_id", "n_tuples")
    cols = ["region_id", *spec.region_cols, "s", "n_objects", "n_tuples"]
    left = cube.bounded(target)
    left = (left.where(where) if where else left).withColumn("w_best", weighted(F.col("best"), weight)).select(*cols, "w_best").persist(StorageLevel.MEMORY_AND_DISK)
    spark, schema = left.sparkSession, left.schema
    names = [*spec.region_cols, "n_tuples"]

    def unlike(some: list, others: list) -> list:
        """Of the rows at hand those that are not theta or more similar to one of the others."""
        if not some or not others:
            return some
        one = spark.createDataFrame([tuple(r[c] for c in ["region_id", *names]) for r in some], ", ".join(["b_region_id long", *[f"b_{c} {kinds[c]}" for c in names]]))
        two = spark.createDataFrame([(1, *[r[c] for c in names]) for r in others], ", ".join(["one int", *[f"a_{c} {kinds[c]}" for c in names]]))
        pairs = one.withColumn("one", F.lit(1)).join(F.broadcast(two), "one")
        like = similarity(pairs, catalog, cube, "a_", "b_", sim).where(F.col("sim") >= theta).select("b_region_id").distinct().collect()
        gone = {r[0] for r in like}
        return [r for r in some if r["region_id"] not in gone]

    kinds = dict(left.dtypes)
    ready: list[tuple] = []
    answers, n_verified, size, after = [], 0, wave, None
    try:
        check_weight(left, weight)
        bound = left.agg(F.min("w_best")).first()[0]
        while len(answers) < k and (ready or bound is not None):
            while bound is not None and (not ready or ready[0][0] >= bound):
                rest = left if after is None else left.where((F.col("w_best") > after[0]) | ((F.col("w_best") == after[0]) & (F.col("region_id") > after[1])))
                some = rest.orderBy("w_best", "region_id").limit(size).collect()
                if not some:
                    bound = None
                    break
                after = (some[-1]["w_best"], some[-1]["region_id"])
                bound = None if len(some) < size else after[0]
                size = min(2 * size, MOST_WAVE)
                if some := unlike(some, answers):
                    rows = spark.createDataFrame(some, schema)
                    ranks = scores.exact_ranks(base.cells, spec, base.n, rows, len(some), target)
                    for r in rows.drop("n_objects", "n_tuples").join(ranks, "region_id").withColumn("value", weighted(F.col("rank"), weight)).collect():
                        heapq.heappush(ready, (r["value"], r["region_id"], r))
                    n_verified += len(some)
            if not ready:
                break
            best = heapq.heappop(ready)[2]
            answers.append(best)
            if len(answers) < k:
                ready = [(r["value"], r["region_id"], r) for r in unlike([x[2] for x in ready], [best])]
                heapq.heapify(ready)
    finally:
        left.unpersist()
    if stats is not None:
        stats |= {"verified": n_verified}
    out = [(i, *[r[c] for c in [*spec.region_cols, "region_id", "s", "rank", "n_objects", "n_tuples", "value"]]) for i, r in enumerate(answers, 1)]
    ddl = "place int, " + ", ".join(f"{c} {kinds[c]}" for c in spec.region_cols) + f", region_id long, score {kinds['s']}, rank long, n_objects long, n_tuples long, value double"
    return query.shown(spark.createDataFrame(out, ddl), spec)


def answer_similarity(cube: Cube, answers: DataFrame, sim: str = "jaccard") -> DataFrame:
    """(a_, b_ region columns, sim) of each two of a query's answers, which are few."""
    cols = [*cube.base.spec.region_cols, "region_id", "n_tuples"]
    a, b = (answers.select(F.lit(1).alias("one"), *[F.col(c).alias(f"{side}_{c}") for c in cols]) for side in "ab")
    pairs = a.join(F.broadcast(b), "one").where("a_region_id < b_region_id").drop("one")
    return similarity(pairs, cube.regions.select("region_id", "n_tuples"), cube, "a_", "b_", sim)


def jaccard(n_both: Column, a: Column, b: Column) -> Column:
    return SIMILARITIES["jaccard"](n_both, a, b)
