"""Scores of a target object, true ranks of regions, all scores."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import aggs, lattice
from ..spec import CubeSpec

MOST_MET = 200  # cells of an object that are met without thinking twice
MOST_BROADCAST = 200_000  # rows of regions that are broadcast; of more, every score is computed or they are joined by shuffle


def target_scores(cells: DataFrame, spec: CubeSpec, n: dict, targets) -> DataFrame:
    """(region_id, region columns, object, n, score) of one object or of a DataFrame of objects; reads their cells only."""
    if isinstance(targets, DataFrame):
        mine = cells.join(targets.select(F.col(targets.columns[0]).alias("object")).distinct(), "object", "left_semi")
    else:
        mine = cells.where(F.col("object") == F.lit(targets))
    return aggs.scores(mine, spec, n)


def all_scores(cells: DataFrame, spec: CubeSpec, n: dict) -> DataFrame:
    return aggs.scores(cells, spec, n)


def exact_ranks(cells: DataFrame, spec: CubeSpec, n: dict, wanted: DataFrame, rows: int | None = None, target=None) -> DataFrame:
    """(region_id, rank, n_objects, n_tuples) of regions given with the target's score as s: one job for all of them.

    rows: how many regions there are at most, if known. Few are exploded to the codes of their longest range dimension
    (or, without one, of a category), broadcast and met by the cells in an equi-join; cells dealt by object are then
    aggregated where they are. Where those regions hold as many cells as there are regions in all, every score is
    computed and joined by identifier instead, which is cheaper then. target: the object itself, which never counts as
    ahead of its own score.
    """
    keyed = _key_codes(spec, n)
    if rows is not None and rows * keyed[1] <= MOST_BROADCAST and rows * lattice.cells_per_region(spec, n) <= max(lattice.count(spec, n), MOST_MET):
        found = _scores_of(cells, spec, wanted, *keyed[0])
    else:
        own = wanted.select("region_id", F.col("s").alias("target_score"))
        bound = lattice.count(spec, n) if rows is None else rows
        every = aggs.scores(cells, spec, n).select("region_id", "object", "n", "score")
        found = every.join(F.broadcast(own) if bound <= MOST_BROADCAST else own, "region_id")
    ahead = F.col("score") * spec.better > F.col("target_score") * spec.better
    if target is not None:
        ahead = ahead & (F.col("object") != F.lit(target))
    return found.groupBy("region_id").agg((F.count_if(ahead) + 1).alias("rank"), F.count("*").alias("n_objects"), F.sum("n").cast("long").alias("n_tuples"))


def _key_codes(spec: CubeSpec, n: dict):
    """((cell column, codes of a region in it), most codes of a region) of the dimension that regions are met by."""
    if spec.ranges:
        r = max(spec.ranges, key=lambda r: (n[r.name], r.name)).name
        return (f"r_{r}", F.sequence(F.col(f"{r}_lo"), F.col(f"{r}_hi"))), n[r]
    if spec.cats:
        c = min(spec.cats, key=lambda c: (n[c.name], c.name)).name
        return (f"c_{c}", F.when(F.col(f"c_{c}") == 0, F.sequence(F.lit(1), F.lit(max(n[c], 1)))).otherwise(F.array(f"c_{c}"))), max(n[c], 1)
    return (None, F.array(F.lit(1))), 1


def _scores_of(cells: DataFrame, spec: CubeSpec, wanted: DataFrame, key: str | None, codes) -> DataFrame:
    """(region_id, object, n, score, target_score) of all objects in regions, which are broadcast."""
    regions = wanted.select("region_id", *spec.region_cols, F.col("s").alias("target_score"), F.explode(codes).alias("code"))
    renamed = cells.withColumnsRenamed({c: f"x_{c}" for c in spec.cat_cols + spec.code_cols})
    renamed = renamed.withColumn("x_code", F.col(f"x_{key}") if key else F.lit(1))
    joined = renamed.join(F.broadcast(regions), F.col("x_code") == F.col("code")).where(lattice.contains(spec, "", "x_"))
    out = joined.groupBy("region_id", "object").agg(*aggs.merged(spec), F.first("target_score").alias("target_score"))
    return out.where("n > 0").withColumn("score", F.expr(spec.agg.final)).select("region_id", "object", "n", "score", "target_score")


def exact_rank(cells: DataFrame, spec: CubeSpec, target, region: dict) -> DataFrame:
    """rank, n_objects of one region, given as its columns; the per-region primitive. No row where the target has no score there."""
    keep = F.lit(True)
    for c in spec.cat_cols:
        if region[c]:
            keep = keep & (F.col(c) == region[c])
    for r in spec.ranges:
        keep = keep & F.col(f"r_{r.name}").between(region[f"{r.name}_lo"], region[f"{r.name}_hi"])
    scored = cells.where(keep).groupBy("object").agg(*aggs.merged(spec)).where("n > 0").withColumn("score", F.expr(spec.agg.final))
    is_target = F.col("object") == F.lit(target)
    own = scored.where(is_target).agg(F.max("score").alias("own")).where("own is not null")
    ahead = F.count_if((F.col("score") * spec.better > F.col("own") * spec.better) & ~is_target)
    met = scored.withColumn("one", F.lit(1)).join(F.broadcast(own.withColumn("one", F.lit(1))), "one")
    return met.groupBy("own").agg((ahead + 1).alias("rank"), F.count("*").alias("n_objects")).drop("own")


def ranked(scores: DataFrame, spec: CubeSpec) -> DataFrame:
    """scores with rank (competition ranks) within each region; for tests and small tables, as a region is one group."""
    order = Window.partitionBy("region_id").orderBy((F.col("score") * spec.better).desc())
    return scores.withColumn("rank", F.rank().over(order).cast("long"))


def ranks_of(cells: DataFrame, spec: CubeSpec, n: dict, targets: DataFrame, most: int) -> DataFrame:
    """(region_id, object, n, rank) of the given objects, most at most, in every region where they occur.

    Every score is computed once and counted between the targets' scores of its region (found by halving), so no region
    is sorted or gathered: what is shuffled are counts, at most one more than targets for a region and task.
    """
    own = target_scores(cells, spec, n, targets).select("region_id", "object", "n", (F.col("score") * spec.better).alias("x"))
    ladders = own.groupBy("region_id").agg(F.array_sort(F.collect_set("x")).alias("ladder"))
    every = all_scores(cells, spec, n).select("region_id", (F.col("score") * spec.better).alias("x"))
    small = lattice.count(spec, n) * most <= 40 * MOST_BROADCAST
    met = every.join(F.broadcast(ladders) if small else ladders, "region_id")
    counts = met.groupBy("region_id", aggs.below(F.col("ladder"), F.col("x"), most).alias("slot")).agg(F.count("*").alias("c"))
    rungs = ladders.select("region_id", F.posexplode("ladder").alias("p", "x")).select("region_id", (F.col("p") + 1).alias("slot"), F.lit(0).cast("long").alias("c"), "x")
    both = counts.withColumn("x", F.lit(None).cast(dict(own.dtypes)["x"])).unionByName(rungs)
    higher = Window.partitionBy("region_id").orderBy(F.col("slot").desc()).rangeBetween(Window.unboundedPreceding, 0)
    ranks = both.withColumn("rank", F.sum("c").over(higher) + 1).where("x is not null").select("region_id", "x", "rank")
    return own.join(ranks, ["region_id", "x"]).select("region_id", "object", "n", "rank")


def catalog(scores: DataFrame, spec: CubeSpec) -> DataFrame:
    """Regions, n_objects and n_tuples of given scores."""
    return scores.groupBy("region_id", *spec.region_cols).agg(F.count("*").alias("n_objects"), F.sum("n").cast("long").alias("n_tuples"))
