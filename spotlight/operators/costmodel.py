"""Expected cost of queries under a vector of rank positions.

Cost of a query: what it takes to read the target's score in every region plus what it takes to verify the regions that
the bounds leave. With u the first position that at least k regions rank before, those regions are left; with none, all.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

# calls, tuples, a column (cost to verify a region), or two columns (cost to read the target's score in a region, cost to verify it)
Params = str | Column | tuple[Column, Column]


def region_cost(params: Params) -> Column:
    """Cost to verify a region: 1 (calls), its tuples (tuples), or a column."""
    if isinstance(params, tuple):
        return params[1].cast("double")
    return F.lit(1.0) if isinstance(params, str) and params == "calls" else F.col("n_tuples").cast("double") if isinstance(params, str) else params.cast("double")


def target_cost(params: Params) -> Column:
    """Cost to read a region's target score: 0 (calls or a column alone), the target's tuples (tuples), or a column."""
    if isinstance(params, tuple):
        return params[0].cast("double")
    return F.col("n_target").cast("double") if isinstance(params, str) and params == "tuples" else F.lit(0.0)


def query_cost(ranks: DataFrame, positions: list[int], params: Params = "calls", mode: str = "exact") -> DataFrame:
    """(query_id, k, prob, position, cost). mode "exact" counts regions ranked right at the position too, which execution
    keeps unless the position before is adjacent; "strict" counts those before it only."""
    cost = region_cost(params)
    at = sorted(positions)
    groups = ranks.groupBy("query_id", "k", "prob")
    aggs = [F.sum(cost).alias("full"), F.sum(target_cost(params)).alias("read")]
    for i, p in enumerate(at):
        before = at[i - 1] if i else 0
        held = F.col("rank") < p if mode == "strict" or before == p - 1 else F.col("rank") <= p
        aggs += [F.count_if(F.col("rank") < p).alias(f"n{i}"), F.sum(F.when(held, cost).otherwise(0.0)).alias(f"c{i}")]
    rows = groups.agg(*aggs)
    position, spent = F.lit(None).cast("long"), F.col("full")
    for i, p in reversed(list(enumerate(at))):
        hit = F.col(f"n{i}") >= F.col("k")
        position, spent = F.when(hit, F.lit(p).cast("long")).otherwise(position), F.when(hit, F.col(f"c{i}")).otherwise(spent)
    return rows.select("query_id", "k", "prob", position.alias("position"), (spent + F.col("read")).alias("cost"))


def unit_cost(ranks: DataFrame, position: int, params: Params = "calls", mode: str = "strict") -> DataFrame:
    """query_cost of a vector of one position."""
    return query_cost(ranks, [position], params, mode)


def expected_cost(ranks: DataFrame, positions: list[int], params: Params = "calls", mode: str = "exact") -> DataFrame:
    """One row: the workload's expected cost."""
    return query_cost(ranks, positions, params, mode).agg(F.sum(F.col("prob") * F.col("cost")).alias("expected_cost"))


def kth_ranks(ranks: DataFrame, most: int | None = None) -> DataFrame:
    """(query_id, k, prob, kth): the k-th least rank of each query's object; null with fewer regions. most: the greatest k, if known, so that no more ranks of a query are sent."""
    order = Window.partitionBy("query_id").orderBy("rank", "region_id")
    rows = ranks.withColumn("rn", F.row_number().over(order))
    rows = rows.where(F.col("rn") <= most) if most else rows
    return rows.groupBy("query_id", "k", "prob").agg(F.max(F.when(F.col("rn") == F.col("k"), F.col("rank"))).alias("kth"))
