"""Cells kept fresh from an event stream: additive partials by window, late rows, refresh of what changed, batch parity."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import shared
from ..functions import aggs, lattice
from ..operators import sample_cube
from ..operators.query import Base, Cube


def source(spark: SparkSession, sf_dir: str, files_at_once: int = 100) -> DataFrame:
    """Events as a stream of files."""
    path = f"{sf_dir}/events.parquet"
    schema = spark.read.parquet(path).schema
    # a glob, since a stream's plain path must be a folder and the table may be one file
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_at_once).parquet(f"{sf_dir}/event[s].parquet")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def _partials(rows):
    cents = F.round(F.col("value") * 100).cast("long")
    return rows.agg(F.count("*").alias("n"), F.sum(cents).alias("s"))


def day_cells(events: DataFrame, late: str = "2 days") -> DataFrame:
    """n and s per day, type and user; rows later than the watermark are dropped from sealed days."""
    return _partials(events.withWatermark("ts", late).groupBy(F.window("ts", "1 day").alias("w"), "event_type", "user_id")).select(F.col("w.start").alias("day"), "event_type", "user_id", "n", "s")


def sliding_cells(events: DataFrame, width: str = "7 days", step: str = "1 day", late: str = "2 days") -> DataFrame:
    """The same over overlapping intervals of one width."""
    return _partials(events.withWatermark("ts", late).groupBy(F.window("ts", width, step).alias("w"), "event_type")).select(F.col("w.start").alias("from_ts"), F.col("w.end").alias("to_ts"), "event_type", "n", "s")


def session_bursts(events: DataFrame, gap: str = "6 hours", late: str = "2 days") -> DataFrame:
    """Bursts per user: events at most gap apart."""
    return _partials(events.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("w"), "user_id")).select("user_id", F.col("w.start").alias("from_ts"), F.col("w.end").alias("to_ts"), "n", "s")


def distinct_events(events: DataFrame, late: str = "2 days") -> DataFrame:
    """Events once each, by id within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def enriched(events: DataFrame, static: DataFrame, key: str, static_key: str) -> DataFrame:
    """Events with the columns of a static table, which is read anew for every micro-batch; events without a match stay."""
    return events.join(static, events[key] == static[static_key], "left")


def drained(stream: DataFrame, mode: str = "complete", keys: list[str] | None = None) -> DataFrame:
    """Runs a streaming frame over all available input; its result as a table in the shared folder.

    complete: the last micro-batch's result. append: all rows. update: of each key's rows the last. Micro-batches are
    written by the executors, one folder a batch (a repeated batch replaces its own), so nothing gathers at the driver.
    """
    spark = stream.sparkSession
    out = shared.scratch(spark, "drained")

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={batch_id}")

    # the first folder gives the schema where there is no batch at all
    spark.createDataFrame([], stream.schema).write.parquet(f"{out}/batch=-1")
    query = stream.writeStream.foreachBatch(write).outputMode(mode).option("checkpointLocation", shared.scratch(spark, "stream-state")).trigger(availableNow=True).start()
    query.awaitTermination()
    rows = spark.read.parquet(out)
    if mode == "complete":
        last = rows.agg(F.max("batch")).first()[0]
        rows = rows.where(F.col("batch") == F.lit(-1 if last is None else last))
    if mode == "update":
        newest = Window.partitionBy(*keys).orderBy(F.col("batch").desc())
        rows = rows.withColumn("rn", F.row_number().over(newest)).where("rn = 1").drop("rn")
    return rows.drop("batch")


def merge_batch(target: str, keys: list[str]) -> Callable[[DataFrame, int], None]:
    """foreachBatch function that keeps each batch's partials at target, one folder a batch id, so a repeated batch counts once.

    Batches are not added up when they come but when they are read (merged_cells), so a batch costs what it holds.
    """

    def merge(batch: DataFrame, batch_id: int) -> None:
        batch.groupBy(*keys).agg(F.sum("n").alias("n"), F.sum("s").alias("s")).write.mode("overwrite").parquet(f"{target}/batch={batch_id}")

    return merge


def merged_cells(spark: SparkSession, target: str, keys: list[str]) -> DataFrame:
    """The partials of all batches at target, added up."""
    return spark.read.parquet(target).groupBy(*keys).agg(F.sum("n").alias("n"), F.sum("s").alias("s"))


def compact(spark: SparkSession, target: str, keys: list[str], upto: int) -> str:
    """Adds up the batches up to one id in a table of its own, to be read instead of them; returns its path."""
    out = f"{target}-upto-{upto}"
    some = spark.read.parquet(target).where(F.col("batch") <= upto)
    some.groupBy(*keys).agg(F.sum("n").alias("n"), F.sum("s").alias("s")).write.mode("overwrite").parquet(f"{out}/batch={upto}")
    return out


def affected(base: Base, changed: DataFrame) -> DataFrame:
    """region_id of the regions that hold a changed cell (rows with the code columns of base's cells)."""
    spec, n = base.spec, base.n
    steps = lattice.strides(spec, n)
    rows = aggs.opened(changed.select(*spec.cat_cols, *spec.code_cols).distinct(), spec, n)
    todo = list(spec.code_cols)
    for r in aggs.by_size(spec, n):
        todo.remove(f"r_{r.name}")
        rows = aggs.spread(rows, r.name, n[r.name], steps[r.name]).select("region_id", *todo).distinct()
    return rows


def refreshed(cube: Cube, base: Base, changed: DataFrame) -> Cube:
    """The sample cube after cells changed: regions that hold a changed cell are built anew, the others kept.

    base has the cells as they are now, with the codes the cube was built with (a new value needs a new cube). Which
    regions are affected is small beside the scores, and is broadcast where the lattice is small.
    """
    if base.n != cube.base.n:
        raise ValueError("a dimension has new values: build the cube anew")
    touched = shared.cut(affected(base, changed))
    near = F.broadcast(touched) if lattice.count(base.spec, base.n) <= 200_000 else touched
    catalog = base.catalog.join(near, "region_id", "left_semi")
    scores = base.scores.join(near, "region_id", "left_semi")
    fresh = sample_cube.build(scores, catalog, base.spec, base.n, cube.positions)
    kept = cube.regions.join(near, "region_id", "left_anti")
    return Cube(base, cube.kind, cube.positions, kept.unionByName(fresh), cube.eps, cube.cap, cube.exact_first)


def freshness(events: DataFrame) -> DataFrame:
    """event_type, n_events, first_us, last_us, longest_us: a stateful operator that keeps for each type its first and last event and the
    longest silence between two of its events seen in order; an update for each micro-batch that holds the type.

    State and results depend on the events only, not on how they fall into batches, as long as batches come in order of
    time (later events of an earlier time count, but shorten no silence).
    """

    def update(key, frames, state):
        import numpy as np
        import pandas as pd

        n, first, last, longest = state.get if state.exists else (0, None, None, 0)
        times = np.sort(np.concatenate([f["us"].to_numpy(dtype="int64") for f in frames]))
        if last is not None:
            longest = max(longest, int(times[times > last][:1].sum() - last) if (times > last).any() else 0)
            longest = max(longest, int(np.diff(times[times > last]).max(initial=0)))
        else:
            longest = int(np.diff(times).max(initial=0))
        n, first, last = n + len(times), int(min(times[0], first if first is not None else times[0])), int(max(times[-1], last if last is not None else times[-1]))
        state.update((n, first, last, longest))
        yield pd.DataFrame({"event_type": [key[0]], "n_events": [n], "first_us": [first], "last_us": [last], "longest_us": [longest]})

    rows = events.where("ts is not null").select("event_type", F.unix_micros("ts").alias("us"))
    kept = "n long, first long, last long, longest long"
    return rows.groupBy("event_type").applyInPandasWithState(update, "event_type string, n_events long, first_us long, last_us long, longest_us long", kept, "update", "NoTimeout")
