"""Shared pieces: checkpoints in the shared folder, graph components, cached tokenising."""

from __future__ import annotations

import ctypes
import gc
import threading
import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shared import cut, scratch, shared_dir  # noqa: F401


def release(spark: SparkSession) -> None:
    """Let Spark's cleaner drop shuffle files of plans that nothing refers to any more."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


IDLE_SECONDS = 8.0
_caches: dict = {}  # by clear function: time of the last use, whether it is watched
_given = [0.0]


def give_back(least: float = 0.0) -> None:
    """Return memory that this Python worker has freed, unless it did less than so many seconds ago; Spark keeps workers for the stages to come."""
    import pyarrow as pa

    if time.monotonic() - _given[0] < least:
        return
    _given[0] = time.monotonic()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def tidied(run):
    """A mapInArrow function that gives memory back when its task ends."""

    def go(batches):
        yield from run(batches)
        give_back()

    return go


def kept_while_used(clear) -> None:
    """Say that a cache of this worker is in use; clear() is called when it has not been for IDLE_SECONDS. clear: a module's function."""
    one = _caches.setdefault(clear, [0.0, False])
    one[0] = time.monotonic()
    if one[1]:
        return

    def watch():
        while time.monotonic() - one[0] < IDLE_SECONDS:
            time.sleep(IDLE_SECONDS / 4)
        one[1] = False
        clear()
        gc.collect()
        give_back()

    one[1] = True
    threading.Thread(target=watch, daemon=True).start()


HUBS = 500  # nodes with more than a HUBS-th of all edges (and over HUB_EDGES) meet their minimum by broadcast
HUB_EDGES = 1000


def with_least(rows: DataFrame, most: int) -> DataFrame:
    """rows (u, v) with m, the least v of each u.

    A u of more than `most` rows, of which there are few, gets it from a broadcast table; its rows are then spread by
    their hash, so that no task gets a hub's rows.
    """
    low = rows.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
    hubs = low.where(F.col("n") > most).select(F.col("u").alias("hub"), F.col("m").alias("hub_m"))
    few = low.where(F.col("n") <= most).select(F.col("u").alias("key"), "m")
    met = rows.join(F.broadcast(hubs), F.col("u") == F.col("hub"), "left")
    met = met.withColumn("key", F.when(F.col("hub").isNull(), F.col("u")).otherwise(F.xxhash64("u", "v")))
    return met.join(few, "key", "left").select("u", "v", F.coalesce("hub_m", "m").alias("m"))


def contracted(edges: DataFrame) -> DataFrame:
    """(u, v) edges, u above v, that connect what the given ones (a, b) connect: each run of rows of a task as stars around its smallest nodes."""

    def run(batches):
        import pyarrow as pa

        def stars(parts):
            left, right = (np.concatenate([p[k] for p in parts]) for k in (0, 1))
            names, at = np.unique(np.concatenate([left, right]), return_inverse=True)
            root = local_roots(len(names), at[: len(left)], at[len(left) :])
            some = np.flatnonzero(root != np.arange(len(names)))
            return pa.RecordBatch.from_arrays([pa.array(names[some]), pa.array(names[root[some]])], names=["u", "v"])

        held, n = [], 0
        for batch in batches:
            held.append((np.asarray(batch.column(0)), np.asarray(batch.column(1))))
            n += batch.num_rows
            if n >= 1_000_000:
                yield stars(held)
                held, n = [], 0
        if held:
            yield stars(held)

    return edges.mapInArrow(tidied(run), "u long, v long")


def components(edges: DataFrame, a: str = "a", b: str = "b", most_rounds: int = 60) -> DataFrame:
    """(node, component) of every node that has an edge; component is the smallest node reachable.

    Edges are first contracted within each task. Then large-star and small-star steps alternate, each one aggregate and
    one join whose row count is that of the edges. Minimum per node is pre-aggregated before the shuffle, and a node
    with very many neighbours is joined by broadcast, so it costs no large group; each step is checkpointed. Null ends
    and self links are ignored; an empty table gives an empty one. RuntimeError if most_rounds do not suffice.
    """
    plain = edges.select(F.col(a).cast("long").alias("a"), F.col(b).cast("long").alias("b")).where("a is not null and b is not null and a <> b")
    now = cut(contracted(plain).distinct())
    mark, rows = None, now.count()
    for _ in range(most_rounds):
        most = max(HUB_EDGES, rows // HUBS)
        both = now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        met = with_least(both, most).withColumn("m", F.least("u", "m"))
        # of a node's larger neighbours each, and the node itself, to the least of all
        large = met.select(F.explode(F.when((F.col("v") > F.col("u")) & (F.col("v") != F.col("m")), F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).otherwise(F.array(F.struct("u", F.col("m").alias("v"))))).alias("e")).select("e.u", "e.v")
        large = large.where("u <> v").distinct()
        small = with_least(large, most).select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e")).select("e.u", "e.v")
        now = cut(small.where("u <> v").distinct())
        said = now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(said) == mark:
            break
        mark, rows = tuple(said), said[0]
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    roots = now.select(F.col("v").alias("node")).distinct().withColumn("component", F.col("node"))
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(roots)


def local_roots(n: int, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Smallest index reachable from each of n nodes over the links (left, right)."""
    root = np.arange(n)
    while len(left):
        low = np.minimum(root[left], root[right])
        before = root.copy()
        np.minimum.at(root, left, low)
        np.minimum.at(root, right, low)
        np.minimum.at(root, before[left], low)
        np.minimum.at(root, before[right], low)
        root = root[root]
        if (root == before).all():
            break
    return root


def sampled(rows: DataFrame, limit: int, *key) -> DataFrame:
    """About limit rows, at most limit, chosen by a hash of key columns; few more than that leave the executors.

    A count gives the share of hashes that is wanted, so tasks send that share and not limit rows each.
    """
    n = rows.count()
    mark = F.pmod(F.xxhash64(*key), F.lit(1 << 32))
    share = min(1.0, 1.1 * limit / max(n, 1))
    some = rows if share >= 1.0 else rows.where(mark < int(share * (1 << 32)))
    return some.orderBy(mark, *key).limit(limit)
