"""Near-duplicate vectors by sorted projection passes.

Every pass orders all vectors lexicographically by concatenated hash bits (signs of random projections, another set a
pass) and compares each with the next WINDOW vectors by cosine in double precision. Verified pairs of all passes are united
to components. The number of passes grows with the rows so that a pair at the threshold meets in some window with the
stated chance. Equal vectors are one class that is compared once. Within a component, links are then counted exactly by
products of blocks, so a dense group loses none of its links to the window's bound.

The chance holds for any data: a pair that shares the key prefix of a pass is compared, in the window where the run of
rows with that prefix fits in it, else by products of blocks of the crowded run. Angles in a sample tell how crowded runs
of each prefix length will be and so which length is cheapest; the passes follow from the length.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import components, cut, local_roots, sampled, tidied

THRESHOLD = 0.9
WINDOW = 128
BITS = 63
RECALL = 0.995
BLOCK = 512
PASSES_AT_ONCE = 16
SAMPLE = 2000  # vectors whose angles tell how crowded prefixes are (for the choice of their length only)
ROW_COST = 512  # comparisons that cost as much as to send and sort one row


def passes_for(bits: int, threshold: float = THRESHOLD, recall: float = RECALL) -> int:
    """Passes after which a pair at the threshold has shared a key prefix of that many bits with chance recall."""
    once = (1 - math.acos(threshold) / math.pi) ** bits
    return max(4, math.ceil(math.log(1 - recall) / math.log(1 - once)))


def prefix_bits(rows: int, agree: np.ndarray, threshold: float = THRESHOLD, window: int = WINDOW) -> int:
    """Cheapest prefix length; agree has the chance per hash bit that two rows agree, for pairs of a sample.

    The shortest one considered leaves unrelated vectors half a window to a prefix.
    """
    least = math.ceil(max(1.0, math.log2(max(rows, 2) / window) + 1))

    def cost(bits: int) -> float:
        mates = rows * float((agree**bits).mean()) if len(agree) else 0.0
        return passes_for(bits, threshold) * (ROW_COST + window + max(0.0, mates - window) / 2)

    return min(range(least, BITS + 1), key=cost)


def planes(dim: int, turn: int) -> np.ndarray:
    return np.random.default_rng([20240229, dim, turn]).standard_normal((dim, BITS))


def cosines(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.einsum("ij,ij->i", x, y)


def unit(raws, kind: str) -> np.ndarray:
    x = np.frombuffer(b"".join(raws), kind).reshape(len(raws), -1).astype(np.float64)
    with np.errstate(over="ignore"):
        size = np.sqrt((x * x).sum(1, keepdims=True))
    odd = ~((size > 1e-140) & (size < 1e140))[:, 0]  # squares that leave the range of doubles
    if odd.any():
        x = x.copy()
        x[odd] /= np.abs(x[odd]).max(1, keepdims=True)
        size[odd] = np.sqrt((x[odd] * x[odd]).sum(1, keepdims=True))
    return x / size


def valid(vectors: DataFrame, id_col: str, vec_col: str, kind: str) -> DataFrame:
    """vec_id, dim, raw of each row; raw is null for a null, zero or non-finite vector."""

    def run(batches):
        import pyarrow as pa

        import pyarrow.compute as pc

        for batch in batches:
            lists = batch.column(1)
            dims = pc.list_value_length(lists).fill_null(0).to_numpy().astype(np.int64)
            x = lists.flatten().to_numpy(zero_copy_only=False).astype(kind) + np.zeros(1, kind)  # nulls become NaN, -0 becomes 0
            ends = np.cumsum(dims)
            some = np.flatnonzero(dims)
            largest = np.zeros(len(dims))
            if len(some):
                largest[some] = np.maximum.reduceat(np.abs(x), ends[some] - dims[some])  # NaN and infinity stay
            good = (largest > 0) & (largest < math.inf)
            held, wide = x.tobytes(), x.dtype.itemsize
            raws = [held[wide * (e - d) : wide * e] if g else None for e, d, g in zip(ends.tolist(), dims.tolist(), good.tolist())]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(dims, pa.int32()), pa.array(raws, pa.binary())], names=["vec_id", "dim", "raw"])

    return vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).alias("v")).mapInArrow(tidied(run), "vec_id long, dim int, raw binary")


def hashed(classes: DataFrame, turns: range, kind: str, raw: bool = True) -> DataFrame:
    """dim, turn, hash, node (and raw) of each class in each pass."""

    def keys(batches):
        import pyarrow as pa

        for batch in batches:
            nodes, dims, raws = (batch.column(k) for k in range(3))
            dims = np.array(dims)
            for dim in np.unique(dims):
                at = np.flatnonzero(dims == dim)
                part = [raws[int(k)].as_py() for k in at]
                x = unit(part, kind)
                own = pa.array(np.array(nodes)[at])
                for turn in turns:
                    bits = (x @ planes(int(dim), turn)) > 0
                    key = (bits.astype(np.int64) << np.arange(BITS - 1, -1, -1)).sum(1)
                    m = len(at)
                    cols = [pa.array(np.full(m, dim, np.int32)), pa.array(np.full(m, turn, np.int32)), pa.array(key), own]
                    yield pa.RecordBatch.from_arrays([*cols, *([pa.array(part, pa.binary())] if raw else [])], names=["dim", "turn", "hash", "node", *(["raw"] if raw else [])])

    return classes.select("node", "dim", "raw").mapInArrow(tidied(keys), "dim int, turn int, hash long, node long" + ", raw binary" * raw)


def agreement(classes: DataFrame, kind: str) -> np.ndarray:
    """Chance per hash bit that two rows agree, for each pair of a sample (0 for vectors of unlike length)."""
    some = sampled(classes.select("dim", "raw"), SAMPLE, "raw").collect()
    dims = np.array([r["dim"] for r in some])
    out = np.zeros((len(some), len(some)))
    for d in np.unique(dims):
        at = np.flatnonzero(dims == d)
        x = unit([bytes(some[k]["raw"]) for k in at], kind)
        out[np.ix_(at, at)] = 1 - np.arccos(np.clip(x @ x.T, -1, 1)) / np.pi
    return out[np.triu_indices(len(some), 1)].astype(np.float32)


def crowded_links(classes: DataFrame, turns: range, bits: int, kind: str, threshold: float, window: int) -> DataFrame | None:
    """Edges (a, b) that span the verified pairs in runs of more than window rows with the same prefix; none without such runs."""

    def compare(batches):
        import pyarrow as pa

        def links(rows):
            """Spanning edges of whole groups of rows, each given by its group, side, node and raw."""
            left, right = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            starts = [0, *(k for k in range(1, len(rows)) if rows[k][0] != rows[k - 1][0]), len(rows)]
            for one, two in zip(starts, starts[1:]):
                x = unit([r[3] for r in rows[one:two]], kind)
                far = sum(not r[1] for r in rows[one:two])
                if far == len(x):
                    i, j = np.nonzero(np.triu(x @ x.T >= threshold, 1))
                else:
                    i, j = np.nonzero(x[:far] @ x[far:].T >= threshold)
                    j = j + far
                left.append(one + i)
                right.append(one + j)
            root = local_roots(len(rows), np.concatenate(left), np.concatenate(right))
            ends = [(rows[k][2], rows[int(root[k])][2]) for k in np.flatnonzero(root != np.arange(len(rows)))]
            return pa.RecordBatch.from_arrays([pa.array([e[k] for e in ends], pa.int64()) for k in (0, 1)], names=["a", "b"])

        held: list[tuple] = []
        for batch in batches:
            group = zip(*[batch.column(n).to_pylist() for n in ("dim", "turn", "prefix", "one", "two")])
            held += zip(group, *[batch.column(n).to_pylist() for n in ("side", "node", "raw")])
            whole = len(held)
            while whole and held[whole - 1][0] == held[-1][0]:
                whole -= 1
            if whole:
                yield links(held[:whole])
                held = held[whole:]
        if held:
            yield links(held)

    run = ["dim", "turn", "prefix"]
    prefix = F.shiftright("hash", BITS - bits).alias("prefix")
    crowds = cut(hashed(classes, turns, kind, raw=False).groupBy("dim", "turn", prefix).count().where(F.col("count") > window))
    if crowds.isEmpty():
        return None
    crowds = crowds.select(*run, F.ceil(F.col("count") / BLOCK).cast("long").alias("blocks"))
    rows = hashed(classes, turns, kind).select("dim", "turn", prefix, "node", "raw").join(crowds, run).withColumn("block", F.pmod(F.xxhash64("raw"), F.col("blocks")))
    pairs = F.transform(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1), lambda j: F.struct(F.least("block", j).alias("one"), F.greatest("block", j).alias("two"), F.when(F.col("block") <= j, 0).otherwise(1).alias("side")))
    spread = rows.select(*run, "node", "raw", F.explode(pairs).alias("at")).select(*run, "at.one", "at.two", "at.side", "node", "raw")
    group = [*run, "one", "two"]
    return spread.repartition(*group).sortWithinPartitions(*group, "side").mapInArrow(tidied(compare), "a long, b long").distinct()


def window_links(classes: DataFrame, turns: range, kind: str, threshold: float, window: int) -> DataFrame:
    """Edges (a, b) that span the verified pairs of these passes."""

    def compare(batches):
        import pyarrow as pa

        part = TaskContext.get().partitionId()
        names = ["a", "b", "border", "place", "dim", "turn", "node", "raw"]
        tail: list[tuple] = []
        head_left, place = window, 0

        def out(edges, borders):
            rows = [(*e, None, None, None, None, None, None) for e in edges] + [(None, None, *x) for x in borders]
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.binary())
            return pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows), kinds)], names=names) if rows else None

        for batch in batches:
            rows = list(zip(*[batch.column(n).to_pylist() for n in ("dim", "turn", "node", "raw")]))
            borders = [(2 * part - 1, k, *r) for k, r in enumerate(rows[:head_left])]
            head_left -= len(borders)
            edges = spanning(tail + rows)
            tail = (tail + rows)[-window:]
            if (x := out(edges, borders)) is not None:
                yield x
        if tail and (x := out([], [(2 * part + 1, k - len(tail), *r) for k, r in enumerate(tail)])) is not None:
            yield x

    def spanning(rows: list[tuple]) -> list[tuple]:
        """Spanning edges of the links between rows at most window apart in the same pass."""
        out = []
        at = 0
        while at < len(rows):
            end = at
            while end < len(rows) and rows[end][:2] == rows[at][:2]:
                end += 1
            x = unit([r[3] for r in rows[at:end]], kind)
            left, right = [], []
            for lag in range(1, min(window, len(x) - 1) + 1):
                hit = np.flatnonzero(cosines(x[:-lag], x[lag:]) >= threshold)
                left.append(hit)
                right.append(hit + lag)
            if left:
                root = local_roots(len(x), np.concatenate(left), np.concatenate(right))
                out += [(rows[at + k][2], rows[at + int(root[k])][2]) for k in np.flatnonzero(root != np.arange(len(x)))]
            at = end
        return out

    def across(key, table):
        import pyarrow as pa

        rows = sorted(zip(*[table[n].to_pylist() for n in ("place", "dim", "turn", "node", "raw")]), key=lambda r: r[0])
        edges = spanning([r[1:] for r in rows])
        return pa.table({"a": pa.array([e[0] for e in edges], pa.int64()), "b": pa.array([e[1] for e in edges], pa.int64())})

    order = ["dim", "turn", "hash", "node"]
    ordered = hashed(classes, turns, kind).repartitionByRange(*order).sortWithinPartitions(*order).select("dim", "turn", "node", "raw")
    found = cut(ordered.mapInArrow(tidied(compare), "a long, b long, border long, place long, dim int, turn int, node long, raw binary"))
    # the last rows of a partition and the first of the next meet under the same border number
    borders = found.where("border is not null").select("border", "place", "dim", "turn", "node", "raw")
    seams = borders.groupBy("border").applyInArrow(across, "a long, b long")
    return found.where("border is null").select("a", "b").union(seams).distinct()


def counted_links(members: DataFrame, kind: str, threshold: float) -> DataFrame:
    """node, mark, links: the rows that each class of a component links with, by products of block pairs."""

    def run(key, table):
        import pyarrow as pa

        sides, raws = np.array(table["side"]), table["raw"].to_pylist()
        dims = np.array([len(r) for r in raws])
        weight, nodes, marks = np.array(table["weight"]), np.array(table["node"]), np.array(table["mark"])
        total = np.zeros(len(raws), np.int64)
        for d in np.unique(dims):
            one = np.flatnonzero((dims == d) & (sides == 0))
            two = np.flatnonzero((dims == d) & (sides == 1))
            if not len(one):
                continue
            x = unit([raws[k] for k in one], kind)
            if key[0].as_py().endswith("="):
                hit = x @ x.T >= threshold
                np.fill_diagonal(hit, False)
                total[one] = hit @ weight[one]
            elif len(two):
                hit = x @ unit([raws[k] for k in two], kind).T >= threshold
                total[one], total[two] = hit @ weight[two], hit.T @ weight[one]
        return pa.table({"node": pa.array(nodes, pa.int64()), "mark": pa.array(marks, pa.int64()), "links": pa.array(total)})

    sizes = members.groupBy("component").agg(F.ceil(F.count("*") / BLOCK).cast("long").alias("blocks"))
    rows = members.join(sizes, "component").withColumn("block", F.pmod(F.xxhash64("node", "mark"), F.col("blocks")))
    name = lambda i, j: F.concat_ws(":", F.col("component").cast("string"), i.cast("string"), j.cast("string"), F.when(i == j, "=").otherwise("x"))
    pairs = F.transform(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1), lambda j: F.struct(name(F.least("block", j), F.greatest("block", j)).alias("pair"), F.when(F.col("block") <= j, 0).otherwise(1).alias("side")))
    spread = rows.select("node", "mark", "weight", "raw", F.explode(pairs).alias("at")).select("at.pair", "at.side", "node", "mark", "weight", "raw")
    return spread.groupBy("pair").applyInArrow(run, "node long, mark long, links long").groupBy("node", "mark").agg(F.sum("links").alias("links"))


def near_duplicates(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", threshold: float = THRESHOLD, window: int = WINDOW) -> DataFrame:
    """vec_id, n_links, component_id, kept of every row.

    Null, zero and non-finite vectors link with nothing, nor do rows with a null id or vectors of another length.
    Rows that share an id are one node, whose links are pooled in component_id. Repeated rows link with one another.
    Other columns are ignored; an empty table gives no rows.
    """
    kind = "<f4" if vectors.schema[vec_col].dataType.simpleString() == "array<float>" else "<f8"
    rows = cut(valid(vectors, id_col, vec_col, kind))
    good = rows.where("raw is not null and vec_id is not null")
    classes = cut(good.groupBy("dim", "raw").agg(F.min("vec_id").alias("node"), F.count("*").alias("weight")).withColumn("mark", F.xxhash64("raw")))
    bits = prefix_bits(classes.count(), agreement(classes, kind), threshold, window)
    turns = passes_for(bits, threshold)
    edges = None
    for first in range(0, turns, PASSES_AT_ONCE):
        some = window_links(classes, range(first, min(turns, first + PASSES_AT_ONCE)), kind, threshold, window)
        crowd = crowded_links(classes, range(first, min(turns, first + PASSES_AT_ONCE)), bits, kind, threshold, window)
        some = some if crowd is None else some.union(crowd)
        edges = cut(some if edges is None else edges.union(some).distinct())
    own = good.join(classes.select("dim", "raw", "node", "mark", "weight"), ["dim", "raw"]).select("vec_id", "node", "mark", "weight")
    own = cut(own)
    twice = own.where("vec_id <> node").groupBy("vec_id").agg(F.min("node").alias("a"), F.max("node").alias("b"))
    pooled = twice.where("a < b").select("a", "b").union(twice.join(classes.select(F.col("node").alias("vec_id")).distinct(), "vec_id").select("vec_id", "a"))
    found = components(edges.union(pooled))
    members = classes.join(found, "node").select("node", "mark", "weight", "raw", "component")
    links = counted_links(members, kind, threshold)
    told = own.join(links, ["node", "mark"], "left").join(found, "node", "left")
    told = told.select("vec_id", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).cast("long").alias("n_links"), F.coalesce("component", "node").alias("component_id"))
    alone = rows.where("raw is null or vec_id is null").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return told.union(alone).withColumn("kept", F.col("vec_id") == F.col("component_id"))
