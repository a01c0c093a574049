"""Banded cubes: regions share normalised rank samples within a band of the score."""

from __future__ import annotations

import heapq

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .. import shared
from .query import Base, Cube

GROUP_MOST = 50_000  # shapes that one task covers; of more, the cover is found in rounds over their pairs


def scaling(x: Column, how: str) -> tuple[Column, Column]:
    """(head, shift) of a sample: it is (x - shift) / head when normalised. head: by its first score; minmax: by its range; length: to length one; none."""
    zero = F.lit(0.0)
    if how == "none":
        return F.lit(1.0), zero
    if how == "head":
        return F.try_element_at(x, F.lit(1)), zero
    if how == "minmax":
        lo, hi = F.array_min(x), F.array_max(x)
        return F.when(hi == lo, 1.0).otherwise(hi - lo), F.when(hi == lo, lo - 1.0).otherwise(lo)
    if how == "length":
        return F.sqrt(F.aggregate(x, zero, lambda a, v: a + v * v)), zero
    raise ValueError(f"normalisation {how!r}")


def normalise(sample: Column, how: str = "head") -> Column:
    """Sample scaled by its first score; by its range; to length one; or left as it is."""
    x = sample.cast("array<double>")
    head, shift = scaling(x, how)
    return F.transform(x, lambda v: (v - shift) / head)


def covers(a: Column, b: Column, half: float) -> Column:
    """Whether two normalised vectors have the same length and lie within half of each other in every coordinate, as pick has it."""
    near = F.forall(F.zip_with(a, b, lambda x, y: F.abs(x - y) <= F.lit(half)), lambda v: v)
    return (F.size(a) == F.size(b)) & near


def pick(x: np.ndarray, half: float, times: np.ndarray | None = None) -> tuple[list[int], np.ndarray]:
    """Greedy cover of rows of x, which count times each: (chosen rows, chosen row of each row); a row covers those within half in every coordinate.

    Next is the row that covers most uncovered ones, the first such row on ties. Gains only fall, so one that is out of
    date goes back into the heap with its present value. What a row covers is looked up among the rows sorted by the
    coordinate that parts them best, each time anew: memory is that of x.
    """
    n = len(x)
    unique, first, inverse = np.unique(x, axis=0, return_index=True, return_inverse=True)
    inverse = inverse.ravel()
    if half <= 0 or not n:
        return first.tolist(), first[inverse]
    width = [np.diff(np.searchsorted(np.sort(c), np.stack([c - half, c + half])), axis=0).sum() for c in unique.T]
    by = int(np.argmin(width))
    order = np.argsort(unique[:, by], kind="stable")
    sorted_, rank = unique[order], first[order]
    weight = np.bincount(inverse, weights=times)[order]
    along = sorted_[:, by]
    wider = half * (1 + 1e-9) + 1e-12 * np.abs(along)  # the differences below decide
    lo, hi = np.searchsorted(along, along - wider), np.searchsorted(along, along + wider, side="right")

    def near(i: int) -> np.ndarray:
        return lo[i] + np.flatnonzero((np.abs(sorted_[lo[i] : hi[i]] - sorted_[i]) <= half).all(1))

    open_ = np.ones(len(sorted_), bool)
    owner = np.full(len(sorted_), -1)
    heap = [(-int(weight[near(i)].sum()), int(rank[i]), i) for i in range(len(sorted_))]
    heapq.heapify(heap)
    chosen, left = [], len(sorted_)
    while left:
        gain, r, i = heapq.heappop(heap)
        mine = near(i)
        mine = mine[open_[mine]]
        now = int(weight[mine].sum())
        if now < -gain:
            if now:
                heapq.heappush(heap, (-now, r, i))
            continue
        owner[mine], open_[mine] = i, False
        left -= len(mine)
        chosen.append(r)
    back = np.empty(len(order), np.int64)
    back[order] = np.arange(len(order))
    return chosen, rank[owner][back[inverse]]


def _in_rounds(shapes: DataFrame, band: float) -> DataFrame:
    """(shape, owner) of the same greedy cover for any number of shapes (shape, length, norm, weight), in rounds.

    Pairs within the band come from an equi-join on grid cells of three coordinates and their neighbours. A shape is
    chosen in a round if each uncovered shape it covers has no better coverer: nothing that the greedy order puts first
    could change its gain. Ties go to the smaller shape number, as in pick.
    """
    cell = lambda k: F.floor(F.coalesce(F.try_element_at("norm", k), F.lit(0.0)) / F.lit(band * (1 + 1e-6))).cast("long")
    at = [cell(F.lit(-1)), cell(F.greatest(F.col("length") / 2, F.lit(1)).cast("int")), cell(F.greatest(F.col("length") - 1, F.lit(1)).cast("int"))]
    left = shapes.select(F.col("shape").alias("a"), "length", F.col("norm").alias("x"), *[c.alias(f"g{i}") for i, c in enumerate(at)])
    right = shapes.select(F.col("shape").alias("b"), "length", F.col("norm").alias("y"), "weight", *[c.alias(f"g{i}") for i, c in enumerate(at)])
    for i in range(3):
        right = right.withColumn(f"g{i}", F.explode(F.array(*[F.col(f"g{i}") + d for d in (-1, 0, 1)])))
    pairs = left.join(right, ["length", "g0", "g1", "g2"]).where(covers(F.col("x"), F.col("y"), band))
    pairs = shared.cut(pairs.select("a", "b", "weight").distinct())
    done = None
    while not pairs.isEmpty():
        gains = pairs.groupBy("a").agg(F.sum("weight").alias("gain"), F.count("*").alias("n"))
        ranked = pairs.join(gains, "a").withColumn("key", F.struct("gain", -F.col("a")))
        best = ranked.groupBy("b").agg(F.max("key").alias("top"))
        won = ranked.join(best, "b").where(F.col("key") == F.col("top")).groupBy("a", "n").agg(F.count("*").alias("won")).where("won = n").select("a")
        fresh = shared.cut(pairs.join(won, "a", "left_semi").select(F.col("b").alias("shape"), F.col("a").alias("owner")))
        done = fresh if done is None else done.union(fresh)
        pairs = shared.cut(pairs.join(fresh.select(F.col("shape").alias("b")), "b", "left_anti"))
    return done if done is not None else shapes.select("shape", F.col("shape").alias("owner")).limit(0)


def margin(head: Column, norm: Column, band: float) -> Column:
    """Half the band in score units, a little wider than what covers() admits, so that rounding can't push a score out."""
    largest = F.aggregate(norm, F.lit(1.0), lambda a, v: F.greatest(a, F.abs(v)))
    return F.abs(head) * (F.lit(band * (1 + 1e-9)) + largest * 1e-12)


def _split(samples: DataFrame, how: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(regions that can be normalised, with norm; the others; distinct shapes with the smallest region_id, their number and length)."""
    scored = samples.withColumn("x", F.col("sample").cast("array<double>"))
    scale, shift = scaling(F.col("x"), how)
    rows = scored.withColumn("head", scale).withColumn("shift", shift)
    good = F.coalesce((F.size("sample") > 0) & (F.col("head") > 0), F.lit(False))
    shaped = rows.where(good).withColumn("norm", F.transform("x", lambda v: (v - F.col("shift")) / F.col("head")))
    shapes = shaped.groupBy("norm").agg(F.min("region_id").alias("shape"), F.count("*").alias("weight")).withColumn("length", F.size("norm"))
    return shaped, rows.where(~good), shapes


def _covered(shapes: DataFrame, bands: list[float], most: int) -> DataFrame:
    """(band, shape, owner): the greedy cover for each band (by its number), side by side."""
    import pandas as pd

    many = [r["length"] for r in shapes.groupBy("length").count().where(F.col("count") > most).collect()]

    def cover(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("shape")
        _, owner = pick(np.array(pdf["norm"].tolist(), dtype=float), bands[key[0]], pdf["weight"].to_numpy())
        return pd.DataFrame({"band": key[0], "shape": pdf["shape"].to_numpy(), "owner": pdf["shape"].to_numpy()[owner]})

    few = shapes.where(~F.col("length").isin(many)) if many else shapes
    few = few.withColumn("band", F.explode(F.array(*[F.lit(i) for i in range(len(bands))])))
    # a set number of partitions: a cover is far dearer than its rows' bytes tell adaptive execution
    few = few.repartition(max(len(bands), int(shapes.sparkSession.conf.get("spark.sql.shuffle.partitions"))), "band", "length")
    out = few.groupBy("band", "length").applyInPandas(cover, "band int, shape long, owner long")
    for i, band in enumerate(bands if many else []):
        out = out.union(_in_rounds(shapes.where(F.col("length").isin(many)), band).select(F.lit(i).alias("band"), "shape", "owner"))
    return shared.cut(out)


def greedy(samples: DataFrame, eps: float, m: int, most: int = GROUP_MOST, how: str = "head") -> DataFrame:
    """samples with cell_id, head, shift, norm, half: each region mapped to a chosen region's normalised sample.

    One greedy cover over all samples of a length: the shape that covers most uncovered regions is next, on ties that of
    the smallest region_id. Equal shapes are one. Lengths of at most `most` shapes are covered in a task each, longer ones in
    rounds over their pairs; the cover is the same. how: the normalisation (see scaling); a sample that it can't scale
    is stored unshared, as it is. A sampled score is norm * head + shift, within half, which is in score units.
    """
    band = eps / m if m else 0.0
    shaped, alone, shapes = _split(samples, how)
    shapes = shared.cut(shapes) if band > 0 else shapes
    return _assembled(shaped, alone, shapes, _covered(shapes, [band], most) if band > 0 else None, band, samples.columns)


def _assembled(shaped: DataFrame, alone: DataFrame, shapes: DataFrame, mapped: DataFrame | None, band: float, columns: list[str]) -> DataFrame:
    """Regions with the cell that the cover (shape, owner) gives their shape; without a cover each shape is a cell."""
    own = shapes.select(F.col("norm").alias("own"), "shape")
    if mapped is None:
        cells = own.select("own", F.col("shape").alias("cell_id"), F.col("own").alias("cell"))
    else:
        chosen = shapes.select(F.col("shape").alias("owner"), F.col("norm").alias("cell"))
        cells = own.join(mapped.select("shape", "owner"), "shape").join(chosen, "owner").select("own", F.col("owner").alias("cell_id"), "cell")
    out = shaped.join(cells, F.col("norm") == F.col("own")).drop("norm", "own").withColumnRenamed("cell", "norm")
    out = out.withColumn("half", margin(F.col("head"), F.col("norm"), band))
    alone = alone.withColumn("cell_id", F.col("region_id")).withColumn("norm", F.coalesce("x", F.array().cast("array<double>")))
    alone = alone.withColumn("head", F.lit(1.0)).withColumn("shift", F.lit(0.0)).withColumn("half", margin(F.col("head"), F.col("norm"), 0.0))
    cols = [*columns, "cell_id", "head", "shift", "norm", "half"]
    return out.select(*cols).unionByName(alone.select(*cols))


def banded_cube(cube: Cube, eps: float, how: str = "head") -> Cube:
    """Banded form of a sample cube."""
    regions = greedy(cube.regions, eps, len(cube.positions), how=how).drop("sample")
    return Cube(cube.base, "banded", cube.positions, regions, eps, exact_first=how == "head")


def cells_of(cube: Cube) -> int:
    return cube.regions.select("cell_id").distinct().count()


class Covers:
    """The covers of a sample cube for several bands, found side by side: cells() of each, and each banded cube()."""

    def __init__(self, cube: Cube, eps: list[float], how: str = "head"):
        m = len(cube.positions)
        self.source, self.how = cube, how
        self.band = {e: e / m if m else 0.0 for e in eps}
        self.wide = [b for b in dict.fromkeys(self.band.values()) if b > 0]
        self.shaped, self.alone, shapes = _split(cube.regions, how)
        self.shapes = shared.cut(shapes)
        self.mapped = _covered(self.shapes, self.wide, GROUP_MOST) if self.wide else None

    def cells(self) -> DataFrame:
        """(eps, n_regions, n_cells, per_cell, stored_values)."""
        spark = self.shapes.sparkSession
        rest = self.alone.agg(F.count("*").alias("n"), F.coalesce(F.sum(F.greatest(F.size("sample"), F.lit(0))), F.lit(0)).alias("w")).first()
        total = (self.shapes.agg(F.sum("weight")).first()[0] or 0) + rest["n"]
        named = spark.createDataFrame([(float(e), self.wide.index(b) if b > 0 else -1) for e, b in self.band.items()], "eps double, band int")
        each = self.shapes.select(F.lit(-1).alias("band"), "shape")
        if self.mapped is not None:
            each = each.union(self.mapped.select("band", F.col("owner").alias("shape")).distinct())
        sums = each.join(self.shapes.select("shape", "length"), "shape").groupBy("band").agg(F.count("*").alias("c"), F.sum("length").alias("w"))
        out = named.join(sums, "band", "left")
        n_cells = F.coalesce("c", F.lit(0)) + rest["n"]
        values = F.coalesce("w", F.lit(0)) + rest["w"] + 2 * total + len(self.source.positions)
        return out.select("eps", F.lit(total).cast("long").alias("n_regions"), n_cells.cast("long").alias("n_cells"), (F.lit(float(total)) / n_cells).alias("per_cell"), values.cast("long").alias("stored_values"))

    def cube(self, eps: float) -> Cube:
        band = self.band[eps]
        mapped = self.mapped.where(F.col("band") == self.wide.index(band)) if band > 0 else None
        columns = self.source.regions.columns
        regions = _assembled(self.shaped, self.alone, self.shapes, mapped, band, columns).drop("sample")
        return Cube(self.source.base, "banded", self.source.positions, regions, eps, exact_first=self.how == "head")


def cells_by_eps(cube: Cube, eps: list[float], how: str = "head") -> DataFrame:
    """(eps, n_regions, n_cells, per_cell, stored_values) of the banded cube for each band, all covered side by side."""
    return Covers(cube, eps, how).cells()


def fit_eps(cube: Cube, budget: int, lo: float = 0.0, hi: float = 1.0, steps: int = 8, at_once: int = 4) -> tuple[float, Cube]:
    """Least band (to hi / 2**steps) whose banded cube stores at most budget values; the widest if none does.

    at_once halvings are tried together: 2**at_once - 1 bands side by side.
    """
    best, todo = hi, steps
    while todo > 0:
        now = min(todo, at_once)
        tries = [lo + (hi - lo) * i / 2**now for i in range(1, 2**now)]
        good = sorted(r["eps"] for r in cells_by_eps(cube, tries).collect() if r["stored_values"] <= budget)
        # sizes need not fall with every wider band: the least that fits
        best = hi = good[0] if good else hi
        lo = max([t for t in tries if t < hi], default=lo)
        todo -= now
    return best, banded_cube(cube, best)


def of_base(base: Base, positions: list[int], eps: float) -> Cube:
    from .query import cube_at

    return banded_cube(cube_at(base, positions), eps)
