"""Cubes and the two-phase spotlight query."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .. import shared
from ..functions import aggs, lattice
from ..functions.codes import Codes
from ..spec import CubeSpec
from . import bounds, dense, sample_cube, scores

WEIGHTS = {"one": "1", "percentile": "1 / n_objects", "support": "1 / n_tuples"}


def weighted(rank: Column, weight) -> Column:
    """Weighted rank; the two fractions divide once, so that equal ones compare equal."""
    if weight == "percentile":
        return rank / F.col("n_objects")
    if weight == "support":
        return rank / F.col("n_tuples")
    if weight == "one":
        return rank.cast("double")
    return rank * (weight if isinstance(weight, Column) else F.expr(weight))


MOST_LOCAL = 20_000  # survivors that are brought to the driver to be verified; more stay on the executors

MOST_HELD = 2_000_000  # rows of an object that a task holds for a holistic aggregate


@dataclass
class Base:
    """Coded cells of a spec over facts, shared by all methods; the cells are dealt by object."""

    spec: CubeSpec
    codes: Codes
    cells: DataFrame
    n: dict
    _objects: int | None = field(default=None)
    _print: str | None = field(default=None)
    _blocks: DataFrame | None = field(default=None)
    _dense: bool | None = field(default=None)

    @classmethod
    def of(cls, facts: DataFrame, spec: CubeSpec, keep: bool = True) -> "Base":
        codes = Codes(facts, spec)
        # a set number of partitions, so that adaptive execution leaves the dealing as it is and no step need repeat it
        parts = int(facts.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        cells = codes.cells().repartition(parts, "object")
        return cls(codes.spec, codes, cells.persist(StorageLevel.MEMORY_AND_DISK) if keep else cells, codes.n)

    @property
    def scores(self) -> DataFrame:
        """Every score; computed anew by each user, as there may be regions times objects of them."""
        return scores.all_scores(self.cells, self.spec, self.n)

    @property
    def catalog(self) -> DataFrame:
        """Regions with n_objects and n_tuples."""
        if self.dense and self.blocks is not None:
            return dense.samples(self.cells, self.spec, self.n, self.objects, [], self.blocks).drop("sample")
        return aggs.sizes(self.cells, self.spec, self.n)

    @property
    def objects(self) -> int:
        if self._objects is None:
            self._objects = self.cells.select("object").distinct().count()
        return self._objects

    @property
    def dense(self) -> bool:
        """Whether scores are computed by blocks of objects (operators.dense). Rows of a holistic aggregate's object must fit a task's block."""
        if self._dense is None:
            self._dense = dense.fits(self.cells, self.spec, self.n)
            if self._dense and self.spec.agg.holistic:
                self._dense = (self.cells.groupBy("object").count().agg(F.max("count")).first()[0] or 0) <= MOST_HELD
        return self._dense

    @property
    def blocks(self) -> DataFrame | None:
        """The cells packed by blocks of objects, a written table; None where all scores fit in one round, which packs them on the way."""
        if self._blocks is None and dense.n_rounds(self.spec, self.n, self.objects) > 1:
            self._blocks = shared.written(dense.packed(self.cells, self.spec, self.n), "blocks")
        return self._blocks

    @property
    def fingerprint(self) -> str:
        """Of the cells: their number and the sum of their hashes."""
        if self._print is None:
            plain = [F.col(c).cast("string") for c in sorted(self.cells.columns)]
            rows, total = self.cells.agg(F.count("*"), F.sum(F.xxhash64(*plain).cast("decimal(38,0)"))).first()
            self._print = f"{rows}:{total or 0}"
        return self._print

    def done(self) -> None:
        self.cells.unpersist()
        self.codes.raw.unpersist()


@dataclass
class Cube:
    """Stored form of one method: kind, positions, regions (catalog with samples or bands).

    cap: what bounds a worst rank without a sampled position: "region" (its objects) or "global" (all objects).
    exact_first: whether bands keep the first sampled score itself.
    """

    base: Base
    kind: str
    positions: list
    regions: DataFrame
    eps: float | None = None
    cap: str = "region"
    exact_first: bool = True

    def bounded(self, target, closed: bool = True, own: DataFrame | None = None) -> DataFrame:
        """Regions where the target occurs with its score and best and worst rank. target: an object, or a DataFrame of a few, named in object. own: its target scores, where they are at hand."""
        base = self.base
        own = scores.target_scores(base.cells, base.spec, base.n, target) if own is None else own
        own = own.select("region_id", "object", F.col("score").alias("s"), F.col("n").alias("n_target"))
        own = own if isinstance(target, DataFrame) else own.drop("object")
        small = lattice.count(base.spec, base.n) <= scores.MOST_BROADCAST
        rows = self.regions.join(F.broadcast(own) if small else own, "region_id")
        signed = F.col("s") * base.spec.better
        if self.kind == "banded":
            best, worst = bounds.from_bands(signed.cast("double"), F.col("head"), F.col("shift"), F.col("norm"), F.col("half"), F.col("n_objects"), self.positions, self.exact_first)
        else:
            cap = F.lit(base.objects).cast("long") if self.cap == "global" else None
            best, worst = bounds.from_samples(signed, F.col("sample"), F.col("n_objects"), self.positions, closed, cap)
        return rows.withColumn("best", best).withColumn("worst", worst)


    def only(self, positions: list[int], kind: str | None = None) -> "Cube":
        """The sample cube of some of the positions."""
        held = F.array(*[F.lit(self.positions.index(p)) for p in positions]) if positions else F.array().cast("array<int>")
        kept = F.filter("sample", lambda x, i: F.array_contains(held, i))
        return Cube(self.base, kind or self.kind, list(positions), self.regions.withColumn("sample", kept), cap=self.cap)


def even_cube(base: Base, m: int) -> Cube:
    return cube_at(base, sample_cube.even_positions(base.objects, m), "even")


def cube_at(base: Base, positions: list[int], kind: str = "tuned") -> Cube:
    if base.dense:
        return Cube(base, kind, list(positions), dense.samples(base.cells, base.spec, base.n, base.objects, list(positions), base.blocks))
    return Cube(base, kind, list(positions), sample_cube.build(base.scores, base.catalog, base.spec, base.n, list(positions)))


def prune(bounded: DataFrame, k: int, weight="percentile") -> tuple[DataFrame, float]:
    """(survivors, threshold): threshold is the k-th least weighted worst rank, or infinite with fewer than k regions."""
    rows = bounded.withColumn("w_best", weighted(F.col("best"), weight)).withColumn("w_worst", weighted(F.col("worst"), weight))
    least = rows.select("w_worst").orderBy("w_worst").limit(k).agg(F.count("*"), F.max("w_worst")).first()
    limit = float(least[1]) if k > 0 and least[0] >= k else float("inf")
    return rows.where(F.col("w_best") <= F.lit(limit)), limit


def survivors(cube: Cube, targets: DataFrame, ks: list[int], weight="percentile", own: DataFrame | None = None) -> DataFrame:
    """(object, k, survivors, verified) of each target and k: regions that pruning leaves, and those of them whose bounds differ. own: as for bounded."""
    rows = cube.bounded(targets, own=own).withColumn("w_best", weighted(F.col("best"), weight)).withColumn("w_worst", weighted(F.col("worst"), weight))
    # read twice below: bounds are found once
    rows = shared.written(rows.select("object", "best", "worst", "w_best", "w_worst"), "bounds")
    nth = F.row_number().over(Window.partitionBy("object").orderBy("w_worst"))
    limits = rows.withColumn("k", nth).where(F.col("k").isin(ks)).select(F.col("object").alias("of"), "k", F.col("w_worst").alias("limit"))
    every = rows.select("object", "best", "worst", "w_best", F.explode(F.array(*map(F.lit, ks))).alias("k"))
    met = every.join(F.broadcast(limits.withColumnRenamed("k", "at")), (F.col("object") == F.col("of")) & (F.col("k") == F.col("at")), "left")
    left = met.where(F.col("limit").isNull() | (F.col("w_best") <= F.col("limit")))
    return left.groupBy("object", "k").agg(F.count("*").alias("survivors"), F.count_if(F.col("best") < F.col("worst")).alias("verified"))


def check_weight(rows: DataFrame, weight) -> None:
    """Raises ValueError for a weight that is not positive somewhere."""
    if weight in ("one", "percentile", "support"):
        return
    expr = weight if isinstance(weight, Column) else F.expr(weight)
    if rows.agg(F.count_if(expr.isNull() | (expr <= 0))).first()[0]:
        raise ValueError("a weight must be positive in every region")


def shown(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Answers with their score in the measure's own unit."""
    return df.withColumn("score", spec.shown(F.col("score")))


def top_regions(cube: Cube, target, k: int, weight="percentile", where: str | None = None, skip_tight: bool = True, stats: dict | None = None, verify: str = "batch") -> DataFrame:
    """(region columns, region_id, score, rank, n_objects, n_tuples, value): the k regions of least weighted rank, ties by region_id.

    Bounds leave few survivors; those whose bounds meet need no verification, the others are ranked in one job
    (batch) or in growing waves by best bound, whose verified ranks tighten the threshold (waves). where restricts
    the regions. stats, if given, gets survivors and verified. An unknown target gives no rows. Up to MOST_LOCAL survivors
    come to the driver, from which they are broadcast; more are verified where they are.
    """
    base, spec = cube.base, cube.base.spec
    stats = {} if stats is None else stats
    cols = ["region_id", *spec.region_cols, "s", "n_objects", "n_tuples"]
    rows = cube.bounded(target)
    rows = (rows.where(where) if where else rows).persist(StorageLevel.MEMORY_AND_DISK)
    try:
        check_weight(rows, weight)
        survivors, limit = prune(rows, k, weight)
        tight = F.col("best") == F.col("worst") if skip_tight else F.lit(False)
        survivors = survivors.select(*cols, "best", "w_best", tight.alias("tight"))
        some = survivors.limit(MOST_LOCAL + 1).collect()
        if len(some) <= MOST_LOCAL:
            left = rows.sparkSession.createDataFrame(some, survivors.schema)
            counted = len(some), sum(not r["tight"] for r in some)
        else:
            left = shared.written(survivors, "survivors")
            counted = left.agg(F.count("*"), F.count_if(~F.col("tight"))).first()
    finally:
        rows.unpersist()
    stats |= {"survivors": counted[0], "verified": counted[1], "threshold": limit}
    known = left.where("tight").select(*cols, F.col("best").alias("rank"))
    loose = left.where("not tight")
    if verify == "waves" and stats["verified"]:
        got = known.union(_waves(base, loose, known, k, weight, stats["verified"], stats, cols, target))
    elif stats["verified"]:
        if base.dense and spec.agg.holistic:  # its cells are rows, of which every region would meet many
            ranks = dense.ranks(base.cells, spec, base.n, base.objects, [target], base.blocks)
        else:
            ranks = scores.exact_ranks(base.cells, spec, base.n, loose.select("region_id", *spec.region_cols, "s"), stats["verified"], target)
        got = known.union(loose.select(*cols).join(ranks.select("region_id", "rank"), "region_id").select(*cols, "rank"))
    else:
        got = known
    out = got.withColumn("value", weighted(F.col("rank"), weight)).withColumnRenamed("s", "score")
    return shown(out.orderBy("value", "region_id").limit(k), spec)


def _waves(base: Base, loose: DataFrame, known: DataFrame, k: int, weight, total: int, stats: dict, cols: list[str], target) -> DataFrame:
    """Survivors verified in waves by best bound until the next bound exceeds the k-th least value known."""
    spark = base.cells.sparkSession
    values = [r["v"] for r in known.select(weighted(F.col("rank"), weight).alias("v")).orderBy("v").limit(k).collect()]
    out, size, after, n_done = None, max(4 * k, 16), None, 0
    while n_done < total:
        rest = loose if after is None else loose.where((F.col("w_best") > after[0]) | ((F.col("w_best") == after[0]) & (F.col("region_id") > after[1])))
        wave = rest.orderBy("w_best", "region_id").limit(size).persist()
        last = wave.agg(F.max(F.struct("w_best", "region_id")), F.min("w_best"), F.count("*")).first()
        if not last[2] or (len(values) >= k and last[1] > sorted(values)[k - 1]):
            break
        ranks = scores.exact_ranks(base.cells, base.spec, base.n, wave.select("region_id", *base.spec.region_cols, "s"), last[2], target)
        part = wave.select(*cols).join(ranks.select("region_id", "rank"), "region_id").select(*cols, "rank").persist()
        values = sorted(values + [r["v"] for r in part.select(weighted(F.col("rank"), weight).alias("v")).orderBy("v").limit(k).collect()])[:k]
        out = part if out is None else out.union(part)
        n_done += last[2]
        after, size = (last[0]["w_best"], last[0]["region_id"]), size * 2
    stats["verified"] = n_done
    return out if out is not None else spark.createDataFrame([], loose.select(*cols).withColumn("rank", F.lit(0).cast("long")).schema)


def children(base: Base, target, region: dict, weight="percentile") -> DataFrame:
    """One-step-finer regions of a region with the target's ranks: an open category bound, or an interval shortened by one code."""
    spec, n = base.spec, base.n
    near = F.lit(False)
    same_cats = [F.col(c) == region[c] for c in spec.cat_cols]
    same_rngs = [(F.col(f"{r.name}_lo") == region[f"{r.name}_lo"]) & (F.col(f"{r.name}_hi") == region[f"{r.name}_hi"]) for r in spec.ranges]

    def all_but(skip, parts):
        out = F.lit(True)
        for k, p in enumerate(parts):
            if k != skip:
                out = out & p
        return out

    for k, c in enumerate(spec.cat_cols):
        if region[c] == 0:
            near = near | ((F.col(c) != 0) & all_but(k, same_cats + same_rngs))
    for k, r in enumerate(spec.ranges):
        lo, hi = F.col(f"{r.name}_lo"), F.col(f"{r.name}_hi")
        step = ((lo == region[f"{r.name}_lo"] + 1) & (hi == region[f"{r.name}_hi"])) | ((lo == region[f"{r.name}_lo"]) & (hi == region[f"{r.name}_hi"] - 1))
        near = near | (step & all_but(len(same_cats) + k, same_cats + same_rngs))
    own = scores.target_scores(base.cells, spec, n, target).where(near).withColumnRenamed("score", "s")
    most = sum(n[c.name] for c in spec.cats) + 2 * len(spec.ranges)
    ranks = scores.exact_ranks(base.cells, spec, n, own, most, target)
    out = own.drop("n").join(ranks, "region_id").withColumn("value", weighted(F.col("rank"), weight))
    return shown(out.withColumnRenamed("s", "score"), spec).drop("object").orderBy("value", "region_id")


def global_rank(base: Base, target) -> DataFrame:
    """rank and n_objects of the target in the region that holds everything; no row for an unknown target."""
    region = {c: 0 for c in base.spec.cat_cols}
    for r in base.spec.ranges:
        region |= {f"{r.name}_lo": 1, f"{r.name}_hi": base.n[r.name]}
    return scores.exact_rank(base.cells, base.spec, target, region)


def whole_region(base: Base) -> str:
    return lattice.whole(base.spec, base.n)
