"""The experiments: survivors, sizes, cells and positions by k, m, band, workload, objects and regions."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import shared
from ..operators import banded, metrics, query, sample_cube, scores, tuner, workload
from . import profiles as P

KS = [1, 5, 10, 20, 30, 40, 50]
MS = [5, 10, 20, 50, 100]
QUERIES_LOGGED, K_MOST, K_LARGE = 200, 160, 10_000
EPS = [round(0.01 * i, 2) for i in range(1, 11)]
MATCHED = {10: 0.01, 9: 0.02, 8: 0.0225, 7: 0.0275, 6: 0.0325, 5: 0.04, 4: 0.05, 3: 0.06}
N_TESTS = 5


def base_of(spark: SparkSession, sf_dir: str, profile: P.Profile) -> query.Base:
    return query.Base.of(profile.facts(spark, sf_dir), profile.spec)


def test_objects(base: query.Base) -> DataFrame:
    """N_TESTS objects spread evenly over the range of their (numeric) names: at each mark the next one."""
    top = base.cells.agg(F.max("object")).first()[0] or 0
    marks = [(2 * j + 1) * top // (2 * N_TESTS) for j in range(N_TESTS)]
    found = base.cells.agg(*[F.min(F.when(F.col("object") >= x, F.col("object"))).alias(f"o{j}") for j, x in enumerate(marks)])
    return found.select(F.explode(F.array(*[f"o{j}" for j in range(N_TESTS)])).alias("object")).distinct()


def test_sql(p: P.Profile) -> str:
    """WITH clause that ends in tests (object): the same in SQL."""
    marks = ", ".join(f"min(object) FILTER (WHERE object >= {2 * j + 1} * top // {2 * N_TESTS})" for j in range(N_TESTS))
    return f"{P.brute_sql(p)},\ntests AS (SELECT DISTINCT unnest([{marks}]) AS object FROM f, (SELECT max(object) AS top FROM f))"


class Lab:
    """Cells, workload and one sample cube that holds every position an experiment needs; its methods are cubes of some of them."""

    def __init__(self, spark: SparkSession, sf_dir: str, profile: P.Profile, ms=(10,), loads=("default",), even=True):
        self.base = base = base_of(spark, sf_dir, profile)
        self.tests = test_objects(base)
        self.vectors = {f"even_{m}": sample_cube.even_positions(base.objects, m) for m in ms} if even else {}
        self.costs: dict[str, float] = {}
        for load in loads:
            counts = shared.written(tuner.counted(workload.ranks(base, self.load(load))), "ranks")
            gains = tuner.Gains.of_counts(counts, tuner.candidates(counts))
            for m in ms:
                name = f"tuned_{m}" if load == "default" else f"{load}_{m}"
                positions, self.costs[name] = tuner.program(gains, m)
                self.vectors[name] = tuner.filled(positions, m, base.objects)

    @cached_property
    def whole(self) -> query.Cube:
        """Made when a cube is first asked for, as some experiments need positions alone."""
        whole = query.cube_at(self.base, sorted({p for v in self.vectors.values() for p in v}))
        whole.regions = shared.written(whole.regions, "regions")
        return whole

    @cached_property
    def own(self) -> DataFrame:
        """Scores of the test objects, which every cube meets."""
        return shared.written(scores.target_scores(self.base.cells, self.base.spec, self.base.n, self.tests).select("region_id", "object", "n", "score"), "scores")

    def load(self, name: str) -> DataFrame:
        """default: 200 queries with k up to 160; large: with k up to 10000; accurate: 10 queries, those of the tests among them."""
        cells, spark = self.base.cells, self.base.cells.sparkSession
        if name == "default":
            return workload.uniform(cells, QUERIES_LOGGED, K_MOST)
        if name == "large":
            return workload.uniform(cells, QUERIES_LOGGED, K_LARGE)
        own = [r["object"] for r in self.tests.orderBy("object").collect()]
        kind = dict(self.tests.dtypes)["object"]
        rows = [(2 * i + j, o, k, 1 / (2 * len(own))) for i, o in enumerate(own) for j, k in enumerate((10, 20))]
        return spark.createDataFrame(rows, f"query_id long, object {kind}, k int, prob double")

    def cube(self, name: str) -> query.Cube:
        return self.whole.only(self.vectors[name], "even" if name.startswith("even") else "tuned")

    def banded(self, name: str, eps: float) -> query.Cube:
        got = banded.banded_cube(self.cube(name), eps)
        got.regions = shared.written(got.regions, "regions")
        return got

    def curve(self, cubes: dict[str, query.Cube], ks: list[int] = KS) -> DataFrame:
        """(method, k, survivors, verified): means over the test objects."""
        out = None
        for name, cube in cubes.items():
            got = query.survivors(cube, self.tests, ks, own=self.own).groupBy("k").agg(F.avg("survivors").alias("survivors"), F.avg("verified").alias("verified"))
            one = got.select(F.lit(name).alias("method"), "k", "survivors", "verified")
            out = one if out is None else out.union(one)
        return out

    def scan(self, ks: list[int] = KS) -> DataFrame:
        """What scan-all verifies: every region of a test object."""
        mine = self.own.groupBy("object").count()
        mean = mine.agg(F.avg("count").alias("survivors"))
        return mean.select(F.lit("scan").alias("method"), F.explode(F.array(*map(F.lit, ks))).alias("k"), "survivors", F.col("survivors").alias("verified"))


def by_k(profile: P.Profile, m: int = 10, band: tuple[int, float] = (10, 0.05)):
    """Regions verified by each method for k answers; band: positions and width of the banded cube."""

    def run(spark, sf_dir):
        lab = Lab(spark, sf_dir, profile, ms=sorted({m, band[0]}))
        cubes = {"even": lab.cube(f"even_{m}"), "tuned": lab.cube(f"tuned_{m}"), "banded": lab.banded(f"tuned_{band[0]}", band[1])}
        return lab.scan().union(lab.curve(cubes))

    return run


def by_m(profile: P.Profile, k: int = 20):
    """Regions verified with m positions."""

    def run(spark, sf_dir):
        lab = Lab(spark, sf_dir, profile, ms=MS)
        return lab.curve({name: lab.cube(name) for name in lab.vectors}, [k])

    return run


def sizes(profile: P.Profile):
    """Stored values of even cubes with m positions and their share of store-all."""

    def run(spark, sf_dir):
        base = base_of(spark, sf_dir, profile)
        return metrics.sizes_at(base, {f"even_{m}": sample_cube.even_positions(base.objects, m) for m in MS})

    return run


def sizes_sql(p: P.Profile) -> str:
    each = ", ".join(map(str, MS))
    return f"""{P.brute_sql(p)},
g AS (SELECT DISTINCT {', '.join(p.spec.region_cols)}, n_objects FROM ranks),
ms AS (SELECT unnest([{each}]) AS want, (SELECT count(DISTINCT object) FROM f) AS n),
ps AS (SELECT DISTINCT want, 1 + (j * n) // least(want, n) AS p, least(want, n) AS m FROM ms, (SELECT unnest(range(0, {max(MS)})) AS j) WHERE j < least(want, n)),
v AS (SELECT 'even_' || want AS cube, any_value(m) AS m, (SELECT count(*) FROM g) * 2 + 1 + sum((SELECT count(*) FROM g WHERE n_objects >= p)) AS stored_values, (SELECT sum(n_objects) FROM g) AS store_all FROM ps GROUP BY want)
SELECT cube, CAST(m AS BIGINT) AS m, CAST(stored_values AS BIGINT) AS stored_values, CAST(store_all AS BIGINT) AS store_all, CAST(store_all AS DOUBLE) / CAST(stored_values AS BIGINT) AS ratio FROM v"""


def tuned_sizes(profile: P.Profile):
    """The same for tuned cubes."""

    def run(spark, sf_dir):
        lab = Lab(spark, sf_dir, profile, ms=MS, even=False)
        return metrics.sizes_at(lab.base, lab.vectors)

    return run


def workloads(profile: P.Profile, m: int = 10):
    """Positions, expected cost and verified regions of cubes tuned on three workloads, beside the even cube."""

    def run(spark, sf_dir):
        lab = Lab(spark, sf_dir, profile, ms=(m,), loads=("default", "large", "accurate"))
        told = [(name, ",".join(map(str, v)), lab.costs.get(name)) for name, v in lab.vectors.items()]
        held = spark.createDataFrame(told, "method string, positions string, expected_cost double")
        return lab.curve({name: lab.cube(name) for name in lab.vectors}).join(F.broadcast(held), "method")

    return run


def bands(profile: P.Profile, m: int = 10):
    """Cells and stored values of the tuned cube's banded form per band."""

    def run(spark, sf_dir):
        lab = Lab(spark, sf_dir, profile, ms=(m,), even=False)
        return banded.cells_by_eps(lab.cube(f"tuned_{m}"), EPS)

    return run


def matched(profile: P.Profile, k: int = 20):
    """Tuned cubes of 10 to 3 positions beside banded ones: sizes at the published bands, and at the least band tried that is no larger, with what both verify."""

    def run(spark, sf_dir):
        lab = Lab(spark, sf_dir, profile, ms=sorted(MATCHED), even=False)
        source = lab.cube(f"tuned_{max(MATCHED)}")
        sizes_ = {m: metrics.stored_values(lab.cube(f"tuned_{m}")) for m in MATCHED}
        tries = sorted({*MATCHED.values(), *[round(0.005 * 1.4**i, 4) for i in range(14)]})
        covers = banded.Covers(source, tries)
        found = {r["eps"]: r["stored_values"] for r in covers.cells().collect()}
        fitted = {m: min([e for e in tries if found[e] <= sizes_[m]], default=max(tries)) for m in MATCHED}
        cubes = {f"tuned_{m}": lab.cube(f"tuned_{m}") for m in MATCHED}
        for e in sorted(set(fitted.values())):
            cubes[f"banded_{e}"] = covers.cube(e)
        seen = {r["method"]: r["verified"] for r in lab.curve(cubes, [k]).collect()}
        rows = [(m, sizes_[m], MATCHED[m], found[MATCHED[m]], fitted[m], found[fitted[m]], seen[f"tuned_{m}"], seen[f"banded_{fitted[m]}"]) for m in sorted(MATCHED, reverse=True)]
        return spark.createDataFrame(rows, "m int, tuned_values long, published_eps double, published_values long, fitted_eps double, fitted_values long, tuned_verified double, banded_verified double")

    return run


def by_profile(profiles: tuple, k: int = 10, m: int = 10, band: tuple[int, float] = (18, 0.059)):
    """Objects, regions, sizes and verified regions of each method on each profile."""

    def run(spark, sf_dir):
        out = None
        for p in profiles:
            lab = Lab(spark, sf_dir, p, ms=sorted({m, band[0]}))
            cubes = {"even": lab.cube(f"even_{m}"), "tuned": lab.cube(f"tuned_{m}"), "banded": lab.banded(f"tuned_{band[0]}", band[1])}
            card = metrics.profile_card(lab.base).first()
            held = spark.createDataFrame([(name, metrics.stored_values(c), card["n_objects"], card["n_regions"], card["store_all_values"]) for name, c in cubes.items()], "method string, stored_values long, n_objects long, n_regions long, store_all_values long")
            one = lab.curve(cubes, [k]).join(F.broadcast(held), "method").withColumn("profile", F.lit(p.name))
            out = one if out is None else out.union(one)
        return out

    return run


def even_survivors(profile: P.Profile, m: int = 10):
    """Survivors and verified regions of the even cube for each test object and k; SQL can say these."""

    def run(spark, sf_dir):
        base = base_of(spark, sf_dir, profile)
        return query.survivors(query.even_cube(base, m), test_objects(base), KS)

    return run


def even_survivors_sql(p: P.Profile, m: int = 10) -> str:
    region = ", ".join(p.spec.region_cols)
    order = "DESC" if p.spec.descending else "ASC"
    ahead, not_ahead = (">", "<=") if p.spec.descending else ("<", ">=")
    return f"""{test_sql(p)},
pos AS (SELECT DISTINCT 1 + (j * n) // least({m}, n) AS position FROM (SELECT unnest(range(0, {m})) AS j), (SELECT count(DISTINCT object) AS n FROM f) WHERE j < least({m}, n)),
rn AS (SELECT {region}, score, row_number() OVER (PARTITION BY {region} ORDER BY score {order}, object) AS r FROM sc),
sm AS (SELECT {region}, position, score FROM rn JOIN pos ON r = position),
own AS (SELECT {region}, object, score AS s, n_objects FROM ranks WHERE object IN (SELECT object FROM tests)),
bd AS (SELECT object, {region}, any_value(n_objects) AS n_objects, coalesce(max(position) FILTER (WHERE score {ahead} s), 0) + 1 AS best,
  least(coalesce(min(CASE WHEN score = s THEN position ELSE position - 1 END) FILTER (WHERE score {not_ahead} s), any_value(n_objects)), any_value(n_objects)) AS w
  FROM own LEFT JOIN sm USING ({region}) GROUP BY object, {region}),
wt AS (SELECT object, best, greatest(best, w) AS worst, CAST(best AS DOUBLE) / n_objects AS b, CAST(greatest(best, w) AS DOUBLE) / n_objects AS v FROM bd),
nth AS (SELECT object, v, row_number() OVER (PARTITION BY object ORDER BY v) AS k FROM wt),
ks AS (SELECT object, k FROM tests, (SELECT unnest({KS}) AS k)),
lim AS (SELECT ks.object, ks.k, nth.v FROM ks LEFT JOIN nth ON nth.object = ks.object AND nth.k = ks.k)
SELECT CAST(lim.object AS BIGINT) AS object, CAST(lim.k AS BIGINT) AS k, count(*) AS survivors, count(*) FILTER (WHERE best < worst) AS verified FROM wt JOIN lim ON wt.object = lim.object AND (lim.v IS NULL OR wt.b <= lim.v) GROUP BY ALL"""
