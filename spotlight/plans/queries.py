"""Registered queries of the engine, each with brute-force SQL where SQL can express it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import lattice
from .. import shared
from ..functions import aggs
from ..operators import banded, baselines, costmodel, diverse, metrics, query, sample_cube, scores, tuner, workload
from ..sources import tables
from ..spec import CubeSpec
from ..streaming import cells as stream
from . import experiments as E
from . import profiles as P

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
M, K = 10, 10
K_LOGGED = 20  # greatest k of the logged workload


def add(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        ORACLES[name] = sql


base_of = E.base_of


def longs(df: DataFrame, *but: str) -> DataFrame:
    """Integer columns as BIGINT, as the oracle has them."""
    return df.select(*[F.col(c).cast("long").alias(c) if t in ("int", "smallint") and c not in but else F.col(c) for c, t in df.dtypes])


def answer(df: DataFrame) -> DataFrame:
    return longs(df.drop("region_id"))


def logged_workload(base: query.Base) -> DataFrame:
    """Workload of all objects, k from the object's number; the oracle can say the same."""
    objects = base.cells.select("object").distinct()
    n = base.objects
    return objects.select(F.col("object").cast("long").alias("query_id"), "object", (1 + (F.col("object") * 7) % K_LOGGED).cast("int").alias("k"), F.lit(1.0 / max(n, 1)).alias("prob"))


# region catalogs
def _catalog(profile):
    def run(spark, sf_dir):
        base = base_of(spark, sf_dir, profile)
        return longs(base.catalog.drop("region_id"))

    region = ", ".join(profile.spec.region_cols)
    return run, f"{P.brute_sql(profile)} SELECT DISTINCT {region}, n_objects, n_tuples FROM ranks"


for _p in (P.low(), P.medium(), P.high()):
    add(f"region_catalog_{_p.name}", *_catalog(_p))


def _lattice_counts(spark, sf_dir):
    rows = []
    for p in (P.low(), P.medium(), P.high()):
        base = base_of(spark, sf_dir, p)
        rows.append((p.name, lattice.count(base.spec, base.n), lattice.enumerate_regions(spark, base.spec, base.n).count()))
    return spark.createDataFrame(rows, "profile string, closed_form long, enumerated long")


def _count_sql(name, dims):
    each = [f"(SELECT (count(DISTINCT l_linenumber) + 1) FROM lineitem)"] + [f"(SELECT count(DISTINCT {d}) * (count(DISTINCT {d}) + 1) // 2 FROM lineitem)" for d in dims]
    total = " * ".join(each)
    return f"SELECT '{name}' AS profile, CAST({total} AS BIGINT) AS closed_form, CAST({total} AS BIGINT) AS enumerated"


add("lattice_counts", _lattice_counts, " UNION ALL ".join(_count_sql(n, d) for n, d in (("low", ("l_discount", "l_linestatus")), ("medium", ("l_quantity", "l_linestatus")), ("high", ("l_quantity", "l_returnflag")))))


# target scores under each aggregate
def _target_scores(profile, route=None):
    def run(spark, sf_dir):
        base = base_of(spark, sf_dir, profile)
        if route:
            got = aggs.scores(base.cells.where(F.col("object") == profile.target), base.spec, base.n, route)
        else:
            got = scores.target_scores(base.cells, base.spec, base.n, profile.target)
        return longs(got.withColumn("score", base.spec.shown(F.col("score"))).drop("region_id", "object"))

    region = ", ".join(profile.spec.region_cols)
    return run, f"{P.brute_sql(profile)} SELECT {region}, n, {P.shown_score(profile)} AS score FROM ranks WHERE object = {P.literal(profile.target)}"


for _a in ("sum", "avg", "variance", "count", "min", "max", "median"):
    add(f"target_scores_{_a}", *_target_scores(P.low(_a)))
add("target_scores_sum_merge", *_target_scores(P.low(), "merge"))
add("target_scores_stddev", *_target_scores(P.low("stddev")))
add("target_scores_distinct", *_target_scores(P.low("count_distinct")))
add("target_scores_double", *_target_scores(P.low_double()))
add("target_scores_double_variance", *_target_scores(P.low_double("variance")))


def _target_scores_many(spark, sf_dir):
    base = base_of(spark, sf_dir, P.low())
    return longs(scores.target_scores(base.cells, base.spec, base.n, E.test_objects(base)).drop("region_id"))


add("target_scores_many", _target_scores_many, f"{E.test_sql(P.low())} SELECT {', '.join(P.low().spec.region_cols)}, object, n, score FROM ranks WHERE object IN (SELECT object FROM tests)")


# true ranks
def _ranks(profile):
    def run(spark, sf_dir):
        base = base_of(spark, sf_dir, profile)
        own = scores.target_scores(base.cells, base.spec, base.n, profile.target).withColumnRenamed("score", "s").drop("n")
        got = scores.exact_ranks(base.cells, base.spec, base.n, own)
        return longs(own.drop("s", "object").join(got, "region_id").drop("region_id"))

    region = ", ".join(profile.spec.region_cols)
    return run, f"{P.brute_sql(profile)} SELECT {region}, CAST(rnk AS BIGINT) AS rank, n_objects, n_tuples FROM ranks WHERE object = {P.literal(profile.target)}"


add("exact_ranks_desc", *_ranks(P.low()))
add("exact_ranks_asc", *_ranks(P.low(descending=False)))
add("exact_ranks_double", *_ranks(P.low_double()))


def _all_ranks(spark, sf_dir):
    """Rank of every test object in every region, by counting between the targets' scores."""
    base = base_of(spark, sf_dir, P.medium())
    tests = E.test_objects(base)
    got = scores.ranks_of(base.cells, base.spec, base.n, tests, E.N_TESTS)
    return longs(got.select(*lattice.decoded(base.spec, base.n), "object", "n", "rank"))


add("ranks_of_many", _all_ranks, f"{E.test_sql(P.medium())} SELECT {', '.join(P.medium().spec.region_cols)}, object, n, CAST(rnk AS BIGINT) AS rank FROM ranks WHERE object IN (SELECT object FROM tests)")
add("global_rank", lambda spark, d: query.global_rank(base_of(spark, d, P.low()), 3), f"{P.brute_sql(P.low())} SELECT CAST(rnk AS BIGINT) AS rank, n_objects FROM ranks WHERE object = 3 AND c_l_linenumber = 0 AND l_discount_lo = 1 AND l_linestatus_lo = 1 AND l_discount_hi = (SELECT n FROM n0) AND l_linestatus_hi = (SELECT n FROM n1)")


# spotlight queries: five methods, one answer
def tuned_cube(base: query.Base, m: int = M, size: int = E.QUERIES_LOGGED, k_most: int = E.K_MOST) -> query.Cube:
    positions, _ = tuner.optimal_positions(workload.ranks(base, workload.uniform(base.cells, size, k_most)), m, base.objects)
    return query.cube_at(base, positions)


def _spotlight(profile, method, k=K, weight="percentile", where=None, m=M, eps=0.05, how="head", cap="region", **more):
    def run(spark, sf_dir):
        base = base_of(spark, sf_dir, profile)
        if method == "scan":
            got = baselines.scan_all(base, profile.target, k, weight, where)
        elif method == "store":
            path = shared.scratch(spark, "store-all")
            baselines.store_all_build(base, path)
            got = baselines.store_all_query(base, spark.read.parquet(path), profile.target, k, weight, where)
        else:
            cube = {"even": lambda: query.even_cube(base, m), "tuned": lambda: tuned_cube(base, m), "banded": lambda: banded.banded_cube(tuned_cube(base, m), eps, how)}[method]()
            cube.regions = shared.written(cube.regions, "regions")
            cube.cap = cap
            got = query.top_regions(cube, profile.target, k, weight, where, **more)
        order = [*profile.spec.region_cols, "score", "rank", "n_objects", "n_tuples", "value"]
        return answer(got.select(*order))

    return run


for _m in ("scan", "store", "even", "tuned", "banded"):
    add(f"spotlight_{_m}", _spotlight(P.low(), _m), P.top_sql(P.low(), K))
for _m in ("scan", "store", "even", "tuned", "banded"):
    add(f"spotlight_double_{_m}", _spotlight(P.low_double(), _m), P.top_sql(P.low_double(), K))
add("spotlight_double_medium", _spotlight(P.medium_double(), "tuned"), P.top_sql(P.medium_double(), K))
for _h in ("minmax", "length", "none"):
    add(f"spotlight_banded_{_h}", _spotlight(P.low(), "banded", how=_h), P.top_sql(P.low(), K))
add("spotlight_banded_wide", _spotlight(P.low(), "banded", eps=1000.0), P.top_sql(P.low(), K))
add("spotlight_global_cap", _spotlight(P.low(), "even", cap="global"), P.top_sql(P.low(), K))
for _a in ("avg", "variance", "count", "max", "median"):
    add(f"spotlight_{_a}", _spotlight(P.low(_a), "even"), P.top_sql(P.low(_a), K))
add("spotlight_waves", _spotlight(P.low(), "even", verify="waves"), P.top_sql(P.low(), K))
add("spotlight_no_samples", _spotlight(P.low(), "even", m=0), P.top_sql(P.low(), K))
add("spotlight_medium_even", _spotlight(P.medium(), "even"), P.top_sql(P.medium(), K))
add("spotlight_medium_tuned", _spotlight(P.medium(), "tuned"), P.top_sql(P.medium(), K))
for _w in ("one", "percentile", "support"):
    add(f"spotlight_weight_{_w}", _spotlight(P.low(), "even", weight=_w), P.top_sql(P.low(), K, _w))
add("spotlight_weight_expr", _spotlight(P.low(), "even", weight="(l_discount_hi - l_discount_lo + 1) * 0.5"), P.top_sql(P.low(), K, "(l_discount_hi - l_discount_lo + 1) * 0.5"))
add("spotlight_avg_banded", _spotlight(P.medium("avg"), "banded", eps=0.027, m=18), P.top_sql(P.medium("avg"), K))
add("spotlight_min", _spotlight(P.low("min"), "even"), P.top_sql(P.low("min"), K))
add("spotlight_high_tuned", _spotlight(P.high(), "tuned"), P.top_sql(P.high(), K))
add("spotlight_low_parts", _spotlight(P.low_parts(), "tuned"), P.top_sql(P.low_parts(), K))
add("spotlight_ascending", _spotlight(P.low(descending=False), "even"), P.top_sql(P.low(descending=False), K))
_not_all = "not (c_event_type = 0 and day_lo = 1 and day_hi = 30)"
add("spotlight_case_events", _spotlight(P.case_events(), "even", 3, where=_not_all), P.top_sql(P.case_events(), 3, where=_not_all))
add("spotlight_case_documents", _spotlight(P.case_documents(), "even"), P.top_sql(P.case_documents(), K))
add("spotlight_star", _spotlight(P.star_brands(), "tuned"), P.top_sql(P.star_brands(), K))
add("spotlight_case_labels", _spotlight(P.case_labels(), "even"), P.top_sql(P.case_labels(), K))
add("spotlight_segments", _spotlight(P.star_segments(), "even"), P.top_sql(P.star_segments(), K))
add("spotlight_geo", _spotlight(P.geo_suppliers(), "even"), P.top_sql(P.geo_suppliers(), K))


def _children(spark, sf_dir):
    p = P.case_events()
    base = base_of(spark, sf_dir, p)
    region = {"c_event_type": 0, "day_lo": 1, "day_hi": base.n["day"]}
    return answer(query.children(base, p.target, region))


_ev = P.case_events()
add(
    "spotlight_children",
    _children,
    f"{P.brute_sql(_ev)} SELECT c_event_type, day_lo, day_hi, score, CAST(rnk AS BIGINT) AS rank, n_objects, n_tuples, CAST(rnk AS DOUBLE) / n_objects AS value FROM ranks WHERE object = 3 AND ((c_event_type <> 0 AND day_lo = 1 AND day_hi = (SELECT n FROM n0)) OR (c_event_type = 0 AND ((day_lo = 2 AND day_hi = (SELECT n FROM n0)) OR (day_lo = 1 AND day_hi = (SELECT n - 1 FROM n0)))))",
)


# diverse queries and similarity
def _diverse(theta):
    def run(spark, sf_dir):
        cube = query.even_cube(base_of(spark, sf_dir, P.low()), M)
        return answer(diverse.top_regions(cube, 3, 5, theta))

    return run


_low_region = ", ".join(P.low().spec.region_cols)
_sized = f"cat AS (SELECT DISTINCT {_low_region}, n_tuples FROM ranks)"


def _both(a: str, b: str) -> str:
    """SQL of the region that two regions share, as conditions on a row c of cat."""
    spec, parts = P.low().spec, []
    for c in spec.cat_cols:
        parts.append(f"c.{c} = greatest({a}.{c}, {b}.{c}) AND ({a}.{c} = 0 OR {b}.{c} = 0 OR {a}.{c} = {b}.{c})")
    for r in spec.ranges:
        parts.append(f"c.{r.name}_lo = greatest({a}.{r.name}_lo, {b}.{r.name}_lo) AND c.{r.name}_hi = least({a}.{r.name}_hi, {b}.{r.name}_hi)")
    return " AND ".join(parts)


def _diverse_sql(theta: float, k: int) -> str:
    """Answers one by one: the best region that no earlier answer is like."""
    steps = [P.brute_sql(P.low()), _sized, "t AS (SELECT * FROM ranks WHERE object = 3)", f"a0 AS (SELECT *, CAST(rnk AS DOUBLE) / n_objects AS value FROM t ORDER BY value, {_low_region} LIMIT 1)"]
    for i in range(1, k):
        left = "t" if i == 1 else f"t{i - 1}"
        steps.append(f"t{i} AS (SELECT u.* FROM {left} u, a{i - 1} b LEFT JOIN cat c ON {_both('u', 'b')} WHERE CAST(coalesce(c.n_tuples, 0) AS DOUBLE) / (u.n_tuples + b.n_tuples - coalesce(c.n_tuples, 0)) < {theta})")
        steps.append(f"a{i} AS (SELECT *, CAST(rnk AS DOUBLE) / n_objects AS value FROM t{i} ORDER BY value, {_low_region} LIMIT 1)")
    each = " UNION ALL ".join(f"SELECT CAST({i + 1} AS BIGINT) AS place, {_low_region}, score, CAST(rnk AS BIGINT) AS rank, n_objects, n_tuples, value FROM a{i}" for i in range(k))
    return f"{', '.join(steps)} {each}"


for _t in (0.3, 0.6, 0.9):
    add(f"diverse_{int(10 * _t):02d}", _diverse(_t), _diverse_sql(_t, 5))


def _similarity(spark, sf_dir):
    """Every similarity of each region of an answer to every region."""
    cube = query.even_cube(base_of(spark, sf_dir, P.low()), M)
    cube.regions = shared.written(cube.regions, "regions")
    cols = [*cube.base.spec.region_cols, "n_tuples"]
    answers = query.top_regions(cube, 3, K).select("region_id")
    a = cube.regions.join(answers, "region_id").select(*[F.col(c).alias(f"a_{c}") for c in cols], F.lit(1).alias("one"))
    b = cube.regions.select(*[F.col(c).alias(f"b_{c}") for c in cols], F.lit(1).alias("one"))
    out = b.join(F.broadcast(a), "one").drop("one")
    for kind in diverse.SIMILARITIES:
        out = diverse.similarity(out, cube.regions.select("region_id", "n_tuples"), cube, "a_", "b_", kind).withColumnRenamed("sim", kind)
    return longs(out)


_sim_cols = P.low().spec.region_cols
add(
    "region_similarity",
    _similarity,
    f"""{P.brute_sql(P.low())}, {_sized},
a AS (SELECT {_low_region}, n_tuples FROM (SELECT *, CAST(rnk AS DOUBLE) / n_objects AS value FROM ranks WHERE object = 3 ORDER BY value, {_low_region} LIMIT {K})),
p AS (SELECT {', '.join(f'a.{c} AS a_{c}, b.{c} AS b_{c}' for c in [*_sim_cols, 'n_tuples'])}, coalesce(c.n_tuples, 0) AS n FROM a, cat b LEFT JOIN cat c ON {_both('a', 'b')})
SELECT * EXCLUDE (n), CAST(n AS DOUBLE) / (a_n_tuples + b_n_tuples - n) AS jaccard, CAST(2 * n AS DOUBLE) / (a_n_tuples + b_n_tuples) AS dice, n / sqrt(CAST(a_n_tuples AS DOUBLE) * b_n_tuples) AS cosine, CAST(n AS DOUBLE) / least(a_n_tuples, b_n_tuples) AS overlap FROM p""",
)


def _answer_similarity(spark, sf_dir):
    """Similarity of each two answers, and so the largest among them."""
    cube = query.even_cube(base_of(spark, sf_dir, P.low()), M)
    cube.regions = shared.written(cube.regions, "regions")
    got = diverse.answer_similarity(cube, query.top_regions(cube, 3, K))
    return longs(got.drop("a_region_id", "b_region_id"))


add(
    "answer_similarity",
    _answer_similarity,
    f"""{P.brute_sql(P.low())}, {_sized},
a AS (SELECT {_low_region}, n_tuples, row_number() OVER (ORDER BY {_low_region}) AS i FROM (SELECT *, CAST(rnk AS DOUBLE) / n_objects AS value FROM ranks WHERE object = 3 ORDER BY value, {_low_region} LIMIT {K}))
SELECT {', '.join(f'x.{c} AS a_{c}, y.{c} AS b_{c}' for c in [*_sim_cols, 'n_tuples'])}, CAST(coalesce(c.n_tuples, 0) AS DOUBLE) / (x.n_tuples + y.n_tuples - coalesce(c.n_tuples, 0)) AS sim FROM a x JOIN a y ON x.i < y.i LEFT JOIN cat c ON {_both('x', 'y')}""",
)


# samples, bounds, survivors
def _samples(spark, sf_dir):
    base = base_of(spark, sf_dir, P.low())
    cube = query.even_cube(base, M)
    at = F.array(*[F.lit(p).cast("long") for p in cube.positions])
    rows = cube.regions.select(*base.spec.region_cols, F.posexplode("sample").alias("i", "score"))
    return longs(rows.withColumn("position", F.element_at(at, F.col("i") + 1)).drop("i"))


_even = f"pos AS (SELECT DISTINCT 1 + (j * n) // least({M}, n) AS position FROM (SELECT unnest(range(0, {M})) AS j), (SELECT count(DISTINCT object) AS n FROM f) WHERE j < least({M}, n))"
_numbered = f"rn AS (SELECT {_low_region}, score, row_number() OVER (PARTITION BY {_low_region} ORDER BY score DESC, object) AS r FROM sc)"
add("rank_samples_even", _samples, f"{P.brute_sql(P.low())},\n{_even},\n{_numbered} SELECT {_low_region}, score, CAST(position AS BIGINT) AS position FROM rn JOIN pos ON r = position")


def _positions(spark, sf_dir):
    n = tables.table(spark, sf_dir, "lineitem").select("l_suppkey").distinct().count()
    return spark.createDataFrame([(i + 1, p) for i, p in enumerate(sample_cube.even_positions(n, M))], "ordinal long, position long")


add("even_positions", _positions, f"SELECT CAST(j + 1 AS BIGINT) AS ordinal, CAST(1 + (j * n) // least({M}, n) AS BIGINT) AS position FROM (SELECT unnest(range(0, {M})) AS j), (SELECT count(DISTINCT l_suppkey) AS n FROM lineitem) WHERE j < least({M}, n)")


def _bounds(spark, sf_dir):
    base = base_of(spark, sf_dir, P.low())
    return longs(query.even_cube(base, M).bounded(3).select(*base.spec.region_cols, "best", "worst"))


_bound_sql = f"""{P.brute_sql(P.low())},
{_even},
{_numbered},
own AS (SELECT {_low_region}, score AS s, n_objects FROM ranks WHERE object = 3),
sm AS (SELECT {_low_region}, position, score FROM rn JOIN pos ON r = position),
bd AS (SELECT {_low_region}, any_value(n_objects) AS n_objects, coalesce(max(position) FILTER (WHERE score > s), 0) + 1 AS best,
  least(coalesce(min(CASE WHEN score = s THEN position ELSE position - 1 END) FILTER (WHERE score <= s), any_value(n_objects)), any_value(n_objects)) AS w
  FROM own LEFT JOIN sm USING ({_low_region}) GROUP BY {_low_region})"""
add("rank_bounds", _bounds, f"{_bound_sql} SELECT {_low_region}, CAST(best AS BIGINT) AS best, CAST(greatest(best, w) AS BIGINT) AS worst FROM bd")


def _survivors(spark, sf_dir):
    base = base_of(spark, sf_dir, P.low())
    left, _ = query.prune(query.even_cube(base, M).bounded(3), K)
    return longs(left.select(*base.spec.region_cols, "best", "worst"))


add(
    "survivors_even",
    _survivors,
    f"{_bound_sql}, th AS (SELECT max(v) AS d FROM (SELECT CAST(greatest(best, w) AS DOUBLE) / n_objects AS v FROM bd ORDER BY v LIMIT {K})) SELECT {_low_region}, CAST(best AS BIGINT) AS best, CAST(greatest(best, w) AS BIGINT) AS worst FROM bd, th WHERE CAST(best AS DOUBLE) / n_objects <= d",
)


# cost model
def _logged_ranks(spark, sf_dir, least=None):
    base = base_of(spark, sf_dir, P.low())
    return workload.ranks(base, logged_workload(base), least)


COST_AT = [3, 8]
_load = f"{P.brute_sql(P.low())}, wl AS (SELECT object AS query_id, 1 + (object * 7) % 20 AS k, 1.0::DOUBLE / (SELECT count(DISTINCT object) FROM f) AS prob, rnk, n, n_tuples FROM ranks)"


def _cost_sql(at, mode):
    aggs, cases = [], []
    for i, p in enumerate(at):
        before = at[i - 1] if i else 0
        op = "<" if mode == "strict" or before == p - 1 else "<="
        aggs.append(f"count(*) FILTER (WHERE rnk < {p}) AS n{i}, count(*) FILTER (WHERE rnk {op} {p}) AS c{i}")
        cases.append((f"n{i} >= k", p, f"c{i}"))
    pos = " ".join(f"WHEN {c} THEN {p}" for c, p, _ in cases)
    cost = " ".join(f"WHEN {c} THEN {x}" for c, _, x in cases)
    return f"{_load}, q AS (SELECT query_id, k, prob, count(*) AS full_cost, {', '.join(aggs)} FROM wl GROUP BY query_id, k, prob), qc AS (SELECT CAST(query_id AS BIGINT) AS query_id, CAST(k AS BIGINT) AS k, prob, CAST(CASE {pos} END AS BIGINT) AS position, CAST(CASE {cost} ELSE full_cost END AS DOUBLE) AS cost FROM q)"


add("unit_cost", lambda s, d: longs(costmodel.unit_cost(_logged_ranks(s, d), 5)), f"{_cost_sql([5], 'strict')} SELECT * FROM qc")
add("query_cost_exact", lambda s, d: longs(costmodel.query_cost(_logged_ranks(s, d), COST_AT)), f"{_cost_sql(COST_AT, 'exact')} SELECT * FROM qc")
add("query_cost_strict", lambda s, d: longs(costmodel.query_cost(_logged_ranks(s, d), COST_AT, mode="strict")), f"{_cost_sql(COST_AT, 'strict')} SELECT * FROM qc")
add("expected_cost", lambda s, d: costmodel.expected_cost(_logged_ranks(s, d), COST_AT).select(F.round("expected_cost", 6).alias("expected_cost")), f"{_cost_sql(COST_AT, 'exact')} SELECT round(sum(prob * cost), 6) AS expected_cost FROM qc")
add("kth_ranks", lambda s, d: longs(costmodel.kth_ranks(_logged_ranks(s, d, K_LOGGED), K_LOGGED)), f"{_load} SELECT CAST(query_id AS BIGINT) AS query_id, CAST(k AS BIGINT) AS k, prob, CAST(max(rnk) FILTER (WHERE r = k) AS BIGINT) AS kth FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY rnk) AS r FROM wl) GROUP BY query_id, k, prob")


add(
    "query_cost_tuples",
    lambda s, d: longs(costmodel.query_cost(_logged_ranks(s, d), [5], "tuples", "strict").drop("position")),
    f"{_load}, q AS (SELECT query_id, k, prob, sum(n) AS own, sum(n_tuples) AS every, count(*) FILTER (WHERE rnk < 5) AS c, coalesce(sum(n_tuples) FILTER (WHERE rnk < 5), 0) AS part FROM wl GROUP BY query_id, k, prob) SELECT CAST(query_id AS BIGINT) AS query_id, CAST(k AS BIGINT) AS k, prob, CAST(own + CASE WHEN c >= k THEN part ELSE every END AS DOUBLE) AS cost FROM q",
)
add(
    "query_cost_user",
    lambda s, d: longs(costmodel.query_cost(_logged_ranks(s, d), [5], (F.col("n_target") * 2, F.col("n_tuples") + 1), "strict").drop("position")),
    f"{_load}, q AS (SELECT query_id, k, prob, 2 * sum(n) AS own, sum(n_tuples + 1) AS every, count(*) FILTER (WHERE rnk < 5) AS c, coalesce(sum(n_tuples + 1) FILTER (WHERE rnk < 5), 0) AS part FROM wl GROUP BY query_id, k, prob) SELECT CAST(query_id AS BIGINT) AS query_id, CAST(k AS BIGINT) AS k, prob, CAST(own + CASE WHEN c >= k THEN part ELSE every END AS DOUBLE) AS cost FROM q",
)


def _tuned_cost(spark, sf_dir):
    """Least expected cost of one or two positions among all of them, for the logged workload."""
    ranks = shared.written(_logged_ranks(spark, sf_dir).select("query_id", "k", "prob", "rank"), "ranks")
    kths = shared.written(costmodel.kth_ranks(ranks.withColumn("region_id", F.lit(0)), K_LOGGED), "kths")  # which of equal ranks is the k-th doesn't matter
    _, cost = tuner.spread_program(ranks.withColumn("c", F.lit(1.0)), kths, 2, "strict")
    return spark.createDataFrame([(round(cost, 6),)], "expected_cost double")


_pair_sql = f"""{_load}, ps AS (SELECT unnest(range(2, (SELECT count(DISTINCT object) + 2 FROM f))) AS p),
c AS (SELECT query_id, any_value(k) AS k, any_value(prob) AS prob, p, count(*) FILTER (WHERE rnk < p) AS n, count(*) AS every FROM wl, ps GROUP BY query_id, p),
q AS (SELECT a.p AS p1, b.p AS p2, sum(a.prob * CASE WHEN a.n >= a.k THEN a.n WHEN b.n >= b.k THEN b.n ELSE a.every END) AS cost FROM c a JOIN c b ON a.query_id = b.query_id AND a.p <= b.p GROUP BY 1, 2)
SELECT round(min(cost), 6) AS expected_cost FROM q"""
add("tuned_cost", _tuned_cost, _pair_sql)


def _tuned_positions(spark, sf_dir):
    base = base_of(spark, sf_dir, P.low())
    return spark.createDataFrame([(i + 1, p) for i, p in enumerate(tuned_cube(base).positions)], "ordinal long, position long")


add("tuned_positions", _tuned_positions)


# banded cubes
def _band_cells(eps):
    def run(spark, sf_dir):
        base = base_of(spark, sf_dir, P.low())
        cube = banded.banded_cube(query.even_cube(base, M), eps)
        return metrics.band_summary(cube)

    return run


_shapes = f"v AS (SELECT {_low_region}, list(CAST(score AS DOUBLE) ORDER BY position) AS x FROM (SELECT {_low_region}, position, score FROM rn JOIN pos ON r = position) GROUP BY {_low_region}), w AS (SELECT {_low_region}, list_transform(x, lambda y: y / x[1]) AS norm FROM v)"
add("band_distinct_eps0", _band_cells(0.0), f"{P.brute_sql(P.low())},\n{_even},\n{_numbered},\n{_shapes} SELECT count(*) AS n_regions, count(DISTINCT norm) AS n_cells, count(*)::DOUBLE / count(DISTINCT norm) AS per_cell FROM w")
add("band_cells_eps05", _band_cells(0.05))


def _coverage(spark, sf_dir):
    """Per region the number of regions whose normalised sample its own covers."""
    base = base_of(spark, sf_dir, P.low())
    rows = shared.cut(query.even_cube(base, M).regions.select(*base.spec.region_cols, banded.normalise(F.col("sample")).alias("norm")).withColumn("length", F.size("norm")))
    hit = rows.join(rows.select("length", F.col("norm").alias("other")), "length").where(banded.covers(F.col("norm"), F.col("other"), 0.5 / M))
    return longs(hit.groupBy(*base.spec.region_cols).agg(F.count("*").alias("covered")))


add("band_coverage", _coverage, f"{P.brute_sql(P.low())},\n{_even},\n{_numbered},\n{_shapes} SELECT {', '.join('a.' + c for c in _sim_cols)}, count(*) AS covered FROM w a JOIN w b ON len(a.norm) = len(b.norm) AND len(list_filter(list_zip(a.norm, b.norm), lambda z: abs(z[1] - z[2]) > {0.5 / M})) = 0 GROUP BY ALL")


def _stored(spark, sf_dir):
    base = base_of(spark, sf_dir, P.low())
    return spark.createDataFrame([("even", metrics.stored_values(query.even_cube(base, M))), ("store_all", base.scores.count())], "method string, stored_values long")


add("stored_values", _stored, f"{P.brute_sql(P.low())},\n{_even},\n{_numbered} SELECT 'even' AS method, CAST((SELECT count(*) FROM rn JOIN pos ON r = position) + 2 * (SELECT count(*) FROM (SELECT DISTINCT {_low_region} FROM sc)) + 1 AS BIGINT) AS stored_values UNION ALL SELECT 'store_all', count(*) FROM sc")


# streaming
add("stream_cells", lambda s, d: stream.drained(stream.day_cells(stream.source(s, d))).select(F.col("day").cast("date").alias("day"), "event_type", "user_id", "n", "s"), "SELECT CAST(ts AS DATE) AS day, event_type, user_id, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS s FROM events GROUP BY ALL")
add("sliding_cells", lambda s, d: stream.drained(stream.sliding_cells(stream.source(s, d))).select(F.col("from_ts").cast("date").alias("from_day"), "event_type", "n", "s"), "SELECT CAST(CAST(ts AS DATE) - CAST(k AS INT) AS DATE) AS from_day, event_type, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS s FROM events, (SELECT unnest(range(0, 7)) AS k) GROUP BY ALL")
add(
    "session_bursts",
    lambda s, d: stream.drained(stream.session_bursts(stream.source(s, d))).select("user_id", F.unix_micros("from_ts").alias("from_us"), "n", "s"),
    "SELECT user_id, epoch_us(min(ts)) AS from_us, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS s FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, g",
)
add("stream_freshness", lambda s, d: stream.drained(stream.freshness(stream.source(s, d)), "update", ["event_type"]), "SELECT event_type, count(*) AS n_events, min(us) AS first_us, max(us) AS last_us, CAST(max(gap) AS BIGINT) AS longest_us FROM (SELECT event_type, epoch_us(ts) AS us, coalesce(epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY event_type ORDER BY ts), 0) AS gap FROM events WHERE ts IS NOT NULL) GROUP BY event_type")
add("stream_distinct", lambda s, d: stream.drained(stream.distinct_events(stream.source(s, d)), "append").groupBy("event_type").agg(F.count("*").alias("n")), "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type")


def _stream_static(spark, sf_dir):
    people = tables.table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    met = stream.enriched(stream.source(spark, sf_dir), people, "user_id", "c_custkey")
    return stream.drained(met.select("event_id", "event_type", "c_mktsegment"), "append").groupBy("event_type", "c_mktsegment").agg(F.count("*").alias("n"))


add("stream_static_join", _stream_static, "SELECT event_type, c_mktsegment, count(*) AS n FROM events LEFT JOIN customer ON user_id = c_custkey GROUP BY ALL")


def _merged(spark, sf_dir):
    """Micro-batches of a few files kept as partials, added up when read."""
    keys, out = ["event_type", "user_id"], shared.scratch(spark, "merged-cells")
    events = stream.source(spark, sf_dir, files_at_once=1)
    cells = events.select(*keys, F.lit(1).cast("long").alias("n"), F.round(F.col("value") * 100).cast("long").alias("s"))
    merge = stream.merge_batch(out, keys)
    cells.writeStream.foreachBatch(merge).option("checkpointLocation", shared.scratch(spark, "stream-state")).trigger(availableNow=True).start().awaitTermination()
    return stream.merged_cells(spark, out, keys)


add("stream_merged_cells", _merged, "SELECT event_type, user_id, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS s FROM events GROUP BY ALL")


def _refreshed(spark, sf_dir):
    """The sample cube of the rows shipped up to 2000, refreshed for the later ones: samples as if built from all."""
    p = P.low()
    base = base_of(spark, sf_dir, p)
    spec, facts = base.spec, p.facts(spark, sf_dir)
    early = "l_shipdate < timestamp '2001-01-01'"
    coded = [F.broadcast(base.codes.tables[d.name]) for d in (*spec.cats, *spec.ranges)]

    def cells(rows):
        """Cells of some rows under the codes of all."""
        part = CubeSpec(spec.cats, spec.ranges, spec.obj, spec.measure, spec.agg, spec.descending)
        raw = rows.select(*[d.column.alias(f"v{i}") for i, d in enumerate((*spec.cats, *spec.ranges))], F.expr(part.obj).alias("object"), F.expr(part.measure).alias("m"))
        for i, (d, table) in enumerate(zip((*spec.cats, *spec.ranges), coded)):
            name = f"c_{d.name}" if d in spec.cats else f"r_{d.name}"
            raw = raw.join(table.select(F.col("value").alias("t"), F.col("code").alias(name)), F.col(f"v{i}").eqNullSafe(F.col("t"))).drop(f"v{i}", "t")
        return raw.groupBy(*spec.cat_cols, *spec.code_cols, "object").agg(*[F.expr(e).alias(a) for a, e in spec.agg.init.items()])

    before = query.Base(spec, base.codes, cells(facts.where(early)).persist(), base.n)
    positions = sample_cube.even_positions(base.objects, M)
    cube = stream.refreshed(query.cube_at(before, positions, "even"), base, cells(facts.where(f"not ({early})")))
    at = F.array(*[F.lit(x).cast("long") for x in positions])
    rows = cube.regions.select(*spec.region_cols, F.posexplode("sample").alias("i", "score"))
    return longs(rows.withColumn("position", F.element_at(at, F.col("i") + 1)).drop("i"))


add("refreshed_samples", _refreshed, ORACLES["rank_samples_even"])


# experiments
add("profile_cards", lambda s, d: _cards(s, d), " UNION ALL ".join(f"SELECT * FROM ({P.brute_sql(p)} SELECT '{p.name}' AS profile, (SELECT count(m) FROM f) AS n_rows, (SELECT count(DISTINCT object) FROM f) AS n_objects, (SELECT count(*) FROM (SELECT DISTINCT {', '.join(p.spec.region_cols)} FROM ranks)) AS n_regions, (SELECT count(*) FROM sc) AS store_all_values)" for p in (P.low(), P.medium(), P.low_parts(), P.case_events())))


def _cards(spark, sf_dir):
    out = None
    for p in (P.low(), P.medium(), P.low_parts(), P.case_events()):
        one = metrics.profile_card(base_of(spark, sf_dir, p)).select(F.lit(p.name).alias("profile"), "n_rows", "n_objects", "n_regions", "store_all_values")
        out = one if out is None else out.union(one)
    return out


for _p in (P.low(), P.medium(), P.low_parts()):
    add(f"survivors_by_k_{_p.name}", E.even_survivors(_p), E.even_survivors_sql(_p))
add("report_k_medium", E.by_k(P.medium()))
add("report_k_high", E.by_k(P.high()))
add("report_k_medium_avg", E.by_k(P.medium("avg"), band=(18, 0.027)))
add("report_m_medium", E.by_m(P.medium()))
add("report_sizes", E.sizes(P.medium()), E.sizes_sql(P.medium()))
add("report_sizes_parts", E.sizes(P.low_parts()), E.sizes_sql(P.low_parts()))
add("report_sizes_tuned", E.tuned_sizes(P.medium()))
add("report_workloads", E.workloads(P.medium()))
add("report_bands", E.bands(P.medium()))
add("report_matched", E.matched(P.medium()))
add("report_objects", E.by_profile((P.low(), P.low_parts())))
add("report_regions", E.by_profile((P.low(), P.medium(), P.high())))


# smaller reports on ranks and positions
def _own_ranks(spark, sf_dir):
    """Ranks of the test objects in their regions, with the regions' sizes."""
    base = base_of(spark, sf_dir, P.low())
    ranks = scores.ranks_of(base.cells, base.spec, base.n, E.test_objects(base), E.N_TESTS)
    return base, ranks.join(base.catalog.select("region_id", "n_objects"), "region_id").select("region_id", *lattice.decoded(base.spec, base.n), "object", "rank", "n_objects")


_tests = f"{E.test_sql(P.low())}, t AS (SELECT {_low_region}, object, CAST(rnk AS BIGINT) AS rank, n_objects, CAST(rnk AS DOUBLE) / n_objects AS value FROM ranks WHERE object IN (SELECT object FROM tests))"


def _best_regions(spark, sf_dir):
    """The three best regions of each of several objects, as one batch."""
    _, rows = _own_ranks(spark, sf_dir)
    order = Window.partitionBy("object").orderBy(F.col("rank") / F.col("n_objects"), "region_id")
    return longs(rows.withColumn("place", F.row_number().over(order)).where("place <= 3").drop("region_id"))


add("best_regions_by_object", _best_regions, f"{_tests} SELECT {_low_region}, object, rank, n_objects, place FROM (SELECT *, row_number() OVER (PARTITION BY object ORDER BY value, {_low_region}) AS place FROM t) WHERE place <= 3")


def _sampled_before(spark, sf_dir):
    """As-of: the last even position not behind each rank."""
    base, rows = _own_ranks(spark, sf_dir)
    at = spark.createDataFrame([(p,) for p in sample_cube.even_positions(base.objects, M)], "position long")
    both = rows.select("object", "region_id", "rank", F.lit(None).cast("long").alias("position")).unionByName(rows.select("object").distinct().withColumn("one", F.lit(1)).join(F.broadcast(at.withColumn("one", F.lit(1))), "one").select("object", F.lit(-1).cast("long").alias("region_id"), F.col("position").alias("rank"), "position"))
    upto = Window.partitionBy("object").orderBy("rank").rangeBetween(Window.unboundedPreceding, 0)
    found = both.withColumn("before", F.last("position", ignorenulls=True).over(upto)).where("region_id >= 0")
    return found.groupBy("object", "rank").agg(F.max("before").alias("before"), F.count("*").alias("n_regions"))


add("sampled_before", _sampled_before, f"{_tests}, {_even} SELECT object, rank, (SELECT CAST(max(position) AS BIGINT) FROM pos WHERE position <= rank) AS before, count(*) AS n_regions FROM t GROUP BY object, rank")


def _best_by_category(spark, sf_dir):
    """Pivot: the best rank of each object per category."""
    base, rows = _own_ranks(spark, sf_dir)
    wide = rows.groupBy("object").pivot("c_l_linenumber", list(range(base.n["l_linenumber"] + 1))).agg(F.min("rank"))
    return wide.select("object", *[F.col(f"`{c}`").alias(f"best_{c}") for c in range(8) if str(c) in wide.columns])


add("best_by_category", _best_by_category, f"{_tests} SELECT object, {', '.join(f'min(rank) FILTER (WHERE c_l_linenumber = {c}) AS best_{c}' for c in range(8))} FROM t GROUP BY object")
add("kth_rank_histogram", lambda s, d: costmodel.kth_ranks(_logged_ranks(s, d, K_LOGGED), K_LOGGED).groupBy(F.floor(F.col("kth") / 5).cast("long").alias("bucket")).agg(F.count("*").alias("n")), f"{_load} SELECT CAST(floor(kth / 5) AS BIGINT) AS bucket, count(*) AS n FROM (SELECT query_id, max(rnk) FILTER (WHERE r = k) AS kth FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY rnk) AS r FROM wl) GROUP BY query_id, k) GROUP BY 1")


def _gaps(spark, sf_dir):
    """Distance of each even position to the next."""
    rows = QUERIES["even_positions"](spark, sf_dir)
    return rows.withColumn("gap", F.lead("position").over(Window.orderBy("ordinal")) - F.col("position"))


add("position_gaps", _gaps, f"SELECT ordinal, position, lead(position) OVER (ORDER BY ordinal) - position AS gap FROM ({ORACLES['even_positions']})")


def _sliding(spark, sf_dir):
    """Scores of intervals of one fixed width, three discounts, as sliding sums over each object's cells."""
    base = base_of(spark, sf_dir, P.low())
    cells = base.cells.groupBy("object", "r_l_discount").agg(F.sum("s").alias("s"))
    last = Window.partitionBy("object").orderBy("r_l_discount").rangeBetween(-2, 0)
    return longs(cells.select("object", F.col("r_l_discount").alias("hi"), F.sum("s").over(last).alias("score")))


add("sliding_scores", _sliding, f"{P.brute_sql(P.low())} SELECT object, r_l_discount AS hi, CAST(sum(s) OVER (PARTITION BY object ORDER BY r_l_discount RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS score FROM (SELECT object, r_l_discount, sum(m) AS s FROM f GROUP BY ALL)")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["spotlight_medium_even"](spark, sf_dir)


