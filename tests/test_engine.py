"""Worked examples, exact baselines, soundness and cost properties of the engine."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from spotlight.functions import lattice
from spotlight.functions import aggs
from spotlight.operators import banded, baselines, bounds, costmodel, diverse, metrics, query, sample_cube, scores, tuner, workload
from spotlight.plans import sqlfront
from spotlight.sources import store
from spotlight.spec import Cat, CubeSpec, Rng, aggregate
from spotlight.streaming import cells as stream

TOY = [("a1", 1, "t1", 7), ("a1", 2, "t2", 8), ("a1", 2, "t3", 8), ("a1", 2, "t1", 2), ("a1", 3, "t4", 12), ("a2", 1, "t3", 9), ("a2", 2, "t1", 3), ("a2", 4, "t2", 16), ("a2", 5, "t1", 12)]
SPEC = CubeSpec((Cat("a"),), (Rng("b"),), "obj", "m")


@pytest.fixture(scope="module")
def toy(spark):
    return query.Base.of(spark.createDataFrame(TOY, "a string, b int, obj string, m long"), SPEC)


def regions(df):
    return [(r["c_a"], r["b_lo"], r["b_hi"]) for r in df.collect()]


def test_lattice(spark, toy):
    assert lattice.count(SPEC, toy.n) == 45
    every = lattice.enumerate_regions(spark, SPEC, toy.n).collect()
    assert sorted(r["region_id"] for r in every) == list(range(45))
    assert [tuple(r)[1:] for r in sorted(every, key=lambda r: r["region_id"])] == sorted(tuple(r)[1:] for r in every)
    assert scores.catalog(toy.scores, SPEC).count() == 41 and toy.scores.count() == 100
    assert toy.scores.where("object = 't1'").count() == 32


def test_region_counts():
    n = {"l_linenumber": 7, "q": 50, "s": 2, "d": 11, "f": 3}
    spec = lambda *r: CubeSpec((Cat("l_linenumber"),), tuple(map(Rng, r)), "o", "m")
    assert [lattice.count(spec(*r), n) for r in (("q", "s"), ("d", "s"), ("q", "f"))] == [30600, 1584, 61200]


def test_worked_ranks(toy):
    want = {(1, 1, 1): (7, 1, 1), (1, 1, 2): (9, 1, 3), (1, 1, 3): (9, 2, 4), (2, 1, 4): (3, 3, 3), (2, 1, 5): (15, 2, 3)}
    rows = baselines.scan_all(toy, "t1", 100).collect()
    got = {(r["c_a"], r["b_lo"], r["b_hi"]): (r["score"], r["rank"], r["n_objects"]) for r in rows}
    assert {k: got[k] for k in want} == want and len(rows) == 32
    for (a, lo, hi), (_, rank, n) in want.items():
        r = scores.exact_rank(toy.cells, SPEC, "t1", {"c_a": a, "b_lo": lo, "b_hi": hi}).first()
        assert (r["rank"], r["n_objects"]) == (rank, n)
    assert scores.exact_rank(toy.cells, SPEC, "nobody", {"c_a": 0, "b_lo": 1, "b_hi": 5}).count() == 0
    assert query.global_rank(toy, "nobody").count() == 0
    assert query.children(toy, "nobody", {"c_a": 0, "b_lo": 1, "b_hi": 5}).count() == 0
    five = " or ".join(f"(c_a = {a} and b_lo = {lo} and b_hi = {hi})" for a, lo, hi in want)
    cube = query.even_cube(toy, 2)
    assert regions(query.top_regions(cube, "t1", 2, "one", five)) == [(1, 1, 1), (1, 1, 2)]
    assert regions(query.top_regions(cube, "t1", 2, "percentile", five)) == [(1, 1, 2), (1, 1, 3)]
    assert regions(diverse.top_regions(cube, "t1", 2, 0.6, "percentile", five)) == [(1, 1, 2), (2, 1, 5)]
    assert regions(query.top_regions(cube, "t1", 10)) == [(0, 1, 5), (1, 1, 2), (0, 1, 3), (0, 2, 5), (1, 1, 3), (1, 1, 4), (1, 1, 5), (0, 1, 2), (0, 3, 5), (2, 1, 5)]


@pytest.mark.parametrize("theta,want", [(0.3, [(0, 1, 5), (0, 1, 1), (0, 4, 5), (2, 2, 2)]), (0.6, [(0, 1, 5), (1, 1, 2), (0, 3, 5), (2, 1, 5), (0, 1, 1)]), (0.9, [(0, 1, 5), (1, 1, 2), (0, 1, 3), (0, 2, 5), (1, 1, 3)]), (1.0, [(0, 1, 5), (1, 1, 2), (0, 1, 3), (0, 2, 5), (1, 1, 3)])])
def test_diverse_toy(toy, theta, want):
    assert regions(diverse.top_regions(query.even_cube(toy, 2), "t1", 5, theta)) == want


def test_plain_when_theta_is_off(toy):
    cube = query.even_cube(toy, 2)
    assert regions(diverse.top_regions(cube, "t1", 7, None)) == regions(query.top_regions(cube, "t1", 7))


@pytest.mark.parametrize("m,weight", [(0, "one"), (1, "percentile"), (2, "support"), (2, "b_hi - b_lo + 1"), (4, "percentile")])
def test_methods_agree(toy, m, weight):
    want = [tuple(r) for r in baselines.scan_all(toy, "t1", 8, weight).select("region_id", "rank", "value").collect()]
    cube = query.even_cube(toy, m)
    for c, verify in ((cube, "batch"), (cube, "waves"), (banded.banded_cube(cube, 0.2), "batch")):
        stats = {}
        got = [tuple(r) for r in query.top_regions(c, "t1", 8, weight, stats=stats, verify=verify).select("region_id", "rank", "value").collect()]
        assert got == want and stats["verified"] <= stats["survivors"] <= 32
    stored = [tuple(r) for r in baselines.store_all_query(toy, toy.scores, "t1", 8, weight).select("region_id", "rank", "value").collect()]
    assert stored == want


def test_survivors_of_many_equal_those_of_each_query(spark, toy):
    """What the experiments count is what queries do, for each kind of cube."""
    even = query.even_cube(toy, 3)
    some = spark.createDataFrame([("t1",), ("t3",)], "object string")
    for cube in (even, even.only(even.positions[:2], "tuned"), banded.banded_cube(even, 0.2)):
        got = {(r["object"], r["k"]): (r["survivors"], r["verified"]) for r in query.survivors(cube, some, [1, 4, 200]).collect()}
        for target in ("t1", "t3"):
            for k in (1, 4, 200):
                stats = {}
                query.top_regions(cube, target, k, stats=stats)
                assert got[target, k] == (stats["survivors"], stats["verified"])
    built = query.cube_at(toy, even.positions[:2])
    assert sorted(map(tuple, built.regions.collect())) == sorted(map(tuple, even.only(even.positions[:2]).regions.collect()))


def test_full_sample_needs_no_verification(toy):
    stats = {}
    query.top_regions(query.even_cube(toy, 4), "t1", 5, "one", stats=stats).collect()
    assert stats["verified"] == 0


@pytest.mark.parametrize("agg", ["sum", "avg", "variance", "min", "median", "count"])
def test_bounds_hold_for_every_object(spark, agg):
    rng = random.Random(13)
    rows = [(rng.choice(["x", "y", None]), rng.randint(1, 4), rng.choice("pq"), rng.randint(1, 9), rng.choice([None, -5, 0, 3, 3, 9])) for _ in range(250)]
    spec = CubeSpec((Cat("a"),), (Rng("b"), Rng("c")), "obj", "m", aggregate(agg), descending=rng.random() < 0.5)
    base = query.Base.of(spark.createDataFrame(rows, "a string, b int, c string, obj int, m long"), spec)
    ranked = scores.ranked(base.scores, spec).select("region_id", "object", "rank")
    for m in (3,):
        cube = query.even_cube(base, m)
        for target in (1, 5):
            one = ranked.where(F.col("object") == target).select("region_id", "rank")
            for c in (cube, banded.banded_cube(cube, 0.3)):
                bad = c.bounded(target).join(one, "region_id").where("rank < best or rank > worst").count()
                assert bad == 0
    base.done()


def test_expansion_routes_agree(spark):
    from spotlight.functions import aggs

    rng = random.Random(3)
    rows = [(rng.choice("xy"), rng.randint(1, 6), rng.randint(1, 3), rng.randint(1, 5), rng.randint(-9, 9)) for _ in range(120)]
    spec = CubeSpec((Cat("a"),), (Rng("b"), Rng("c")), "obj", "m", aggregate("variance"))
    base = query.Base.of(spark.createDataFrame(rows, "a string, b int, c int, obj int, m long"), spec)
    one, two = (sorted(map(tuple, aggs.scores(base.cells, spec, base.n, r).collect())) for r in ("prefix", "merge"))
    assert one == two and len(one) > 100


def test_edges(spark):
    empty = query.Base.of(spark.createDataFrame([], "a string, b int, obj string, m long"), SPEC)
    assert empty.scores.count() == 0 and query.top_regions(query.even_cube(empty, 3), "t1", 5).count() == 0
    rows = [("a", 1, "x", None), ("a", 1, "y", 5), ("a", None, "y", 7), (None, 2, "y", 5), ("a", 2, "x", 5)]
    base = query.Base.of(spark.createDataFrame(rows, "a string, b int, obj string, m long"), SPEC)
    cube = query.even_cube(base, 2)
    assert base.n == {"a": 2, "b": 2}
    assert query.top_regions(cube, "nobody", 5).count() == 0
    assert query.top_regions(cube, "y", 0).count() == 0
    assert query.top_regions(cube, "y", 1000).count() == baselines.scan_all(base, "y", 1000).count()
    with pytest.raises(ValueError):
        query.top_regions(cube, "y", 1, "n_objects - 1")


def test_positions_and_sizes():
    assert sample_cube.even_positions(10000, 10) == [1 + 1000 * j for j in range(10)]
    assert sample_cube.even_positions(5, 5) == [1, 2, 3, 4, 5] and sample_cube.even_positions(3, 9) == [1, 2, 3]
    sizes = {(30600, 10): (367201, 367210), (30600, 3): (153001, 153003), (30600, 5): (214201, 214205), (30600, 100): (3121201, 3121300), (1584, 10): (19009, 19018), (61156, 10): (733873, 733882)}
    for (r, m), (even, tuned) in sizes.items():
        assert (metrics.closed_form(r, m, "even"), metrics.closed_form(r, m, "tuned")) == (even, tuned)


RANKS = [(1, 38), (2, 35), (3, 26), (4, 41), (5, 29), (6, 50)]


def test_survivors_of_one_position(spark):
    rows = spark.createDataFrame([(0, 2, 1.0, r, k, 100, 100) for r, k in RANKS], "query_id int, k int, prob double, region_id int, rank long, n_objects long, n_tuples long")
    assert costmodel.unit_cost(rows, 27).first()["cost"] == 6
    assert costmodel.unit_cost(rows, 37).first()["cost"] == 3


def random_gains(rng, n=10, regions=7, queries=4):
    ranks = rng.integers(1, n + 1, (queries, regions))
    cand = list(range(2, n + 1))
    before = np.array([[(r < c).sum() for c in cand] for r in ranks], float)
    right = np.array([[(r == c).sum() for c in cand] for r in ranks], float)
    prob = rng.random(queries)
    return tuner.Gains(cand, prob / prob.sum(), rng.integers(1, 5, queries), np.full(queries, float(regions)), before, before, right)


@pytest.mark.parametrize("mode", ["exact", "strict"])
def test_program_equals_brute_force(mode):
    rng = np.random.default_rng(1)
    for _ in range(60):
        g = random_gains(rng)
        for m in (1, 2, 3):
            positions, cost = tuner.program(g, m, mode)
            assert cost == pytest.approx(tuner.brute_force(g, m, mode)[1]) and len(positions) <= m
            assert cost == pytest.approx(g.cost([g.candidates.index(p) for p in positions], mode))


def test_model_equals_execution(spark, toy):
    load = spark.createDataFrame([(i, f"t{i % 4 + 1}", 1 + i % 6, 1 / 8) for i in range(8)], "query_id long, object string, k int, prob double")
    ranks = workload.ranks(toy, load).persist()
    for positions in ([2], [2, 3], [4]):
        by = {r["query_id"]: r["cost"] for r in costmodel.query_cost(ranks, positions).collect()}
        for q in load.collect():
            own = [r["rank"] for r in ranks.where(F.col("query_id") == q["query_id"]).collect()]
            best = [max([p for p in positions if p < r], default=0) + 1 for r in own]
            worst = [min([p - 1 for p in positions if p > r], default=10**9) for r in own]
            limit = sorted(worst)[q["k"] - 1] if len(own) >= q["k"] else 10**9
            assert by[q["query_id"]] == sum(b <= limit for b in best)
    gains = tuner.Gains.of(ranks, [2, 3, 4])
    positions, cost = tuner.program(gains, 2)
    assert costmodel.expected_cost(ranks, positions).first()[0] == pytest.approx(cost)
    tuned, _ = tuner.optimal_positions(ranks, 3, 4)
    assert 1 <= len(tuned) <= 3
    assert tuner.weighted_cost(ranks, tuner.refine(ranks, [2, 4], "percentile", 4), "percentile") <= tuner.weighted_cost(ranks, [2, 4], "percentile")


def test_workloads(spark, toy):
    one, two = (sorted(map(tuple, workload.uniform(toy.cells, 20, 9).collect())) for _ in range(2))
    assert one == two and len(one) == 20 and all(1 <= r[2] <= 9 for r in one)
    assert {r["k"] for r in workload.fixed_k(toy.cells, 5, 10).collect()} == {10}
    log = spark.createDataFrame([("t1", 3), ("t1", 3), ("t2", 1)], "object string, k int")
    assert sorted(r["prob"] for r in workload.from_log(log).collect()) == pytest.approx([1 / 3, 2 / 3])


def plain_cover(x, half):
    """The greedy cover by trying every row each time: most uncovered rows first, the first such row on ties."""
    hit = (np.abs(x[:, None, :] - x[None, :, :]) <= half).all(2)
    open_, owner = np.ones(len(x), bool), np.full(len(x), -1)
    while open_.any():
        i = int((hit & open_).sum(1).argmax())
        owner[hit[i] & open_] = i
        open_ &= ~hit[i]
    return owner


def test_pick_equals_plain_cover():
    rng = np.random.default_rng(5)
    for _ in range(40):
        x = np.round(rng.random((rng.integers(1, 60), rng.integers(1, 4))), int(rng.integers(1, 4)))
        half = float(rng.choice([0.0, 0.01, 0.05, 0.1, 0.3, 2.0]))
        assert (banded.pick(x, half)[1] == plain_cover(x, half)).all()
        unique, first, times = np.unique(x, axis=0, return_index=True, return_counts=True)
        order = np.argsort(first)
        owner = banded.pick(unique[order], half, times[order])[1]
        assert (first[order][owner] == plain_cover(x, half)[first[order]]).all()


@pytest.mark.parametrize("eps", [0.01, 0.05, 0.1, 1.0])
def test_band_cells_against_plain_cover(spark, eps):
    """One cover over all regions, in tasks and in rounds, on the default profile."""
    from spotlight.plans import profiles, queries

    base = queries.base_of(spark, "/root/testdata/sf0.001", profiles.medium())
    cube = query.even_cube(base, 4)
    some = cube.regions.where("region_id % 41 = 0").persist()
    rows = sorted((r["region_id"], [float(v) for v in r["sample"]]) for r in some.collect())
    want = {}
    for size in {len(x) for _, x in rows}:
        mine = [(i, x) for i, x in rows if len(x) == size]
        shapes = np.array([[v / x[0] for v in x] for _, x in mine])
        want |= {mine[k][0]: mine[o][0] for k, o in enumerate(plain_cover(shapes, eps / 4))}
    for most in (50_000, 0) if eps in (0.05, 1.0) else (50_000,):
        got = {r["region_id"]: r["cell_id"] for r in banded.greedy(some, eps, 4, most=most).collect()}
        assert got == want
    cells = banded.cells_by_eps(query.Cube(base, "even", cube.positions, some), [eps, 0.0]).orderBy(F.desc("eps")).first()
    assert (cells["n_regions"], cells["n_cells"]) == (len(rows), len(set(want.values())))


def test_bands_hold_what_they_cover(spark):
    """Scores right at a band's edge stay within the stored half width."""
    rng = np.random.default_rng(6)
    rows = [(k, 9, [float(h), float(h * (0.5 + d)), float(h * 0.25)]) for k, (h, d) in enumerate(zip(rng.uniform(1, 1e9, 400), rng.choice([-0.1, 0.0, 0.1, 0.1 - 1e-12, 1e-13 - 0.1], 400)))]
    df = spark.createDataFrame(rows, "region_id long, n_objects long, sample array<double>")
    for r in banded.greedy(df, 0.3, 3).collect():
        assert all(abs(c * r["head"] + r["shift"] - x) <= r["half"] for c, x in zip(r["norm"], r["sample"]))


def test_banded_shapes(spark):
    rows = [(1, 9, [10.0, 5.0, 1.0]), (2, 9, [20.0, 10.0, 2.0]), (3, 9, [10.0, 5.2, 1.1]), (4, 9, [10.0]), (5, 9, [0.0, -1.0, -2.0]), (6, 9, [-1.0, -2.0, -4.0])]
    df = spark.createDataFrame(rows, "region_id long, n_objects long, sample array<double>")

    def shared(eps):
        groups = {}
        for r in banded.greedy(df, eps, 3).collect():
            groups.setdefault(r["cell_id"], set()).add(r["region_id"])
        return sorted(map(sorted, groups.values()))

    assert shared(0.0) == [[1, 2], [3], [4], [5], [6]]
    assert shared(0.1) == [[1, 2, 3], [4], [5], [6]]
    x = np.random.default_rng(4).random((200, 3))
    chosen, owner = banded.pick(x, 0.2)
    assert (np.abs(x - x[owner]) <= 0.2 * (1 + 1e-6)).all() and set(owner) == set(chosen) and len(chosen) < 200


def test_fit_eps_meets_a_budget(toy):
    cube = query.even_cube(toy, 2)
    eps, got = banded.fit_eps(cube, metrics.stored_values(cube), hi=2.0, steps=4)
    assert 0 < eps <= 2.0 and metrics.stored_values(got) <= metrics.stored_values(cube)


def test_children_and_global(toy):
    assert tuple(query.global_rank(toy, "t1").first()) == (1, 4)
    got = regions(query.children(toy, "t1", {"c_a": 0, "b_lo": 1, "b_hi": 5}))
    assert sorted(got) == [(0, 1, 4), (0, 2, 5), (1, 1, 5), (2, 1, 5)]


def test_store_round_trip(spark, toy, tmp_path):
    cube = query.even_cube(toy, 2)
    store.save(cube, str(tmp_path / "cube"))
    again = store.load(spark, str(tmp_path / "cube"), toy)
    assert regions(query.top_regions(again, "t1", 6)) == regions(query.top_regions(cube, "t1", 6))
    baselines.store_all_build(toy, str(tmp_path / "all"))
    assert spark.read.parquet(str(tmp_path / "all")).count() == 100


def test_statement(spark, toy):
    cube = query.even_cube(toy, 2)
    assert regions(sqlfront.run(cube, "SPOTLIGHT FOR 't1' TOP 2 BY one")) == regions(query.top_regions(cube, "t1", 2, "one"))
    assert regions(sqlfront.run(cube, "spotlight for 't1' top 3 by percentile diverse 0.6 where c_a <> 0")) == regions(diverse.top_regions(cube, "t1", 3, 0.6, where="c_a <> 0"))
    with pytest.raises(ValueError):
        sqlfront.run(cube, "SELECT 1")
    sqlfront.register(spark)
    assert spark.sql("select * from intervals(4)").count() == 10


def test_binning(spark):
    rows = spark.createDataFrame([(float(i), i % 3, i) for i in range(100)], "x double, obj int, m long")
    for how, n in ((("width", 5), 5), (("depth", 4), 4), (("edges", [10, 50]), 3)):
        base = query.Base.of(rows, CubeSpec((), (Rng("x", binning=how),), "obj", "m"))
        assert base.n["x"] == n and base.scores.select("region_id").distinct().count() == n * (n + 1) // 2


def test_plan_of_verification(toy):
    own = scores.target_scores(toy.cells, SPEC, toy.n, "t1").withColumnRenamed("score", "s")
    plan = scores.exact_ranks(toy.cells, SPEC, toy.n, own, 32)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan and "Python" not in plan


def test_stream_merge_is_idempotent(spark, tmp_path):
    merge = stream.merge_batch(str(tmp_path), ["k"])
    batch = spark.createDataFrame([("a", 1, 5), ("b", 2, 7)], "k string, n long, s long")
    merge(batch, 0)
    for _ in range(2):
        merge(batch, 1)
    want = [("a", 2, 10), ("b", 4, 14)]
    assert sorted(map(tuple, stream.merged_cells(spark, str(tmp_path), ["k"]).collect())) == want
    merge(batch, 2)
    small = stream.compact(spark, str(tmp_path), ["k"], 1)
    assert sorted(map(tuple, stream.merged_cells(spark, small, ["k"]).collect())) == want


def events_stream(spark, folder, batches):
    """A stream of files, one a micro-batch, in order."""
    import os
    import time

    for i, rows in enumerate(batches):
        part = spark.createDataFrame(rows, "t string, event_type string, user_id long, value double").withColumn("ts", F.to_timestamp("t"))
        part.coalesce(1).write.parquet(f"{folder}/tmp{i}")
        name = next(f for f in os.listdir(f"{folder}/tmp{i}") if f.endswith(".parquet"))
        os.makedirs(f"{folder}/in", exist_ok=True)
        os.rename(f"{folder}/tmp{i}/{name}", f"{folder}/in/{i}.parquet")
        os.utime(f"{folder}/in/{i}.parquet", (time.time() - 1000 + i, time.time() - 1000 + i))
    return spark.readStream.schema("t string, event_type string, user_id long, value double, ts timestamp").option("maxFilesPerTrigger", 1).parquet(f"{folder}/in")


def test_late_rows_are_dropped(spark, tmp_path):
    """Day cells in append mode: a row within the watermark counts, one of a sealed day doesn't."""
    day = lambda d, v=1.0: (f"2024-01-{d:02d} 10:00:00", "x", 1, v)
    events = events_stream(spark, str(tmp_path), [[day(1), day(2)], [day(6), day(7)], [day(7)], [day(1, 50.0), day(6, 3.0)], [day(20)], [day(21)]])
    got = {r["day"].day: (r["n"], r["s"]) for r in stream.drained(stream.day_cells(events), "append").collect()}
    assert got[1] == (1, 100) and got[6] == (2, 400)


def test_freshness_does_not_depend_on_batches(spark, tmp_path):
    rows = [(f"2024-01-01 {h:02d}:00:00", "xy"[h % 2], 1, 1.0) for h in (0, 1, 2, 5, 6, 9, 14, 15, 20)]
    got = []
    for name, cuts in (("a", [9]), ("b", [2, 5, 9])):
        batches = [rows[i:j] for i, j in zip([0, *cuts], cuts)]
        events = events_stream(spark, str(tmp_path / name), batches)
        got.append(sorted(map(tuple, stream.drained(stream.freshness(events), "update", ["event_type"]).collect())))
    assert got[0] == got[1] and [(r[0], r[1], r[4] // 3_600_000_000) for r in got[0]] == [("x", 5, 8), ("y", 4, 6)]


def test_bounds_of_samples(spark):
    bounds_of = bounds.from_samples(F.lit(5), F.array(F.lit(9), F.lit(5), F.lit(1)), F.lit(20), [2, 6, 9])
    assert tuple(spark.range(1).select(*bounds_of).first()) == (3, 6)


@pytest.mark.parametrize("kind,agg", [("double", "sum"), ("double", "avg"), ("double", "variance"), ("double", "max"), ("float", "sum"), ("decimal(12,2)", "variance")])
def test_measures_that_are_not_whole(spark, kind, agg):
    """No rank exceeds the number of objects, all methods agree, and ranks are those of exact fractions."""
    from fractions import Fraction

    rng = random.Random(7)
    rows = [(rng.choice("xy"), rng.randint(1, 4), rng.randint(1, 3), rng.randint(1, 12), round(rng.choice([rng.uniform(900, 105000), rng.uniform(0, 1), 0.1, 0.2, 0.3]), 2)) for _ in range(400)]
    df = spark.createDataFrame(rows, "a string, b int, c int, obj int, m double").withColumn("m", F.col("m").cast(kind))
    spec = CubeSpec((Cat("a"),), (Rng("b"), Rng("c")), "obj", "m", aggregate(agg))
    base = query.Base.of(df, spec)
    value = {"float": lambda m: Fraction(float(np.float32(m)))}.get(kind, lambda m: Fraction(str(m)))
    groups = {}
    for a, b, c, o, m in rows:
        groups.setdefault((a, b, c), []).append((o, value(m)))
    code = {"x": 1, "y": 2}

    def score(vs):
        mean = sum(vs) / len(vs)
        return {"sum": sum(vs), "avg": mean, "max": max(vs), "variance": sum(v * v for v in vs) / len(vs) - mean * mean}[agg]

    want = {}
    for ca in (0, 1, 2):
        for b0, b1 in [(i, j) for i in range(1, 5) for j in range(i, 5)]:
            for c0, c1 in [(i, j) for i in range(1, 4) for j in range(i, 4)]:
                by = {}
                for (a, b, c), held in groups.items():
                    if ca in (0, code[a]) and b0 <= b <= b1 and c0 <= c <= c1:
                        for o, v in held:
                            by.setdefault(o, []).append(v)
                s = {o: score(v) for o, v in by.items()}
                if 5 in s:
                    want[ca, b0, b1, c0, c1] = (1 + sum(v > s[5] for v in s.values()), len(s), float(s[5]))
    cube = query.even_cube(base, 3)
    cube.regions = cube.regions.persist()
    methods = [baselines.scan_all(base, 5, 999), query.top_regions(cube, 5, 999), query.top_regions(banded.banded_cube(cube, 0.3), 5, 999), baselines.store_all_query(base, base.scores, 5, 999)]
    for got in methods:
        seen = {(r["c_a"], r["b_lo"], r["b_hi"], r["c_lo"], r["c_hi"]): (r["rank"], r["n_objects"], r["score"]) for r in got.collect()}
        assert seen.keys() == want.keys() and all(seen[k][:2] == want[k][:2] and seen[k][2] == pytest.approx(want[k][2], rel=1e-9, abs=1e-9) for k in want)
    base.done()


def test_measures_without_a_finite_decimal(spark):
    rows = spark.createDataFrame([("x", 1, "o", 1e300), ("x", 1, "p", 1.5)], "a string, b int, obj string, m double")
    with pytest.raises(ValueError):
        query.Base.of(rows, SPEC)
    with pytest.raises(ValueError):
        query.Base.of(rows.withColumn("m", F.lit(float("nan"))), SPEC)
    wide = spark.createDataFrame([("x", 1, "o", 1e17 / 3), ("x", 1, "p", 0.125), ("x", 1, "p", 2e16)], "a string, b int, obj string, m double")
    base = query.Base.of(wide, SPEC)
    assert base.spec.unit == 1000 and [r["rank"] for r in baselines.scan_all(base, "p", 9).collect()] == [2, 2]
    declared = CubeSpec((Cat("a"),), (Rng("b"),), "obj", "m", scale=1)
    assert query.Base.of(rows.where("m < 9"), declared).spec.unit == 10


def test_python_aggregate(spark):
    from spotlight.spec import python_aggregate

    spread = python_aggregate(spark, "spread_of", lambda v: max(v) - min(v))
    base = query.Base.of(spark.createDataFrame(TOY, "a string, b int, obj string, m long"), CubeSpec((Cat("a"),), (Rng("b"),), "obj", "m", spread))
    want = query.Base.of(spark.createDataFrame(TOY, "a string, b int, obj string, m long"), CubeSpec((Cat("a"),), (Rng("b"),), "obj", "m", aggregate("expr", "cast(max(m) - min(m) as double)")))
    cols = ["region_id", "score", "rank", "n_objects"]
    assert sorted(map(tuple, query.top_regions(query.even_cube(base, 2), "t1", 99).select(cols).collect())) == sorted(map(tuple, baselines.scan_all(want, "t1", 99).select(cols).collect()))


def test_candidates_lose_nothing():
    """The best vector over all positions costs what the best one over the candidates does."""
    rng = np.random.default_rng(12)
    for mode in ("exact", "strict"):
        for _ in range(40):
            n, queries = 14, 3
            ranks = [np.sort(rng.integers(1, n + 1, 8)) for _ in range(queries)]
            k = rng.integers(1, 6, queries)
            prob = rng.dirichlet(np.ones(queries))

            def gains(cand):
                before = np.array([[(r < c).sum() for c in cand] for r in ranks], float)
                return tuner.Gains(cand, prob, k, np.full(queries, 8.0), before, before, np.array([[(r == c).sum() for c in cand] for r in ranks], float))

            cand = sorted({int(p) for r, kk in zip(ranks, k) for p in (r[kk - 1], r[kk - 1] + 1)})
            for m in (1, 2, 3):
                assert tuner.program(gains(cand), m, mode)[1] == pytest.approx(tuner.program(gains(list(range(1, n + 2))), m, mode)[1])


def test_store_refuses_another_base(spark, toy, tmp_path):
    store.save(query.even_cube(toy, 2), str(tmp_path / "cube"))
    rows = spark.createDataFrame(TOY, "a string, b int, obj string, m long")
    for other in (CubeSpec((Cat("a"),), (Rng("b"),), "obj", "2 * m"), CubeSpec((Cat("a"),), (Rng("b"),), "obj", "m", where="m > 2"), CubeSpec((Cat("a"),), (Rng("b"),), "obj", "m", aggregate("max"))):
        with pytest.raises(ValueError):
            store.load(spark, str(tmp_path / "cube"), query.Base.of(rows, other))
    with pytest.raises(ValueError):  # the same spec over other facts
        store.load(spark, str(tmp_path / "cube"), query.Base.of(rows.withColumn("m", F.col("m") + 1), SPEC))
    answers = query.top_regions(query.even_cube(toy, 2), "t1", 3)
    store.export(answers, str(tmp_path / "csv"))
    store.export(answers, str(tmp_path / "json"), "json")
    assert spark.read.option("header", True).csv(str(tmp_path / "csv")).count() == spark.read.json(str(tmp_path / "json")).count() == 3


def test_ranks_of_many_equal_window_ranks(spark, toy):
    every = scores.ranked(toy.scores, SPEC).select("region_id", "object", "rank")
    some = spark.createDataFrame([("t1",), ("t3",), ("nobody",)], "object string")
    want = sorted(map(tuple, every.where("object in ('t1', 't3')").collect()))
    assert sorted(map(tuple, scores.ranks_of(toy.cells, SPEC, toy.n, some, 3).select("region_id", "object", "rank").collect())) == want


def test_scores_shuffle_no_cells_again(toy):
    """Cells are dealt by object once; expanding and ranking them needs no exchange but that of the counts."""
    own = scores.target_scores(toy.cells, SPEC, toy.n, "t1").withColumnRenamed("score", "s")
    for rows in (32, 10**7):
        ranks = scores.exact_ranks(toy.cells, SPEC, toy.n, own.select("region_id", *SPEC.region_cols, "s"), rows)
        plan = ranks._jdf.queryExecution().executedPlan().toString()
        found = [line for line in plan.split("InMemoryRelation")[0].split("\n") if "Exchange hashpartitioning" in line]
        assert not any("object" in line for line in found), plan
    sizes = aggs.sizes(toy.cells, SPEC, toy.n)._jdf.queryExecution().executedPlan().toString()
    assert not any("object" in line for line in sizes.split("InMemoryRelation")[0].split("\n") if "Exchange hashpartitioning" in line)


def test_diverse_keeps_the_definition(spark):
    """No two answers are theta alike, and every better region left out is like an answer before it."""
    rng = random.Random(17)
    rows = [(rng.choice("xyz"), rng.randint(1, 5), rng.randint(1, 9), rng.randint(1, 50)) for _ in range(300)]
    base = query.Base.of(spark.createDataFrame(rows, "a string, b int, obj int, m long"), CubeSpec((Cat("a"),), (Rng("b"),), "obj", "m"))
    cube = query.even_cube(base, 3)
    cube.regions = cube.regions.persist()
    held = {}
    for r in cube.regions.collect():
        held[r["region_id"]] = {i for i, (a, b, *_) in enumerate(rows) if r["c_a"] in (0, "xyz".index(a) + 1) and r["b_lo"] <= b <= r["b_hi"]}
    every = [(r["value"], r["region_id"]) for r in baselines.scan_all(base, 4, 999).collect()]
    for kind, like in (("jaccard", lambda a, b: len(a & b) / len(a | b)), ("overlap", lambda a, b: len(a & b) / min(len(a), len(b)))):
        for theta in (0.2, 0.5):
            want = []
            for _, i in sorted(every):
                if len(want) < 6 and all(like(held[i], held[j]) < theta for j in want):
                    want.append(i)
            assert [r["region_id"] for r in diverse.top_regions(cube, 4, 6, theta, sim=kind, wave=4).collect()] == want


def test_candidates_of_counts(spark, toy):
    load = spark.createDataFrame([(i, f"t{i % 4 + 1}", 1 + i % 6, 1 / 8) for i in range(8)], "query_id long, object string, k int, prob double")
    ranks = workload.ranks(toy, load).persist()
    counts = tuner.counted(ranks).persist()
    assert counts.count() == ranks.select("query_id", "rank").distinct().count() < ranks.count()
    kth = {r["kth"] for r in costmodel.kth_ranks(ranks).where("kth is not null").collect()}
    assert tuner.candidates(counts) == sorted({p for r in kth for p in (r, r + 1)})
    assert tuner.program(tuner.Gains.of_counts(counts, [2, 3, 4]), 2) == tuner.program(tuner.Gains.of(ranks, [2, 3, 4]), 2)


def test_curve_meets_target_scores_once(spark, monkeypatch):
    from spotlight.operators import scores
    from spotlight.plans import experiments, profiles

    calls, plain = [], scores.target_scores
    monkeypatch.setattr(scores, "target_scores", lambda *a: calls.append(1) or plain(*a))
    lab = experiments.Lab(spark, "/root/testdata/sf0.001", profiles.low(), ms=(3, 5), loads=())
    one, two = lab.cube("even_3"), lab.cube("even_5")
    got = {tuple(r) for r in lab.curve({"a": one, "b": two}, [1, 5]).collect()}
    assert len(calls) == 1
    for name, cube in (("a", one), ("b", two)):
        means = query.survivors(cube, lab.tests, [1, 5]).groupBy("k").agg(F.avg("survivors"), F.avg("verified")).collect()
        assert {(name, *r) for r in means} == {g for g in got if g[0] == name}


@pytest.mark.parametrize("mode", ["exact", "strict"])
def test_spread_program_equals_program(spark, monkeypatch, mode):
    monkeypatch.setattr(tuner, "MOST_TASKS", 4)
    rng = np.random.default_rng(3)
    for turn in range(3):
        rows = [(q, int(rng.integers(1, 6)), 1 / 12, i, int(r)) for q in range(12) for i, r in enumerate(rng.integers(1, 30, 3 + q % 5))]
        rows = [(q, next(k for p, k, *_ in rows if p == q), prob, i, r) for q, _, prob, i, r in rows]
        ranks = spark.createDataFrame(rows, "query_id long, k int, prob double, region_id long, rank long").persist()
        kths = costmodel.kth_ranks(ranks).persist()
        gains = tuner.Gains.of(ranks, tuner.candidates_of(ranks))
        for m in (1, 2, 3):
            positions, cost = tuner.spread_program(ranks.withColumn("c", F.lit(1.0)), kths, m, mode)
            assert cost == pytest.approx(tuner.program(gains, m, mode)[1])
            assert gains.cost([gains.candidates.index(p) for p in positions], mode) == pytest.approx(cost)
    # nothing by query: the matrix of many queries is never made
    monkeypatch.setattr(tuner.Gains, "of_counts", None)
    assert tuner.spread_program(ranks.withColumn("c", F.lit(1.0)), kths.limit(0), 2, mode)[0] == []
