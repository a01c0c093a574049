"""From finest cells to the scores of regions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import CubeSpec
from . import lattice

PREFIX_CODES = 1000  # longest dimension whose running sums are kept as an array; longer ones take the merge route, with equal results


def opened(rows: DataFrame, spec: CubeSpec, n: dict[str, int]) -> DataFrame:
    """Each row for its category values and for the open members, as the start of a region identifier."""
    steps, rid = lattice.strides(spec, n), F.lit(0).cast("long")
    for c in spec.cats:
        name = f"c_{c.name}"
        if c.roll:
            rows = rows.withColumn(name, F.explode(F.array(F.col(name), F.lit(0))))
        rid = rid + F.col(name).cast("long") * steps[c.name]
    return rows.withColumn("region_id", rid).drop(*spec.cat_cols)


def spread(rows: DataFrame, name: str, size: int, step: int) -> DataFrame:
    """Each row for every interval that contains its code, added to the identifier; no join."""
    code = F.col(f"r_{name}")
    rows = rows.withColumn("lo", F.explode(F.sequence(F.lit(1), code))).withColumn("hi", F.explode(F.sequence(code, F.lit(size))))
    return rows.withColumn("region_id", F.col("region_id") + lattice.place(F.col("lo"), F.col("hi"), size) * step).drop(f"r_{name}", "lo", "hi")


def by_size(spec: CubeSpec, n: dict[str, int]) -> list:
    return sorted(spec.ranges, key=lambda r: (n[r.name], r.name))


def merged(spec: CubeSpec) -> list[Column]:
    """Aggregates that merge partials (or, for a holistic aggregate, that take the measures)."""
    agg = spec.agg
    if agg.holistic:
        return [F.expr(e).alias(p) for p, e in agg.init.items()]
    return [getattr(F, how)(p).alias(p) for p, how in agg.merge.items()]


def scores(base: DataFrame, spec: CubeSpec, n: dict[str, int], route: str | None = None) -> DataFrame:
    """(region_id, region columns, object, n, score) of every region and object with a measure.

    Regions are carried as one identifier, from which their columns are computed at the end (and not at all where
    nobody asks for them). Cells dealt by object stay so: no step shuffles them again.

    Routes: prefix (invertible: the largest range dimension by differences of running sums), merge (any mergeable
    aggregate, a dimension at a time, smallest first), rows (holistic: every base row to every region). Partials are
    whole numbers, so the routes agree exactly.
    """
    agg, steps, order = spec.agg, lattice.strides(spec, n), by_size(spec, n)
    if route is None:
        top = max([n[r.name] for r in order], default=0)
        route = "rows" if agg.holistic else "prefix" if agg.invertible and 2 < top <= PREFIX_CODES else "merge"
    rows = opened(base, spec, n)
    if route == "rows":
        for r in order:
            rows = spread(rows, r.name, n[r.name], steps[r.name])
        rows = rows.groupBy("region_id", "object").agg(*merged(spec))
    else:
        last = order[-1] if order and route == "prefix" else None
        todo = [f"r_{r.name}" for r in order]
        rows = rows.groupBy("region_id", *todo, "object").agg(*merged(spec))
        for r in order:
            if r is not last:
                rows = spread(rows, r.name, n[r.name], steps[r.name])
                todo.remove(f"r_{r.name}")
                rows = rows.groupBy("region_id", *todo, "object").agg(*merged(spec))
        if last is not None:
            rows = _prefix(rows, last.name, n[last.name], steps[last.name], list(agg.merge))
    rows = rows.where("n > 0").withColumn("score", F.expr(agg.final))
    return rows.select("region_id", *lattice.decoded(spec, n), "object", "n", "score")


def _prefix(rows: DataFrame, name: str, size: int, step: int, partials: list[str]) -> DataFrame:
    """Intervals of one dimension from running sums of its codes within each region and object; only those that hold a code."""
    kinds = dict(rows.dtypes)
    wide = {p: ("decimal(38,0)" if kinds[p].startswith("decimal") else kinds[p]) for p in partials}
    zero = {p: F.lit(0).cast(wide[p]) for p in partials}
    entry = F.struct(F.col(f"r_{name}").alias("code"), *[F.coalesce(F.col(p).cast(wide[p]), zero[p]).alias(p) for p in partials])
    grouped = rows.groupBy("region_id", "object").agg(F.sort_array(F.collect_list(entry)).alias("e"))
    upto = lambda p: F.transform(F.sequence(F.lit(0), F.lit(size)), lambda i: F.aggregate(F.filter("e", lambda x: x["code"] <= i), zero[p], lambda a, x: (a + x[p]).cast(wide[p])))
    out = grouped.select("region_id", "object", F.transform("e", lambda x: x["code"]).alias("codes"), *[upto(p).alias(p) for p in partials])
    out = out.withColumn("lo", F.explode(F.sequence(F.lit(1), F.array_max("codes"))))
    out = out.withColumn("from", F.array_min(F.filter("codes", lambda c: c >= F.col("lo")))).drop("codes")
    out = out.withColumn("hi", F.explode(F.sequence(F.col("from"), F.lit(size))))
    between = [(F.element_at(p, F.col("hi") + 1) - F.element_at(p, F.col("lo"))).cast(wide[p]).alias(p) for p in partials]
    return out.select((F.col("region_id") + lattice.place(F.col("lo"), F.col("hi"), size) * step).alias("region_id"), "object", *between)


def sizes(cells: DataFrame, spec: CubeSpec, n: dict[str, int]) -> DataFrame:
    """(region_id, region columns, n_objects, n_tuples) of the regions that hold a measure.

    Tuples are added up without objects. An object is in an interval of the largest range dimension if the first of its
    codes from the low end on is no larger than the high end; so objects are counted by low end and first code, and
    never stand in a row for every interval.
    """
    steps, order = lattice.strides(spec, n), by_size(spec, n)
    dims = [*spec.cat_cols, *spec.code_cols]
    count = F.count("m") if spec.agg.holistic else F.sum("n")
    found = cells.groupBy(*dims, "object").agg(count.alias("n")).where("n > 0")
    tuples = opened(found.groupBy(*dims).agg(F.sum("n").alias("n")), spec, n)
    todo = [f"r_{r.name}" for r in order]
    for r in order:
        tuples = spread(tuples, r.name, n[r.name], steps[r.name])
        todo.remove(f"r_{r.name}")
        tuples = tuples.groupBy("region_id", *todo).agg(F.sum("n").alias("n"))
    if not order:
        tuples = tuples.groupBy("region_id").agg(F.sum("n").alias("n"))
    objects = opened(found.drop("n"), spec, n)
    todo = [f"r_{r.name}" for r in order]
    for r in order[:-1]:
        objects = spread(objects, r.name, n[r.name], steps[r.name])
        todo.remove(f"r_{r.name}")
        objects = objects.select("region_id", *todo, "object").distinct()
    if not order:
        objects = objects.select("region_id", "object").distinct().groupBy("region_id").agg(F.count("*").alias("n_objects"))
    else:
        size, step = n[order[-1].name], steps[order[-1].name]
        each = objects.groupBy("region_id", "object").agg(F.array_sort(F.collect_set(todo[0])).alias("codes")).select("region_id", "codes")
        each = each.withColumn("lo", F.explode(F.sequence(F.lit(1), F.array_max("codes"))))
        each = each.select("region_id", "lo", F.array_min(F.filter("codes", lambda c: c >= F.col("lo"))).alias("first"))
        first = each.groupBy("region_id", "lo", "first").agg(F.count("*").alias("c"))
        first = first.groupBy("region_id", "lo").agg(F.collect_list(F.struct("first", "c")).alias("e"), F.min("first").alias("least"))
        first = first.withColumn("hi", F.explode(F.sequence(F.col("least"), F.lit(size))))
        inside = F.aggregate(F.filter("e", lambda x: x["first"] <= F.col("hi")), F.lit(0).cast("long"), lambda a, x: a + x["c"])
        objects = first.select((F.col("region_id") + lattice.place(F.col("lo"), F.col("hi"), size) * step).alias("region_id"), inside.alias("n_objects"))
    out = objects.join(tuples.withColumnRenamed("n", "n_tuples"), "region_id")
    return out.select("region_id", *lattice.decoded(spec, n), "n_objects", F.col("n_tuples").cast("long").alias("n_tuples"))


def below(ladder: Column, x: Column, most: int) -> Column:
    """How many elements of a rising array are less than x, by halving; most: its greatest length."""
    jumps = [1 << b for b in reversed(range(max(most, 1).bit_length()))]

    def step(at: Column, jump: Column) -> Column:
        there = at + jump
        fits = (there <= F.size(ladder)) & (F.try_element_at(ladder, F.least(there, F.greatest(F.size(ladder), F.lit(1)))) < x)
        return F.when(fits, there).otherwise(at)

    return F.aggregate(F.array(*map(F.lit, jumps)), F.lit(0), step)
