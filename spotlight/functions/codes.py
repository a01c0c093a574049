"""Code tables: every dimension value as an ordinal from 1."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..spec import CubeSpec, Rng
from . import exact

MOST_CODES = 20_000  # of one dimension; more would make the lattice itself unusable, so it is an error


def binned(df: DataFrame, rng: Rng):
    """Column of the bin that a row falls into, as an orderable value."""
    x, how = rng.column, rng.binning
    if how == "distinct":
        return x
    kind, arg = how
    if kind == "trunc":
        return F.date_trunc(arg, x)
    if kind == "edges":
        out = F.lit(0)
        for e in arg:
            out = out + F.when(x >= e, 1).otherwise(0)
        return F.when(x.isNotNull(), out)
    if kind == "depth":
        cuts = df.select(F.percentile_approx(x, [i / arg for i in range(1, arg)], 100_000)).first()[0] or []
        return binned(df, Rng(rng.name, rng.expr, ("edges", sorted(set(cuts)))))
    if kind == "width":
        lo, hi = df.select(F.min(x), F.max(x)).first()
        if lo is None:
            return F.lit(None).cast("int")
        step = (float(hi) - float(lo)) / arg or 1.0
        return F.least(F.floor((x - F.lit(float(lo))) / step).cast("int") + 1, F.lit(arg))
    raise ValueError(f"binning {how!r}")


class Codes:
    """Coded facts of a spec, whose measure is in whole units (functions.exact). n: codes per dimension; tables: (value, code) per dimension, ordered by value, nulls first.

    Facts are read once (a FLOAT or DOUBLE measure's column once more): they are aggregated to the finest cells of their raw values (kept), from which the code
    tables are taken. A code table is bounded by MOST_CODES, which is checked, so it is gathered and broadcast.
    """

    def __init__(self, facts: DataFrame, spec: CubeSpec):
        rows = facts.where(spec.where) if spec.where else facts
        spec = exact.whole_units(rows, spec)
        self.spec, self.dims = spec, (*spec.cats, *spec.ranges)
        cols = [(d.column if d in spec.cats else binned(rows, d)).alias(f"v{k}") for k, d in enumerate(self.dims)]
        raw = rows.select(*cols, F.expr(spec.obj).alias("object"), F.expr(spec.measure).alias("m")).where("object is not null")
        for k, d in enumerate(self.dims):
            if d in spec.ranges:  # a row without a range value lies in no region
                raw = raw.where(f"v{k} is not null")
        keys = [*[f"v{k}" for k in range(len(self.dims))], "object"]
        if not spec.agg.holistic:
            raw = raw.groupBy(*keys).agg(*[F.expr(e).alias(p) for p, e in spec.agg.init.items()])
        self.raw = raw.persist(StorageLevel.MEMORY_AND_DISK)
        self.n, self.tables = {}, {}
        for k, d in enumerate(self.dims):
            found = self.raw.select(f"v{k}").distinct().limit(MOST_CODES + 1).collect()
            if len(found) > MOST_CODES:
                raise ValueError(f"{d.name} has over {MOST_CODES} values; bin it")
            values = sorted((r[0] for r in found), key=lambda v: (v is not None, v != v, 0 if v is None else v))
            kind = self.raw.schema[f"v{k}"].dataType
            schema = T.StructType([T.StructField("value", kind), T.StructField("code", T.IntegerType())])
            self.tables[d.name] = facts.sparkSession.createDataFrame([(v, i + 1) for i, v in enumerate(values)], schema)
            self.n[d.name] = len(values)

    def cells(self) -> DataFrame:
        """c_<cat>, r_<range>, object and the partials of each finest cell (the measure itself for a holistic aggregate)."""
        rows = self.raw
        for k, d in enumerate(self.dims):
            name = f"c_{d.name}" if d in self.spec.cats else f"r_{d.name}"
            table = self.tables[d.name].select(F.col("value").alias("t"), F.col("code").alias(name))
            rows = rows.join(F.broadcast(table), F.col(f"v{k}").eqNullSafe(F.col("t"))).drop(f"v{k}", "t")
        return rows
