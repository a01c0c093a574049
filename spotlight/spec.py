"""What a cube is made of: categorical and range dimensions, object, measure, aggregate."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Cat:
    """Categorical dimension; with roll, a region may leave it open."""

    name: str
    expr: str | None = None
    roll: bool = True

    @property
    def column(self) -> Column:
        return F.expr(self.expr or self.name)


@dataclass(frozen=True)
class Rng:
    """Range dimension. binning: "distinct", ("width", n), ("depth", n), ("edges", [..]) or ("trunc", "month")."""

    name: str
    expr: str | None = None
    binning: object = "distinct"

    @property
    def column(self) -> Column:
        return F.expr(self.expr or self.name)


@dataclass(frozen=True)
class Agg:
    """Aggregate as mergeable partial columns.

    init: partials of base rows; merge: how each partial merges; final: the score from merged partials; invertible
    partials can be subtracted, so intervals come from running sums. A holistic aggregate has no partials: rows are
    expanded and init is applied to them whole.
    """

    kind: str
    init: dict = field(hash=False)
    merge: dict = field(hash=False)
    final: str = "s"
    invertible: bool = False
    holistic: bool = False


_N = "count(m)"
POWERS = {"sum": 1, "avg": 1, "min": 1, "max": 1, "median": 1, "stddev": 1, "variance": 2}  # of the measure's unit in the score


def aggregate(kind: str, expression: str | None = None) -> Agg:
    """Named aggregates: sum, count, avg, variance, stddev, min, max, median, count_distinct, expr.

    Sums and squares are exact: a measure that isn't whole is counted in whole units of its last decimal place
    (functions.exact); squares are kept in DECIMAL(38,0). expression: for expr, any SQL aggregate over m as it is, applied
    to all rows of a region and object.
    """
    n = {"n": _N}
    add = {"n": "sum"}
    if kind == "count":
        return Agg(kind, n, add, "n", invertible=True)
    if kind in ("sum", "avg"):
        final = "s" if kind == "sum" else "cast(s as double) / n"
        return Agg(kind, n | {"s": "sum(m)"}, add | {"s": "sum"}, final, invertible=True)
    if kind in ("variance", "stddev"):
        exact = "cast(n * ss - cast(s as decimal(38,0)) * s as double) / (cast(n as double) * n)"
        square = "sum(cast(m as decimal(19,0)) * cast(m as decimal(19,0)))"
        init = n | {"s": "sum(m)", "ss": f"cast({square} as decimal(38,0))"}
        return Agg(kind, init, add | {"s": "sum", "ss": "sum"}, exact if kind == "variance" else f"sqrt({exact})", invertible=True)
    if kind in ("min", "max"):
        return Agg(kind, n | {"s": f"{kind}(m)"}, add | {"s": kind}, "s")
    whole = {"median": "median(m)", "count_distinct": "count(distinct m)", "expr": expression}[kind]
    return Agg(kind, n | {"s": whole}, {}, "s", holistic=True)


def python_aggregate(spark, name: str, function) -> Agg:
    """Aggregate by a Python function of the array of a region's and object's measures (nulls left out), as a pandas UDF.

    Batches of arrays go through Arrow; a measure that isn't whole comes in whole units, as for the named aggregates.
    """
    import pandas as pd
    from pyspark.sql.functions import pandas_udf

    def over(values):
        return pd.Series([float(function(v)) for v in values], dtype="float64")

    over.__annotations__ = {"values": pd.Series, "return": pd.Series}
    spark.udf.register(name, pandas_udf(over, "double"))
    return Agg(f"python:{name}", {"n": _N, "s": "collect_list(m)"}, {}, f"{name}(s)", holistic=True)


@dataclass(frozen=True)
class CubeSpec:
    """scale: decimal places of a measure that isn't whole; taken from the data where it is unset. unit: set when the codes are made (functions.exact); the
    measure then counts whole units of 1 / unit."""

    cats: tuple
    ranges: tuple
    obj: str
    measure: str
    agg: Agg = field(default_factory=lambda: aggregate("sum"))
    descending: bool = True
    where: str | None = None
    scale: int | None = None
    unit: int = 1

    @property
    def cat_cols(self) -> list[str]:
        return [f"c_{c.name}" for c in self.cats]

    @property
    def code_cols(self) -> list[str]:
        return [f"r_{r.name}" for r in self.ranges]

    @property
    def region_cols(self) -> list[str]:
        return self.cat_cols + [f"{r.name}_{e}" for r in self.ranges for e in ("lo", "hi")]

    @property
    def better(self) -> int:
        """Scores times this are better when larger."""
        return 1 if self.descending else -1

    def shown(self, score: Column) -> Column:
        """A score, counted in whole units, in the measure's own unit."""
        power = POWERS.get(self.agg.kind, 0)
        return score if self.unit == 1 or not power else score.cast("double") / float(self.unit**power)

    def told(self) -> dict:
        """What distinguishes this spec from others, as plain values."""
        dims = [[d.name, d.expr or d.name, getattr(d, "roll", None), str(getattr(d, "binning", None))] for d in (*self.cats, *self.ranges)]
        return {"dims": dims, "object": self.obj, "measure": self.measure, "unit": self.unit, "agg": [self.agg.kind, self.agg.init, self.agg.final], "descending": self.descending, "where": self.where}
