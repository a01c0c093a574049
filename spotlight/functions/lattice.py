"""The regions of a cube: identifiers, enumeration, intersection, containment."""

from __future__ import annotations

from math import prod

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..spec import CubeSpec


def intervals(n: int) -> int:
    return n * (n + 1) // 2


def count(spec: CubeSpec, n: dict[str, int]) -> int:
    """Regions of the full lattice: categories with an open member times intervals."""
    return prod(n[c.name] + c.roll for c in spec.cats) * prod(intervals(n[r.name]) for r in spec.ranges)


def cells_per_region(spec: CubeSpec, n: dict[str, int]) -> float:
    """Finest cells that a region holds, on average over all regions."""
    held = prod(n[c.name] * (1 + c.roll) for c in spec.cats) * prod(n[r.name] * (n[r.name] + 1) * (n[r.name] + 2) / 6 for r in spec.ranges)
    return held / max(count(spec, n), 1)


def strides(spec: CubeSpec, n: dict[str, int]) -> dict[str, int]:
    """What one step of each dimension adds to an identifier; ValueError where identifiers exceed 64 bits."""
    out, step = {}, 1
    for d in reversed((*spec.cats, *spec.ranges)):
        out[d.name] = step
        step *= n[d.name] + 1 if d in spec.cats else max(intervals(n[d.name]), 1)
    if step >= 2**63:
        raise ValueError("the lattice exceeds 64-bit identifiers; bin a dimension")
    return out


def place(lo: Column, hi: Column, size: int) -> Column:
    """Number of an interval among those of codes 1..size, by low end, then high end."""
    lo, hi = lo.cast("long"), hi.cast("long")
    return F.shiftright((lo - 1) * (2 * size + 2 - lo), 1) + (hi - lo)


def region_id(spec: CubeSpec, n: dict[str, int], col=F.col) -> Column:
    """BIGINT identifier; its order is that of the region columns, an open category (code 0) first."""
    steps = strides(spec, n)
    out = F.lit(0).cast("long")
    for c in spec.cats:
        out = out + col(f"c_{c.name}").cast("long") * steps[c.name]
    for r in spec.ranges:
        out = out + place(col(f"{r.name}_lo"), col(f"{r.name}_hi"), n[r.name]) * steps[r.name]
    return out


def decoded(spec: CubeSpec, n: dict[str, int], rid: Column | None = None) -> list[Column]:
    """The region columns of an identifier, by arithmetic."""
    rid = F.col("region_id") if rid is None else rid
    steps, out = strides(spec, n), []
    digit = lambda d, size: F.pmod(F.call_function("div", rid, F.lit(steps[d.name]).cast("long")), F.lit(size).cast("long"))
    for c in spec.cats:
        out.append(digit(c, n[c.name] + 1).cast("int").alias(f"c_{c.name}"))
    for r in spec.ranges:
        size = n[r.name]
        at, d = digit(r, max(intervals(size), 1)), 2 * size + 1
        ahead = lambda a, size=size: F.shiftright(a * (2 * size + 1 - a), 1)
        guess = F.floor((d - F.sqrt(F.lit(float(d * d)) - 8.0 * at)) / 2).cast("long")
        low = guess - F.when(ahead(guess) > at, 1).otherwise(0) + F.when(ahead(guess + 1) <= at, 1).otherwise(0)
        out += [(low + 1).cast("int").alias(f"{r.name}_lo"), (low + 1 + at - ahead(low)).cast("int").alias(f"{r.name}_hi")]
    return out


def enumerate_regions(spark: SparkSession, spec: CubeSpec, n: dict[str, int]) -> DataFrame:
    """Every region of the lattice with its identifier, empty ones included."""
    rows = spark.range(1)
    for c in spec.cats:
        rows = rows.withColumn(f"c_{c.name}", F.explode(F.sequence(F.lit(0 if c.roll else 1), F.lit(n[c.name]))))
    for r in spec.ranges:
        rows = rows.withColumn(f"{r.name}_lo", F.explode(F.sequence(F.lit(1), F.lit(n[r.name]))))
        rows = rows.withColumn(f"{r.name}_hi", F.explode(F.sequence(F.col(f"{r.name}_lo"), F.lit(n[r.name]))))
    return rows.select(region_id(spec, n).alias("region_id"), *spec.region_cols)


def intersection(spec: CubeSpec, left: str, right: str) -> tuple[dict[str, Column], Column]:
    """Columns of the intersection of two regions given by column prefixes, and whether it is empty."""
    cols, empty = {}, F.lit(False)
    for c in spec.cat_cols:
        a, b = F.col(left + c), F.col(right + c)
        cols[c] = F.greatest(a, b)
        empty = empty | ((a != 0) & (b != 0) & (a != b))
    for r in spec.ranges:
        cols[f"{r.name}_lo"] = F.greatest(F.col(f"{left}{r.name}_lo"), F.col(f"{right}{r.name}_lo"))
        cols[f"{r.name}_hi"] = F.least(F.col(f"{left}{r.name}_hi"), F.col(f"{right}{r.name}_hi"))
        empty = empty | (cols[f"{r.name}_lo"] > cols[f"{r.name}_hi"])
    return cols, empty


def whole(spec: CubeSpec, n: dict[str, int]) -> str:
    """SQL predicate of the region that holds everything."""
    parts = [f"{c} = 0" for c in spec.cat_cols] + [f"{r.name}_lo = 1 and {r.name}_hi = {n[r.name]}" for r in spec.ranges]
    return " and ".join(parts) or "true"


def contains(spec: CubeSpec, region: str, cell: str) -> Column:
    """Whether a cell's codes lie in a region (column prefixes)."""
    out = F.lit(True)
    for c in spec.cat_cols:
        out = out & ((F.col(region + c) == 0) | (F.col(region + c) == F.col(cell + c)))
    for r in spec.ranges:
        out = out & F.col(f"{cell}r_{r.name}").between(F.col(f"{region}{r.name}_lo"), F.col(f"{region}{r.name}_hi"))
    return out
