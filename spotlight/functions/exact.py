"""Measures that aren't whole numbers as whole units, so that sums depend on neither order nor route."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..spec import POWERS, CubeSpec

MOST_PLACES = 22
ROUNDED = 2.0**50  # below this a double times a power of ten rounds to the whole number meant
DIGITS = 37


def whole_units(rows: DataFrame, spec: CubeSpec) -> CubeSpec:
    """The spec with its measure in whole units of the last decimal place that a value has.

    DECIMAL measures have a declared scale. For FLOAT and DOUBLE ones the places are those at which every value equals
    its decimal number, found by a scan of the measure, or spec.scale, to which values are rounded. A score is a sum of
    exact whole numbers then, whichever way it is added up. ValueError for infinite or undefined values and for values
    whose places and size do not fit in 38 digits. Counts and user expressions take the measure as it is.
    """
    if spec.unit != 1 or not (spec.agg.kind in POWERS or spec.agg.kind.startswith("python:")):
        return spec
    m = F.expr(spec.measure)
    kind = rows.select(m.alias("m")).schema["m"].dataType.simpleString()
    if kind.startswith("decimal"):
        places = int(kind.rstrip(")").split(",")[1])
        return replace(spec, measure=units(spec.measure, places, wide=True), unit=10**places) if places else spec
    if kind not in ("float", "double"):
        return spec
    found = rows.select(m.cast("double").alias("m")).where("m is not null")
    places = F.max(_places()) if spec.scale is None else F.lit(spec.scale)
    n, places, most, odd = found.agg(F.count("*"), places, F.max(F.abs("m")), F.count_if(F.isnan("m") | F.col("m").isin(float("inf"), float("-inf")))).first()
    if not n:
        return replace(spec, measure=f"cast({spec.measure} as bigint)")
    if odd or places > MOST_PLACES or most * 10.0**places >= 10.0**DIGITS:
        raise ValueError(f"{spec.measure} has values without a finite decimal number of {DIGITS} digits; declare a scale")
    wide = most * 10.0**places * n >= 2.0**62 or most * 10.0**places >= ROUNDED
    return replace(spec, measure=units(f"cast({spec.measure} as double)", places, wide), unit=10**places)


def units(x: str, places: int, wide: bool) -> str:
    """SQL of the whole units of x: BIGINT where sums of them fit, else DECIMAL(38,0), whose point is taken out of the digits."""
    if wide:
        return f"cast(replace(cast(cast({x} as decimal(38,{places})) as string), '.', '') as decimal(38,0))"
    return f"cast(round({x} * {10**places}.0D) as bigint)"


def _places() -> Column:
    """Fewest decimal places at which the double m equals its decimal number; MOST_PLACES + 1 where none does."""
    out = F.lit(MOST_PLACES + 1)
    for k in reversed(range(MOST_PLACES + 1)):
        out = F.when(F.expr(f"cast(try_cast(m as decimal(38,{k})) as double) = m"), k).otherwise(out)
    return out
