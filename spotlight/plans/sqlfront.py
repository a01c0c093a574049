"""A small statement for spotlight queries, and a table function of intervals."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from ..operators import diverse, query

STATEMENT = re.compile(
    r"\s*SPOTLIGHT\s+FOR\s+(?P<target>'(?:[^']|'')*'|-?\d+)\s+TOP\s+(?P<k>\d+)"
    r"(?:\s+BY\s+(?P<weight>one|percentile|support|\(.+?\)))?(?:\s+DIVERSE\s+(?P<theta>[0-9.]+))?(?:\s+WHERE\s+(?P<where>.+?))?\s*;?\s*\Z",
    re.I | re.S,
)


def run(cube: query.Cube, statement: str) -> DataFrame:
    """SPOTLIGHT FOR <object> TOP <k> [BY one|percentile|support|(expression)] [DIVERSE <theta>] [WHERE <region predicate>]."""
    m = STATEMENT.match(statement)
    if not m:
        raise ValueError(f"cannot read {statement!r}")
    raw = m["target"]
    target = raw[1:-1].replace("''", "'") if raw[0] == "'" else int(raw)
    weight = (m["weight"] or "percentile").strip()
    weight = weight[1:-1] if weight.startswith("(") else weight.lower()
    theta = float(m["theta"]) if m["theta"] else None
    return diverse.top_regions(cube, target, int(m["k"]), theta, weight, m["where"])


@udtf(returnType="lo int, hi int")
class Intervals:
    """Every interval of the codes 1..n."""

    def eval(self, n: int):
        for lo in range(1, n + 1):
            for hi in range(lo, n + 1):
                yield lo, hi


def register(spark: SparkSession) -> None:
    spark.udtf.register("intervals", Intervals)
