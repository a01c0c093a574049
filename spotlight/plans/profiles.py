"""The experiment profiles on the given tables, and their brute-force SQL."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..sources import tables
from ..spec import Cat, CubeSpec, Rng, aggregate

CENTS = "cast(round(l_extendedprice * 100) as bigint)"


@dataclass(frozen=True)
class Profile:
    """A spec over a source, with the SQL that DuckDB needs for the same codes."""

    name: str
    spec: CubeSpec
    source: str
    target: object
    sql_from: str
    sql_dims: tuple  # SQL of each category and range value, in order
    sql_object: str
    sql_measure: str

    def facts(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        made = {"star": tables.star, "geo": tables.geo, "labelled": tables.labelled, "segments": tables.segments}
        return made[self.source](spark, sf_dir) if self.source in made else tables.table(spark, sf_dir, self.source)


def _line(name: str, ranges: tuple, obj: str = "l_suppkey", agg: str = "sum", descending: bool = True, target: int = 3, measure: str = CENTS) -> Profile:
    spec = CubeSpec((Cat("l_linenumber"),), tuple(Rng(r) for r in ranges), obj, measure, aggregate(agg), descending)
    return Profile(name, spec, "lineitem", target, "lineitem", ("l_linenumber", *ranges), obj, measure)


def low(agg: str = "sum", descending: bool = True) -> Profile:
    return _line("low", ("l_discount", "l_linestatus"), agg=agg, descending=descending)


def low_parts() -> Profile:
    return _line("low_parts", ("l_discount", "l_linestatus"), obj="l_partkey", target=7)


def medium(agg: str = "sum") -> Profile:
    return _line("medium", ("l_quantity", "l_linestatus"), agg=agg)


def low_double(agg: str = "sum") -> Profile:
    """LOW over the raw DOUBLE price."""
    return _line("low_double", ("l_discount", "l_linestatus"), agg=agg, measure="l_extendedprice")


def medium_double() -> Profile:
    return _line("medium_double", ("l_quantity", "l_linestatus"), measure="l_extendedprice")


def high() -> Profile:
    return _line("high", ("l_quantity", "l_returnflag"))


def case_events(agg: str = "count") -> Profile:
    measure = "1" if agg == "count" else "cast(round(value * 100) as bigint)"
    spec = CubeSpec((Cat("event_type"),), (Rng("day", "cast(ts as date)"),), "user_id", measure, aggregate(agg))
    return Profile("events", spec, "events", 3, "events", ("event_type", "CAST(ts AS DATE)"), "user_id", measure)


def case_documents() -> Profile:
    spec = CubeSpec((Cat("lang"),), (Rng("kchars", "least(cast(floor(n_chars / 500) as int), 20)"),), "source", "n_chars", aggregate("sum"))
    return Profile("documents", spec, "documents", "src3", "documents", ("lang", "least(CAST(floor(n_chars / 500) AS INT), 20)"), "source", "n_chars")


def case_labels() -> Profile:
    """Sources by the length of their documents of each quality."""
    spec = CubeSpec((Cat("quality"), Cat("lang")), (Rng("kchars", "least(cast(floor(n_chars / 500) as int), 20)"),), "source", "n_chars", aggregate("sum"))
    return Profile("labels", spec, "labelled", "src3", "documents JOIN labels USING (doc_id)", ("quality", "lang", "least(CAST(floor(n_chars / 500) AS INT), 20)"), "source", "n_chars")


def star_segments() -> Profile:
    """Brands by the segment and balance of the customers, and the year."""
    spec = CubeSpec((Cat("c_mktsegment"),), (Rng("year", "year(o_orderdate)"), Rng("balance", "cast(floor(c_acctbal / 1000) as int)")), "p_brand", CENTS, aggregate("sum"))
    joined = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey"
    return Profile("segments", spec, "segments", "Brand#23", joined, ("c_mktsegment", "year(o_orderdate)", "CAST(floor(c_acctbal / 1000) AS INT)"), "p_brand", CENTS)


def star_brands() -> Profile:
    spec = CubeSpec((Cat("p_type"),), (Rng("year", "year(o_orderdate)"), Rng("price", "cast(floor(p_retailprice / 250) as int)")), "p_brand", CENTS, aggregate("sum"))
    joined = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey"
    return Profile("star", spec, "star", "Brand#23", joined, ("p_type", "year(o_orderdate)", "CAST(floor(p_retailprice / 250) AS INT)"), "p_brand", CENTS)


def geo_suppliers() -> Profile:
    spec = CubeSpec((Cat("r_name"),), (Rng("year", "year(l_shipdate)"),), "l_suppkey", CENTS, aggregate("sum"))
    joined = "lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
    return Profile("geo", spec, "geo", 3, joined, ("r_name", "year(l_shipdate)"), "l_suppkey", CENTS)


DOUBLE_MEASURES = {"l_extendedprice"}  # of two decimal places, so SQL adds them up as such
DUCK_AGG = {
    "sum": "CAST(sum(m) AS BIGINT)",
    "count": "count(m)",
    "avg": "CAST(sum(m) AS DOUBLE) / count(m)",
    "variance": "CAST(CAST(count(m) AS HUGEINT) * sum(CAST(m AS HUGEINT) * m) - CAST(sum(m) AS HUGEINT) * sum(m) AS DOUBLE) / (CAST(count(m) AS DOUBLE) * count(m))",
    "stddev": "sqrt(CAST(CAST(count(m) AS HUGEINT) * sum(CAST(m AS HUGEINT) * m) - CAST(sum(m) AS HUGEINT) * sum(m) AS DOUBLE) / (CAST(count(m) AS DOUBLE) * count(m)))",
    "count_distinct": "count(DISTINCT m)",
    "min": "min(m)",
    "max": "max(m)",
    "median": "median(m)",
}


def brute_sql(p: Profile) -> str:
    """WITH clause that ends in the table ranks: region columns (as in the spec), object, n, score, rnk, n_objects, n_tuples."""
    spec = p.spec
    dims = [*spec.cat_cols, *spec.code_cols]
    coded = ", ".join(f"CAST(dense_rank() OVER (ORDER BY {x}) AS BIGINT) AS {d}" for x, d in zip(p.sql_dims, dims))
    steps = [f"f AS (SELECT {coded}, {p.sql_object} AS object, {f'CAST(round({p.sql_measure} * 100) AS BIGINT)' if p.sql_measure in DOUBLE_MEASURES else p.sql_measure} AS m FROM {p.sql_from})"]
    for i, c in enumerate(spec.cat_cols):  # one after another: side by side they would be unnested in step
        rest = ", ".join(x for x in [*dims, "object", "m"] if x != c)
        steps.append(f"e{i} AS (SELECT unnest([{c}, 0]) AS {c}, {rest} FROM {f'e{i - 1}' if i else 'f'})")
    steps.append(f"e AS (SELECT * FROM {f'e{len(spec.cat_cols) - 1}' if spec.cat_cols else 'f'})")
    joins, cols = [], list(spec.cat_cols)
    for i, r in enumerate(spec.ranges):
        steps.append(f"n{i} AS (SELECT max(r_{r.name}) AS n FROM f), i{i} AS (SELECT a.lo AS {r.name}_lo, b.hi AS {r.name}_hi FROM (SELECT unnest(range(1, n + 1)) AS lo FROM n{i}) a, (SELECT unnest(range(1, n + 1)) AS hi FROM n{i}) b WHERE lo <= hi)")
        joins.append(f"JOIN i{i} ON e.r_{r.name} BETWEEN {r.name}_lo AND {r.name}_hi")
        cols += [f"{r.name}_lo", f"{r.name}_hi"]
    region = ", ".join(cols)
    steps.append(f"sc AS (SELECT {region}, object, count(m) AS n, {DUCK_AGG[spec.agg.kind]} AS score FROM e {' '.join(joins)} GROUP BY {region}, object HAVING count(m) > 0)")
    order = "DESC" if spec.descending else "ASC"
    steps.append(
        f"ranks AS (SELECT *, rank() OVER (PARTITION BY {region} ORDER BY score {order}) AS rnk, count(*) OVER (PARTITION BY {region}) AS n_objects, CAST(sum(n) OVER (PARTITION BY {region}) AS BIGINT) AS n_tuples FROM sc)"
    )
    return "WITH " + ",\n".join(steps)


def shown_score(p: Profile) -> str:
    """A score in the measure's own unit."""
    power = {"count": 0, "count_distinct": 0, "variance": 2}.get(p.spec.agg.kind, 1) if p.sql_measure in DOUBLE_MEASURES else 0
    return f"CAST(score AS DOUBLE) / {100.0**power}" if power else "score"


def literal(x) -> str:
    return f"'{x}'" if isinstance(x, str) else str(x)


DUCK_WEIGHT = {"one": "CAST(rnk AS DOUBLE)", "percentile": "CAST(rnk AS DOUBLE) / n_objects", "support": "CAST(rnk AS DOUBLE) / n_tuples"}


def top_sql(p: Profile, k: int, weight: str = "percentile", where: str = "true") -> str:
    region = ", ".join(p.spec.region_cols)
    w = DUCK_WEIGHT.get(weight, f"CAST(rnk AS DOUBLE) * ({weight})")
    return f"{brute_sql(p)} SELECT {region}, {shown_score(p)} AS score, CAST(rnk AS BIGINT) AS rank, n_objects, n_tuples, {w} AS value FROM ranks WHERE object = {literal(p.target)} AND ({where}) ORDER BY value, {region} LIMIT {k}"
