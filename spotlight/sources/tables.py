"""Scans of the fact sources."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def delimited(spark: SparkSession, path: str, schema: str, sep: str = "|") -> DataFrame:
    """Delimited text with a given schema (no inference pass)."""
    return spark.read.schema(schema).option("sep", sep).csv(path)


def other(spark: SparkSession, path: str, fmt: str, schema: str | None = None) -> DataFrame:
    """json, orc, text and other readers."""
    reader = spark.read.format(fmt)
    return (reader.schema(schema) if schema else reader).load(path)


def jdbc(spark: SparkSession, url: str, name: str, **options) -> DataFrame:
    return spark.read.format("jdbc").options(url=url, dbtable=name, **options).load()


def star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its order and part; the planner broadcasts the small side where its size allows."""
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_extendedprice")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_type", "p_brand", "p_retailprice")
    return line.join(orders, line.l_orderkey == orders.o_orderkey).join(part, line.l_partkey == part.p_partkey)


def geo(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with the region of its supplier."""
    line = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_shipdate", "l_extendedprice")
    supplier = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    region = table(spark, sf_dir, "region").select("r_regionkey", "r_name")
    places = supplier.join(nation, supplier.s_nationkey == nation.n_nationkey).join(region, nation.n_regionkey == region.r_regionkey)
    return line.join(places, line.l_suppkey == places.s_suppkey)


def labelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    """documents with their labels; documents without a label are left out."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars")
    return docs.join(table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id")


def segments(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The star with each order's customer."""
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_extendedprice")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment", "c_acctbal")
    made = line.join(orders, line.l_orderkey == orders.o_orderkey).join(part, line.l_partkey == part.p_partkey)
    return made.join(customer, made.o_custkey == customer.c_custkey)
