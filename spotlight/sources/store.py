"""Cubes on storage: regions as Parquet partitioned by their open categories, and a manifest."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.query import Base, Cube


def save(cube: Cube, path: str) -> None:
    """Writes regions (partitioned by the mask of open categories, sorted by id) and a one-row manifest."""
    spec = cube.base.spec
    mask = F.lit(0)
    for i, c in enumerate(spec.cat_cols):
        mask = mask + F.when(F.col(c) == 0, 1 << i).otherwise(0)
    rows = cube.regions.withColumn("gmask", mask)
    rows.repartitionByRange("region_id").sortWithinPartitions("region_id").write.mode("overwrite").partitionBy("gmask").parquet(f"{path}/regions")
    told = {"kind": cube.kind, "positions": cube.positions, "eps": cube.eps, "cap": cube.cap, "exact_first": cube.exact_first, **_made_from(cube.base)}
    spark = cube.regions.sparkSession
    spark.createDataFrame([(json.dumps(told),)], "manifest string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def _made_from(base: Base) -> dict:
    """What a stored cube was made from: the spec, the values of every code and a fingerprint of the cells."""
    codes = {name: [[None if r[0] is None else str(r[0]), r[1]] for r in table.orderBy("code").collect()] for name, table in base.codes.tables.items()}
    return {"spec": base.spec.told(), "n": base.n, "codes": codes, "cells": base.fingerprint}


def load(spark: SparkSession, path: str, base: Base) -> Cube:
    """Reads a cube for this base; ValueError that names what differs if it was made from another spec, other codes or other facts."""
    told, own = json.loads(spark.read.text(f"{path}/manifest").first()[0]), json.loads(json.dumps(_made_from(base)))
    if wrong := [k for k in own if told.get(k) != own[k]]:
        raise ValueError(f"the stored cube was built for another {', '.join(wrong)}")
    return Cube(base, told["kind"], told["positions"], spark.read.parquet(f"{path}/regions").drop("gmask"), told["eps"], told["cap"], told["exact_first"])


def export(answers: DataFrame, path: str, fmt: str = "csv", most: int = 100_000) -> None:
    """Writes a query's answers as one CSV (with a header) or JSON file; ValueError for more than most rows, which are no answer's."""
    if answers.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} rows: write them as a table")
    flat = answers.select(*[F.to_json(c).alias(c) if t.startswith(("array", "struct", "map")) and fmt == "csv" else F.col(c) for c, t in answers.dtypes])
    writer = flat.coalesce(1).write.mode("overwrite")
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)
