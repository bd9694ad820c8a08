"""Builders of base tables: the groups that are reported."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, functions as F


def project_base(df: DataFrame, cols: list[str], where: str | None = None) -> DataFrame:
    return (df.where(where) if where else df).select(*(F.expr(c) for c in cols)).distinct()


def cross_base(*domains: DataFrame) -> DataFrame:
    """All combinations of small domains."""
    return reduce(lambda a, b: a.crossJoin(b), domains)


def values_base(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def cells_base(spark: SparkSession, n: int, name: str = "cell") -> DataFrame:
    return spark.range(n).select(F.col("id").cast("int").alias(name))


def occupied_cells_base(df: DataFrame, cell: str, name: str = "cell") -> DataFrame:
    """Cells from 0 to the highest one that a row is in; without rows none."""
    return df.select(F.max(F.expr(cell)).alias("__top")).select(F.explode(F.expr("CASE WHEN __top >= 0 THEN sequence(0, cast(__top AS int)) END")).alias(name))


def present_values_base(df: DataFrame, col: str, rows: list[tuple], schema: str) -> DataFrame:
    """Those of the given rows whose first column is among a table's values."""
    given = values_base(df.sparkSession, rows, schema)
    found = df.select(F.col(col).alias("__v")).distinct()
    return given.join(found, given[given.columns[0]] == found["__v"], "left_semi")


def top_base(df: DataFrame, cols: list[str], n: int) -> DataFrame:
    return project_base(df, cols).orderBy(*[c.split(" as ")[-1] for c in cols]).limit(n)


def cube_base(df: DataFrame, cols: list[str]) -> DataFrame:
    """Null stands for ALL; use with conditions such as "b.u IS NULL OR r.u = b.u"."""
    return df.where(" AND ".join(f"{c} IS NOT NULL" for c in cols)).cube(*cols).agg(F.lit(1).alias("__one")).drop("__one")


def rollup_base(df: DataFrame, cols: list[str]) -> DataFrame:
    return df.where(" AND ".join(f"{c} IS NOT NULL" for c in cols)).rollup(*cols).agg(F.lit(1).alias("__one")).drop("__one")


def grouping_sets_base(df: DataFrame, cols: list[str], sets: list[list[str]]) -> DataFrame:
    rows = df.where(" AND ".join(f"{c} IS NOT NULL" for c in cols))
    return rows.groupingSets([[F.col(c) for c in s] for s in sets], *(F.col(c) for c in cols)).agg(F.lit(1).alias("__one")).drop("__one")


def calendar_base(spark: SparkSession, start: str, stop: str, step: str = "1 day", name: str = "d") -> DataFrame:
    return spark.range(1).select(F.explode(F.expr(f"sequence(date'{start}', date'{stop}', interval {step})")).alias(name))


def spanned_calendar_base(df: DataFrame, col: str, step: str = "1 day", name: str = "d") -> DataFrame:
    """Dates from the first to the last of a column; without any none."""
    ends = df.select(F.min(F.expr(f"cast({col} AS date)")).alias("__a"), F.max(F.expr(f"cast({col} AS date)")).alias("__z"))
    return ends.select(F.explode(F.expr(f"sequence(__a, __z, interval {step})")).alias(name))
